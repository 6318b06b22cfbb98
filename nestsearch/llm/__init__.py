"""Training-data operators: token counts, language, scoring, joins, packing and repeats.

Nothing else in the library imports this subpackage.
"""
