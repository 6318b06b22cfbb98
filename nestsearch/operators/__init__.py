"""Result semantics, ranking, element importance, indexes, maintenance and measures."""
