"""Shredders: tables, text, HTML, XML and JSON into elements, occurrences and links."""

from nestsearch.sources.collection import Collection, union
from nestsearch.sources.relational import shred_deep, shred_orders
from nestsearch.sources.text import shred_conversations, shred_json, shred_sessions, shred_text
from nestsearch.sources.markup import shred_html, shred_xml

__all__ = ["Collection", "shred_conversations", "shred_deep", "shred_html", "shred_json", "shred_orders", "shred_sessions", "shred_text", "shred_xml", "union"]
