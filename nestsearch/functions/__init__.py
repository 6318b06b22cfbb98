"""Column functions: tokens and path algebra, all built-in expressions (no Python on the rows)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

WORD = r"[\p{L}\p{N}]+"


def tokens(text) -> Column:
    """Lower-cased words of a text, in order."""
    return F.regexp_extract_all(F.lower(text), F.lit(WORD), F.lit(0))


def token_structs(text) -> Column:
    """array<struct<term, pos>> with positions from 0."""
    return F.transform(tokens(text), lambda t, i: F.struct(t.alias("term"), i.cast("int").alias("pos")))


def depth(path) -> Column:
    return F.size(path)


def parent(path) -> Column:
    """The path without its last component; null at a root."""
    return F.when(F.size(path) > 1, F.slice(path, F.lit(1), F.size(path) - 1))


def ancestors_or_self(path) -> Column:
    """All prefixes, the root first."""
    return F.transform(F.sequence(F.lit(1), F.size(path)), lambda d: F.slice(path, F.lit(1), d))


def is_ancestor(a, b) -> Column:
    """a is b or lies above it (same document assumed)."""
    return (F.size(a) <= F.size(b)) & (F.slice(b, F.lit(1), F.size(a)) == a)


def lcp(a, b) -> Column:
    """Longest common prefix."""
    same = F.zip_with(a, b, lambda x, y: F.coalesce(x == y, F.lit(False)))
    stop = F.array_position(same, F.lit(False))
    n = F.when(stop == 0, F.size(same)).otherwise(stop - 1).cast("int")
    return F.slice(a, F.lit(1), n)


def path_str(path) -> Column:
    return F.array_join(F.transform(path, lambda x: x.cast("string")), ".")


def dewey_str(doc_id, path) -> Column:
    return F.concat_ws(".", doc_id.cast("string"), path_str(path))


#: First value of each length class of the order-preserving component encoding, and its lead byte.
CLASS_STARTS = (0, 128, 16512, 2113664, 270549120)
CLASS_LEADS = (0x00, 0x80, 0xC0, 0xE0, 0xF0)


def _component_hex(x: Column) -> Column:
    """1 to 5 bytes whose order is that of the numbers, as hex."""
    out = None
    for k in range(4, -1, -1):
        width = 2 * (k + 1)
        code = F.lpad(F.hex((x.cast("long") - CLASS_STARTS[k]) + F.lit(CLASS_LEADS[k] << (8 * k)).cast("long")), width, "0")
        out = F.when(x >= CLASS_STARTS[k], code) if out is None else out.when(x >= CLASS_STARTS[k], code)
    return out


def encode_pkey(path) -> Column:
    """Binary sort key: byte order is path order, an ancestor's key is a prefix of its descendants'."""
    return F.unhex(F.array_join(F.transform(path, _component_hex), ""))


def pkey_bytes(path) -> Column:
    """Length of the sort key in bytes."""
    one = lambda x: F.when(x < 128, 1).when(x < 16512, 2).when(x < 2113664, 3).when(x < 270549120, 4).otherwise(5)
    return F.aggregate(path, F.lit(0), lambda s, x: s + one(x))


def occurrence_rank(authority, depth_x, depth_v, decay: float = 0.9) -> Column:
    """A holder's importance, damped by the levels between it and the result."""
    return authority * F.pow(F.lit(decay), (depth_x - depth_v).cast("double"))
