"""Index maintenance by segments and tombstones; the live view equals an index built anew.

segments: postings with segment_id, appended; tombstones(doc_id, segment_id): a document's entries of that and
earlier segments are gone.  A replacement is a tombstone for the older segments and entries in a newer one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestsearch import functions as N


def segment(postings: DataFrame, number: int) -> DataFrame:
    return postings.withColumn("segment_id", F.lit(number))


def tombstones(doc_ids: DataFrame, number: int) -> DataFrame:
    """Deletes doc_id as of segment ``number``; found by the first id component alone, no list is searched."""
    return doc_ids.select("doc_id").distinct().withColumn("segment_id", F.lit(number))


def live(segments: DataFrame, gone: DataFrame) -> DataFrame:
    """Entries that no tombstone covers."""
    last = gone.groupBy("doc_id").agg(F.max("segment_id").alias("until"))
    return segments.join(last, "doc_id", "left").filter(F.col("until").isNull() | (F.col("segment_id") > F.col("until"))).drop("until")


def replace(segments: DataFrame, gone: DataFrame, postings: DataFrame, number: int) -> tuple[DataFrame, DataFrame]:
    """New versions of the documents in ``postings``: a delete up to ``number`` - 1 and an add as ``number``."""
    return segments.unionByName(segment(postings, number)), gone.unionByName(tombstones(postings, number - 1))


def compact(segments: DataFrame, gone: DataFrame, buckets: int | None = None) -> DataFrame:
    """One segment of what is live; the tombstones can then be dropped."""
    return live(segments, gone).withColumn("segment_id", F.lit(0))


def delete_elements(postings: DataFrame, gone: DataFrame) -> DataFrame:
    """Entries outside the deleted subtrees (doc_id, path): nothing is renumbered.

    A subtree is the entries whose prefix of the deleted element's depth is its path: an equi join by depth.
    """
    depths = [r[0] for r in gone.select(F.size("path").alias("d")).distinct().collect()]
    for d in sorted(depths):  # at most as many as the tree has levels
        cut = gone.filter(F.size("path") == d).select("doc_id", F.col("path").alias("cut")).distinct()
        postings = postings.withColumn("cut", F.slice("path", F.lit(1), F.lit(d))).join(cut, ["doc_id", "cut"], "left_anti").drop("cut")
    return postings


def insert_element(postings: DataFrame, places: DataFrame) -> DataFrame:
    """Makes room at each (doc_id, path): that place's later siblings, itself included, and all below them move on by one."""
    p = places.select("doc_id", F.col("path").alias("at"))
    d = F.size("at")
    below = (F.size("path") >= d) & (F.slice("path", F.lit(1), d - 1) == F.slice("at", F.lit(1), d - 1)) & (F.try_element_at("path", d) >= F.element_at("at", d))
    moved = F.transform("path", lambda x, i: F.when(i == d - 1, x + 1).otherwise(x))
    return postings.join(p, "doc_id", "left").withColumn("path", F.when(F.col("at").isNotNull() & below, moved).otherwise(F.col("path"))).drop("at")


def sparse(postings: DataFrame, step: int = 16) -> DataFrame:
    """Ordinals with gaps, so that most inserts renumber nothing; order and prefixes stay."""
    return postings.withColumn("path", F.transform("path", lambda x: x * step))


def listed(postings: DataFrame) -> DataFrame:
    return postings.select("term", N.dewey_str(F.col("doc_id"), F.col("path")).alias("dewey"), F.array_join(F.col("positions").cast("array<string>"), ",").alias("positions"))
