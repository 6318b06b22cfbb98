"""Inverted lists: path-ordered, authority-ordered, hybrid and naive (ancestor-expanded), with their measures."""

from __future__ import annotations

import zlib

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nestsearch import functions as N
from nestsearch.sources.collection import Collection


def postings(c: Collection, scores: DataFrame | None = None) -> DataFrame:
    """Direct holders only: (term, doc_id, path, authority, positions).  Without scores: 1 / (depth + 1)."""
    p = c.occurrences.groupBy("term", "doc_id", "path").agg(F.array_sort(F.collect_list("pos")).alias("positions"))
    if scores is None:
        return p.withColumn("authority", F.lit(1.0) / (F.size("path") + 1))
    return weighed(p, scores)


def weighed(p: DataFrame, scores: DataFrame) -> DataFrame:
    """Entries with the importance that ``scores`` (id, score) gives their elements."""
    keyed = p.drop("authority").withColumn("id", N.dewey_str(F.col("doc_id"), F.col("path")))
    return keyed.join(scores.select("id", F.col("score").alias("authority")), "id").drop("id")


def bucket_of(term: str, buckets: int = 64) -> int:
    """A term's bucket, as Spark's crc32 gives it."""
    return zlib.crc32(term.encode()) % buckets


def path_ordered(p: DataFrame, buckets: int = 64) -> DataFrame:
    """Layout for the scan: term buckets (short lists share files), sorted by (term, document, path key).

    A bucket's rows are split by document ranges as well, so that a common term is written by many tasks.
    """
    x = p.withColumn("term_bucket", F.pmod(F.crc32(F.col("term").cast("binary")), F.lit(buckets)).cast("int")).withColumn("pkey", N.encode_pkey(F.col("path")))
    return x.repartitionByRange("term_bucket", "term", "doc_id").sortWithinPartitions("term_bucket", "term", "doc_id", "pkey")


def save(p: DataFrame, path: str, buckets: int = 64) -> None:
    path_ordered(p, buckets).write.mode("overwrite").partitionBy("term_bucket").option("compression", "zstd").parquet(path)


def load(spark, path: str, terms: list[str], buckets: int = 64) -> DataFrame:
    """The lists of some terms: other buckets are never opened, other terms' row groups skipped."""
    wanted = sorted({bucket_of(t, buckets) for t in terms})
    return spark.read.parquet(path).filter(F.col("term_bucket").isin(wanted) & F.col("term").isin(terms)).drop("term_bucket")


def stored_bytes(spark, path: str) -> DataFrame:
    """Real bytes and entries of a saved index, by bucket."""
    files = spark.read.parquet(path).select("term_bucket", "_metadata.file_path", "_metadata.file_size").groupBy("term_bucket", "file_path", "file_size").agg(F.count(F.lit(1)).alias("n"))
    return files.groupBy("term_bucket").agg(F.sum("n").alias("entries"), F.sum("file_size").alias("bytes"))


def authority_ordered(p: DataFrame) -> DataFrame:
    """rank_no by importance within each term (ties by document and path)."""
    w = Window.partitionBy("term").orderBy(F.col("authority").desc(), "doc_id", "path")
    return p.withColumn("rank_no", F.row_number().over(w))


def ranked_prefix(p: DataFrame, fraction: float = 0.02, least: int = 256) -> DataFrame:
    """The short importance-ordered list of each term of a hybrid index."""
    n = F.count(F.lit(1)).over(Window.partitionBy("term"))
    return authority_ordered(p).withColumn("entries", n).filter(F.col("rank_no") <= F.greatest(F.lit(least), F.ceil(F.col("entries") * fraction))).drop("entries")


def page_index(p: DataFrame, page_size: int = 1024) -> DataFrame:
    """The upper level of a hybrid index: each page's first key and entries."""
    w = Window.partitionBy("term").orderBy("doc_id", "path")
    numbered = p.withColumn("page_no", F.floor((F.row_number().over(w) - 1) / page_size))
    first = F.min(F.struct("doc_id", "path")).alias("f")
    return numbered.groupBy("term", "page_no").agg(first, F.count(F.lit(1)).alias("n")).select("term", "page_no", F.col("f.doc_id").alias("first_doc"), F.col("f.path").alias("first_path"), "n")


def term_stats(p: DataFrame) -> DataFrame:
    per_doc = p.groupBy("term", "doc_id").agg(F.count(F.lit(1)).alias("e"), F.sum(F.size("positions")).alias("k"), F.max("authority").alias("a"), F.sum(N.pkey_bytes(F.col("path")) + 8).alias("b"))
    return per_doc.groupBy("term").agg(F.sum("e").alias("entries"), F.sum("k").alias("positions"), F.count(F.lit(1)).alias("docs"), F.max("a").alias("max_authority"), F.max("k").alias("max_doc_positions"), F.sum("b").alias("encoded_bytes"))


def naive(c: Collection, scores: DataFrame | None = None) -> DataFrame:
    """One entry for each term and ancestor-or-self, with the ancestor's own importance and all positions below."""
    o = c.occurrences.select("term", "doc_id", F.explode(N.ancestors_or_self(F.col("path"))).alias("path"), "pos")
    x = o.groupBy("term", "doc_id", "path").agg(F.array_sort(F.collect_list("pos")).alias("positions"))
    if scores is None:
        return x.withColumn("authority", F.lit(1.0) / (F.size("path") + 1))
    return weighed(x, scores)


def neighbours(lists: DataFrame, probes: DataFrame) -> DataFrame:
    """Predecessor and successor of each probe (term, doc_id, path) in its list, and the longest shared prefix.

    One as-of window over the union of list and probes: a list row sorts before an equal probe and is its successor.
    """
    both = lists.select("term", "doc_id", "path", F.lit(0).alias("probe")).unionByName(probes.select("term", "doc_id", "path", F.lit(1).alias("probe")))
    w = Window.partitionBy("term").orderBy("doc_id", "path", "probe")
    entry = F.when(F.col("probe") == 0, F.struct("doc_id", "path"))
    before = F.last(entry, True).over(w.rowsBetween(Window.unboundedPreceding, -1))
    # the same sweep backwards: a frame that grows at its far end would cost a pass for each row
    back = Window.partitionBy("term").orderBy(F.col("doc_id").desc(), F.col("path").desc(), F.col("probe").desc())
    after = F.last(entry, True).over(back.rowsBetween(Window.unboundedPreceding, -1))
    x = both.select("term", "doc_id", "path", "probe", before.alias("lo"), after.alias("hi")).filter("probe = 1")
    shared = lambda e: F.when(F.col(f"{e}.doc_id") == F.col("doc_id"), F.size(N.lcp(F.col("path"), F.col(f"{e}.path")))).otherwise(0)
    return x.select("term", "doc_id", "path", "lo", "hi", F.greatest(F.coalesce(shared("lo"), F.lit(0)), F.coalesce(shared("hi"), F.lit(0))).alias("shared"))


def space(direct: DataFrame, expanded: DataFrame, page_size: int = 1024, fraction: float = 0.02, least: int = 256) -> DataFrame:
    """Entries and model bytes of the five list layouts: entry = key + 8 + 4 bytes a position; naive keys are 8 bytes."""
    key, pos = N.pkey_bytes(F.col("path")).cast("long"), F.size("positions").cast("long") * 4
    d = direct.agg(F.count(F.lit(1)).alias("entries"), F.sum(key + 8 + pos).alias("list_bytes"), F.sum(key + 8).alias("tree"))
    e = expanded.agg(F.count(F.lit(1)).alias("entries"), F.sum(F.lit(16).cast("long") + pos).alias("list_bytes"))
    short = ranked_prefix(direct, fraction, least).agg(F.count(F.lit(1)).alias("entries"), F.sum(key + 8 + pos).alias("list_bytes"))
    pages = page_index(direct, page_size).agg(F.sum(N.pkey_bytes(F.col("first_path")).cast("long") + 8).alias("up"))
    none = F.lit(0).cast("long")
    row = lambda df, name, index: df.select(F.lit(name).alias("layout"), "entries", "list_bytes", index.cast("long").alias("index_bytes"))
    hybrid = d.alias("d").join(F.broadcast(short.alias("s"))).join(F.broadcast(pages)).select(F.lit("hybrid").alias("layout"), (F.col("d.entries") + F.col("s.entries")).alias("entries"), (F.col("d.list_bytes") + F.col("s.list_bytes")).alias("list_bytes"), F.col("up").alias("index_bytes"))
    return row(e, "naive_id", none).unionByName(row(e, "naive_authority", F.col("entries") * 16)).unionByName(row(d, "path_ordered", none)).unionByName(row(d, "authority_ordered", F.col("tree"))).unionByName(hybrid)
