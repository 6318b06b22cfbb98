"""A collection graph: elements, term occurrences (value nodes) and links."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nestsearch import functions as N

KIND = 10**13


@dataclass
class Collection:
    """elements(doc_id, path, tag, text), occurrences(doc_id, path, term, pos), links(src_doc, src_path, dst_doc, dst_path)."""

    elements: DataFrame
    occurrences: DataFrame
    links: DataFrame

    def described(self) -> DataFrame:
        """Elements with depth, sub-element count and document size."""
        e = self.elements
        kids = e.filter(F.size("path") > 1).select("doc_id", N.parent(F.col("path")).alias("path")).groupBy("doc_id", "path").agg(F.count(F.lit(1)).alias("n_children"))
        size = e.groupBy("doc_id").agg(F.count(F.lit(1)).alias("doc_size"))
        return e.join(kids, ["doc_id", "path"], "left").join(size, "doc_id").select("doc_id", "path", "tag", N.depth(F.col("path")).alias("depth"), F.coalesce("n_children", F.lit(0).cast("long")).alias("n_children"), "doc_size")


def with_occurrences(elements: DataFrame, links: DataFrame, index_names: bool = False, terms: list[str] | None = None) -> Collection:
    """Tokenises elements(doc_id, path, tag, text); positions run through each document in path order.

    Positions are a running sum of token counts, one sort per document; ``index_names`` makes tags tokens too.
    ``terms`` keeps only their occurrences, at the same positions, so that no other word goes through the sort.
    """
    value = F.concat_ws(" ", F.col("tag"), F.col("text")) if index_names else F.coalesce("text", F.lit(""))
    toks = elements.select("doc_id", "path", N.tokens(value).alias("t")).filter(F.size("t") > 0)
    w = Window.partitionBy("doc_id").orderBy("path").rowsBetween(Window.unboundedPreceding, -1)
    if terms is not None:
        kept = F.filter(N.token_structs(value), lambda x: x["term"].isin(terms))
        toks = elements.select("doc_id", "path", F.size(N.tokens(value)).alias("n"), kept.alias("t")).filter("n > 0")
        at = toks.withColumn("base", F.coalesce(F.sum("n").over(w), F.lit(0)))
        occ = at.select("doc_id", "path", "base", F.explode("t").alias("t")).select("doc_id", "path", "t.term", (F.col("base") + F.col("t.pos")).cast("int").alias("pos"))
        return Collection(elements, occ, links)
    at = toks.withColumn("base", F.coalesce(F.sum(F.size("t")).over(w), F.lit(0)))
    occ = at.select("doc_id", "path", "base", F.posexplode("t").alias("i", "term")).select("doc_id", "path", "term", (F.col("base") + F.col("i")).cast("int").alias("pos"))
    return Collection(elements, occ, links)


def union(a: Collection, b: Collection) -> Collection:
    """Mixed collections; doc ids are unique across kinds by construction (kind code times 10^13)."""
    return Collection(*(x.unionByName(y, allowMissingColumns=True) for x, y in ((a.elements, b.elements), (a.occurrences, b.occurrences), (a.links, b.links))))


def no_links(spark) -> DataFrame:
    return spark.createDataFrame([], "src_doc long, src_path array<int>, dst_doc long, dst_path array<int>")
