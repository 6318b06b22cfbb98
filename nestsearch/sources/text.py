"""Text, conversations, JSON properties and event sessions as nested documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nestsearch.sources.collection import KIND, Collection, no_links, with_occurrences
from nestsearch.sources.relational import ints, read

TEXT, BENCH, THREAD, SESSION = 5, 6, 7, 8


def paragraphs(docs: DataFrame, id_col: str, text_col: str, kind: int) -> DataFrame:
    """doc (0) > para (0.k per non-blank line) > sent (0.k.j per non-blank sentence)."""
    doc = (F.lit(kind * KIND) + F.col(id_col)).alias("doc_id")
    lines = F.filter(F.split(F.coalesce(F.col(text_col), F.lit("")), "\n"), lambda x: F.trim(x) != "")
    para = docs.select(doc, F.posexplode(lines).alias("k", "line"))
    sents = F.filter(F.split("line", "[.]+"), lambda x: F.trim(x) != "")
    sent = para.select("doc_id", "k", F.posexplode(sents).alias("j", "text"))
    none = F.lit(None).cast("string")
    return docs.select(doc, ints(0).alias("path"), F.lit("doc").alias("tag"), none.alias("text")).unionByName(para.select("doc_id", ints(0, F.col("k")).alias("path"), F.lit("para").alias("tag"), none.alias("text"))).unionByName(sent.select("doc_id", ints(0, F.col("k"), F.col("j")).alias("path"), F.lit("sent").alias("tag"), "text"))


def shred_text(spark: SparkSession, sf_dir: str, index_names: bool = False) -> Collection:
    """Documents and benchmark items; a sentence links to the items that hold an equal one of over 20 characters."""
    d = paragraphs(read(spark, sf_dir, "documents"), "doc_id", "text", TEXT)
    b = paragraphs(read(spark, sf_dir, "benchmark"), "item_id", "text", BENCH)
    sent = lambda e: e.filter("tag = 'sent'").select("doc_id", "path", F.trim("text").alias("s")).filter(F.length("s") > 20)
    x, y = sent(d).alias("x"), sent(b).select("doc_id", "s").distinct().alias("y")
    links = x.join(y, F.col("x.s") == F.col("y.s")).select(F.col("x.doc_id").alias("src_doc"), F.col("x.path").alias("src_path"), F.col("y.doc_id").alias("dst_doc"), ints(0).alias("dst_path"))
    return with_occurrences(d.unionByName(b), links, index_names)


def shred_conversations(spark: SparkSession, sf_dir: str) -> Collection:
    """thread > turn > role, para."""
    turn = read(spark, sf_dir, "conversations").withColumn("k", F.row_number().over(Window.partitionBy("conv_id").orderBy("turn", "role", "text")) - 1)
    doc, none = (F.lit(THREAD * KIND) + F.col("conv_id")).alias("doc_id"), F.lit(None).cast("string").alias("text")
    para = turn.select(doc, "k", F.posexplode(F.filter(F.split(F.coalesce("text", F.lit("")), "\n"), lambda x: F.trim(x) != "")).alias("j", "line"))
    elements = turn.select(doc).distinct().select("doc_id", ints(0).alias("path"), F.lit("thread").alias("tag"), none).unionByName(turn.select(doc, ints(0, F.col("k")).alias("path"), F.lit("turn").alias("tag"), none)).unionByName(turn.select(doc, ints(0, F.col("k"), 0).alias("path"), F.lit("role").alias("tag"), F.col("role").alias("text"))).unionByName(para.select("doc_id", ints(0, F.col("k"), F.col("j") + 1).alias("path"), F.lit("para").alias("tag"), F.col("line").alias("text")))
    return with_occurrences(elements, no_links(spark))


def shred_json(df: DataFrame, id_col: str, json_col: str) -> DataFrame:
    """(id, key, value) of a flat JSON object column."""
    return df.select(id_col, F.explode(F.from_json(json_col, "map<string,string>")).alias("key", "value"))


def shred_sessions(spark: SparkSession, sf_dir: str) -> Collection:
    """One document per (user, day): session > event > type, and the properties' keys."""
    e = read(spark, sf_dir, "events").withColumn("day", F.to_date("ts"))
    doc = (F.lit(SESSION * KIND) + F.col("user_id") * 100000 + F.datediff("day", F.lit("2000-01-01").cast("date"))).alias("doc_id")
    e = e.withColumn("k", F.row_number().over(Window.partitionBy("user_id", "day").orderBy("ts", "event_id")) - 1)
    none = F.lit(None).cast("string").alias("text")
    elements = e.select(doc).distinct().select("doc_id", ints(0).alias("path"), F.lit("session").alias("tag"), none).unionByName(e.select(doc, ints(0, F.col("k")).alias("path"), F.lit("event").alias("tag"), none)).unionByName(e.select(doc, ints(0, F.col("k"), 0).alias("path"), F.lit("type").alias("tag"), F.col("event_type").alias("text")))
    return with_occurrences(elements, no_links(spark))
