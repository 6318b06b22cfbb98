"""Operator 8: Lempel-Ziv phrase fingerprints.

A text's UTF-8 bytes are parsed into dictionary phrases (each the shortest one not seen before); the hashes of
the phrase set are kept as a bottom-k minimum-hash signature, whose likeness estimates how well one
text's dictionary compresses the other.

For each document the fingerprint of its edited text (tail replaced by the head of the next document in
descending doc_id order) is computed from the shared part's parse.  Order needs no global window:
ids are cut into ranges by quantiles, each range is sorted on its own, and each range gets a copy of the first
document of the range after it.  Null or empty text: an empty signature; two empty signatures are alike (1.0), an
empty and a full one are not (0.0).  Ties of doc_id are ordered by text; null ids come last.
"""

from __future__ import annotations

import hashlib
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestsearch.llm import common as C

SIZE = 64


def phrases(raw: bytes, seen: set, start: int = 0) -> tuple[list[bytes], list[int]]:
    """Parses from ``start`` with the dictionary so far; the phrases and their ends.

    The dictionary holds every prefix of its phrases, so looking from the third byte up or down
    finds the same phrases as looking from the first.
    """
    n, found, ends = len(raw), [], []
    while start < n:
        end = start + 3
        piece = raw[start:end]
        if end <= n and piece in seen:
            while end < n and piece in seen:
                end += 1
                piece = raw[start:end]
        else:
            end = start + 1
            piece = raw[start:end]
            while end < n and piece in seen:
                end += 1
                piece = raw[start:end]
        if piece in seen:
            break  # the text ends within a known phrase
        seen.add(piece)
        found.append(piece)
        ends.append(end)
        start = end
    return found, ends


def hashes(found: list[bytes]) -> np.ndarray:
    h = np.fromiter(map(crc32, found), np.uint32, len(found))
    h = (h ^ (h >> np.uint32(15))) * np.uint32(0x2C1B3C6D)
    h = (h ^ (h >> np.uint32(12))) * np.uint32(0x297A2D39)
    return h ^ (h >> np.uint32(15))


def signature(h: np.ndarray, size: int = SIZE) -> np.ndarray:
    """The smallest distinct hashes."""
    if len(h) > 4 * size:
        h = np.partition(h, 2 * size)[: 2 * size] if len(np.unique(np.partition(h, 2 * size)[: 2 * size])) >= size else h
    return np.unique(h)[:size]


def likeness(a: np.ndarray, b: np.ndarray, size: int = SIZE) -> float:
    """Share of the smallest hashes of both that both have: an estimate of the phrase sets' Jaccard value."""
    if not len(a) and not len(b):
        return 1.0
    both = np.sort(np.concatenate((a, b)))
    twin = np.append(both[1:] == both[:-1], False)
    first = np.concatenate(([True], ~twin[:-1])) if len(both) else twin
    return float(twin[first][:size].sum() / min(size, int(first.sum())))


def edited_text(text: str, following: str) -> str:
    cut = len(text) // 3
    return text[: len(text) - cut] + following[:cut]


class Document:
    """A text's parse and signature."""

    def __init__(self, doc_id, text: str):
        self.doc_id, self.text, self.raw = doc_id, text, text.encode()
        self.found, self.ends = phrases(self.raw, set())
        self.h = hashes(self.found)
        self.sig = signature(self.h)

    def edited(self, following: str) -> tuple[str, np.ndarray]:
        """Hash of the edited text and its signature; phrases that end before the cut stay as they are."""
        cut = len(self.text) // 3
        kept = self.text[: len(self.text) - cut].encode()
        raw = kept + following[:cut].encode()
        k = int(np.searchsorted(self.ends, len(kept), "right"))
        more, _ = phrases(raw, set(self.found[:k]), self.ends[k - 1] if k else 0)
        return hashlib.sha256(raw).hexdigest(), signature(np.concatenate((self.h[:k], hashes(more))))


def written(sig: np.ndarray) -> str:
    return sig.astype(">u4").tobytes().hex()


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def fingerprint(docs: DataFrame) -> DataFrame:
    """doc_id and fingerprint of each row, in place."""

    def run(batches):
        for batch in batches:
            got = [written(Document(None, t or "").sig) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(got, pa.string())], ["doc_id", "fingerprint"])

    return C.docs_of(docs).mapInArrow(run, "doc_id long, fingerprint string")


def compare_with_edits(docs: DataFrame) -> DataFrame:
    """Fingerprints of each document and of its edit, and their likeness to each other and to the next."""
    spark, docs = docs.sparkSession, C.docs_of(docs)
    n = C.partitions(spark)
    cuts = docs.agg(F.percentile_approx("doc_id", [i / (4 * n) for i in range(1, 4 * n)], 10000)).first()[0] or []
    bounds = F.lit(sorted({-c for c in cuts})) if cuts else F.array().cast("array<long>")
    # range number: how many cuts come before, found bit by bit
    turn = -F.col("doc_id")
    steps = F.array(*[F.lit(1 << b) for b in range(len(cuts).bit_length(), -1, -1)])
    place = F.aggregate(steps, F.lit(0), lambda at, step: F.when((at + step <= F.size(bounds)) & (F.try_element_at(bounds, at + step) < turn), at + step).otherwise(at))
    ranged = docs.withColumn("p", F.when(F.col("doc_id").isNull(), F.lit(len(cuts) + 1)).otherwise(place))
    # the first document of each range, copied to the range before it; as many rows as ranges
    heads = [r["p"] for r in ranged.groupBy("p").count().orderBy("p").collect()]
    if not heads:
        return spark.createDataFrame([], SCHEMA)
    before = {p: heads[i - 1] for i, p in enumerate(heads)}
    first = ranged.groupBy("p").agg(F.max("doc_id").alias("top"))
    copies = ranged.alias("d").join(F.broadcast(first.alias("f")), (F.col("d.p") == F.col("f.p")) & F.col("d.doc_id").eqNullSafe(F.col("f.top"))).groupBy("d.p").agg(F.max("d.doc_id").alias("doc_id"), F.min(F.coalesce("d.text", F.lit(""))).alias("text"))
    mapping = F.create_map(*[F.lit(x) for pair in before.items() for x in pair])
    both = ranged.select("p", "doc_id", F.coalesce("text", F.lit("")).alias("text"), F.lit(0).alias("extra")).unionByName(copies.select(mapping[F.col("p")].alias("p"), "doc_id", "text", F.lit(1).alias("extra")))
    dealt = both.repartition(n, "p").sortWithinPartitions("p", "extra", F.col("doc_id").desc_nulls_last(), "text")

    def run(batches):
        held: Document | None = None
        for batch in batches:
            cols: list[list] = [[] for _ in range(7)]
            for doc_id, text, extra in zip(*(batch.column(i).to_pylist() for i in (1, 2, 3)), strict=True):
                now = Document(doc_id, text)
                if held is not None:
                    sha, sig = held.edited(text)
                    for c, v in zip(cols, (held.doc_id, len(held.text), sha, written(held.sig), written(sig), likeness(held.sig, sig), likeness(held.sig, now.sig)), strict=True):
                        c.append(v)
                held = None if extra else now  # a copy ends its range
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], [c.split()[0] for c in SCHEMA.split(", ")])

    return dealt.mapInArrow(run, SCHEMA)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compare_with_edits(C.table(spark, sf_dir, "documents"))
