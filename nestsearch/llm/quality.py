"""Operator 7: hashed word n-gram logistic regression trained with follow-the-regularised-leader updates.

Tokens are runs of word bytes (letters, digits, all non-ASCII) and runs of other marks, case kept;
features are hashed token 1- and 2-grams, and repetitions of a token at a distance of one or two, with value count / sqrt(total).  A text's score is a sparse dot
product through a sigmoid.  Training takes a bounded sample of labelled rows (``SAMPLE``).

Null or empty text: the bias alone.  Repeated rows: one result row each.  Repeated labels of an id: the least.
Without any label the score is 0.5.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestsearch.llm import common as C

SAMPLE = 8000
SAMPLE_BYTES = 100_000
#: Bytes of text that a task holds as arrays at a time.
HELD = 1 << 20
BITS = 18
ALPHA, BETA, L1, L2, EPOCHS = 0.3, 1.0, 0.1, 1.0, 3
#: Byte classes: 0 white space, 1 word, 2 other marks.
KIND = np.full(256, 2, np.uint8)
KIND[C.SPACE] = 0
KIND[48:58] = KIND[65:91] = KIND[97:123] = KIND[128:] = 1
#: Hashes of the features "the same token again" and "the same token after one other".
REPEATED = np.array([0x5851F42D4C957F2D, 0xB3A1E96CF1D3A2B7], np.uint64)


def features(data: np.ndarray, off: np.ndarray, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """Feature numbers of all n-grams of a chunk, document by document, and the documents' bounds."""
    kind = KIND[data]
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(len(off), np.int64)
    edge = np.zeros(len(data) + 1, bool)
    edge[off] = True
    turn = np.concatenate(([True], kind[1:] != kind[:-1])) | edge[:-1]
    starts = np.flatnonzero(turn & (kind != 0))
    all_turns = np.append(np.flatnonzero(turn), len(data))
    ends = all_turns[np.searchsorted(all_turns, starts, "right")]
    h = C.span_hashes(data, starts, ends)
    b = C.per_doc(starts, off)
    pair = C.mix(h[:-1] * np.uint64(3) + h[1:]) if len(h) > 1 else h[:0]
    owner = np.repeat(np.arange(len(b) - 1), np.diff(b))
    inside = owner[1:] == owner[:-1]
    # n-grams whose ends are one token, whatever it is
    twice = np.flatnonzero(inside & (h[1:] == h[:-1]))
    apart = np.flatnonzero((owner[2:] == owner[:-2]) & (h[2:] == h[:-2]))
    same = np.concatenate((np.full(len(twice), REPEATED[0]), np.full(len(apart), REPEATED[1])))
    where = np.concatenate((np.arange(len(h)), np.flatnonzero(inside), twice, apart))
    order = np.argsort(where, kind="stable")
    flat = (np.concatenate((h, pair[inside], same)) >> np.uint64(64 - bits)).astype(np.int64)[order]
    return flat, np.searchsorted(where[order], b)


class Regularised:
    """FTRL-proximal logistic regression over 2**bits hashed features and a bias."""

    def __init__(self, bits: int = BITS, alpha=ALPHA, beta=BETA, l1=L1, l2=L2):
        self.bits, self.alpha, self.beta, self.l1, self.l2 = bits, alpha, beta, l1, l2
        self.z, self.n = np.zeros((1 << bits) + 1), np.zeros((1 << bits) + 1)

    def weights(self, at=slice(None)) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        w = -(z - np.sign(z) * self.l1) / ((self.beta + np.sqrt(n)) / self.alpha + self.l2)
        return np.where(np.abs(z) <= self.l1, 0.0, w)

    def learn(self, at: np.ndarray, x: np.ndarray, y: int) -> None:
        at, x = np.append(at, 1 << self.bits), np.append(x, 1.0)
        w = self.weights(at)
        g = (1 / (1 + np.exp(-np.clip(w @ x, -30, 30))) - y) * x
        n = self.n[at]
        self.z[at] += g - (np.sqrt(n + g * g) - np.sqrt(n)) / self.alpha * w
        self.n[at] = n + g * g


def train(docs: DataFrame, labels: DataFrame, seen, rows: int = SAMPLE, most_bytes: int = SAMPLE_BYTES) -> np.ndarray:
    """Weights (the last is the bias) from at most about ``rows`` labelled documents."""
    known = labels.filter(seen & F.col("quality").isNotNull()).groupBy("doc_id").agg(F.min("quality").cast("int").alias("y"))
    total = known.count()
    if not total:
        return np.zeros((1 << BITS) + 1, np.float32)
    share = min(1.0, rows / total)
    drawn = known.filter(F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(1_000_000)) < share * 1_000_000)

    def run(batches):
        for batch, data, off in C.chunks(batches, limit=HELD):
            flat, b = features(data, off)
            at, count = [], []
            for i in range(batch.num_rows):
                u, c = np.unique(flat[b[i] : b[i + 1]], return_counts=True)
                at.append(u.astype(np.int32).tobytes())
                count.append(c.astype(np.int32).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(at, pa.binary()), pa.array(count, pa.binary()), batch.column(2)], ["doc_id", "f", "c", "y"])

    # the drawn ids are bounded by ``rows``, so they may go to every task
    texts = C.docs_of(docs).filter(F.octet_length("text") <= most_bytes).join(F.broadcast(drawn), "doc_id").select("doc_id", "text", "y")
    got = texts.mapInArrow(run, "doc_id long, f binary, c binary, y int").toArrow().to_pandas().sort_values(["doc_id", "f"])
    model, rng = Regularised(), np.random.default_rng(5)
    got = [(np.frombuffer(f, np.int32), np.frombuffer(c, np.int32), y) for f, c, y in zip(got["f"], got["c"], got["y"], strict=True)]
    for _ in range(EPOCHS):
        for i in rng.permutation(len(got)):
            at, c, y = got[i]
            model.learn(at, c / np.sqrt(max(c.sum(), 1)), y)
    return model.weights().astype(np.float32)


def scores(data: np.ndarray, off: np.ndarray, w: np.ndarray) -> np.ndarray:
    flat, b = features(data, off)
    dot = C.segment_sum(w[flat].astype(np.float64), b) / np.sqrt(np.maximum(np.diff(b), 1)) if len(flat) else np.zeros(len(off) - 1)
    return 1 / (1 + np.exp(-np.clip(dot + w[-1], -30, 30)))


def score(docs: DataFrame, w: np.ndarray) -> DataFrame:
    def run(batches):
        for batch, data, off in C.chunks(batches, limit=HELD):
            s = scores(data, off, w)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], ["doc_id", "score", "predicted"])

    return C.docs_of(docs).mapInArrow(run, "doc_id long, score double, predicted int")


def keep_good(docs: DataFrame, w: np.ndarray) -> DataFrame:
    """The documents with a score of at least 0.5, all columns kept."""

    def run(batches):
        for batch, data, off in C.chunks(batches, limit=HELD):
            yield batch.filter(pa.array(scores(data, off, w) >= 0.5))

    return docs.mapInArrow(run, docs.schema)


def unseen(column):
    return C.bucket_of(column, 3) == 1


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = C.table(spark, sf_dir, "documents"), C.table(spark, sf_dir, "labels")
    w = train(docs, labels, ~unseen(F.col("doc_id")))
    return score(docs, w).select("doc_id", unseen(F.col("doc_id")).alias("held_out"), "score", "predicted")
