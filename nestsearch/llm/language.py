"""Operator 2: language identification by prediction by partial matching over bytes.

For each language a byte context tree of variable order (up to 3) is counted on a bounded sample of
labelled rows and frozen; escapes follow method C (distinct successors against occurrences).  The code length of
each byte after each kept context is tabulated once, so a whole text's exact code length under every language
is a sum of table rows.  The prediction is the language with the shortest code.

A-Z and the two-byte capitals of Latin-1 are lower-cased.  Null text or text without a letter: ``und`` with
score 0.  Repeated rows: one result row each.  No learned language at all: ``und``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestsearch.llm import common as C

SAMPLE = 500
SAMPLE_BYTES = 100_000
CONTEXTS = 8192


def folded(data: np.ndarray) -> np.ndarray:
    out = C.LOWER[data]
    if len(out) > 1:
        out[1:][(out[:-1] == 0xC3) & (out[1:] >= 0x80) & (out[1:] <= 0x9E)] += 32
    return out


class ContextTrees:
    """Frozen code lengths (bits) for every kept context, symbol and language."""

    def __init__(self, texts: dict[str, list[str]], contexts: int = CONTEXTS):
        self.langs = sorted(texts)
        raw = {k: [folded(np.frombuffer(t.encode(), np.uint8)) for t in v] for k, v in texts.items()}
        seen = np.zeros(256, bool)
        for v in raw.values():
            for t in v:
                seen[t] = True
        # symbol 0 stands for bytes never seen, the last one for a text's start
        self.symbols = np.zeros(256, np.int64)
        self.symbols[seen] = 1 + np.arange(int(seen.sum()))
        a = self.size = int(seen.sum()) + 2
        strings = {k: self._joined(v) for k, v in raw.items()}
        trees = [self._counts(strings[k], a) for k in self.langs]
        total3 = np.zeros(0, np.int64)
        every = np.concatenate([t[3][0] for t in trees]) if trees else total3
        weight = np.concatenate([t[3][1].sum(1) for t in trees]) if trees else total3
        ctx, inv = np.unique(every, return_inverse=True)
        heavy = np.bincount(inv, weight, len(ctx))
        keep3 = np.sort(ctx[np.argsort(-heavy, kind="stable")[:contexts]])
        keep2 = np.unique(np.concatenate([t[2][0] for t in trees])) if trees else total3
        rows = 1 + a + len(keep2) + len(keep3)
        self.table = np.zeros((rows * a, max(1, len(self.langs))), np.float32)
        # the row of each three bytes: their own, or that of their longest kept suffix
        two = 1 + np.arange(a * a) % a
        two[keep2] = 1 + a + np.arange(len(keep2))
        self.row = two[np.arange(a**3) % (a * a)].astype(np.int32)
        self.row[keep3] = 1 + a + len(keep2) + np.arange(len(keep3))
        for k, tree in enumerate(trees):
            zero = self._mixed(tree[0][1][:1], np.full((1, a), 1.0 / a))
            one = self._mixed(self._dense(tree[1], np.arange(a), a), np.repeat(zero, a, 0))
            pair = self._mixed(self._dense(tree[2], keep2, a), one[keep2 % a])
            suffix = two[keep3 % (a * a)]
            lower = np.concatenate((zero, one, pair))[suffix]
            three = self._mixed(self._dense(tree[3], keep3, a), lower)
            bits = -np.log2(np.concatenate((zero, one, pair, three)))
            bits[:, a - 1] = 0
            self.table[:, k] = bits.reshape(-1)

    def _joined(self, texts) -> np.ndarray:
        edge = np.full(3, self.size - 1)
        return np.concatenate([x for t in texts for x in (edge, self.symbols[t])] + [edge])

    @staticmethod
    def _counts(s: np.ndarray, a: int):
        """For each order: the contexts that occur and their successors' counts."""
        out = []
        for k in range(4):
            ctx = np.zeros(len(s) - 3, np.int64)
            for j in range(k, 0, -1):
                ctx = ctx * a + s[3 - j : len(s) - j]
            real = s[3:] != a - 1
            values, inv = np.unique(ctx[real], return_inverse=True)
            out.append((values, np.bincount(inv * a + s[3:][real], minlength=len(values) * a).reshape(-1, a)))
        return out

    @staticmethod
    def _dense(tree, contexts: np.ndarray, a: int) -> np.ndarray:
        out = np.zeros((len(contexts), a))
        if len(contexts) and len(tree[0]):
            at = np.minimum(np.searchsorted(tree[0], contexts), len(tree[0]) - 1)
            hit = tree[0][at] == contexts
            out[hit] = tree[1][at[hit]]
        return out

    @staticmethod
    def _mixed(n: np.ndarray, lower: np.ndarray) -> np.ndarray:
        total, distinct = n.sum(1, keepdims=True), (n > 0).sum(1, keepdims=True)
        size = np.maximum(total + distinct, 1)
        return np.where(total == 0, lower, np.where(n > 0, n / size, distinct / size * lower))

    def bits(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        """Code length of each document under each language."""
        n, a = len(off) - 1, self.size
        low = folded(data)
        s = np.full(len(low) + 3 * n + 3, a - 1, np.int32)
        place = np.arange(len(low)) + np.repeat(3 * np.arange(1, n + 1), np.diff(off))
        s[place] = self.symbols[low]
        row = self.row[(s[:-3] * a + s[1:-2]) * a + s[2:-1]]
        cost = np.take(self.table, row * np.int32(a) + s[3:], axis=0)
        # a document's bytes follow its three start symbols, whose own cost is 0
        return np.add.reduceat(cost, off[:-1] + 3 * np.arange(n), axis=0, dtype=np.float64)


def has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


def sample(docs: DataFrame, per_language: int, most_bytes: int, seen) -> dict[str, list[str]]:
    """A bounded sample of labelled rows for each language, drawn by a hash of the id."""
    rows = docs.filter(seen & F.col("lang").isNotNull() & F.col("text").isNotNull())
    sizes = {r[0]: r[1] for r in rows.groupBy("lang").count().collect()}
    if not sizes:
        return {}
    share = F.create_map(*[F.lit(x) for k, n in sizes.items() for x in (k, min(1.0, per_language / n))])
    draw = F.pmod(F.xxhash64("doc_id", F.lit(7)), F.lit(1_000_000)) < share[F.col("lang")] * 1_000_000
    got: dict[str, list[str]] = {}
    for lang, text in rows.filter(draw & (F.octet_length("text") <= most_bytes)).select("lang", "text").toArrow().to_pandas().sort_values(["lang", "text"]).itertuples(index=False):
        got.setdefault(lang, []).append(text)
    return got


def identify(docs: DataFrame, trees: ContextTrees) -> DataFrame:
    """doc_id, lang_pred, score (posterior under equal priors), bits per byte."""
    langs = trees.langs

    def run(batches):
        for batch, data, off in C.chunks(batches, limit=1 << 20):
            if langs:
                bits = trees.bits(data, off)
                best = bits.argmin(1)
                odds = np.exp2(np.maximum(bits.min(1, keepdims=True) - bits, -1000))
                score = 1 / odds.sum(1)
                names = [langs[i] for i in best]
                rate = bits.min(1) / np.maximum(np.diff(off), 1)
            else:
                names, score, rate = ["und"] * batch.num_rows, np.zeros(batch.num_rows), np.zeros(batch.num_rows)
            plain = ((C.LOWER[data] >= 97) & (C.LOWER[data] <= 122)).astype(np.int64)
            for i in np.flatnonzero(C.segment_sum(plain, off) == 0).tolist():
                if not has_letter(batch.column(1)[i].as_py() or ""):
                    names[i], score[i] = "und", 0.0
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(names, pa.string()), pa.array(score), pa.array(rate)], ["doc_id", "lang_pred", "score", "bits_per_byte"])

    return C.docs_of(docs).mapInArrow(run, "doc_id long, lang_pred string, score double, bits_per_byte double")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents")
    held = C.bucket_of(F.col("doc_id"), 4) == 2
    trees = ContextTrees(sample(docs.select("doc_id", "text", "lang"), SAMPLE, SAMPLE_BYTES, ~held))
    return identify(docs, trees).select("doc_id", held.alias("held_out"), "lang_pred", "score", "bits_per_byte")
