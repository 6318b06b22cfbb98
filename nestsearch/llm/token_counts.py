"""Operator 1: token counts by heap-and-linked-list byte-pair merging.

Each distinct white-space word of a chunk is counted once: normalise, lower-case, split into
pieces, then merge each piece's byte symbols by repeatedly popping the lowest-rank adjacent pair from
a heap over a doubly linked list.  The count is the initial symbols minus the merges; no identifiers are
made.  Pieces never cross white space, so a text's count is the sum over its words.

Null or empty text: 0 tokens.  Repeated rows: one result row each.  Null doc_id: kept as null.
"""

from __future__ import annotations

import functools
import heapq
import json
import unicodedata

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from nestsearch.llm import common as C

OVER = 2048
_CACHE = 1_000_000


def byte_symbols() -> list[str]:
    """The printable stand-in for each byte that byte-level vocabularies use."""
    keep = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out, extra = [""] * 256, 0
    for b in range(256):
        if b in keep:
            out[b] = chr(b)
        else:
            out[b] = chr(256 + extra)
            extra += 1
    return out


class PairMerger:
    """Counts the tokens of one piece; ``ranks`` maps a pair of symbols to its rank."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.suffix = model.get("end_of_word_suffix") or ""
        sym = byte_symbols()
        self.first = {b: s for b, s in enumerate(sym)}
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        ids: dict[str, int] = {}
        number = lambda s: ids.setdefault(s, len(ids))
        self.inner = [number(s) for s in sym]
        self.last = [number(s + self.suffix) for s in sym]
        self.ranks = {}
        for r, (a, b) in enumerate(pairs):
            key = number(a) << 32 | number(b)
            self.ranks.setdefault(key, (r, number(a + b)))
        self.special = [t["content"] for t in spec["added_tokens"]]
        self.pattern = regex.compile(spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"])
        self.split = regex.compile("|".join(map(regex.escape, self.special))) if self.special else None
        self.pieces: dict[str, int] = {}
        self.seen: dict[bytes, int] = {}

    def merge(self, piece: bytes) -> int:
        """Initial symbols minus merges."""
        n = len(piece)
        if n < 2:
            return n
        inner, ranks = self.inner, self.ranks
        sym = [inner[b] for b in piece]
        sym[-1] = self.last[piece[-1]]
        heap = []
        for i in range(n - 1):
            got = ranks.get(sym[i] << 32 | sym[i + 1])
            if got:
                heap.append((got[0], i, got[1], sym[i], sym[i + 1]))
        if not heap:
            return n
        heapq.heapify(heap)
        after, before, left = list(range(1, n + 1)), list(range(-1, n - 1)), n
        while heap:
            _, i, made, a, b = heapq.heappop(heap)
            j = after[i]
            if sym[i] != a or j >= n or sym[j] != b:
                continue  # a neighbour has been merged since
            sym[i], sym[j] = made, -1
            left -= 1
            k = after[i] = after[j]
            if k < n:
                before[k] = i
                got = ranks.get(made << 32 | sym[k])
                if got:
                    heapq.heappush(heap, (got[0], i, got[1], made, sym[k]))
            p = before[i]
            if p >= 0:
                got = ranks.get(sym[p] << 32 | made)
                if got:
                    heapq.heappush(heap, (got[0], p, got[1], sym[p], made))
        return left

    def plain(self, text: str) -> int:
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
        total, pieces = 0, self.pieces
        for piece in self.pattern.findall(text.lower()):
            got = pieces.get(piece)
            if got is None:
                if len(pieces) >= _CACHE:
                    pieces.clear()
                got = self.merge(piece.encode())
                if len(piece) < 64:
                    pieces[piece] = got
            total += got
        return total

    def word(self, raw: bytes) -> int:
        got = self.seen.get(raw)
        if got is None:
            text, got = raw.decode(), 0
            if self.split and b"<|" in raw:
                got = len(self.split.findall(text))
                text = self.split.split(text)
            got += sum(map(self.plain, text)) if isinstance(text, list) else self.plain(text)
            if len(self.seen) >= _CACHE:
                self.seen.clear()
            if len(raw) < 64:
                self.seen[raw] = got
        return got


@functools.lru_cache(4)
def merger(path: str) -> PairMerger:
    return PairMerger(path)


def count_tokens(docs: DataFrame, path: str | None = None, over: int = OVER) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for each row of ``docs``."""
    if path is None:
        from nestsearch import _tokenizer_assets

        path = _tokenizer_assets.path("word_bpe_49k.json")

    def run(batches):
        m = merger(path)
        for batch, data, off in C.chunks(batches):
            s, e, bounds = C.words(data, off)
            values, inverse, _ = C.distinct_spans(data, s, e)
            counts = np.fromiter(map(m.word, values), np.int64, len(values))
            n = C.segment_sum(counts[inverse], bounds) if len(s) else np.zeros(batch.num_rows, np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(off)), pa.array(n), pa.array(n > over)], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return C.docs_of(docs).mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(C.table(spark, sf_dir, "documents"))
