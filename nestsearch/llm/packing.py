"""Operator 9: hierarchical multi-length packing.

Documents become ids (public byte-level vocabulary) plus one end id.  Whole windows of a long document are
sequences as they stand; each remainder is routed to the smallest context tier that holds it.  Tiers are packed
from long to short: a window opens with its tier's largest piece, its gap is filled with the
best-fitting pieces of shorter tiers, and the last gap by cutting a piece.  What is left at the end of
a partition is cut at powers of two, so no sequence needs padding.  Sequences are dealt to step
groups, heaviest attention first and back and forth, so that the groups' loads are alike.

A partition is packed for itself in one pass, without a shuffle; a retried task makes the same sequences.
Null or empty text: the end id alone.  Repeated rows are packed once each.  Null doc_id: kept as null.
"""

from __future__ import annotations

import bisect
import functools
import json
import os
import zlib
from array import array

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession

from nestsearch.llm import common as C

LONGEST = 2048
TIERS = (256, 512, 1024, 2048)
END_ID = 1
GROUP_TOKENS = 1 << 16
#: Units that a worker remembers after it has forgotten the less recently used ones, and how many the library encodes at a time.
_CACHE, _AT_ONCE = 250_000, 4096
#: Bytes of text whose ids are made at a time, or one longer document.
HELD = 1 << 21
#: Lead bytes of characters that may be white space outside ASCII, and control characters that are.
_ODD = np.zeros(256, bool)
_ODD[[0xC2, 0xE1, 0xE2, 0xE3, 0x1C, 0x1D, 0x1E, 0x1F]] = True
_LETTER = np.zeros(256, bool)
_LETTER[65:91] = _LETTER[97:123] = True


def after_letters(data: np.ndarray) -> np.ndarray:
    """Whether each byte but the first is another ASCII character after an ASCII letter."""
    return _LETTER[data[:-1]] & ~_LETTER[data[1:]] & (data[1:] < 0x80)


class Merges:
    """The vocabulary's merges, done for many units at a time: in each round every unit makes its next merge, the leftmost of the least rank."""

    #: Byte lengths of units that are worked on together; longer ones are left to the library.
    WIDTHS = (8, 16, 32)
    _NONE = np.int32(1 << 30)

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            told = json.load(f)
        model, before = told["model"], told.get("pre_tokenizer") or {}
        pairs = [m.split(" ") if isinstance(m, str) else m for m in model.get("merges", [])]
        ids = model.get("vocab", {})
        chars, single = [*range(33, 127), *range(161, 173), *range(174, 256)], [0] * 256
        for i, c in enumerate([*chars, *(x for x in range(256) if x not in set(chars))]):
            single[c] = ids.get(chr(c if i < len(chars) else 256 + i - len(chars)), -1)
        #: Whether this is a plain byte-level vocabulary; other ones are left to the library.
        self.able = model["type"] == "BPE" and before.get("type") == "ByteLevel" and before.get("use_regex", True) and not before.get("add_prefix_space") and told.get("normalizer") is None and told.get("post_processor") is None and min(single) >= 0 and max(ids.values()) < 0xFFFF and not any(model.get(k) for k in ("dropout", "ignore_merges", "continuing_subword_prefix", "end_of_word_suffix"))
        if self.able:
            self.single = np.array(single, np.int32)
            self.made = np.array([ids[a + b] for a, b in pairs], np.int32)
            key = np.array([ids[a] << 16 | ids[b] for a, b in pairs], np.uint32)
            _, last = np.unique(key[::-1], return_index=True)
            last = len(key) - 1 - last  # of a pair named twice the later one counts
            self.rank = C.Table(key[last], last.astype(np.int32), self._NONE)
            both = self.single.astype(np.uint32)
            self.first = self.rank.of((both[:, None] << np.uint32(16) | both).reshape(-1))

    @staticmethod
    def plain(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Which spans are letters alone (of ASCII or U+00C0 to U+023F), but for one space that they may begin with."""
        lead = (data >= 0xC3) & (data <= 0xC8)
        after = np.append(data[1:], np.uint8(0))
        odd = ~(_LETTER[data] | lead | ((data >= 0x80) & (data < 0xC0)))
        odd |= (data == 0xC3) & ((after == 0x97) | (after == 0xB7))
        # a continuation byte belongs to the lead before it
        odd[1:] |= (data[1:] >= 0x80) & (data[1:] < 0xC0) & ~lead[:-1]
        bad = np.concatenate(([0], np.cumsum(odd)))
        from_ = starts + (data[starts] == 0x20)
        return (bad[ends] == bad[from_]) & (ends > from_) & (ends - starts <= Merges.WIDTHS[-1])

    def encode(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All ids of plain spans, one after the other, and how many each has."""
        size = ends - starts
        out, many = np.zeros((len(starts), self.WIDTHS[-1]), np.uint16), np.zeros(len(starts), np.int64)
        below = 0
        for width in self.WIDTHS:
            at = np.flatnonzero((size > below) & (size <= width))
            below = width
            for i in range(0, len(at), 4096):
                some = at[i : i + 4096]
                ids, many[some] = self._merged(data, starts[some], size[some], width)
                out[some, :width] = ids
        return out[np.arange(self.WIDTHS[-1]) < many[:, None]].astype(np.uint32), many

    def _merged(self, data, starts, size, width):
        n = len(starts)
        # a column more, which stands for what lies before and after a unit
        wide = width + 1
        place = np.arange(wide, dtype=np.int32)
        inside = place < size[:, None]
        token = np.full((n, wide), 0xFFFF, np.int32)
        held = data[np.minimum(starts[:, None] + place, len(data) - 1)]
        token[inside] = self.single[held[inside]]
        after = np.minimum(place + 1, size[:, None].astype(np.int32)) + np.zeros((n, 1), np.int32)
        before = np.broadcast_to(place - 1, (n, wide)).copy()
        before[:, 0] = width
        after[:, width] = width
        rank = np.full((n, wide), self._NONE, np.int32)
        joined = inside[:, 1:]
        rank[:, :-1][joined] = self.first[held[:, :-1][joined].astype(np.int64) << 8 | held[:, 1:][joined]]
        many = size.astype(np.int64)
        rows = np.arange(n) * wide
        flat, next_, last, tok = rank.reshape(-1), after.reshape(-1), before.reshape(-1), token.reshape(-1)
        gone = ~inside
        dead = gone.reshape(-1)
        view = rank
        while len(rows):
            j = rows + view.argmin(1)
            r = flat[j]
            going = r < self._NONE
            if not going.all():
                rows, j, r = rows[going], j[going], r[going]
                if not len(rows):
                    break
            k = rows + next_[j]
            e = next_[k]
            p = last[j]
            tok[j] = self.made[r]
            next_[j] = e
            last[rows + e] = (j - rows).astype(np.int32)
            flat[k] = self._NONE
            dead[k] = True
            many[rows // wide] -= 1
            left, mid = rows + p, tok[j].astype(np.uint32)
            # the column more holds no token, and no merge has one
            asked = np.concatenate((tok[left].astype(np.uint32) << np.uint32(16) | mid, mid << np.uint32(16) | tok[rows + e].astype(np.uint32)))
            got = self.rank.of(asked)
            flat[left], flat[j] = got[: len(rows)], got[len(rows) :]
            view = rank[rows // wide]
        out = np.zeros((n, width), np.uint16)
        out[place[:width] < many[:, None]] = token[~gone]
        return out, many


class Memory:
    """Ids of up to twice ``_CACHE`` units by their 64-bit hashes, in arrays: some 30 bytes a unit."""

    def __init__(self):
        self.name, self.pool = np.zeros(0, np.uint64), np.zeros(0, np.uint32)
        self.begin, self.size, self.used = (np.zeros(0, np.int32) for _ in range(3))
        self.now = 0

    def of(self, hashes: np.ndarray, make) -> tuple[np.ndarray, np.ndarray]:
        """All ids of units of these distinct, ascending hashes, one after the other, and how many each has.

        ``make`` has the ids and sizes of the units at the given places, and whether they are worth remembering.
        """
        self.now += 1
        if not len(hashes):
            return self.pool[:0], np.zeros(0, np.int64)
        at = np.searchsorted(self.name, hashes)
        near = np.minimum(at, max(len(self.name) - 1, 0))
        hit = self.name[near] == hashes if len(self.name) else np.zeros(len(hashes), bool)
        missing, near = np.flatnonzero(~hit), near[hit]
        fresh, many, keep = make(missing)
        begin, size = np.empty(len(hashes), np.int64), np.empty(len(hashes), np.int64)
        self.used[near] = self.now
        begin[hit], size[hit] = self.begin[near], self.size[near]
        begin[missing], size[missing] = len(self.pool) + np.cumsum(many) - many, many
        pool = np.concatenate((self.pool, fresh))[C.ragged(size, begin)]
        new, lens = missing[keep], many[keep]
        if len(new):
            starts = len(self.pool) + np.cumsum(lens) - lens
            self.pool = np.concatenate((self.pool, fresh[C.ragged(lens, (np.cumsum(many) - many)[keep])]))
            self.name, self.used = np.insert(self.name, at[new], hashes[new]), np.insert(self.used, at[new], np.int32(self.now))
            self.begin, self.size = (np.insert(x, at[new], y.astype(np.int32)) for x, y in ((self.begin, starts), (self.size, lens)))
            if len(self.name) > 2 * _CACHE or len(self.pool) > 32 * _CACHE:
                self._forget()
        return pool, size

    def _forget(self) -> None:
        stay = np.sort(np.argsort(-self.used, kind="stable")[:_CACHE])
        self.name, self.used, self.size = self.name[stay], self.used[stay], self.size[stay]
        self.pool = self.pool[C.ragged(self.size.astype(np.int64), self.begin[stay])]
        self.begin = (np.cumsum(self.size) - self.size).astype(np.int32)


class Ids:
    """Ids of whole texts: a unit is a word with the one space before it and the white space after it.

    It ends early where an ASCII letter meets another ASCII character, as the vocabulary's words do; so words that differ
    in the marks after them are one unit.  Units are encoded by the library once each and remembered; texts with special strings or other white space go to it whole.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.seen, self.whole, self.merges = Memory(), Memory(), Merges(path)

    def encode(self, texts: list[str]) -> list[bytes]:
        """Each text's ids as the bytes of 32-bit numbers."""
        return [array("I", x.ids).tobytes() for x in self.tok.encode_batch_fast(texts, add_special_tokens=False)]

    def units(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray, remember: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """All distinct units' ids, one after the other, how many each has, and the number of each span's unit.

        With ``remember`` False only units that the library encodes are remembered.
        """
        first, inverse, hashes = C.distinct(data, starts, ends)
        starts, ends = starts[first], ends[first]
        if not remember and self.merges.able and len(starts):
            plain = self.merges.plain(data, starts, ends)
            own, other = np.flatnonzero(plain), np.flatnonzero(~plain)
            ids, many = self.merges.encode(data, starts[own], ends[own])
            rest, size = self._remembered(data, starts[other], ends[other], hashes[other])
            both = np.empty(len(starts), np.int64)
            both[own], both[other] = many, size
            begin = np.empty(len(starts), np.int64)
            begin[own], begin[other] = np.cumsum(many) - many, len(ids) + np.cumsum(size) - size
            return np.concatenate((ids, rest))[C.ragged(both, begin)], both, inverse
        return *self._remembered(data, starts, ends, hashes), inverse

    def _remembered(self, data, starts, ends, hashes):
        def make(i):
            out = []
            for at in range(0, len(i), _AT_ONCE):
                some = i[at : at + _AT_ONCE]
                out += self.encode([data[a:b].tobytes().decode() for a, b in zip(starts[some].tolist(), ends[some].tolist(), strict=True)])
            return np.frombuffer(b"".join(out), np.uint32), np.fromiter(map(len, out), np.int64, len(out)) >> 2, ends[i] - starts[i] < 64

        return self.seen.of(hashes, make)

    def spaced(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """As ``words``, of these distinct spans with a space before each; remembered by their ascending hashes."""

        def make(i):
            size = ends[i] - starts[i]
            upto = np.cumsum(size + 1)
            some = data[np.maximum(C.ragged(size + 1, starts[i] - 1), 0)]
            some[upto - size - 1] = 0x20
            return *self.adjoining(some, upto), size < 64

        return self.whole.of(hashes, make)

    def words(self, values: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """All ids of non-empty values that may be cut after letters, one after the other, and how many each has; those with special strings are not cut."""
        return self.adjoining(np.frombuffer(b"".join(values), np.uint8), np.cumsum(np.fromiter(map(len, values), np.int64, len(values))))

    def adjoining(self, data: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """As ``words``, of values that lie one after the other in ``data``."""
        if not len(ends):
            return np.zeros(0, np.uint32), np.zeros(0, np.int64)
        first = np.concatenate(([0], ends[:-1]))
        cut = after_letters(data)
        for i in np.unique(np.searchsorted(ends, np.flatnonzero((data[:-1] == 0x3C) & (data[1:] == 0x7C)), "right")):
            cut[first[i] : ends[i] - 1] = False
        begins = np.zeros(len(data), bool)
        begins[1:] = cut
        begins[first] = True
        starts = np.flatnonzero(begins)
        pool, size, inverse = self.units(data, starts, np.append(starts[1:], len(data)), remember=False)
        lens = size[inverse]
        return pool[C.ragged(lens, (np.cumsum(size) - size)[inverse])], np.add.reduceat(lens, np.searchsorted(starts, first))

    def of(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All ids of a chunk's documents, and the documents' bounds in them."""
        n = len(off) - 1
        if not len(data):
            return np.zeros(0, np.uint32), np.zeros(n + 1, np.int64)
        head = np.zeros(len(data) + 1, bool)
        head[off] = True
        after = np.append(data[1:], np.uint8(0x20))
        special = (data == 0x3C) & (after == 0x7C)
        whole = np.unique(np.searchsorted(off, np.flatnonzero(_ODD[data] | special), "right") - 1)
        begins = head[:-1] | ((data == 0x20) & ~C.SPACE[after] & ~head[1:])
        begins[1:] |= after_letters(data)
        starts = np.flatnonzero(begins)
        if len(whole):
            skip = np.zeros(n + 1, bool)
            skip[whole] = True
            owner = np.searchsorted(off, starts, "right") - 1
            starts, owner, all_starts = starts[~skip[owner]], owner[~skip[owner]], starts
            ends = np.append(all_starts[1:], len(data))[~skip[np.searchsorted(off, all_starts, "right") - 1]]
        else:
            owner = np.searchsorted(off, starts, "right") - 1
            ends = np.append(starts[1:], len(data))
        pool, size, inverse = self.units(data, starts, ends)
        begin = np.concatenate(([0], np.cumsum(size)[:-1])).astype(np.int64) if len(size) else size
        lens = size[inverse]
        ids = pool[C.ragged(lens, begin[inverse])] if len(lens) else pool
        per = np.bincount(owner, lens, n).astype(np.int64)
        if len(whole):
            raw = data.tobytes()
            parts = [np.frombuffer(self.encode([raw[off[i] : off[i + 1]].decode()])[0], np.uint32) for i in whole]
            bounds, fixed = np.concatenate(([0], np.cumsum(per))), []
            at = dict(zip(whole.tolist(), parts, strict=True))
            for i in range(n):
                fixed.append(at[i] if i in at else ids[bounds[i] : bounds[i + 1]])
                per[i] = len(fixed[-1])
            ids = np.concatenate(fixed)
        return ids, np.concatenate(([0], np.cumsum(per))).astype(np.int64)

    def each(self, data: np.ndarray, off: np.ndarray):
        """The ids of one document after the other."""
        at = 0
        while at < len(off) - 1:
            to = max(at + 1, int(np.searchsorted(off, off[at] + HELD, "right")) - 1)
            ids, bounds = self.of(data[off[at] : off[to]], off[at : to + 1] - off[at])
            yield from (ids[a:b] for a, b in zip(bounds[:-1], bounds[1:], strict=True))
            at = to


@functools.lru_cache(4)
def encoder(path: str) -> Ids:
    return Ids(path)


class Packer:
    """Packs documents as they come; pieces are (document, start, length)."""

    def __init__(self, tiers=TIERS):
        self.tiers = sorted(tiers)
        self.pool: list[tuple[int, int, int]] = []  # (length, document, start), by length

    def add(self, doc: int, tokens: int) -> list[tuple[int, list]]:
        """Whole windows of a document; its remainder waits for its tier."""
        long = self.tiers[-1]
        whole = tokens // long
        if rest := tokens - whole * long:
            bisect.insort(self.pool, (rest, doc, whole * long))
        return [(long, [(doc, k * long, long)]) for k in range(whole)]

    def _take(self, i: int, most: int):
        """Piece i, cut to ``most`` tokens; the rest of it goes back."""
        length, doc, start = self.pool.pop(i)
        if length > most:
            bisect.insort(self.pool, (length - most, doc, start + most))
        return (doc, start, min(length, most))

    def pack(self, last: bool = False) -> list[tuple[int, list]]:
        """Full windows, tier by tier; with ``last`` also what is left, cut at powers of two."""
        out = []
        room = sum(x[0] for x in self.pool)
        for k in range(len(self.tiers) - 1, -1, -1):
            size, least = self.tiers[k], self.tiers[k - 1] if k else 0
            while self.pool and self.pool[-1][0] > least and room >= size:
                pieces, gap = [self._take(len(self.pool) - 1, size)], size
                gap -= pieces[0][2]
                while gap:
                    i = bisect.bisect_right(self.pool, (gap, 1 << 62, 0)) - 1
                    i = i if i >= 0 else 0
                    pieces.append(self._take(i, gap))
                    gap -= pieces[-1][2]
                out.append((size, pieces))
                room -= size
        while last and room:
            size = 1 << (room.bit_length() - 1)
            pieces, gap = [], size
            while gap:
                pieces.append(self._take(len(self.pool) - 1, gap))
                gap -= pieces[-1][2]
            out.append((size, pieces))
            room -= size
        return out


def step_groups(sequences: list[tuple[int, list]], tokens: int = GROUP_TOKENS) -> list[int]:
    """A group for each sequence: tier by tier, heaviest attention first, dealt back and forth."""
    groups = max(1, round(sum(s for s, _ in sequences) / tokens))
    order = sorted(range(len(sequences)), key=lambda i: (-sequences[i][0], -sum(p[2] ** 2 for p in sequences[i][1]), i))
    out = [0] * len(sequences)
    for place, i in enumerate(order):
        turn, k = divmod(place, groups)
        out[i] = k if turn % 2 == 0 else groups - 1 - k
    return out


SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, tier long, step_group long"


def pack_documents(docs: DataFrame, path: str | None = None, tiers=TIERS) -> DataFrame:
    """A row for each piece of each document; ids are cut freely and lie in exactly one piece."""
    if path is None:
        from nestsearch import _tokenizer_assets

        path = _tokenizer_assets.path("byte_bpe_50k.json")
    names = [c.split()[0] for c in SCHEMA.split(", ")]

    def run(batches):
        context = TaskContext.get()
        top = (context.partitionId() if context else 0) << 40
        ids_of, packer, kept, number, group = encoder(path), Packer(tiers), {}, 0, 0

        def rows(sequences):
            nonlocal number, group
            cols: list[list] = [[] for _ in names]
            groups = step_groups(sequences)
            for (size, pieces), g in zip(sequences, groups, strict=True):
                offset = 0
                for doc, start, length in pieces:
                    doc_id, ids = kept[doc]
                    row = (doc_id, start, length, zlib.crc32(ids[start : start + length].tobytes()), len(ids), top + number, offset, size, top + group + g)
                    for c, v in zip(cols, row, strict=True):
                        c.append(v)
                    offset += length
                number += 1
            group += max(groups, default=-1) + 1
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names)

        made = 0
        for batch, data, off in C.chunks(batches):
            sequences = []
            for doc_id, ids in zip(batch.column(0).to_pylist(), ids_of.each(data, off), strict=True):
                kept[made] = (doc_id, np.append(ids, np.uint32(END_ID)))
                sequences += packer.add(made, len(kept[made][1]))
                made += 1
            sequences += packer.pack()
            yield rows(sequences)
            waiting = {x[1] for x in packer.pool}
            kept = {k: v for k, v in kept.items() if k in waiting}
        if tail := packer.pack(last=True):
            yield rows(tail)

    return C.docs_of(docs).mapInArrow(run, SCHEMA)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(C.table(spark, sf_dir, "documents"))
