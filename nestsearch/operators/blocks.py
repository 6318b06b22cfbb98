"""Importance inside documents that no reference leads to.

What such a document gets from outside is one number a step, the same for all up to its size; so whole trees are packed
into blocks, and a task takes all steps over its blocks in numpy.  With M for a step inside a document and f for its even share, the
state after k steps is f M^k 1 + sum over j < k of rho_j f M^(k-1-j) 1: a first pass tells what the powers send along
references out of the documents, before the rho are known; a second one, with them, gives scores or changes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute

ELEMENT, LINK, WANTED, MET = range(4)
#: Path components that a block has, about, and elements and levels of a document that goes into one.
BLOCK, BIG, DEEP = 1_000_000, 100_000, 64
RUN = "doc_id long, kind int, n int, deep int, lens binary, comps binary, dst binary"
BODY = "docs binary, sizes binary, lens binary, comps binary, above binary, src binary, dst binary, wanted binary"
SENT = "dst long, cls long, vec array<double>"


def _cut(data: np.ndarray, off: np.ndarray) -> pa.Array:
    """Binary values that are consecutive pieces of one array, by their begins and the end."""
    raw = np.ascontiguousarray(data[off[0] : off[-1]])
    at = ((off - off[0]) * raw.itemsize).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(off) - 1, [None, pa.py_buffer(at), pa.py_buffer(raw)])


def _flat(column: pa.Array, kind) -> tuple[np.ndarray, np.ndarray]:
    """All values of a binary column as one array, and how many each has."""
    at = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]
    raw = column.buffers()[2]
    data = np.frombuffer(raw, np.uint8)[at[0] : at[-1]] if raw is not None else np.zeros(0, np.uint8)
    return np.frombuffer(data.tobytes(), kind), np.diff(at) // np.dtype(kind).itemsize


def runs(kind: int):
    """Consecutive rows (doc_id, path[, dst]) of one document as one row."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            doc, path = b.column(0), b.column(1)
            there = np.asarray(doc.is_valid())
            ids = np.where(there, np.asarray(doc.fill_null(0)), 0)
            off, comps = np.asarray(path.offsets).astype(np.int64), np.asarray(path.values).astype(np.int32)
            cut = np.concatenate(([0], np.flatnonzero((ids[1:] != ids[:-1]) | (there[1:] != there[:-1])) + 1, [len(ids)]))
            lens = np.diff(off)
            dst = np.asarray(b.column(2)).astype(np.int64) if b.num_columns > 2 else np.zeros(0, np.int64)
            first = cut[:-1]
            to = cut if len(dst) else np.zeros(len(cut), np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(ids[first], pa.int64(), mask=~there[first]), pa.array(np.full(len(first), kind, np.int32)), pa.array(np.diff(cut).astype(np.int32)), pa.array(np.maximum.reduceat(lens, first).astype(np.int32)), _cut(lens.astype(np.uint16), cut), _cut(comps, off[cut]), _cut(dst, to)], ["doc_id", "kind", "n", "deep", "lens", "comps", "dst"])

    return pack


def paths(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Runs of elements as (doc_id, path) again."""
    for b in batches:
        lens, n = _flat(b.column("lens"), np.uint16)
        comps, _ = _flat(b.column("comps"), np.int32)
        doc = b.column("doc_id").take(pa.array(np.repeat(np.arange(b.num_rows), n)))
        off = np.concatenate(([0], np.cumsum(lens, dtype=np.int64))).astype(np.int32)
        yield pa.RecordBatch.from_arrays([doc, pa.ListArray.from_arrays(pa.array(off), pa.array(comps))], ["doc_id", "path"])


class _Rows:
    """Runs of a task's documents, in order of their documents."""

    def __init__(self, parts: list[tuple]):
        self.doc, self.kind, self.n, self.width, self.m, self.lens, self.comps, self.dst = (np.concatenate(x) for x in zip(*parts, strict=True))

    @staticmethod
    def of(b: pa.RecordBatch) -> tuple:
        lens, n = _flat(b.column("lens"), np.uint16)
        comps, width = _flat(b.column("comps"), np.int32)
        dst, m = _flat(b.column("dst"), np.int64)
        return np.asarray(b.column("doc_id")), np.asarray(b.column("kind")), n, width, m, lens, comps, dst

    def part(self, a: int, z: int) -> tuple:
        at = lambda x: slice(int(x[:a].sum()), int(x[:z].sum()))
        return self.doc[a:z], self.kind[a:z], self.n[a:z], self.width[a:z], self.m[a:z], self.lens[at(self.n)], self.comps[at(self.width)], self.dst[at(self.m)]


def gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Runs sorted by document as blocks of whole documents, without those that a row of kind MET names."""
    held, size = [], 0
    for b in batches:
        if not b.num_rows:
            continue
        held.append(_Rows.of(b))
        size += len(held[-1][6])
        if size >= BLOCK:
            rows = _Rows(held)
            last = int(np.searchsorted(rows.doc, rows.doc[-1]))
            if last:
                yield from blocked(_Rows([rows.part(0, last)]))
            held = [rows.part(last, len(rows.doc))]
            size = len(held[0][6])
    if held:
        yield from blocked(_Rows(held))


def blocked(rows: _Rows) -> Iterator[pa.RecordBatch]:
    met = np.unique(rows.doc[rows.kind == MET])
    doc, kind, stay = np.repeat(rows.doc, rows.n), np.repeat(rows.kind, rows.n), np.repeat(~np.isin(rows.doc, met), rows.n)
    lens = rows.lens.astype(np.int64)
    wide = int(lens.max(initial=0))
    grid = np.full((len(lens), wide), -1, np.int32)
    grid[np.arange(wide) < lens[:, None]] = rows.comps
    dst = np.zeros(len(lens), np.int64)
    dst[kind == LINK] = rows.dst
    doc, kind, lens, grid, dst = doc[stay], kind[stay], lens[stay], grid[stay], dst[stay]
    # a document's tree in path order, each element ahead of what names it
    order = np.lexsort((kind, *[grid[:, k] for k in range(wide - 1, -1, -1)], doc))
    doc, kind, lens, grid, dst = doc[order], kind[order], lens[order], grid[order], dst[order]
    own = kind == ELEMENT
    if not own.any():
        return
    new = np.concatenate(([True], (doc[1:] != doc[:-1]) | (grid[1:] != grid[:-1]).any(1)))
    first = np.flatnonzero(new)[np.cumsum(new) - 1]
    named = np.where(own[first], (np.cumsum(own) - 1)[first], -1)
    wanted = np.zeros(int(own.sum()), bool)
    there = named >= 0
    wanted[named[(kind == WANTED) & there]] = True
    out = (kind == LINK) & there
    src, to = named[out], dst[out]
    sort = np.lexsort((to, src))
    src, to = src[sort], to[sort]
    once = np.ones(len(src), bool)
    once[1:] = (src[1:] != src[:-1]) | (to[1:] != to[:-1])
    doc, lens, grid = doc[own], lens[own], grid[own]
    # an element's parent is the last one of the level above that comes before it, if that is there at all
    above = np.where(lens == 1, -1, -2)
    for k in range(2, wide + 1):
        at, over = np.flatnonzero(lens == k), np.flatnonzero(lens == k - 1)
        if len(at) and len(over):
            p = over[np.maximum(np.searchsorted(over, at) - 1, 0)]
            good = (p < at) & (doc[p] == doc[at]) & (grid[p, : k - 1] == grid[at, : k - 1]).all(1)
            above[at[good]] = p[good]
    docs, sizes = np.unique(doc, return_counts=True)
    body = (docs, sizes.astype(np.int32), lens.astype(np.uint16), grid[np.arange(wide) < lens[:, None]], above.astype(np.int32), src[once].astype(np.int32), to[once], np.packbits(wanted))
    yield pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary()) for x in body], [x.split()[0] for x in BODY.split(", ")])


class Block:
    """One row of BODY."""

    def __init__(self, row: dict):
        get = lambda name, kind: np.frombuffer(row[name], kind)
        self.row, self.sizes, self.above = row, get("sizes", np.int32), get("above", np.int32)
        self.src, self.dst = get("src", np.int32), get("dst", np.int64)
        self.size = np.repeat(self.sizes, self.sizes)
        self.inner = np.flatnonzero(self.above >= 0)
        self.over = self.above[self.inner]
        self.kids = np.bincount(self.over, minlength=len(self.above))
        self.outs = np.bincount(self.src, minlength=len(self.above))

    def ways(self, variant: str, d: tuple, n: int, docs: int) -> tuple:
        """Each element's even share, what it sends along a reference, to each child and up, and where it sends nothing anywhere."""
        outs, kids, up = self.outs, self.kids, self.above != -1
        over = lambda a, b: np.divide(a, b, out=np.zeros(len(b)), where=b != 0)
        if variant == "aggregate":
            total = sum(d)
            live = d[0] * (outs > 0) + d[1] * (kids > 0) + d[2] * up
            return 1.0 / (docs * self.size), over(total * d[0], live * outs), over(total * d[1], live * kids), over(total * d[2], live) * up, live == 0
        even, none = np.full(len(up), 1.0 / n), np.zeros(len(up), bool)
        if variant == "discriminating":
            each = d[1] / (kids + 1.0)
            return even, over(d[0], outs.astype(float)), each, each * up, none
        each = over(d[0], (outs + kids + (variant == "bidirectional")).astype(float))
        return even, each, each, each * up * (variant == "bidirectional"), none

    def moved(self, s: np.ndarray, down: np.ndarray, up: np.ndarray) -> np.ndarray:
        new = np.bincount(self.over, (up * s)[self.inner], minlength=len(s)).astype(float)
        new[self.inner] += (down * s)[self.over]
        return new

    def surfed(self, ways: tuple, rho: list[float]) -> Iterator[np.ndarray]:
        """The state before and after each step."""
        even, _, down, up, _ = ways
        s = even
        yield s
        for x in rho:
            s = self.moved(s, down, up) + even * x
            yield s


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[Block]:
    for b in batches:
        for i in range(b.num_rows):
            yield Block({name: b.column(name)[i].as_py() for name in b.schema.names})


def sent(variant: str, settings: list[tuple], n: int, docs: int, steps: int):
    """What the powers of a step send: (dst, cls) a reference, (cls, vec) a class of senders, (vec) the dangling ones' sums.

    A block with few targets gives a row (dst, dst, vec) a target instead of its references and classes.
    """

    def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in _blocks(batches):
            who, sender = np.unique(b.src, return_inverse=True)
            vec, lost = np.zeros((len(who), len(settings) * steps)), np.zeros(len(settings) * steps)
            for i, d in enumerate(settings):
                ways = b.ways(variant, d, n, docs)
                idle = np.flatnonzero(ways[4])
                for k, s in enumerate(b.surfed(ways, [0.0] * (steps - 1))):
                    vec[:, i * steps + k] = (ways[1] * s)[who]
                    lost[i * steps + k] = s[idle].sum()
            name = np.zeros(len(who), np.uint64)
            for x in vec.T:
                name = (name ^ np.ascontiguousarray(x).view(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
                name ^= name >> np.uint64(29)
            cls, first = np.unique(name.view(np.int64), return_index=True)
            none = lambda k: pa.nulls(k, pa.int64())
            to, at = np.unique(b.dst, return_inverse=True)
            if few := len(to) <= 2 * len(cls):
                got = np.zeros((len(to), vec.shape[1]))
                np.add.at(got, at, vec[sender])
                cls, first, vec = to, np.arange(len(to)), got
            else:
                yield pa.RecordBatch.from_arrays([pa.array(b.dst), pa.array(name.view(np.int64)[sender]), pa.nulls(len(b.dst), pa.list_(pa.float64()))], ["dst", "cls", "vec"])
            for a in range(0, len(cls), 1024):
                some, own = first[a : a + 1024], pa.array(cls[a : a + 1024], pa.int64())
                yield pa.RecordBatch.from_arrays([own if few else none(len(some)), own, pa.array(list(vec[some]), pa.list_(pa.float64()))], ["dst", "cls", "vec"])
            yield pa.RecordBatch.from_arrays([none(1), none(1), pa.array([lost], pa.list_(pa.float64()))], ["dst", "cls", "vec"])

    return tell


def summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(cls, vec) with all vectors of a class added."""
    sums: dict[int, np.ndarray] = {}
    for b in batches:
        for cls, vec in zip(b.column("cls").to_pylist(), b.column("vec"), strict=True):
            x = vec.values.to_numpy()
            sums[cls] = sums[cls] + x if cls in sums else x
    names = sorted(sums)
    for a in range(0, len(names), 1024):
        yield pa.RecordBatch.from_arrays([pa.array(names[a : a + 1024], pa.int64()), pa.array([sums[x] for x in names[a : a + 1024]], pa.list_(pa.float64()))], ["cls", "vec"])


def changes(variant: str, settings: list[tuple], n: int, docs: int, rho: list[list[float]]):
    """(vec): how much each step changes the scores of a task's blocks, a setting after the other."""

    def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = np.zeros(sum(map(len, rho)))
        for b in _blocks(batches):
            at = 0
            for d, x in zip(settings, rho, strict=True):
                before = None
                for s in b.surfed(b.ways(variant, d, n, docs), x):
                    if before is not None:
                        out[at] += np.abs(s - before).sum()
                        at += 1
                    before = s
        yield pa.RecordBatch.from_arrays([pa.array([out], pa.list_(pa.float64()))], ["vec"])

    return tell


def scores(variant: str, d: tuple, n: int, docs: int, rho: list[float], every: bool):
    """(id, score) of a block's elements after all steps, or of the wanted ones."""

    def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in _blocks(batches):
            for s in b.surfed(b.ways(variant, d, n, docs), rho):
                pass
            lens = np.frombuffer(b.row["lens"], np.uint16).astype(np.int64)
            end = np.cumsum(lens)
            comps = np.frombuffer(b.row["comps"], np.int32)
            doc = np.repeat(np.frombuffer(b.row["docs"], np.int64), b.sizes)
            kept = np.arange(len(s)) if every else np.flatnonzero(np.unpackbits(np.frombuffer(b.row["wanted"], np.uint8), count=len(s)))
            for a in range(0, len(kept), 20_000):
                i = kept[a : a + 20_000]
                size = lens[i] + 1
                off = np.concatenate(([0], np.cumsum(size)))
                # the document's id, then the path
                j = np.arange(off[-1]) - np.repeat(off[:-1], size)
                flat = np.where(j == 0, np.repeat(doc[i], size), comps[np.maximum(np.repeat(end[i] - lens[i], size) + j - 1, 0)])
                names = pa.ListArray.from_arrays(pa.array(off.astype(np.int32)), pa.array(flat).cast(pa.string()))
                yield pa.RecordBatch.from_arrays([pa.compute.binary_join(names, "."), pa.array(s[i])], ["id", "score"])

    return tell
