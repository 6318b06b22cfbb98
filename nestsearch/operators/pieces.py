"""Importance where references lead to many elements or into a large document.

The elements that references lead to and all that hold them are the top; what hangs below or beside it falls into pieces, whole
trees that only their parent in the top and the jumps send to.  A task takes all steps over its pieces in numpy.  Most of the
top is plain: such elements refer to nothing and hold leaves alone, so those of one parent, document size and number of leaves
are one class, whose sum needs no look at its members.  A first pass over the pieces tells what they send to each class; with that the driver
takes the steps; a second pass adds up, along each reference, what its source gives its target's last score by all steps.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute

from nestsearch.operators import blocks as B

#: Elements of the top that the driver and each task may hold, classes of it, and elements a block has, about.
TOP, CLASSES, PART = 4_000_000, 2000, 500_000
#: Elements and references that a task sorts into pieces at once, and places a row of sums has.
HELD, ROW = 500_000, 1 << 16
PACKED = "part int, size long, body binary"


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _unnested(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    off = np.asarray(col.offsets).astype(np.int64)
    return np.diff(off), np.asarray(col.values).astype(np.int32)[off[0] : off[-1]]


class Paths:
    """Elements by document and path, with the 64-bit names of all their prefixes."""

    def __init__(self, doc: np.ndarray, lens: np.ndarray, comps: np.ndarray):
        self.doc, self.lens, self.comps = doc, lens.astype(np.int64), comps
        wide = int(self.lens.max(initial=0))
        self.grid = np.zeros((len(doc), wide), np.int32)
        self.grid[np.arange(wide) < self.lens[:, None]] = comps
        h, self.names = _mixed(doc.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15)), []
        for k in range(wide):
            h = _mixed(h * np.uint64(0xD6E8FEB86659FD93) + self.grid[:, k].astype(np.uint64) + np.uint64(1))
            self.names.append(h)

    def name(self, depth: np.ndarray) -> np.ndarray:
        """The name of each element's prefix of that many components (0: of none)."""
        out = np.zeros(len(self.doc), np.uint64)
        for k, h in enumerate(self.names):
            out[depth == k + 1] = h[depth == k + 1]
        return out

    def held(self, top: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """How many levels of an element lie in the top, and the place there of the last of them or -1."""
        m, at = np.zeros(len(self.doc), np.int64), np.full(len(self.doc), -1, np.int64)
        left = np.arange(len(self.doc))
        for k, h in enumerate(self.names):
            left = left[self.lens[left] > k]
            p = placed(top, h[left])
            left, p = left[p >= 0], p[p >= 0]
            if not len(left):
                break
            m[left], at[left] = k + 1, p
        return m, at

    def ids(self, i: np.ndarray) -> pa.Array:
        size, end = self.lens[i] + 1, np.cumsum(self.lens)
        off = np.concatenate(([0], np.cumsum(size)))
        j = np.arange(off[-1]) - np.repeat(off[:-1], size)
        inner = self.comps[np.minimum(np.maximum(np.repeat(end[i] - self.lens[i], size) + j - 1, 0), len(self.comps) - 1)]
        flat = np.where(j == 0, np.repeat(self.doc[i], size), inner)
        return pa.compute.binary_join(pa.ListArray.from_arrays(pa.array(off.astype(np.int32)), pa.array(flat).cast(pa.string())), ".")


def placed(top: np.ndarray, x: np.ndarray) -> np.ndarray:
    if not len(top):
        return np.full(len(x), -1, np.int64)
    p = np.minimum(np.searchsorted(top, x), len(top) - 1)
    return np.where(top[p] == x, p, -1)


def _packed(arrays: dict) -> tuple[int, bytes]:
    """Arrays as one compressed value, each as planes of its bytes."""
    raw = pickle.dumps({k: (x.dtype.str, len(x), np.ascontiguousarray(x).view(np.uint8).reshape(len(x), -1).T.tobytes()) for k, x in arrays.items()}, 5)
    return len(raw), pa.compress(raw, "zstd", asbytes=True)


def _opened(size: int, body: bytes) -> dict:
    raw = pickle.loads(pa.decompress(body, size, "zstd", asbytes=True))
    return {k: np.frombuffer(x, np.uint8).reshape(np.dtype(t).itemsize, n).T.copy().view(t).reshape(-1) for k, (t, n, x) in raw.items()}


def _elements(b: pa.RecordBatch) -> Paths:
    """Runs of elements (see ``blocks.runs``)."""
    lens, n = B._flat(b.column("lens"), np.uint16)
    comps, _ = B._flat(b.column("comps"), np.int32)
    return Paths(np.repeat(np.asarray(b.column("doc_id")), n), lens, comps)


def _joined(batches: Iterator, size) -> Iterator[pa.RecordBatch]:
    """Batches of about ``HELD`` elements."""
    held, n = [], 0
    for b in batches:
        if b.num_rows:
            held.append(b)
            n += size(b)
            if n >= HELD:
                yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
                held, n = [], 0
    if held:
        yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]


def _runs(batches: Iterator) -> Iterator[Paths]:
    for b in _joined(batches, lambda b: int(np.asarray(b.column("n")).sum())):
        yield _elements(b)


def _links(batches: Iterator) -> Iterator[tuple[Paths, Paths]]:
    for b in _joined(batches, lambda b: b.num_rows):
        yield tuple(Paths(np.asarray(b.column(f"{e}_doc")).astype(np.int64), *_unnested(b.column(f"{e}_path"))) for e in ("src", "dst"))


def tops(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(name, above, doc_id) of references' targets and of what holds them; a root's ``above`` is 0."""
    name, above, doc = (np.zeros(0, np.uint64), np.zeros(0, np.uint64), np.zeros(0, np.int64))
    for b in _joined(batches, lambda b: b.num_rows):
        p = Paths(np.asarray(b.column("dst_doc")).astype(np.int64), *_unnested(b.column("dst_path")))
        for k, h in enumerate(p.names):
            i = np.flatnonzero(p.lens > k)
            name = np.concatenate((name, h[i]))
            above = np.concatenate((above, p.names[k - 1][i] if k else np.zeros(len(i), np.uint64)))
            doc = np.concatenate((doc, p.doc[i]))
            name, first = np.unique(name, return_index=True)
            above, doc = above[first], doc[first]
    for a in range(0, len(name), ROW):
        s = slice(a, a + ROW)
        yield pa.RecordBatch.from_arrays([pa.array(name[s].view(np.int64)), pa.array(above[s].view(np.int64)), pa.array(doc[s])], ["name", "above", "doc_id"])


def tallied(shared):
    """(at, own, kids, deep): an element of the top met so often, children outside of the top, elements further down."""

    def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        top = shared.value
        sums = np.zeros((3, len(top)), np.int64)
        for p in _runs(batches):
            m, at = p.held(top)
            for x, below in zip(sums, (p.lens == m, p.lens == m + 1, p.lens > m + 1), strict=True):
                x += np.bincount(at[below & (m > 0)], minlength=len(top))
        i = np.flatnonzero(sums.any(0))
        for a in range(0, len(i), ROW):
            j = i[a : a + ROW]
            yield pa.RecordBatch.from_arrays([pa.array(j), *[pa.array(x[j]) for x in sums]], ["at", "own", "kids", "deep"])

    return tell


def linked(shared):
    """(src, dst, n): references between elements of the top, and by dst -1 those that start in what hangs there."""

    def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        top = shared.value
        hung = np.zeros(len(top), bool)
        for p, q in _links(batches):
            m, at = p.held(top)
            own = m == p.lens
            hung[at[(m > 0) & ~own]] = True
            src, dst = at[own], placed(top, q.name(q.lens)[own])
            yield pa.RecordBatch.from_arrays([pa.array(src), pa.array(dst)], ["src", "dst"])
        i = np.flatnonzero(hung)
        yield pa.RecordBatch.from_arrays([pa.array(i), pa.array(np.full(len(i), -1))], ["src", "dst"])

    return tell


def dealt(shared, parts: int, links: bool):
    """Elements or references of pieces as rows of PACKED, a piece's all of one part."""

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        top, plain = shared.value
        for p, q in _links(batches) if links else ((p, None) for p in _runs(batches)):
            m, at = p.held(top)
            some = np.flatnonzero((m < p.lens) & ((at < 0) | ~plain[at]))
            piece = np.where(m == 0, _mixed(p.doc.astype(np.uint64)), p.name(m + 1))[some]
            order = np.argsort(piece, kind="stable")
            i, part = some[order], ((piece[order] >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int32)
            cut = np.concatenate(([0], np.flatnonzero(part[1:] != part[:-1]) + 1, [len(part)])) if len(part) else np.zeros(1, np.int64)
            own = p.name(p.lens) if links else None
            to = placed(top, q.name(q.lens)) if links else None
            rows = [[], [], []]
            for a, z in zip(cut[:-1], cut[1:], strict=True):
                j = i[a:z]
                arrays = {"src": own[j], "dst": to[j].astype(np.int32)} if links else {"doc": p.doc[j], "lens": p.lens[j].astype(np.uint16), "m": m[j].astype(np.uint16), "at": at[j].astype(np.int32)} | {f"c{k}": p.grid[j[p.lens[j] > k], k] for k in range(int(p.lens[j].max()))}
                for x, y in zip(rows, (int(part[a]), *_packed(arrays)), strict=True):
                    x.append(y)
            yield pa.RecordBatch.from_arrays([pa.array(rows[0], pa.int32()), pa.array(rows[1], pa.int64()), pa.array(rows[2], pa.binary())], ["part", "size", "body"])

    return deal


def _comps(rows: list[dict]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Documents, lengths and components of rows whose components are kept by level."""
    doc, lens, comps = [], [], []
    for r in rows:
        size = r["lens"].astype(np.int64)
        wide = int(size.max(initial=0))
        grid = np.zeros((len(size), wide), np.int32)
        for k in range(wide):
            grid[size > k, k] = r[f"c{k}"]
        doc.append(r["doc"])
        lens.append(size)
        comps.append(grid[np.arange(wide) < size[:, None]])
    return np.concatenate(doc), np.concatenate(lens), np.concatenate(comps)


def built(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """All rows of a part, sorted by it, as one block."""
    rows, part = [], None
    for b in batches:
        for at, size, body in zip(*(b.column(x).to_pylist() for x in ("part", "size", "body")), strict=True):
            if part is not None and at != part:
                yield from _block(part, rows)
                rows = []
            part = at
            rows.append(_opened(size, body))
    if rows:
        yield from _block(part, rows)


def _block(part: int, rows: list[dict]) -> Iterator[pa.RecordBatch]:
    own, ends = [r for r in rows if "lens" in r], [r for r in rows if "src" in r]
    if not own:
        return
    m, at = (np.concatenate([r[x] for r in own]) for x in ("m", "at"))
    p = Paths(*_comps(own))
    name = p.name(p.lens)
    order = np.argsort(name)
    above = placed(name[order], p.name(p.lens - 1))
    # an element that hangs from the top or nothing, or whose parent is missing, has none in its piece
    above = np.where(p.lens == 1, -1, np.where((above >= 0) & (p.lens > m + 1), order[np.maximum(above, 0)], -2))
    src, dst = (np.concatenate([r[x] for r in ends]) if ends else np.zeros(0, k) for x, k in (("src", np.uint64), ("dst", np.int64)))
    i = placed(name[order], src)
    once = np.unique(np.stack((order[i[i >= 0]], dst[i >= 0].astype(np.int64))), axis=1) if len(src) else np.zeros((2, 0), np.int64)
    body = {"doc": p.doc, "lens": p.lens.astype(np.uint16), "m": m, "at": at, "above": above.astype(np.int32), "src": once[0].astype(np.int32), "dst": once[1].astype(np.int32)}
    size, body = _packed(body | {f"c{k}": p.grid[p.lens > k, k] for k in range(p.grid.shape[1])})
    yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([size], pa.int64()), pa.array([body], pa.binary())], ["part", "size", "body"])


def ways(variant: str, d: tuple, outs: np.ndarray, kids: np.ndarray, up: np.ndarray) -> tuple:
    """What an element sends along a reference, to each child and up, and where it sends nothing anywhere."""
    over = lambda a, b: np.divide(a, b, out=np.zeros(len(outs)), where=b != 0)
    if variant == "aggregate":
        total, live = sum(d), d[0] * (outs > 0) + d[1] * (kids > 0) + d[2] * up
        return over(total * d[0], live * outs), over(total * d[1], live * kids), over(total * d[2], live) * up, live == 0
    none = np.zeros(len(outs), bool)
    if variant == "discriminating":
        each = d[1] / (kids + 1.0)
        return over(d[0], outs.astype(float)), each, each * up, none
    each = over(d[0], (outs + kids + (variant == "bidirectional")).astype(float))
    return each, each, each * up * (variant == "bidirectional"), none


class Top:
    """The steps over classes of the top: an element that is not plain is one of its own, another a sum of its members."""

    def __init__(self, variant: str, d: tuple, steps: int, spread: bool, even, cls: np.ndarray, rep: np.ndarray, above: np.ndarray, sizes: np.ndarray, hang: np.ndarray, inner: np.ndarray, plain: np.ndarray, src: np.ndarray, dst: np.ndarray):
        self.d, self.steps, self.spread, self.cls, self.plain, self.to = d, steps, spread, cls, plain[rep], dst
        self.n, self.count = len(rep), np.bincount(cls, minlength=len(rep)).astype(float)
        outs = np.bincount(cls[src], minlength=self.n)
        self.link, self.down, self.up, self.idle = ways(variant, d, outs, (hang + inner)[rep], above[rep] >= 0)
        _, _, leaf_up, leaf_idle = ways(variant, d, *[np.array([x]) for x in (0, 0, 1)])
        self.hang = np.where(self.plain, hang[rep], 0).astype(float)
        self.leaf_up, self.leaf_idle = float(leaf_up[0]), float(leaf_idle[0])
        self.f = even(sizes[rep].astype(float))
        self.inner = np.flatnonzero(above[rep] >= 0)
        self.over = cls[above[rep][self.inner]]
        self.src, self.dst = cls[src], cls[dst]

    def run(self, flows: list[tuple]) -> None:
        """Takes all steps; ``flows`` are the rows of ``sent``."""
        n, steps, total = self.n, self.steps, sum(self.d)
        own, hung = np.zeros((n + 1, steps)), []
        for g, to, vec in flows:
            own[to] += vec[:steps]
            if g < n:
                hung.append((g, to, vec[steps:]))
        g, to = (np.array([x[i] for x in hung], np.int64) for i in (0, 1))
        back = np.array([x[2] for x in hung]).reshape(len(hung), steps)
        s, l = self.count * self.f, self.count * self.f * (self.hang > 0)
        # of one member, as if no reference led to it
        one, leaf = self.f.copy(), self.f * (self.hang > 0)
        self.rho, self.fed, past = [], np.zeros((steps, n + 1)), []
        for k in range(steps):
            came = own[:, k] + sum((r * own[:, k - 1 - j] for j, r in enumerate(self.rho)), np.zeros(n + 1))
            for j in range(k):
                came += np.bincount(to, self.fed[j, g] * back[:, k - 1 - j], minlength=n + 1)
            lost = came[n] + (self.idle * s).sum() + self.leaf_idle * (self.hang * l).sum() if self.spread else 0.0
            rho = (1 - total) + total * lost
            past.append(s)
            self.rho.append(rho)
            self.fed[k, :n] = np.where(self.plain, 0.0, self.down * s)
            held = np.zeros(n)
            held[self.inner] = self.fed[k, self.over]
            new = came[:n] + self.count * (self.f * rho + held) + self.hang * self.leaf_up * l
            new += np.bincount(self.dst, (self.link * s)[self.src], minlength=n) + np.bincount(self.over, (self.up * s)[self.inner], minlength=n)
            s, l = new, np.where(self.hang > 0, self.count * self.f * rho + self.down * s, 0.0)
            one, leaf = self.f * rho + held + self.hang * self.leaf_up * leaf, np.where(self.hang > 0, self.f * rho + self.down * one, 0.0)
        # what a number that comes in step j is worth in the last scores of an element and its leaves
        self.worth = np.zeros((2, steps, n))
        x, y = np.where(self.plain, 1.0, 0.0), np.zeros(n)
        for j in range(steps - 1, -1, -1):
            self.worth[0, j], self.worth[1, j] = x, y
            x, y = self.hang * self.leaf_up * y, np.where(self.hang > 0, self.down * x, 0.0)
        self.own, self.leaf = np.where(self.plain, one, s)[self.cls], leaf[self.cls]
        for j, s in enumerate(past):
            for x, w in ((self.own, self.worth[0, j]), (self.leaf, self.worth[1, j])):
                np.add.at(x, self.to, w[self.dst] * (self.link * s)[self.src])

    def give(self, row: int, own: np.ndarray, leaf: np.ndarray) -> None:
        at = slice(row * ROW, row * ROW + len(own))
        self.own[at] += own
        self.leaf[at] += leaf


class Pieces:
    """One row of ``built``, with its shares; ``even`` is what a document of a size gives each element."""

    def __init__(self, size: int, body: bytes, variant: str, d: tuple, even, sizes: np.ndarray):
        x = self.x = _opened(size, body)
        self.at, self.above, self.src, self.dst = x["at"], x["above"], x["src"], x["dst"]
        n = len(self.at)
        self.inner = np.flatnonzero(self.above >= 0)
        self.over = self.above[self.inner]
        kids, outs = np.bincount(self.over, minlength=n), np.bincount(self.src, minlength=n)
        self.link, self.down, self.up, self.idle = ways(variant, d, outs, kids, self.above != -1)
        # a missing target takes its share of the walkers away
        self.good = self.dst >= 0
        self.src, self.dst = self.src[self.good], self.dst[self.good]
        _, inverse, count = np.unique(x["doc"], return_inverse=True, return_counts=True)
        self.f = even(np.where(self.at >= 0, sizes[self.at], count[inverse]).astype(float))
        self.roots = np.flatnonzero((self.at >= 0) & (x["lens"] == x["m"] + 1))

    def moved(self, s: np.ndarray) -> np.ndarray:
        new = np.bincount(self.over, (self.up * s)[self.inner], minlength=len(s)).astype(float)
        new[self.inner] += (self.down * s)[self.over]
        return new


def _each(batches: Iterator[pa.RecordBatch], *how) -> Iterator[Pieces]:
    for b in batches:
        for size, body in zip(b.column("size").to_pylist(), b.column("body").to_pylist(), strict=True):
            yield Pieces(size, body, *how)


def sent(shared, variant: str, d: tuple, even, steps: int):
    """(g, to, vec): what the pieces of a parent's class send to a class of the top, or by its end are lost, from the jumps and from the parent."""

    def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cls, sizes, classes = shared.value
        wide, sums = classes + 1, {}
        for b in _each(batches, variant, d, even, sizes):
            g = np.where(b.at >= 0, cls[b.at], classes)
            who, row = np.unique(g, return_inverse=True)
            root = np.zeros(len(g))
            root[b.roots] = 1.0
            out = np.zeros((len(who) * wide, 2 * steps))
            to, up, idle = row[b.src] * wide + cls[b.dst], row[b.roots] * wide + g[b.roots], np.flatnonzero(b.idle)
            for k, s in enumerate((b.f, root)):
                for j in range(steps):
                    got = np.bincount(to, (b.link * s)[b.src], minlength=len(out)) + np.bincount(up, (b.up * s)[b.roots], minlength=len(out)) + np.bincount(row[idle] * wide + classes, s[idle], minlength=len(out))
                    out[:, k * steps + j] = got
                    s = b.moved(s)
            for i in np.flatnonzero(out.any(1)):
                key = int(who[i // wide]), int(i % wide)
                sums[key] = sums.get(key, 0.0) + out[i]
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in sums], pa.int64()), pa.array([k[1] for k in sums], pa.int64()), pa.array(list(sums.values()), pa.list_(pa.float64()))], ["g", "to", "vec"])

    return tell


def _states(b: Pieces, rho: list[float], g: np.ndarray, fed: np.ndarray) -> Iterator[np.ndarray]:
    s = b.f
    yield s
    for x, u in zip(rho, fed, strict=True):
        s = b.moved(s) + b.f * x
        s[b.roots] += u[g[b.roots]]
        yield s


def given(shared, variant: str, d: tuple, even):
    """(row, own, leaf): for places in the top, what references from pieces give the last scores there, as packed numbers."""

    def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cls, sizes, classes, rho, fed, worth = shared.value
        sums = np.zeros((2, len(cls)))
        for b in _each(batches, variant, d, even, sizes):
            g = np.where(b.at >= 0, cls[b.at], classes)
            c, own, leaf = cls[b.dst], np.zeros(len(b.dst)), np.zeros(len(b.dst))
            for k, s in zip(range(len(rho)), _states(b, rho, g, fed), strict=False):
                x = (b.link * s)[b.src]
                own += worth[0, k][c] * x
                leaf += worth[1, k][c] * x
            for x, y in zip(sums, (own, leaf), strict=True):
                x += np.bincount(b.dst, y, minlength=len(cls))
        for a in range(0, len(cls), ROW):
            x = sums[:, a : a + ROW]
            if x.any():
                yield pa.RecordBatch.from_arrays([pa.array([a // ROW]), pa.array([x[0].tobytes()]), pa.array([x[1].tobytes()])], ["row", "own", "leaf"])

    return tell


def added(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    sums: dict = {}
    for b in batches:
        for row, own, leaf in zip(*(b.column(x).to_pylist() for x in ("row", "own", "leaf")), strict=True):
            x = np.stack((np.frombuffer(own), np.frombuffer(leaf)))
            sums[row] = sums[row] + x if row in sums else x
    yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int64()), pa.array([x[0].tobytes() for x in sums.values()], pa.binary()), pa.array([x[1].tobytes() for x in sums.values()], pa.binary())], ["row", "own", "leaf"])


def scores(shared, variant: str, d: tuple, even):
    """(id, score) of the pieces' elements."""

    def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cls, sizes, classes, rho, fed, _ = shared.value
        for b in _each(batches, variant, d, even, sizes):
            for s in _states(b, rho, np.where(b.at >= 0, cls[b.at], classes), fed):
                pass
            yield from _shown(Paths(*_comps([b.x])), np.arange(len(s)), s)

    return tell


def _shown(p: Paths, i: np.ndarray, s: np.ndarray) -> Iterator[pa.RecordBatch]:
    for a in range(0, len(i), 20_000):
        yield pa.RecordBatch.from_arrays([p.ids(i[a : a + 20_000]), pa.array(s[a : a + 20_000])], ["id", "score"])


def kept(shared):
    """Elements of the top and leaves of its plain elements as rows of PACKED; a leaf's place is that of its parent, negative and less one."""

    def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        top, plain = shared.value
        for p in _runs(batches):
            m, at = p.held(top)
            own = m == p.lens
            j = np.flatnonzero((at >= 0) & (own | plain[at]))
            if len(j):
                place = np.where(own, at, -1 - at)[j]
                size, body = _packed({"doc": p.doc[j], "lens": p.lens[j].astype(np.uint16), "at": place.astype(np.int32)} | {f"c{k}": p.grid[j[p.lens[j] > k], k] for k in range(int(p.lens[j].max()))})
                yield pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array([size], pa.int64()), pa.array([body], pa.binary())], ["part", "size", "body"])

    return tell


def shown(shared):
    def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, leaf = shared.value
        for b in batches:
            for size, body in zip(b.column("size").to_pylist(), b.column("body").to_pylist(), strict=True):
                x = _opened(size, body)
                at = x["at"]
                s = np.where(at >= 0, own[np.maximum(at, 0)], leaf[np.maximum(-1 - at, 0)])
                yield from _shown(Paths(*_comps([x])), np.arange(len(s)), s)

    return tell
