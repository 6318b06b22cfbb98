"""Operator 4: size-aware heavy-light similarity join on word shingles (Jaccard 0.75 or more, exact).

Elements are ordered by how common they are over all documents (hashes break ties; any order is exact).
Two linked sets share at least L elements among the first |x| - ceil(0.75 |x|) + L of each.  Small sets
enumerate the L = 2 subsets of that prefix; large ones scan inverted lists of its single elements (L = 1); small sets near
the boundary are also in those lists, so that large sets find them.  The boundary is the size up to which
enumerating costs no more than scanning, with the measured mean list length.

A list entry carries how many elements come before it in the order: what follows bounds the overlap of two sets that
first meet there, so a list names only pairs that can still reach the threshold.

Equal sets are one node.  A list first names the pairs of a few of its members with the others (stars, the leaders by an
order that all lists share), these candidates are verified on whole sets, and only lists that still meet several components give their
other cross-component pairs, those of members outside the list's largest component, in blocks; so copies never expand
into all pairs, and no link between components is lost.  Components come from rounds of hooking to the least
neighbour and contraction.

Null or wordless text: an empty set, linked with nothing.  Fewer than five words: one shingle.  Repeated
rows are equal sets.  A row with a null doc_id takes part; the id of its component is the least non-null one.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from nestsearch.llm import common as C

WIDTH = 5
SHARE, OF = 75, 100
#: Ordering only: elements counted often among the different sets of ``HELD`` bytes, and how many of them all tasks get (16 bytes each).
LOCALLY_COMMON, COMMON = 2, 1 << 18
#: Bytes of text that a task holds as arrays at a time.
HELD = 1 << 20
MAX_KEYS = 500_000
#: Rows of two keys that a join sends to all tasks; more are joined by a shuffle.
SMALL = 200_000
HUB = 2000
#: Leaders that a list tries at first, and then of its largest component; what they leave open is searched by all pairs across components.
STARS, LEADERS = 8, 16
_MULT = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA77C2B2AE63], np.uint64)


def shingle_sets(data: np.ndarray, off: np.ndarray, width: int = WIDTH) -> list[np.ndarray]:
    """Each document's sorted distinct shingle hashes."""
    low = C.LOWER[data]
    s, e, b = C.words(low, off)
    h = C.span_hashes(low, s, e)
    count = np.diff(b)
    mult = _MULT if width == WIDTH else C.mix(np.arange(1, width + 1, dtype=np.uint64)) | np.uint64(1)
    full = np.zeros(max(len(h) - width + 1, 0), np.uint64)
    for j in range(width):
        full += h[j : j + len(full)] * mult[j]
    full = C.mix(full)
    out = []
    for a, n in zip(b[:-1].tolist(), count.tolist(), strict=True):
        if n >= width:
            v = np.sort(full[a : a + n - width + 1])
            out.append(v[np.concatenate(([True], v[1:] != v[:-1]))])
        elif n:
            out.append(C.mix((h[a : a + n] * mult[:n]).sum(keepdims=True) + np.uint64(n)))
        else:
            out.append(h[:0])
    return out


def needed(n: int) -> int:
    """Least overlap with any partner: ceil(0.75 n)."""
    return -(-n * SHARE // OF)


def linked(a: np.ndarray, b: np.ndarray) -> bool:
    same = len(np.intersect1d(a, b, assume_unique=True))
    return OF * same >= SHARE * (len(a) + len(b) - same)


def key_of(v: np.ndarray) -> int:
    return int.from_bytes(hashlib.blake2b(v.tobytes(), digest_size=8).digest(), "little", signed=True)


def parity(v: np.ndarray) -> np.ndarray:
    """1024 or more parity bits, as many as elements; two sets differ in at least as many elements as their bits do."""
    m = 1 << max(10, (len(v) - 1).bit_length())
    return np.packbits((np.bincount((v >> np.uint64(20)).astype(np.int64) & (m - 1), minlength=m) & 1).astype(np.uint8)).view(np.int64)


def boundary(mean_list: float, most: int = 64) -> int:
    """The largest set size for which enumerating pairs of the prefix costs no more than scanning lists."""
    best = 0
    for n in range(2, most + 1):
        p = n - needed(n) + 2
        if p * (p - 1) / 2 <= (p - 1) * (1 + mean_list):
            best = n
        else:
            break
    return best


def prefix(v: np.ndarray, n: int, common: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The first n elements, the least common first."""
    if len(common):
        at = np.minimum(np.searchsorted(common, v), len(common) - 1)
        hot = common[at] == v
        if hot.any():
            cold = v[~hot]
            if len(cold) >= n:
                return cold[:n]
            rest, c = v[hot], counts[at[hot]]
            return np.concatenate((cold, rest[np.lexsort((rest, c))]))[:n]
    return v[:n]


def signatures(v: np.ndarray, limit: int, common: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The list keys of one set, pairs of a small set's prefix and single elements of a large one's, and ``before``.

    Sets whose first shared list is this one share at most n - before elements.
    """
    n = len(v)
    if n < 2:
        return v[:0], np.zeros(0, np.int32)  # a single element is shared by equal sets only
    least, parts, before = needed(n), [], []
    if n <= limit:
        p = prefix(v, n - least + 2, common, counts)
        i, j = np.triu_indices(len(p), 1)
        parts.append(C.mix(np.minimum(p[i], p[j]) * np.uint64(3) + np.maximum(p[i], p[j]) * np.uint64(7)))
        before.append(j - 1)
    if OF * n >= SHARE * limit:
        parts.append(prefix(v, n - least + 1, common, counts))
        before.append(np.arange(len(parts[-1])))
    return np.concatenate(parts), np.concatenate(before).astype(np.int32)


def possible(na, nb, ra, rb):
    """Sizes within 3 : 4, na <= nb, and enough elements left (ra, rb) for the overlap: (na + nb) t / (1 + t)."""
    return (SHARE * nb <= OF * na) & ((OF + SHARE) * ra >= SHARE * (na + nb)) & ((OF + SHARE) * rb >= SHARE * (na + nb))


def stars(h: np.ndarray, key: np.ndarray, n: np.ndarray, left: np.ndarray):
    """Candidate links (leader, member) of all lists, and the lists of three or more sets, each membership once.

    ``left``: how many elements the rest of a set's order can share.  Lists of the same members are one, with the most
    that any of them leaves.
    """
    order = np.lexsort((-left, key, h))
    h, key, n, left = h[order], key[order], n[order], left[order]
    if len(h):
        new = np.concatenate(([True], (h[1:] != h[:-1]) | (key[1:] != key[:-1])))
        h, key, n, left = h[new], key[new], n[new], left[new]
    start = np.concatenate(([True], h[1:] != h[:-1])) if len(h) else np.zeros(0, bool)
    group = np.cumsum(start) - 1
    size = np.bincount(group) if len(h) else np.zeros(0, np.int64)
    stay = size[group] > 1 if len(h) else start
    key, n, left, group = key[stay], n[stay], left[stay], group[stay]
    a, b = [], []
    g, k, m, r = group, key, n, left
    for _ in range(STARS if len(g) else 0):
        first = np.flatnonzero(np.concatenate(([True], g[1:] != g[:-1])))
        lead = np.repeat(first, np.diff(np.append(first, len(g))))
        own = lead == np.arange(len(g))
        pick = ~own & possible(np.minimum(m[lead], m), np.maximum(m[lead], m), r[lead], r)
        a.append(k[lead[pick]])
        b.append(k[pick])
        rest = ~(own | pick)  # start stars of their own
        g, k, m, r = g[rest], k[rest], m[rest], r[rest]
        if not len(g):
            break
    a, b = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (a, b))
    if len(a):
        order = np.lexsort((b, a))
        a, b = a[order], b[order]
        once = np.concatenate(([True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])))
        a, b = a[once], b[once]
    if not len(group):
        return a, b, group, key, n, left
    _, dense, count = np.unique(group, return_inverse=True, return_counts=True)
    first = np.concatenate(([0], np.cumsum(count)[:-1]))
    members = np.add.reduceat(C.mix(key.view(np.uint64)), first)[dense]
    long = count[dense] > 2
    members, key, n, left = members[long], key[long], n[long], left[long]
    order = np.lexsort((-left, key, members))
    members, key, n, left = members[order], key[order], n[order], left[order]
    once = np.concatenate(([True], (members[1:] != members[:-1]) | (key[1:] != key[:-1])))[: len(key)]
    return a, b, members[once].view(np.int64), key[once], n[once], left[once]


def small(df: DataFrame, rows: int = SMALL) -> DataFrame:
    """A checkpointed table, to be broadcast if it has so few rows."""
    return F.broadcast(df) if df.count() <= rows else df


def components(edges: DataFrame) -> DataFrame:
    """(k, root): a node of each node's component, the same for all of it.

    Each round every node hooks to its least neighbour (or stays), hooks are followed once, and the edges are
    contracted to their ends' hooks; edges within a component vanish, so that a star takes a round.
    """
    e = C.saved(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("u <> v").distinct())
    label = None
    while not e.isEmpty():
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        hook = C.saved(both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), F.least("u", "m").alias("root")))
        up = small(hook)
        hook = C.saved(hook.join(up.select(F.col("k").alias("root"), F.col("root").alias("up")), "root").select("k", F.col("up").alias("root")))
        hook = small(hook)
        end = lambda x: hook.select(F.col("k").alias(x), F.col("root").alias(f"r{x}"))  # noqa: E731, B023
        e = C.saved(e.join(end("u"), "u").join(end("v"), "v").filter("ru <> rv").select(F.greatest("ru", "rv").alias("u"), F.least("ru", "rv").alias("v")).distinct())
        if label is None:
            label = hook
        else:
            label = C.saved(label.join(hook.select(F.col("k").alias("root"), F.col("root").alias("up")), "root", "left").select("k", F.coalesce("up", "root").alias("root")))
    return label if label is not None else e.select(F.col("u").alias("k"), F.col("v").alias("root"))


def packed(v: np.ndarray) -> bytes:
    """A sorted set's leading 40 bits, as steps of four bytes where they fit."""
    top = v >> np.uint64(24)
    steps = np.diff(top, prepend=np.uint64(0))
    return b"1" + steps.astype(np.uint32).tobytes() if steps.max(initial=0) < 1 << 32 else b"0" + top.tobytes()


def unpacked(raw: bytes) -> np.ndarray:
    return np.cumsum(np.frombuffer(raw, np.uint32, offset=1), dtype=np.uint64) if raw[:1] == b"1" else np.frombuffer(raw[1:], np.uint64)


def with_keys(docs: DataFrame, width: int, name: str = "k") -> DataFrame:
    """The rows with the key of their set as one more column."""

    def run(batches):
        for batch, data, off in C.chunks(batches, limit=HELD):
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([key_of(v) for v in shingle_sets(data, off, width)], pa.int64())], [*batch.schema.names, name])

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(name, LongType())]))


def _near(pairs: DataFrame, info: DataFrame) -> DataFrame:
    """Pairs that sizes and parity bits don't rule out: |x ^ y| <= (|x| + |y|) (1 - t) / (1 + t) if x, y link."""
    side = lambda x: info.select(F.col("k").alias(x), F.col("n").alias(f"n_{x}"), F.col("bits").alias(f"bits_{x}"))
    xor = lambda x, y: x.bitwiseXOR(y)
    # sizes within 3 : 4 are one doubling apart at most; the halves of the longer bits fold into the shorter's
    fold = lambda x, y: F.when(F.size(x) > F.size(y), F.zip_with(F.slice(x, F.lit(1), F.size(y)), F.slice(x, F.size(y) + 1, F.size(y)), xor)).otherwise(F.col(x))
    differ = F.aggregate(F.zip_with(fold("bits_a", "bits_b"), fold("bits_b", "bits_a"), lambda x, y: F.bit_count(x.bitwiseXOR(y)).cast("long")), F.lit(0).cast("long"), lambda s, x: s + x)
    sizes = (SHARE * F.col("n_a") <= OF * F.col("n_b")) & (SHARE * F.col("n_b") <= OF * F.col("n_a"))
    if pairs.count() <= SMALL:  # then few sets are asked for, and the others need not move
        first = side("a").join(F.broadcast(pairs), "a")
        second = side("b").join(F.broadcast(pairs.select("b").distinct()), "b", "left_semi")
    else:
        first, second = pairs.join(side("a"), "a"), side("b")
    return first.join(second, "b").filter(sizes & ((OF + SHARE) * differ <= (OF - SHARE) * (F.col("n_a") + F.col("n_b")))).select("a", "b")


def _verified(near: DataFrame, info: DataFrame, docs: DataFrame, width: int) -> DataFrame:
    """The pairs (a, b) that link, on whole sets.  A set goes to the cells of its partners once, in one shuffle."""
    spread = C.saved(near.groupBy("a").agg((F.floor(F.count(F.lit(1)) / HUB) + 1).cast("int").alias("cells")))
    hubs = spread.select(F.col("a").alias("k"), "a", F.explode(F.sequence(F.lit(0), F.col("cells") - 1)).alias("cell"), F.lit(None).cast("long").alias("b"))
    n_pairs = near.count()
    others = near.join(F.broadcast(spread) if n_pairs <= SMALL else spread, "a").select(F.col("b").alias("k"), "a", F.pmod(F.hash("b"), F.col("cells")).cast("int").alias("cell"), "b")
    asked_for = hubs.unionByName(others).groupBy("k").agg(F.collect_list(F.struct("a", "cell", "b")).alias("to"))
    to = C.saved(info.select("k", F.col("doc").alias("doc_id")).join(F.broadcast(asked_for) if n_pairs <= SMALL else asked_for, "k").select("k", "to", "doc_id"))
    few = n_pairs <= MAX_KEYS
    nameless = to.filter("doc_id IS NULL").drop("doc_id")

    def send(batches):
        for batch, data, off in C.chunks(batches, limit=HELD):
            out: list[list] = [[], [], [], []]
            for i, v in enumerate(shingle_sets(data, off, width)):
                if key_of(v) == batch.column(2)[i].as_py():
                    raw = packed(v)
                    for x in batch.column(3)[i].as_py():
                        for c, y in zip(out, (x["a"], x["cell"], x["b"], raw), strict=True):
                            c.append(y)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.int32(), pa.int64(), pa.binary()), strict=True)], ["a", "cell", "b", "v"])

    def compare(batches):
        hub, mine = None, None
        for batch in batches:
            out: list[list] = [[], []]
            for i in range(batch.num_rows):
                a, b, v = (batch.column(j)[i].as_py() for j in (0, 2, 3))
                if b is None:
                    hub, mine = a, unpacked(v)
                elif hub == a and linked(mine, unpacked(v)):
                    out[0].append(a)
                    out[1].append(b)
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in out], ["a", "b"])

    asked = docs.join(F.broadcast(to) if few else to, "doc_id").select("doc_id", "text", "k", "to")
    if not nameless.isEmpty():  # sets of rows without an id alone are found by the set's key, one row of each
        keyed = with_keys(docs.filter("doc_id IS NULL"), width).join(F.broadcast(nameless.select("k")) if few else nameless.select("k"), "k", "left_semi")
        asked = asked.unionByName(keyed.groupBy("k").agg(F.first("text").alias("text")).join(nameless, "k").select(F.lit(None).cast("long").alias("doc_id"), "text", "k", "to"))
    sent = asked.mapInArrow(send, "a long, cell int, b long, v binary")
    n = C.partitions(docs.sparkSession)
    return C.saved(sent.repartition(n, "a", "cell").sortWithinPartitions("a", "cell", F.col("b").asc_nulls_first()).mapInArrow(compare, "a long, b long").distinct())


def _candidates(docs: DataFrame, width: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """rows (doc_id, k, n) with a set's key and size, info by k, and the links and lists found (see ``stars``)."""
    n_tasks = C.partitions(docs.sparkSession)

    def first_pass(batches):
        for batch, data, off in C.chunks(batches, limit=HELD):
            sets = shingle_sets(data, off, width)
            keys = [key_of(v) for v in sets]
            hot, count = np.unique(np.concatenate(list(dict(zip(keys, sets, strict=True)).values())), return_counts=True)
            use = count >= LOCALLY_COMMON
            notes: list = [None] * len(sets)
            notes[0] = hot[use].tobytes() + count[use].astype(np.uint64).tobytes()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(keys, pa.int64()), pa.array([len(v) for v in sets], pa.int64()), pa.array([parity(v).tolist() for v in sets], pa.list_(pa.int64())), pa.array(notes, pa.binary())], ["doc_id", "k", "n", "bits", "hot"])

    rows = C.saved(docs.mapInArrow(first_pass, "doc_id long, k long, n long, bits array<long>, hot binary"))

    def notes(batches):
        for batch in batches:
            for raw in batch.column(0).to_pylist():
                pair = np.frombuffer(raw, np.int64).reshape(2, -1)
                yield pa.RecordBatch.from_arrays([pa.array(pair[0]), pa.array(pair[1])], ["h", "c"])

    counted = rows.filter(F.octet_length("hot") > 0).select("hot").mapInArrow(notes, "h long, c long").groupBy("h").agg(F.sum("c").alias("c"))
    top = counted.orderBy(F.col("c").desc(), "h").limit(COMMON).toArrow()
    common, counts = top.column("h").to_numpy().view(np.uint64), top.column("c").to_numpy()
    order = np.argsort(common)
    common, counts = common[order], counts[order]
    total = rows.agg(F.sum("n")).first()[0] or 0
    limit = boundary(float((counts.astype(float) ** 2).sum() / max(total, 1)))
    buckets = max(n_tasks, total // 4_000_000 + 1)

    def postings(batches):
        for batch, data, off in C.chunks(batches, limit=HELD):
            sets = {key_of(v): v for v in shingle_sets(data, off, width) if len(v) > 1}
            if not sets:
                continue
            sig, before = zip(*(signatures(v, limit, common, counts) for v in sets.values()), strict=True)
            size = np.array([len(x) for x in sig])
            h = np.concatenate(sig)
            key = np.repeat(np.array(list(sets), np.int64), size)
            n = np.repeat(np.array([len(v) for v in sets.values()], np.int32), size)
            left = n - np.concatenate(before)
            to = ((h >> np.uint64(24)) % np.uint64(buckets)).astype(np.int64)
            order = np.argsort(to, kind="stable")
            cut = np.append(np.flatnonzero(np.concatenate(([True], np.diff(to[order]) != 0))), len(to))
            packed = [[x[a:b].tobytes() for a, b in zip(cut[:-1], cut[1:], strict=True)] for x in (y[order] for y in (h, key, n, left))]
            yield pa.RecordBatch.from_arrays([pa.array(to[order][cut[:-1]].astype(np.int32)), *(pa.array(x, pa.binary()) for x in packed)], ["bucket", "h", "k", "n", "r"])

    def lists(t: pa.Table) -> pa.Table:
        h, key, n, left = (np.frombuffer(b"".join(t.column(c).to_pylist()), kind) for c, kind in (("h", np.uint64), ("k", np.int64), ("n", np.int32), ("r", np.int32)))
        a, b, g, k, m, r = stars(h, key, n.astype(np.int64), left.astype(np.int64))
        none = np.zeros(len(a), np.int64)
        return pa.table({"kind": pa.array(np.repeat(np.array([0, 1], np.int32), [len(a), len(g)])), "a": np.concatenate((a, g)), "b": np.concatenate((b, k)), "n": np.concatenate((none, m)), "r": np.concatenate((none, r))})

    found = C.saved(docs.mapInArrow(postings, "bucket int, h binary, k binary, n binary, r binary").groupBy("bucket").applyInArrow(lists, "kind int, a long, b long, n long, r long"))
    info = C.saved(rows.groupBy("k").agg(F.min("doc_id").alias("doc"), F.max("n").alias("n"), F.first("bits").alias("bits")))
    return rows, info, found


def _members(found: DataFrame) -> DataFrame:
    """The lists of three or more sets, one row a member; lists of different buckets may have the same members."""
    return found.filter("kind = 1").groupBy(F.col("a").alias("g"), "b").agg(F.max("n").alias("n"), F.max("r").alias("r"))


def _pairs(some: DataFrame, every: DataFrame, i, j, which) -> DataFrame:
    """Possible pairs (a, b) of the lists' members, ``some`` in blocks ``i`` of ``mi`` against ``every`` in blocks ``j`` of ``mj``."""
    blocks = lambda m: F.explode(F.sequence(F.lit(0), F.col(m) - 1))
    held = ["g", "n", "r", "b", *(c for c in ("rb", "main") if c in every.columns)]
    x = some.select("g", F.col("b").alias("a"), F.col("n").alias("na"), F.col("r").alias("left"), *([F.col("rb").alias("ra")] if "rb" in some.columns else []), i.cast("int").alias("i"), blocks("mj").alias("j"))
    y = every.select(*held, blocks("mi").alias("i"), j.cast("int").alias("j"))
    small, large, own, other = F.least("na", "n"), F.greatest("na", "n"), F.col("left"), F.col("r")
    pairs = x.join(y, ["g", "i", "j"]).filter(which & possible(small, large, own, other))
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))


def _rooted(df: DataFrame, labels: DataFrame, x: str) -> DataFrame:
    return df.join(small(labels).select(F.col("k").alias(x), F.col("root").alias(f"r{x}")), x, "left").withColumn(f"r{x}", F.coalesce(f"r{x}", x))


def _open(members: DataFrame, labels: DataFrame) -> DataFrame:
    """The lists that meet several components: members with their root, the list's largest component and its size.

    Of a list's pairs across components, one end at least lies outside the largest (``mi`` and ``mj``: blocks).
    """
    rows = C.saved(_rooted(members, labels, "b"))
    sizes = rows.groupBy("g", "rb").agg(F.count(F.lit(1)).alias("c")).groupBy("g").agg(F.sum("c").alias("c"), F.max(F.struct("c", "rb")).alias("most"))
    blocks = lambda n: F.ceil(n / HUB).cast("int")
    split = sizes.filter("c > most.c").select("g", F.col("most.rb").alias("main"), F.col("most.c").alias("held"), blocks(F.col("c")).alias("mj"), blocks(F.col("c") - F.col("most.c")).alias("mi"))
    return C.saved(rows.join(split, "g"))


def _labelled(docs: DataFrame, width: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """rows and info as above, and the component (k, root) of every set that links with another."""
    rows, info, found = _candidates(docs, width)
    tested = C.saved(found.filter("kind = 0").select("a", "b").distinct())
    near = C.saved(_near(tested, info))
    links = _verified(near, info, docs, width)
    labels = components(links)
    # pairs of some members of a list's large component with those outside it
    members = C.saved(_members(found))
    of = _open(members, labels)
    lead = of.filter(f"rb = main AND held >= {STARS}").groupBy("g").agg(*[F.min(F.struct(F.hash("b", F.lit(i)), F.col("b").alias("a"), F.col("n").alias("na"), F.col("r").alias("left"))).alias(f"s{i}") for i in range(LEADERS)])
    lead = lead.select("g", F.explode(F.array_distinct(F.array(*[F.struct(f"s{i}.a", f"s{i}.na", f"s{i}.left") for i in range(LEADERS)]))).alias("s")).select("g", "s.*")
    more = C.saved(lead.join(of.filter("rb <> main"), "g").filter(possible(F.least("na", "n"), F.greatest("na", "n"), F.col("left"), F.col("r"))).select("a", "b").distinct())
    links = C.saved(links.unionByName(_verified(C.saved(_near(C.saved(more.join(small(tested), ["a", "b"], "left_anti")), info)), info, docs, width)))
    labels = components(links)
    # all other pairs across components
    of = _open(members, labels)
    across = _pairs(of.filter("rb <> main"), of, F.pmod(F.hash("b", F.lit(1)), F.col("mi")), F.pmod(F.hash("b"), F.col("mj")), (F.col("ra") != F.col("rb")) & ((F.col("rb") == F.col("main")) | (F.col("a") < F.col("b")))).distinct()
    tried = C.saved(tested.unionByName(more).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")))
    rest = C.saved(_near(C.saved(across.join(small(tried), ["a", "b"], "left_anti")), info))
    return rows, info, components(links.unionByName(_verified(rest, info, docs, width)))


def near_duplicates(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """doc_id, n_shingles, component_id of each row."""
    rows, info, labels = _labelled(C.docs_of(docs), width)
    least = labels.join(info.select("k", "doc"), "k").groupBy("root").agg(F.min("doc").alias("least"))
    of_set = info.select("k", "doc").join(labels.join(least, "root").select("k", "least"), "k", "left").select("k", F.coalesce("least", "doc").alias("component"))
    return rows.select("doc_id", "k", F.col("n").alias("n_shingles")).join(of_set, "k").select("doc_id", "n_shingles", F.when(F.col("n_shingles") == 0, F.col("doc_id")).otherwise(F.col("component")).alias("component_id"))


def all_links(docs: DataFrame, width: int = WIDTH, block: int = HUB) -> tuple[DataFrame, DataFrame]:
    """Every link: members (doc_id, class_id, n_links), a row for each document, and linked classes (a, b).

    Equal sets are one class; a document links with all others of its class (wordless ones with none) and of its
    class's partners.  The pairs of a list are made in blocks of about ``block`` members.
    """
    docs = C.docs_of(docs)
    rows, info, found = _candidates(docs, width)
    member = _members(found)
    of = member.join(member.groupBy("g").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("mi")), "g").withColumn("mj", F.col("mi"))
    at = F.pmod(F.hash("b"), F.col("mi"))
    pairs = _pairs(of, of, at, at, F.col("a") < F.col("b"))
    once = pairs.unionByName(found.filter("kind = 0").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))).distinct()
    links = _verified(C.saved(_near(C.saved(once), info)), info, docs, width)
    held = C.saved(rows.groupBy("k").agg(F.count(F.lit(1)).alias("c")))
    both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    partners = both.join(held.withColumnRenamed("k", "b"), "b").groupBy(F.col("a").alias("k")).agg(F.sum("c").alias("p"))
    counted = held.join(partners, "k", "left").select("k", (F.col("c") - 1 + F.coalesce("p", F.lit(0))).alias("l"))
    members = rows.join(counted, "k").select("doc_id", F.col("k").alias("class_id"), F.when(F.col("n") == 0, 0).otherwise(F.col("l")).cast("long").alias("n_links"))
    return members, links


def keep_one(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """One row of each component (its least id, nulls last; rows alike in it: the least content hash), all columns kept.

    Every row without words is a component of its own.
    """
    rows, _, labels = _labelled(C.docs_of(docs), width)
    some = rows.filter("n > 0").groupBy("doc_id", "k").agg(F.count(F.lit(1)).alias("c")).join(labels, "k", "left").withColumn("root", F.coalesce("root", "k"))
    first = some.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "k")).alias("s")).select("s.doc_id", "s.k")
    # an id with a single row names it; other rows need their set's key too
    single = rows.filter("doc_id IS NOT NULL").groupBy("doc_id").agg(F.count(F.lit(1)).alias("c")).filter("c = 1").select("doc_id")
    wordless = rows.filter("n = 0").select("doc_id", "k")
    kept = C.saved(first.unionByName(wordless.distinct()).join(single.withColumn("single", F.lit(True)), "doc_id", "left"))
    small = lambda df: F.broadcast(df) if df.count() <= MAX_KEYS else df
    same_id = F.col("doc_id").cast("long") == F.col("_id")
    by_id = docs.join(small(kept.filter("single").select(F.col("doc_id").alias("_id"))), same_id, "left_semi").select(docs.columns)
    other = C.saved(kept.filter("single IS NULL").select(F.col("doc_id").alias("_id"), F.col("k").alias("_k")))
    if other.isEmpty():
        return by_id
    asked = docs.filter("doc_id IS NULL").unionByName(docs.join(small(other.filter("_id IS NOT NULL").select("_id").distinct()), same_id, "left_semi").select(docs.columns))
    keyed = with_keys(asked, width, "_k")
    empty = key_of(np.zeros(0, np.uint64))
    found = keyed.filter(F.col("_k") != empty).join(small(other).withColumnRenamed("_k", "_s"), (F.col("_k") == F.col("_s")) & F.col("doc_id").cast("long").eqNullSafe(F.col("_id")), "left_semi")
    row = F.struct(*docs.columns)
    alike = found.groupBy("doc_id", "_k").agg(F.min_by(row, F.sha2(F.to_json(row), 256)).alias("_row")).select("_row.*")
    return by_id.unionByName(keyed.filter(F.col("_k") == empty).select(docs.columns)).unionByName(alike)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(C.table(spark, sf_dir, "documents"))


ORACLE = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text,''),'ABCDEFGHIJKLMNOPQRSTUVWXYZ','abcdefghijklmnopqrstuvwxyz'),'[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, hash(array_to_string(w[k:k+4], ' ')) AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(2, len(w)-3))) AS k FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
o AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM o JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100*i >= 75*(x.n + y.n - i)),
e AS (SELECT a AS u, b AS v FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT doc_id AS d, doc_id AS c FROM documents UNION SELECT e.v, r.c FROM r JOIN e ON e.u = r.d)
SELECT d.doc_id, CAST(coalesce(n.n,0) AS BIGINT) AS n_shingles, (SELECT min(c) FROM r WHERE r.d = d.doc_id) AS component_id
FROM documents d LEFT JOIN n ON n.doc_id = d.doc_id
"""
