"""Operator 10: exact removal of repeated byte windows by a depth-limited radix sort of suffixes.

Suffixes are ordered through their first ``DEPTH`` bytes only.  The most significant digit is the content of
the window's anchor: the least-hashed ``GRAM``-byte string among those that start in the window (leftmost on
ties).  Equal windows have equal anchors at equal offsets, so a suffix whose anchor occurs once falls out
in the first pass.  Where all surroundings are equal no further digit is needed.  The suffixes around an anchor
of at most ``HOT`` kinds of surroundings are sorted in one task by (offset, then ``DIGITS`` digits of DEPTH / DIGITS
bytes), singletons leaving at each pass.  A more common anchor is never held by one task: passes split its
suffixes by blocks of ``WIDTHS`` offsets, the bytes that all windows of a block share are the digit, equal
surroundings are settled and one of each kind goes on; each pass is a pre-aggregated count.  Both ways are exact.
The groups left are exactly the repeated windows; digits are compared by 64-bit names, whole texts by SHA-256 where
two of them share such a name.

A text that occurs more than once and has DEPTH bytes is covered whole.  Null or empty text: nothing removed.
Repeated rows count as copies of each other.  Null doc_id: kept as null.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestsearch.llm import common as C

DEPTH = 400
GRAM = 32
DIGITS = 2
#: Anchors with more kinds of surroundings are split over tasks by blocks of offsets.
HOT = 4000
#: Offsets that one task compares at a time.
SLICE = 32
#: Offsets a block, pass by pass; the last pass names single windows.
WIDTHS = (64, 8, 1)
#: Keys that may go to every task (8 bytes each); more are joined by a shuffle.
MAX_KEYS = 2_000_000
#: Bits of a place in a text: all that a string can have.
_PLACE = 31


def anchors(data: np.ndarray, off: np.ndarray, depth: int = DEPTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray]:
    """Positions of all windows' anchors and the hashes of the anchor strings."""
    none = np.zeros(0, np.int64), np.zeros(0, np.uint64)
    if len(data) < depth:
        return none
    at = np.arange(len(data) - gram + 1)
    h = C.span_hashes(data, at, at + gram)
    wide = depth - gram + 1
    low = np.uint64((1 << _PLACE) - 1)
    key = (h & ~low) | at.astype(np.uint64)
    blocks = -(-len(key) // wide)
    padded = np.full(blocks * wide, ~np.uint64(0))
    padded[: len(key)] = key
    grid = padded.reshape(blocks, wide)
    ahead = np.minimum.accumulate(grid, 1).reshape(-1)
    behind = np.minimum.accumulate(grid[:, ::-1], 1)[:, ::-1].reshape(-1)
    count = len(key) - wide + 1
    least = np.minimum(behind[:count], ahead[wide - 1 : wide - 1 + count])
    # a window must lie within one document
    start = np.arange(count)
    doc = np.searchsorted(off, start, "right") - 1
    least = least[start + depth <= off[doc + 1]]
    if not len(least):
        return none
    pos = np.unique((least & low).astype(np.int64))
    return pos, h[pos]


def surroundings(pos: np.ndarray, off: np.ndarray, depth: int = DEPTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The bytes that windows with these anchors can reach: begin, end, document."""
    doc = np.searchsorted(off, pos, "right") - 1
    return np.maximum(off[doc], pos - (depth - gram)), np.minimum(off[doc + 1], pos + depth), doc


def repeated_windows(buffers: list[bytes], left: np.ndarray, group: np.ndarray, depth: int = DEPTH, gram: int = GRAM, digits: int = DIGITS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Radix passes over the suffixes around anchors: (context, first start, last start + depth) of repeated runs."""
    data = np.frombuffer(b"".join(buffers), np.uint8)
    total = C.running_hashes(data)
    size = np.array([len(b) for b in buffers], np.int64)
    base = np.concatenate(([0], np.cumsum(size)[:-1]))
    step, kept = depth // digits, []
    for near in range(0, depth - gram + 1, SLICE):
        # the starts that lie near to near + SLICE - 1 before the anchor, in the text and with a whole window
        first = np.maximum(np.maximum(0, left - min(near + SLICE - 1, depth - gram)), left + gram - depth)
        n = np.maximum(0, np.minimum(left - near, size - depth) - first + 1)
        ctx = np.repeat(np.arange(len(buffers)), n)
        start = C.ragged(n, first)
        cls = C.mix(group[ctx].astype(np.uint64) * np.uint64(1 << 12) + (left[ctx] - start).astype(np.uint64))
        for d in range(digits):
            i = base[ctx] + start + d * step
            cls = C.mix(cls * np.uint64(0x9E3779B97F4A7C15) + C.hashes_of(total, i, i + step))
            _, inverse, count = np.unique(cls, return_inverse=True, return_counts=True)
            stay = count[inverse] > 1
            ctx, start, cls = ctx[stay], start[stay], cls[stay]
        kept.append((ctx, start))
    ctx, start = (np.concatenate(x) for x in zip(*kept, strict=True))
    order = np.lexsort((start, ctx))
    ctx, start = ctx[order], start[order]
    if not len(ctx):
        return ctx, start, start
    new = np.concatenate(([True], (ctx[1:] != ctx[:-1]) | (start[1:] != start[:-1] + 1)))
    run = np.flatnonzero(new)
    end = np.append(run[1:], len(ctx)) - 1
    return ctx[run], start[run], start[end] + depth


def refined(data: np.ndarray, off: np.ndarray, doc: np.ndarray, g: np.ndarray, pos: np.ndarray, lo: np.ndarray, hi: np.ndarray, width: int, depth: int = DEPTH):
    """One digit further: offsets lo to hi before an anchor, in blocks of ``width``.

    The windows of a block share a core, which names the block's class; equal surroundings mean that all its
    windows are equal.  Returns source row, class, surroundings, begin and end in the document, block's offsets.
    """
    size = off[doc + 1] - off[doc]
    least, most = np.maximum(lo, pos - size + depth), np.minimum(hi, pos)
    first = (least - lo) // width
    n = np.where(least <= most, (most - lo) // width - first + 1, 0)
    i = np.repeat(np.arange(len(doc)), n)
    near = lo[i] + C.ragged(n, first) * width
    far = np.minimum(near + width - 1, hi[i])
    base, at = off[doc[i]], pos[i]
    core = C.span_hashes(data, base + at - near, base + at - far + depth)
    a, b = np.maximum(0, at - far), np.minimum(size[i], at - near + depth)
    around = C.mix(C.span_hashes(data, base + a, base + b) + (at - a).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    cls = C.mix(core + C.mix(g[i].view(np.uint64) + near.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)))
    return i, cls.view(np.int64), around.view(np.int64), a, b, near, far


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def _restricted(texts: DataFrame, keys: DataFrame) -> DataFrame:
    """Rows whose key is wanted; the keys go to all tasks only below a proven size."""
    return texts.join(F.broadcast(keys) if keys.count() <= MAX_KEYS else keys, "k", "left_semi")


def _next_digit(texts: DataFrame, asked: DataFrame, width: int, depth: int) -> DataFrame:
    """The asked offsets around anchors, split by blocks of ``width`` and classed by one more digit."""

    def split(batches):
        for batch, data, off in C.chunks(batches, limit=1 << 20):
            at = batch.column(2)
            doc = np.repeat(np.arange(batch.num_rows), at.value_lengths().to_numpy())
            g, pos, lo, hi = (x.to_numpy() for x in at.flatten().flatten())
            i, cls, around, a, b, near, far = refined(data, off, doc, g, pos, lo, hi, width, depth)
            k = batch.column(0).to_numpy()[doc[i]]
            for s in range(0, len(i), 1 << 16):
                yield pa.RecordBatch.from_arrays([pa.array(x[s : s + (1 << 16)]) for x in (cls, around, k, a, b, pos[i], near, far)], ["g", "around", "k", "a", "b", "pos", "lo", "hi"])

    picked = _restricted(texts, asked.select("k").distinct()).groupBy("k").agg(F.first("text").alias("text"))
    per_text = asked.groupBy("k").agg(F.collect_list(F.struct("g", "pos", "lo", "hi")).alias("at"))
    return picked.join(per_text, "k").select("k", "text", "at").mapInArrow(split, "g long, around long, k long, a long, b long, pos long, lo long, hi long")


def _radix_around(texts: DataFrame, asked: DataFrame, depth: int) -> DataFrame:
    """Repeated runs (k, a, b) around anchors of at most ``HOT`` kinds of surroundings, whole groups in a task."""

    def cut_out(batches):
        for batch in batches:
            out: list[list] = [[], [], [], [], []]
            for i in range(batch.num_rows):
                k, text, at = (batch.column(j)[i].as_py() for j in range(3))
                raw = text.encode()
                for x in at:
                    lo = max(0, x["pos"] - (depth - GRAM))
                    for c, v in zip(out, (x["g"], k, lo, x["pos"] - lo, raw[lo : x["pos"] + depth]), strict=True):
                        c.append(v)
                if len(out[0]) > 2000:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, [pa.int64()] * 4 + [pa.binary()], strict=True)], ["anchor", "k", "lo", "left", "bytes"])
                    out = [[], [], [], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, [pa.int64()] * 4 + [pa.binary()], strict=True)], ["anchor", "k", "lo", "left", "bytes"])

    def radix(batches):
        waiting: list[pa.Table] = []

        def solve(t: pa.Table):
            t = t.combine_chunks()
            k, lo = (t.column(i).to_numpy() for i in ("k", "lo"))
            i, a, b = repeated_windows(t.column("bytes").to_pylist(), t.column("left").to_numpy(), np.unique(t.column("anchor").to_numpy(), return_inverse=True)[1], depth)
            return pa.RecordBatch.from_arrays([pa.array(k[i]), pa.array(lo[i] + a), pa.array(lo[i] + b)], ["k", "a", "b"])

        for batch in (b.slice(at, 1000) for b in batches for at in range(0, b.num_rows, 1000)):
            waiting.append(pa.Table.from_batches([batch]))
            held = pa.concat_tables(waiting)
            # the last group may go on in the next batch
            col = held.column("anchor").to_numpy()
            if held.num_rows >= 1000 and col[0] != col[-1]:
                to = int(np.flatnonzero(col != col[-1])[-1]) + 1
                yield solve(held.slice(0, to))
                waiting = [held.slice(to)]
        if waiting:
            yield solve(pa.concat_tables(waiting))

    per_text = asked.groupBy("k").agg(F.collect_list(F.struct("g", "pos")).alias("at"))
    picked = _restricted(texts, asked.select("k").distinct()).groupBy("k").agg(F.first("text").alias("text"))
    contexts = picked.join(per_text, "k").select("k", "text", "at").mapInArrow(cut_out, "anchor long, k long, lo long, left long, bytes binary")
    return contexts.repartition(C.partitions(texts.sparkSession), "anchor").sortWithinPartitions("anchor").mapInArrow(radix, "k long, a long, b long")


def remove_repeats(docs: DataFrame, depth: int = DEPTH) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of each row."""
    keyed = C.docs_of(docs).select("doc_id", "text", F.xxhash64(F.coalesce("text", F.lit(""))).alias("k"))
    lists = [pa.list_(pa.int64())] * 3

    def first_pass(batches):
        for batch, data, off in C.chunks(batches, limit=1 << 20):
            pos, h = anchors(data, off, depth)
            lo, hi, doc = surroundings(pos, off, depth)
            around = C.mix(C.span_hashes(data, lo, hi) + (pos - lo).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
            b = np.searchsorted(doc, np.arange(batch.num_rows + 1))
            raw = data.tobytes()
            sha = [hashlib.sha256(raw[x:y]).hexdigest() for x, y in zip(off[:-1].tolist(), off[1:].tolist(), strict=True)]
            cols = [pa.ListArray.from_arrays(pa.array(b, pa.int32()), pa.array(x)) for x in (h.view(np.int64), around.view(np.int64), pos - off[doc])]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(np.diff(off)), pa.array(sha, pa.string()), *(c.cast(t) for c, t in zip(cols, lists, strict=True))], ["doc_id", "k", "n_bytes", "sha", "anchor", "around", "pos"])

    rows = C.saved(keyed.mapInArrow(first_pass, "doc_id long, k long, n_bytes long, sha string, anchor array<long>, around array<long>, pos array<long>"))
    # different texts of one 64-bit name (about n^2 / 2^65 of n texts) are named by their digest
    twins = [r["k"] for r in rows.groupBy("k").agg(F.min("sha").alias("lo"), F.max("sha").alias("hi")).filter("lo <> hi").select("k").collect()]
    if twins:
        rows = rows.withColumn("k", F.when(F.col("k").isin(twins), F.xxhash64("sha")).otherwise(F.col("k")))
        keyed = keyed.withColumn("k", F.when(F.col("k").isin(twins), F.xxhash64(F.sha2(F.coalesce("text", F.lit("")), 256))).otherwise(F.col("k")))
    times = C.saved(rows.groupBy("k").agg(F.count(F.lit(1)).alias("times")))
    seen = rows.filter(F.size("anchor") > 0).select("k", "n_bytes", F.explode(F.arrays_zip("anchor", "around", "pos")).alias("o")).select("k", "n_bytes", "o.*")
    same = seen.groupBy("anchor", "around").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("k", "pos")).alias("rep"))
    # groups whose surroundings differ somewhere: further digits decide
    groups = C.saved(same.groupBy("anchor").agg(F.count(F.lit(1)).alias("kinds"), F.min("n").alias("rarest"), F.max("n").alias("commonest")).filter("kinds > 1 OR commonest > 1"))
    common = same.filter("n > 1").select("anchor", "around")
    whole = seen.join(common, ["anchor", "around"]).select("k", F.greatest(F.lit(0).cast("long"), F.col("pos") - (depth - GRAM)).alias("a"), F.least("n_bytes", F.col("pos") + depth).alias("b")).filter(F.col("b") - F.col("a") >= depth)
    texts = keyed.select("k", "text")
    wanted = C.saved(same.join(groups.filter("kinds > 1 AND rarest = 1").select("anchor", "kinds"), "anchor").select("kinds", F.col("anchor").alias("g"), F.col("rep.k").alias("k"), F.col("rep.pos").alias("pos"), F.lit(0).cast("long").alias("lo"), F.lit(depth - GRAM).cast("long").alias("hi")))
    whole = whole.unionByName(_radix_around(texts, wanted.filter(F.col("kinds") <= HOT), depth))
    asked = wanted.filter(F.col("kinds") > HOT).drop("kinds")
    for width in WIDTHS:
        digit = C.saved(_next_digit(texts, asked, width, depth))
        kinds = digit.groupBy("g", "around").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("k", "pos", "lo", "hi")).alias("rep"))
        whole = whole.unionByName(digit.join(kinds.filter("n > 1").select("g", "around"), ["g", "around"]).select("k", "a", "b"))
        if width > 1:
            mixed = kinds.groupBy("g").agg(F.count(F.lit(1)).alias("kinds"), F.min("n").alias("rarest")).filter("kinds > 1 AND rarest = 1").select("g")
            asked = C.saved(kinds.join(mixed, "g").select("g", "rep.*"))

    found = C.saved(whole.join(times.filter("times = 1").select("k"), "k").groupBy("k").agg(F.collect_set(F.struct("a", "b")).alias("spans")))

    def strike(batches):
        for batch in batches:
            out: list[list] = [[], [], [], []]
            for i in range(batch.num_rows):
                k, text, spans = (batch.column(j)[i].as_py() for j in range(3))
                raw, runs = text.encode(), merged([(s["a"], s["b"]) for s in spans])
                digest, at = hashlib.sha256(), 0
                for a, b in runs:
                    digest.update(raw[at:a])
                    at = b
                digest.update(raw[at:])
                for c, v in zip(out, (k, sum(b - a for a, b in runs), len(runs), digest.hexdigest()), strict=True):
                    c.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, [pa.int64()] * 3 + [pa.string()], strict=True)], ["k", "removed", "runs", "kept"])

    struck = _restricted(texts, found.select("k")).join(found, "k").select("k", "text", "spans").mapInArrow(strike, "k long, removed long, runs long, kept string")
    all_of_it = (F.col("times") > 1) & (F.col("n_bytes") >= depth)
    nothing = hashlib.sha256(b"").hexdigest()
    return (
        rows.select("doc_id", "k", "n_bytes", "sha").join(times, "k").join(struck, "k", "left")
        .select(
            "doc_id", "n_bytes",
            F.when(all_of_it, F.col("n_bytes")).otherwise(F.coalesce("removed", F.lit(0).cast("long"))).alias("n_removed"),
            F.when(all_of_it, F.lit(1).cast("long")).otherwise(F.coalesce("runs", F.lit(0).cast("long"))).alias("n_spans"),
            F.when(all_of_it, F.lit(nothing)).otherwise(F.coalesce("kept", "sha")).alias("kept_sha256"),
        )
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(C.table(spark, sf_dir, "documents"))
