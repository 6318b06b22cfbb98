"""Operator 6: benchmark decontamination over a distributed positional inverted index.

Documents are indexed in blocks: a block holds, for each term, the sorted positions of its
postings, with a gap between documents so that no phrase crosses them.  ``build_index`` makes one row
per block (term hashes, list bounds, positions, document bounds); ``search_index`` answers exact phrases by
intersecting offset-adjusted lists from the phrase's rarest term, and proximity by merging the
lists.  The search side (the benchmark) is small by nature; its distinct windows go to the tasks as numpy arrays, and
in slices of ``MAX_SEARCH_TERMS`` terms beyond that many: a block is searched for one slice after the other, and
spans and item ids of all slices are united for each document.

Null or empty text: no words, no hits.  Items without words are no windows.  Repeated document rows: one result
row each; repeated items count under their ids once each.  Items with a null id are windows too and count as one item.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestsearch.llm import common as C

WINDOW = 10
MAX_SEARCH_TERMS = 4_000_000
#: Bytes of text that a block holds, or one longer document.
HELD = 1 << 20
#: Lower-cased bytes of words: digits, letters, and all bytes of other characters.
WORDY = np.zeros(256, bool)
WORDY[48:58] = WORDY[97:123] = WORDY[128:] = True
INDEX = "doc_ids array<long>, n_words array<long>, bases array<long>, terms binary, bounds binary, positions binary"


def word_terms(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    low = C.LOWER[data]
    s, e = C.spans(WORDY[low], off)
    return C.span_hashes(low, s, e), C.per_doc(s, off)


def windows(items: DataFrame, size: int = WINDOW) -> DataFrame:
    """The items' distinct phrases: term hashes (p) and the ids of the items that hold them (owners)."""

    def run(batches):
        for batch, data, off in C.chunks(batches, limit=HELD):
            terms, bounds = word_terms(data, off)
            made = set()
            for name, a, b in zip(batch.column(0).to_pylist(), bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                if b > a:
                    made.update((terms[k : min(k + size, b)].tobytes(), name) for k in range(a, max(a + 1, b - size + 1)))
            p, i = zip(*made, strict=True) if made else ((), ())
            yield pa.RecordBatch.from_arrays([pa.array(p, pa.binary()), pa.array(i, pa.string())], ["p", "i"])

    rows = items.select(F.col("item_id").cast("string").alias("i"), F.col("text").cast("string").alias("text")).filter("text IS NOT NULL")
    return rows.mapInArrow(run, "p binary, i string").groupBy("p").agg(F.transform(F.collect_set(F.struct("i")), lambda x: x["i"]).alias("owners"))


def block(doc_ids, data, off, wanted: np.ndarray | None, gap: int):
    """The positional index of one block: postings lists of the wanted terms (None: all)."""
    terms, bounds = word_terms(data, off)
    n = np.diff(bounds)
    base = np.concatenate(([0], np.cumsum(n + gap)[:-1])).astype(np.int64) if len(n) else np.zeros(0, np.int64)
    pos = np.arange(len(terms)) + np.repeat(base - bounds[:-1], n)
    if wanted is not None and len(terms):
        at = np.minimum(np.searchsorted(wanted, terms), max(len(wanted) - 1, 0))
        hit = wanted[at] == terms if len(wanted) else np.zeros(len(terms), bool)
        terms, pos = terms[hit], pos[hit]
    order = np.argsort(terms, kind="stable")
    terms, pos = terms[order], pos[order]
    first = np.flatnonzero(np.concatenate(([True], terms[1:] != terms[:-1]))) if len(terms) else np.zeros(0, np.int64)
    return doc_ids, n, base, terms[first], np.append(first, len(terms)).astype(np.int64), pos


def build_index(docs: DataFrame, wanted: np.ndarray | None = None, gap: int = 1 << 10) -> DataFrame:
    """One row per block of documents; write it once, search it often."""

    def run(batches):
        for batch, data, off in C.chunks(batches, limit=HELD):
            ids, n, base, terms, bounds, pos = block(batch.column(0), data, off, wanted, gap)
            one = lambda x, kind: pa.array([x], kind)
            yield pa.RecordBatch.from_arrays([one(ids.to_pylist(), pa.list_(pa.int64())), one(n, pa.list_(pa.int64())), one(base, pa.list_(pa.int64())), *(one(x.tobytes(), pa.binary()) for x in (terms, bounds, pos.astype(np.int64)))], ["doc_ids", "n_words", "bases", "terms", "bounds", "positions"])

    return C.docs_of(docs).mapInArrow(run, INDEX)


def phrase_hits(terms, bounds, pos, phrase, rank=None) -> np.ndarray:
    """Start positions of an exact phrase: offset-adjusted lists, the rarest term's first."""
    at = np.searchsorted(terms, phrase)
    if (at >= len(terms)).any() or (terms[at] != phrase).any():
        return np.zeros(0, np.int64)
    sizes = bounds[at + 1] - bounds[at]
    found = None
    for k in np.argsort(sizes, kind="stable").tolist():
        a = pos[bounds[at[k]] : bounds[at[k] + 1]]
        if found is None:
            found = a - k
        else:
            i = np.searchsorted(a, found + k)
            i[i == len(a)] = 0
            found = found[a[i] == found + k]
        if not len(found):
            break
    return found


def near_hits(terms, bounds, pos, phrase, within: int) -> np.ndarray:
    """Positions of the rarest term from which every other term lies within ``within`` words."""
    at = np.searchsorted(terms, phrase)
    if (at >= len(terms)).any() or (terms[at] != phrase).any():
        return np.zeros(0, np.int64)
    lists = sorted((pos[bounds[i] : bounds[i + 1]] for i in at.tolist()), key=len)
    found = lists[0]
    for a in lists[1:]:
        i = np.searchsorted(a, found)
        left = np.where(i > 0, found - a[np.maximum(i - 1, 0)], within + 1)
        right = np.where(i < len(a), a[np.minimum(i, len(a) - 1)] - found, within + 1)
        found = found[np.minimum(left, right) <= within]
    return found


class Phrases:
    """The distinct phrases, checked at once: by rarest term, then term after term, in one pass."""

    def __init__(self, owners: list[list[str | None]], phrases: list[np.ndarray]):
        self.owners, self.size = owners, np.array([len(p) for p in phrases], np.int64)
        width = int(self.size.max()) if len(phrases) else 0
        self.terms = np.zeros((len(phrases), width), np.uint64)
        for i, p in enumerate(phrases):
            self.terms[i, : len(p)] = p
        self.used = np.arange(width)[None, :] < self.size[:, None]
        self.wanted = np.unique(self.terms[self.used]) if len(phrases) else np.zeros(0, np.uint64)

    def search(self, terms, bounds, pos) -> tuple[np.ndarray, np.ndarray]:
        """Phrase numbers and start positions of all exact matches in a block."""
        if not len(terms) or not len(self.size):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        at = np.minimum(np.searchsorted(terms, self.terms), len(terms) - 1)
        live = ((terms[at] == self.terms) | ~self.used).all(1)
        rows = np.flatnonzero(live)
        at = at[rows]
        sizes = np.where(self.used[rows], bounds[at + 1] - bounds[at], np.iinfo(np.int64).max)
        order = np.argsort(sizes, 1, kind="stable")
        pick = np.arange(len(rows))
        k = order[:, 0] if len(rows) else np.zeros(0, np.int64)
        begin, n = bounds[at[pick, k]], sizes[pick, k] if len(rows) else np.zeros(0, np.int64)
        who = np.repeat(pick, n)
        start = pos[C.ragged(n, begin)] - np.repeat(k, n)
        # (term, position) keys are in order, so one binary search answers all phrases
        keys = np.repeat(np.arange(len(terms)), np.diff(bounds)) * (1 << 40) + pos
        for j in range(1, order.shape[1] if len(rows) else 0):
            k = order[who, j]
            ask = self.used[rows[who], k]
            want = at[who, k] * (1 << 40) + start + k
            i = np.minimum(np.searchsorted(keys, want), len(keys) - 1)
            good = (keys[i] == want) | ~ask
            who, start = who[good], start[good]
            if not len(who):
                break
        return rows[who], start


def _report(slices, ids, n, base, terms, bounds, pos):
    """The contract's columns for each document of a block, over all slices of the phrases."""
    total = int(base[-1] + n[-1]) if len(n) else 0
    delta = np.zeros(total + 1, np.int32)
    items: dict[int, set[str | None]] = {}
    for found in slices:
        which, start = found.search(terms, bounds, pos)
        doc = np.searchsorted(base, start, "right") - 1
        inside = (start >= 0) & (start - base[doc] + found.size[which] <= n[doc]) if len(start) else np.zeros(0, bool)
        which, start, doc = which[inside], start[inside], doc[inside]
        np.add.at(delta, start, 1)
        np.add.at(delta, start + found.size[which], -1)
        for d, w in set(zip(doc.tolist(), which.tolist(), strict=True)):
            items.setdefault(d, set()).update(found.owners[w])
    covered = (np.cumsum(delta)[:-1] > 0).astype(np.int64) if total else np.zeros(0, np.int64)
    run = np.concatenate(([0], np.cumsum(covered)))
    n_hit = run[np.minimum(base + n, total)] - run[base] if len(n) else np.zeros(0, np.int64)
    none = hashlib.sha256(b"").hexdigest()
    sha = [hashlib.sha256(",".join(sorted(x for x in items[d] if x is not None)).encode()).hexdigest() if d in items else none for d in range(len(n))]
    n_items = [len(items.get(d, ())) for d in range(len(n))]
    return n_hit, n_items, sha


REPORT = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"


def _slices(items: DataFrame, size: int):
    """The phrases in slices of ``MAX_SEARCH_TERMS`` terms; the driver holds one at a time."""
    made = C.saved(windows(items, size))
    few = (made.agg(F.sum(F.octet_length("p"))).first()[0] or 0) <= 8 * MAX_SEARCH_TERMS
    owners, phrases, terms = [], [], 0
    for row in made.toArrow().to_pylist() if few else (x.asDict() for x in made.toLocalIterator()):
        p = np.frombuffer(bytes(row["p"]), np.uint64)
        if phrases and terms + len(p) > MAX_SEARCH_TERMS:
            yield Phrases(owners, phrases)
            owners, phrases, terms = [], [], 0
        owners.append(row["owners"])
        phrases.append(p)
        terms += len(p)
    yield Phrases(owners, phrases)


def _prepared(items: DataFrame, size: int):
    """A block's report (see ``_report``) as a function of its ids, bytes and offsets."""
    made, first, sent = _slices(items, size), None, []
    for found in made:
        if first is None and not sent:
            first = found
            continue
        if first is not None:
            sent.append(items.sparkSession.sparkContext.broadcast(first))
            first = None
        sent.append(items.sparkSession.sparkContext.broadcast(found))

    def each():
        for x in sent:
            yield x.value
            x.__dict__.pop("_value", None)  # one slice at a time; the next block reads it from the executor's disk

    def report(ids, data, off):
        ids, n, base, terms, bounds, pos = block(ids, data, off, None if sent else first.wanted, size + 1)
        return n, *_report(each() if sent else [first], ids, n, base, terms, bounds, pos)

    return report


def find_contamination(docs: DataFrame, items: DataFrame, size: int = WINDOW) -> DataFrame:
    """Word and item counts of each document's benchmark windows; blocks are indexed and searched in place."""
    report = _prepared(items, size)

    def run(batches):
        for batch, data, off in C.chunks(batches, limit=HELD):
            n, n_hit, n_items, sha = report(batch.column(0), data, off)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n), pa.array(n_hit), pa.array(n_items, pa.int64()), pa.array(sha, pa.string()), pa.array(n_hit > 0)], ["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"])

    return C.docs_of(docs).mapInArrow(run, REPORT)


def search_index(index: DataFrame, phrases: list[str], within: int | None = None) -> DataFrame:
    """(doc_id, phrase, position) of exact phrases, or of proximity matches where ``within`` is given."""
    asked = []
    for p in phrases:
        raw = np.frombuffer(p.encode(), np.uint8)
        asked.append(word_terms(raw, np.array([0, len(raw)]))[0])

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                terms, bounds, pos = (np.frombuffer(row[c], t) for c, t in (("terms", np.uint64), ("bounds", np.int64), ("positions", np.int64)))
                base, out = np.array(row["bases"], np.int64), []
                for text, p in zip(phrases, asked, strict=True):
                    got = (phrase_hits(terms, bounds, pos, p) if within is None else near_hits(terms, bounds, pos, p, within)) if len(p) else []
                    for x in got:
                        d = int(np.searchsorted(base, x, "right")) - 1
                        out.append((row["doc_ids"][d], text, int(x - base[d])))
                cols = list(zip(*out, strict=True)) or [[], [], []]
                yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.string()), pa.array(cols[2], pa.int64())], ["doc_id", "phrase", "position"])

    return index.mapInArrow(run, "doc_id long, phrase string, position long")


def keep_clean(docs: DataFrame, items: DataFrame, size: int = WINDOW) -> DataFrame:
    """The documents without any benchmark window, all columns kept."""
    report = _prepared(items, size)

    def run(batches):
        for batch, data, off in C.chunks(batches, limit=HELD):
            _, n_hit, _, _ = report(batch.column(0), data, off)
            yield batch.filter(pa.array(n_hit == 0))

    return docs.mapInArrow(run, docs.schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_contamination(C.table(spark, sf_dir, "documents"), C.table(spark, sf_dir, "benchmark"))


ORACLE = r"""
WITH dw AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS pos FROM (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text,''),'ABCDEFGHIJKLMNOPQRSTUVWXYZ','abcdefghijklmnopqrstuvwxyz'),'[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents)),
iw AS (SELECT item_id, regexp_extract_all(translate(coalesce(text,''),'ABCDEFGHIJKLMNOPQRSTUVWXYZ','abcdefghijklmnopqrstuvwxyz'),'[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
win AS (SELECT DISTINCT item_id, w[k:k+least(10,len(w))-1] AS p, least(10,len(w)) AS n FROM (SELECT item_id, w, unnest(range(1, greatest(2, len(w)-8))) AS k FROM iw WHERE len(w) > 0)),
d10 AS (SELECT doc_id, pos, list(word) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND 9 FOLLOWING) AS p FROM dw),
sizes AS (SELECT DISTINCT n FROM win),
occ AS (SELECT d.doc_id, d.pos, s.n, w.item_id FROM d10 d, sizes s, win w WHERE len(d.p) >= s.n AND w.n = s.n AND w.p = d.p[1:s.n]),
hit AS (SELECT doc_id, count(DISTINCT x) AS n_hit FROM (SELECT doc_id, unnest(range(pos, pos + n)) AS x FROM occ) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS l FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS i FROM occ) GROUP BY doc_id),
nw AS (SELECT doc_id, count(*) AS n FROM dw GROUP BY doc_id)
SELECT d.doc_id, CAST(coalesce(nw.n,0) AS BIGINT) AS n_words, CAST(coalesce(hit.n_hit,0) AS BIGINT) AS n_hit, CAST(coalesce(its.n_items,0) AS BIGINT) AS n_items,
  sha256(coalesce(its.l,'')) AS items_sha256, coalesce(hit.n_hit,0) > 0 AS contaminated
FROM documents d LEFT JOIN nw ON nw.doc_id = d.doc_id LEFT JOIN hit ON hit.doc_id = d.doc_id LEFT JOIN its ON its.doc_id = d.doc_id
"""
