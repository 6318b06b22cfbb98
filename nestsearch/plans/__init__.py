"""Query algorithms that decide between jobs: ranked probe, adaptive, naive threshold, and the planner."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestsearch.operators import index as I
from nestsearch.operators import search as S
from nestsearch.operators.authority import Kept, checkpointed, tidy


@dataclass
class SearchResult:
    df: DataFrame
    trace: list[dict] = field(default_factory=list)


@dataclass
class CostClock:
    """Deterministic work units in place of seconds."""

    c_seq: float = 1.0
    c_probe: float = 20.0
    c_eval: float = 1.0
    c_merge: float = 0.5

    def scan(self, entries: int, depth: float) -> float:
        return self.c_seq * entries + self.c_merge * entries * depth

    def probing(self, read: int, probes: int, evaluated: int) -> float:
        return self.c_seq * read + self.c_probe * probes + self.c_eval * evaluated


def stop_bound(combine: str, current: list[float], weights: list[float], most: list[int]) -> float | None:
    """Best score any unseen element can have; None where early stopping would be wrong."""
    if combine == "max":
        return sum(w * c for w, c in zip(weights, current, strict=True))
    if combine == "sum":
        return sum(w * c * k for w, c, k in zip(weights, current, most, strict=True))
    return None


def ranked_probe(postings: DataFrame, terms: list[str], m: int = 10, combine: str = "max", weights: dict | None = None, batch: int = 64, clock: CostClock | None = None, adaptive: bool = False, grace: int = 1, **how) -> SearchResult:
    """Rounds over importance-ordered lists, doubling; each round evaluates the unseen documents it met.

    Stops when the m-th score exceeds the bound of all unseen entries, or a list ends (a conjunctive result owns an
    entry in every list).  With ``adaptive`` it goes over to the scan once the estimate of the remaining
    rounds is above the scan's.  The lists are ranked once: a document's least rank tells the round that meets it, so that
    a round reads only entries of documents that hold all terms, and joins nothing.
    """
    clock, n, spark = clock or CostClock(), len(terms), postings.sparkSession
    w = [float((weights or {}).get(t, 1.0)) for t in terms]
    find = lambda e: S.scored(e, terms, combine=combine, weights=weights, **how)
    entries = Kept(S.entries(postings, terms))
    stats = {r["term"]: r for r in entries.df.groupBy("term").agg(F.count(F.lit(1)).alias("n"), F.avg(F.size("path")).alias("depth")).collect()}
    if len(stats) < n:
        return SearchResult(find(entries.df).limit(0), [])
    # only the bound of a sum asks for it
    per_doc = {r["term"]: r["k"] for r in entries.df.groupBy("term", "doc_id").agg(F.sum(F.size("positions")).alias("p")).groupBy("term").agg(F.max("p").alias("k")).collect()} if combine == "sum" else dict.fromkeys(terms, 0)
    total, depth = sum(s["n"] for s in stats.values()), sum(s["depth"] for s in stats.values()) / n
    scan_cost, trace = clock.scan(total, depth), []
    shortest = min(s["n"] for s in stats.values())
    ends, size = [min(batch, shortest)], batch
    while ends[-1] < shortest:
        size *= 2
        ends.append(min(ends[-1] + size, shortest))
    ranked = Kept(I.authority_ordered(entries.df.select("term", "no", "doc_id", "path", "authority")).select("term", "no", "doc_id", "authority", "rank_no"))
    last = {(r["rank_no"], r["term"]): r["authority"] for r in ranked.df.filter(F.col("rank_no").isin(ends)).select("rank_no", "term", "authority").collect()}
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("no"))
    turn = F.size(F.filter(F.array(*map(F.lit, ends)), lambda x: x < F.col("first")))
    met = Kept(ranked.df.groupBy("doc_id").agg(F.min("rank_no").alias("first"), F.count(F.lit(1)).alias("k"), F.bit_or(bit).alias("mask")).filter(F.col("first") <= shortest).select("doc_id", turn.alias("turn"), "k", (F.col("mask") == (1 << n) - 1).alias("full")))
    ranked.drop()
    work = {r["turn"]: (r["docs"], r["k"]) for r in met.df.groupBy("turn").agg(F.count(F.lit(1)).alias("docs"), F.sum("k").alias("k")).collect()}
    ready = Kept(entries.df.join(met.df.filter("full").select("doc_id", "turn"), "doc_id"))
    met.drop()
    if not adaptive:
        entries.drop()
    tidy(spark)
    found, at, spent = None, 0, 0.0
    for i, to in enumerate(ends):
        new, older = S.top(find(ready.df.filter(F.col("turn") == i).drop("turn")), m), found
        found = Kept(new if older is None else S.top(older.df.unionByName(new), m))
        if older is not None:
            older.drop()
        bound = stop_bound(combine, [last[to, t] for t in terms], w, [per_doc[t] for t in terms])
        scores = [r["score"] for r in found.df.select("score").collect()]
        above = sum(s > bound for s in scores) if bound is not None else 0
        spent += clock.probing((to - at) * n, *work.get(i, (0, 0)))
        estimate = (m - above) * spent / above if above else float("inf")
        trace.append({"round": len(trace) + 1, "read": to, "bound": bound, "above": above, "spent": spent, "estimate": estimate, "scan": scan_cost})
        tidy(spark)
        if above >= m:
            break
        if adaptive and to < shortest and len(trace) >= grace and estimate > scan_cost:
            trace[-1]["switched"] = True
            found.drop()
            ready.drop()
            return SearchResult(S.top(find(entries.df), m), trace)
        at = to
    ready.drop()
    if adaptive:
        entries.drop()
    return SearchResult(S.top(found.df, m), trace)


def naive_merge(expanded: DataFrame, terms: list[str]) -> DataFrame:
    """Equality merge of ancestor-expanded lists: every all-containing element, scored by its own importance."""
    e = S.entries(expanded, terms)
    per = e.groupBy("doc_id", "path").agg(F.count(F.lit(1)).alias("k"), F.sum("authority").alias("first_factor")).filter(F.col("k") == len(terms))
    pos = e.join(per.select("doc_id", "path"), ["doc_id", "path"], "left_semi").select("doc_id", "path", "no", F.explode("positions").alias("pos"))
    x = per.join(S.smallest_window(pos, ["doc_id", "path"], len(terms)), ["doc_id", "path"]).withColumn("proximity", F.lit(float(len(terms))) / F.col("window"))
    return x.select("doc_id", "path", "first_factor", "window", "proximity", (F.col("first_factor") * F.col("proximity")).alias("score"))


def naive_threshold(expanded: DataFrame, terms: list[str], m: int = 10, batch: int = 256) -> SearchResult:
    """Expanded lists in importance order with a threshold stop; the other lists are looked up by equality."""
    ranked = checkpointed(I.authority_ordered(S.entries(expanded, terms)))
    sizes = {r["term"]: r["n"] for r in ranked.groupBy("term").agg(F.count(F.lit(1)).alias("n")).collect()}
    if len(sizes) < len(terms):
        return SearchResult(naive_merge(ranked, terms).limit(0))
    at, size, shortest, trace = 0, batch, min(sizes.values()), []
    while True:
        to = min(at + size, shortest)
        met = ranked.filter(F.col("rank_no") <= to)
        ids = met.select("doc_id", "path").distinct()
        found = checkpointed(S.top(naive_merge(ranked.join(ids, ["doc_id", "path"], "left_semi"), terms), m))
        last = met.filter(F.col("rank_no") == to).agg(F.sum("authority")).first()[0]
        above = found.filter(F.col("score") > last).count()
        trace.append({"read": to, "bound": last, "above": above})
        if above >= m or to >= shortest:
            return SearchResult(found, trace)
        at, size = to, size * 2


ALGORITHMS = ("auto", "scan_merge", "ranked_probe", "adaptive", "naive_merge", "naive_threshold")


def search(postings: DataFrame, query, m: int = 10, algorithm: str = "auto", combine: str = "max", semantics: str = "all", expanded: DataFrame | None = None, **how) -> SearchResult:
    """Plans and runs a query; auto: one term ranked, no stop bound scan, else adaptive.

    The naive algorithms read ``expanded`` lists and score by their own rule, without options.  A custom proximity or
    term_combine keeps no stop bound that is proven here, so it goes with the scan only.
    """
    terms = S.terms_of(query)
    if algorithm not in ALGORITHMS or semantics not in ("all", "any"):
        raise ValueError(f"unknown algorithm {algorithm} or semantics {semantics}")
    if semantics == "any":
        return SearchResult(S.top(S.any_of(postings, terms), m))
    if algorithm in ("naive_merge", "naive_threshold"):
        if expanded is None or how or combine != "max":
            raise ValueError(f"{algorithm} reads expanded lists and takes no options")
        return naive_threshold(expanded, terms, m) if algorithm == "naive_threshold" else SearchResult(S.top(naive_merge(expanded, terms), m))
    bounded = combine in ("max", "sum") and not callable(how.get("proximity")) and how.get("term_combine", "sum") == "sum"
    if algorithm == "auto":
        algorithm = "scan_merge" if not bounded else "ranked_probe" if len(terms) == 1 else "adaptive"
    if algorithm == "scan_merge":
        return SearchResult(S.top(S.scored(postings, terms, combine=combine, **how), m))
    if not bounded:
        raise ValueError(f"no stop bound for combine={combine} and these options")
    return ranked_probe(postings, terms, m, combine, how.pop("weights", None), adaptive=algorithm == "adaptive", **how)
