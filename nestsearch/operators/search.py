"""Most-specific conjunctive search and its ranking, as aggregate - window - aggregate plans.

An occurrence counts for exactly one all-containing element: the deepest one at or above its holder (its home).
Results are the elements that are home to at least one occurrence of every term.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nestsearch import functions as N


def terms_of(query: str | list[str]) -> list[str]:
    """Distinct lower-cased terms in order; an empty query is an error."""
    words = query.lower().split() if isinstance(query, str) else [t.lower() for t in query]
    if not words:
        raise ValueError("a query needs a term")
    terms = list(dict.fromkeys(words))
    if len(terms) > 62:
        raise ValueError("a query has 62 terms at most")
    return terms


def entries(postings: DataFrame, terms: list[str]) -> DataFrame:
    """The query's postings with term numbers; the term filter reaches the scan."""
    number = F.array_position(F.array(*map(F.lit, terms)), F.col("term")) - 1
    return postings.filter(F.col("term").isin(terms)).withColumn("no", number.cast("int"))


def _exploded(e: DataFrame) -> DataFrame:
    return e.withColumn("d", F.explode(F.sequence(F.lit(1), F.size("path")))).withColumn("anc", F.slice("path", F.lit(1), F.col("d")))


def all_containing(postings: DataFrame, terms: list[str]) -> DataFrame:
    """(doc_id, path) of elements that hold every term at any depth; partial sums make it free of skew."""
    return masks(postings, terms).filter(F.col("mask") == (1 << len(terms)) - 1).select("doc_id", "path")


def masks(postings: DataFrame, terms: list[str]) -> DataFrame:
    """(doc_id, path, mask): which terms each element holds at any depth, a bit a term."""
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("no"))
    return _exploded(entries(postings, terms)).groupBy("doc_id", F.col("anc").alias("path")).agg(F.bit_or(bit).alias("mask"))


def homes(postings: DataFrame, terms: list[str], form: str = "window", answers: DataFrame | None = None) -> DataFrame:
    """The query's entries with the depth of their home; entries without one are gone.

    ``window``: one exchange on doc_id, for many small documents.  ``aggregate``: partial aggregation and a
    join, for huge documents.  ``answers`` (doc_id, path) restricts the elements that may be results.
    """
    e = entries(postings, terms)
    full = (1 << len(terms)) - 1
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("no"))
    if form == "aggregate" or answers is not None:
        r0 = all_containing(postings, terms)
        if answers is not None:
            r0 = r0.join(answers.select("doc_id", "path").distinct(), ["doc_id", "path"], "left_semi")
        held = _exploded(e).join(r0.withColumnRenamed("path", "anc"), ["doc_id", "anc"])
        deepest = held.groupBy("doc_id", "path", "no").agg(F.max("d").alias("home_depth"), F.first("authority").alias("authority"), F.first("positions").alias("positions"))
        return deepest
    at_doc = e.repartition("doc_id").withColumn("m", F.bit_or(bit).over(Window.partitionBy("doc_id"))).filter(F.col("m") == full).drop("m")
    x = _exploded(at_doc).withColumn("m", F.bit_or(bit).over(Window.partitionBy("doc_id", "anc"))).filter(F.col("m") == full)
    return x.groupBy("doc_id", "path", "no").agg(F.max("d").alias("home_depth"), F.first("authority").alias("authority"), F.first("positions").alias("positions"))


def most_specific(postings: DataFrame, terms: list[str], **how) -> DataFrame:
    h = homes(postings, terms, **how).withColumn("home", F.slice("path", F.lit(1), F.col("home_depth")))
    return h.groupBy("doc_id", F.col("home").alias("path")).agg(F.count_distinct("no").alias("n")).filter(F.col("n") == len(terms)).select("doc_id", "path")


def smallest_window(rows: DataFrame, keys: list[str], n: int) -> DataFrame:
    """Least number of tokens that spans all terms, by one sweep over (pos, no) rows of each group."""
    w = Window.partitionBy(*keys).orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    last = [F.max(F.when(F.col("no") == k, F.col("pos"))).over(w) for k in range(n)]
    lows = F.least(*last) if n > 1 else last[0]
    whole = reduce(lambda a, b: a & b, [c.isNotNull() for c in last])
    return rows.select(*keys, F.when(whole, F.col("pos") - lows + 1).alias("span")).groupBy(*keys).agg(F.min("span").cast("int").alias("window"))


TERM_COMBINE = {"sum": F.sum, "min": F.min, "max": F.max, "product": F.product}
COMBINE = {"max": F.max, "sum": F.sum, "avg": F.avg}


def scored(postings: DataFrame, terms: list[str], decay: float = 0.9, combine: str = "max", proximity="window", weights: dict | None = None, form: str = "window", answers: DataFrame | None = None, term_combine: str = "sum") -> DataFrame:
    """(doc_id, path, first_factor, window, proximity, score) of every most specific result.

    ``combine`` joins a term's occurrences, ``term_combine`` (sum, min, max, product) the terms' weighted ranks.
    """
    n = len(terms)
    h = homes(postings, terms, form, answers).withColumn("home", F.slice("path", F.lit(1), F.col("home_depth")))
    rank = N.occurrence_rank(F.col("authority"), F.size("path"), F.col("home_depth"), decay)
    rank = rank * F.size("positions") if combine == "sum" else rank
    weight: Column = F.element_at(F.array(*[F.lit(float((weights or {}).get(t, 1.0))) for t in terms]), F.col("no") + 1)
    per_term = h.groupBy("doc_id", "home", "no").agg(COMBINE[combine](rank).alias("r"), F.flatten(F.collect_list("positions")).alias("ps"))
    per = per_term.groupBy("doc_id", "home").agg(TERM_COMBINE[term_combine](weight * F.col("r")).alias("first_factor"), F.count(F.lit(1)).alias("k"), F.collect_list(F.struct("no", "ps")).alias("t")).filter(F.col("k") == n)
    if proximity == "window":
        pos = per.select("doc_id", "home", F.explode("t").alias("t")).select("doc_id", "home", "t.no", F.explode("t.ps").alias("pos"))
        per = per.join(smallest_window(pos, ["doc_id", "home"], n), ["doc_id", "home"])
        p = F.lit(float(n)) / F.col("window")
    elif proximity == "one":
        per, p = per.withColumn("window", F.lit(None).cast("int")), F.lit(1.0)
    else:
        pos = per.select("doc_id", "home", F.explode("t").alias("t")).select("doc_id", "home", "t.no", F.explode("t.ps").alias("pos"))
        per = per.join(smallest_window(pos, ["doc_id", "home"], n), ["doc_id", "home"])
        p = F.greatest(F.lit(0.0), F.least(F.lit(1.0), proximity(F.col("window"), F.lit(n))))
    # the product first, as in the aggregate form: one rounding less where the quotient is not exact
    score = F.col("first_factor") * float(n) / F.col("window") if proximity == "window" else F.col("first_factor") * F.col("proximity")
    return per.withColumn("proximity", p).select("doc_id", F.col("home").alias("path"), "first_factor", "window", "proximity", score.alias("score"))


def any_of(postings: DataFrame, terms: list[str]) -> DataFrame:
    """Disjunctive: elements that directly hold a term; sum over present terms, proximity over present terms."""
    e = entries(postings, terms)
    per = e.groupBy("doc_id", "path").agg(F.sum("authority").alias("first_factor"), F.count(F.lit(1)).alias("k"))
    pos = e.select("doc_id", "path", "no", F.explode("positions").alias("pos"))
    w = Window.partitionBy("doc_id", "path").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    last = [F.max(F.when(F.col("no") == k, F.col("pos"))).over(w) for k in range(len(terms))]
    have = reduce(lambda a, b: a + b, [F.when(c.isNotNull(), 1).otherwise(0) for c in last])
    lows = F.least(*last) if len(last) > 1 else last[0]
    spans = pos.select("doc_id", "path", have.alias("have"), (F.col("pos") - lows + 1).alias("span")).join(per.select("doc_id", "path", "k"), ["doc_id", "path"]).filter("have = k").groupBy("doc_id", "path").agg(F.min("span").alias("window"))
    return per.join(spans, ["doc_id", "path"]).select("doc_id", "path", "first_factor", "window", (F.col("k") / F.col("window")).alias("proximity"), (F.col("first_factor") * F.col("k") / F.col("window")).alias("score"))


def top(results: DataFrame, m: int) -> DataFrame:
    """The m best; ties by document, then path (TakeOrderedAndProject)."""
    return results.orderBy(F.col("score").desc(), "doc_id", "path").limit(m)


def context(results: DataFrame, elements: DataFrame, levels: int = 1) -> DataFrame:
    """The results' nearest ancestors, themselves included: (doc_id, path, above, tag); results are few and sent to all."""
    up = results.select("doc_id", "path", F.explode(F.sequence(F.greatest(F.lit(1), F.size("path") - levels), F.size("path"))).alias("d")).select("doc_id", "path", F.slice("path", F.lit(1), F.col("d")).alias("above"))
    return elements.select("doc_id", F.col("path").alias("above"), "tag").join(F.broadcast(up), ["doc_id", "above"]).select("doc_id", "path", "above", "tag")


def fragment(results: DataFrame, occurrences: DataFrame) -> DataFrame:
    """(doc_id, path, words): all words at and below each result, in order."""
    r = results.select("doc_id", "path")
    o = occurrences.select("doc_id", F.col("path").alias("at"), "term", "pos")
    inside = o.join(F.broadcast(r), "doc_id").filter(N.is_ancestor(F.col("path"), F.col("at")))
    return inside.groupBy("doc_id", "path").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", "term"))), lambda x: x["term"]), " ").alias("words"))


def shown(results: DataFrame) -> DataFrame:
    """Comparable output: dotted ids and rounded scores."""
    r = lambda c: F.round(c, 9).alias(c)
    return results.select(N.dewey_str(F.col("doc_id"), F.col("path")).alias("dewey"), r("first_factor"), F.col("window").cast("long").alias("window"), r("score"))


def search_many(postings: DataFrame, queries: dict[str, list[str]], m: int = 10, **how) -> DataFrame:
    """Several queries in one plan: each query's best m."""
    parts = [scored(postings, t, **how).withColumn("query_id", F.lit(q)) for q, t in queries.items()]
    both = reduce(DataFrame.unionByName, parts)
    w = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "doc_id", "path")
    return both.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= m)


def stack_merge(postings: DataFrame, terms: list[str], decay: float = 0.9) -> DataFrame:
    """The one-pass form: per document, entries in path order and a stack of open elements (grouped map)."""
    import pandas as pd

    n = len(terms)

    def run(key, pdf):
        rows = sorted((tuple(p), int(k), float(a), list(ps)) for p, k, a, ps in zip(pdf["path"], pdf["no"], pdf["authority"], pdf["positions"], strict=True))
        out, stack = [], []  # open elements: [path, {term: best rank}, {term: positions}, holds all]

        def close():
            path, best, where, full = stack.pop()
            if len(best) == n:
                out.append((int(key[0]), list(path), sum(best[k] for k in sorted(best)), span(where)))
                full = True
            if stack:
                up = stack[-1]
                up[3] |= full
                if not full:
                    for k, r in best.items():
                        up[1][k] = max(up[1].get(k, -1.0), r * decay)
                        up[2].setdefault(k, []).extend(where[k])

        def span(where):
            seen, best = {}, None
            for pos, k in sorted((p, k) for k, ps in where.items() for p in ps):
                seen[k] = pos
                if len(seen) == n:
                    w = pos - min(seen.values()) + 1
                    best = w if best is None or w < best else best
            return best

        for path, k, a, ps in rows:
            while stack and stack[-1][0] != path[: len(stack[-1][0])]:
                close()
            for depth in range(len(stack) + 1, len(path) + 1):
                stack.append([path[:depth], {}, {}, False])
            here = stack[-1]
            here[1][k] = max(here[1].get(k, -1.0), a)
            here[2].setdefault(k, []).extend(ps)
        while stack:
            close()
        return pd.DataFrame(out, columns=["doc_id", "path", "first_factor", "window"])

    got = entries(postings, terms).select("doc_id", "path", "no", "authority", "positions").groupBy("doc_id").applyInPandas(run, "doc_id long, path array<int>, first_factor double, window int")
    return got.withColumn("proximity", F.lit(float(n)) / F.col("window")).withColumn("score", F.col("first_factor") * F.col("proximity"))
