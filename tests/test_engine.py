"""Sources, stored index, maintenance, planner, importance estimates and streams against small hand-made cases."""

import random

import pytest
from pyspark.sql import functions as F

from nestsearch import functions as N
from nestsearch import plans as P
from nestsearch import sources as X
from nestsearch import streaming as T
from nestsearch.operators import authority as A
from nestsearch.operators import index as I
from nestsearch.operators import maintenance as M
from nestsearch.operators import search as S
from nestsearch.sources import markup
from nestsearch.sources.collection import Collection, with_occurrences

LINKS = "src_doc long, src_path array<int>, dst_doc long, dst_path array<int>"


def collection(spark, docs, links=()):
    """docs: {doc_id: {path string: text}}."""
    e = spark.createDataFrame([(d, [int(k) for k in p.split(".")], "t", t) for d, els in docs.items() for p, t in els.items()], "doc_id long, path array<int>, tag string, text string")
    return with_occurrences(e, spark.createDataFrame(list(links), LINKS))


def found(df):
    return {(r["doc_id"], ".".join(map(str, r["path"]))) for r in df.collect()}


def forest(seed, n_docs=6):
    r = random.Random(seed)
    docs = {}
    for d in range(n_docs):
        paths = ["0"]
        for _ in range(r.randrange(3, 14)):
            above = r.choice(paths)
            k = sum(p.rpartition(".")[0] == above for p in paths)
            paths.append(f"{above}.{k}")
        docs[d] = {p: " ".join(r.choice("abcx") for _ in range(r.randrange(3))) for p in paths}
    return docs


def literal(docs, terms):
    """The definition, with nested loops: all-containing, and every term met outside all-containing sub-elements."""
    out = set()
    for d, els in docs.items():
        below = lambda v: [p for p in els if p == v or p.startswith(v + ".")]  # noqa: E731, B023
        r0 = [v for v in els if all(any(t in els[p].split() for p in below(v)) for t in terms)]  # noqa: B023
        for v in r0:
            hidden = {p for u in r0 if u != v and u.startswith(v + ".") for p in below(u)}
            if all(any(t in els[p].split() for p in below(v) if p not in hidden) for t in terms):
                out.add((d, v))
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_random_trees_match_the_definition(spark, seed):
    docs = forest(seed, 25)
    p = I.postings(collection(spark, docs)).cache()
    for terms in (["a", "b"], ["a", "b", "c"]):
        want = literal(docs, terms)
        assert found(S.most_specific(p, terms)) == want
        assert found(S.most_specific(p, terms, form="aggregate")) == want
        assert found(S.stack_merge(p, terms)) == want
    if seed > 1:
        return
    whole = [(r["doc_id"], r["path"], round(r["score"], 9)) for r in S.top(S.scored(p, ["a", "b"]), 3).collect()]
    for how in (False, True):
        assert [(r["doc_id"], r["path"], round(r["score"], 9)) for r in P.ranked_probe(p, ["a", "b"], 3, batch=2, adaptive=how).df.collect()] == whole


def test_xml_references_and_rejects(spark):
    docs = spark.createDataFrame(
        [(1, '<lib id="top" kind="old"><book id="b1" ref="b2 nowhere">red <i>stone</i></book><book id="b2" href="2#x"/></lib>'), (2, '<shelf><box id="x"/><box href="1"/><box href="9#q"/></shelf>'), (3, "<open><left></open>"), (4, None), (5, "")],
        "k long, body string",
    )
    rows = markup.xml_elements(docs, "k", "body").cache()
    assert {r["doc_id"] for r in rows.filter("error IS NOT NULL").collect()} == {3, 5}
    links, dangling = markup.resolve_links(rows.filter("error IS NULL"))
    dotted = lambda p: ".".join(map(str, p))
    assert {(r["src_doc"], dotted(r["src_path"]), r["dst_doc"], dotted(r["dst_path"]), r["kind"]) for r in links.collect()} == {(1, "0.1", 1, "0.2", "intra"), (1, "0.2", 2, "0.0", "inter"), (2, "0.1", 1, "0", "inter")}
    assert {(r["src_doc"], r["target"]) for r in dangling.collect()} == {(1, "nowhere"), (2, "q")}
    c = X.shred_xml(docs, "k", "body")
    got = {(r["doc_id"], dotted(r["path"]), r["tag"], r["text"]) for r in c.elements.collect()}
    assert {(1, "0.0", "kind", "old"), (1, "0.1", "book", "red"), (1, "0.1.0", "i", "stone"), (2, "0.2", "box", None)} <= got


def test_saved_index_opens_only_the_terms(spark, tmp_path):
    p = I.postings(collection(spark, forest(3))).cache()
    I.save(p, str(tmp_path / "i"), 8)
    read = I.load(spark, str(tmp_path / "i"), ["a", "b"], 8)
    plan = read._jdf.queryExecution().toString()
    assert "PushedFilters: [In(term, [a,b])" in plan.replace("IsNotNull(term), ", "") or "In(term" in plan
    assert "PartitionFilters: [" in plan and "term_bucket" in plan.split("PartitionFilters: [")[1][:200]
    rows = lambda df: sorted(tuple(map(str, r)) for r in df.select("term", "doc_id", "path", "positions").collect())
    assert rows(read) == rows(p.filter("term IN ('a', 'b')"))
    assert I.stored_bytes(spark, str(tmp_path / "i")).agg(F.sum("entries")).first()[0] == p.count()


def test_maintenance_equals_a_new_index(spark):
    old, new = forest(4), forest(5)
    docs = {**{d: old[d] for d in (0, 1, 2)}, 3: new[3], 4: new[4]}
    first = M.segment(I.postings(collection(spark, old)), 0)
    s, gone = M.replace(first, M.tombstones(spark.createDataFrame([(5,)], "doc_id long"), 0), I.postings(collection(spark, {d: new[d] for d in (3, 4)})), 1)
    rows = lambda df: sorted(map(tuple, M.listed(df).collect()))
    want = rows(I.postings(collection(spark, docs)))
    assert rows(M.live(s, gone)) == want and rows(M.compact(s, gone)) == want
    # elements: a subtree goes without renumbering; an insert moves later siblings and what is below them
    p = I.postings(collection(spark, {1: {"0": "a", "0.0": "b", "0.1": "c", "0.1.0": "a", "0.2": "b"}}))
    at = spark.createDataFrame([(1, [0, 1])], "doc_id long, path array<int>")
    ids = lambda df: sorted(r["dewey"] for r in M.listed(df).collect())
    assert ids(M.delete_elements(p, at)) == ["1.0", "1.0.0", "1.0.2"]
    assert ids(M.insert_element(p, at)) == ["1.0", "1.0.0", "1.0.2", "1.0.2.0", "1.0.3"]
    assert ids(M.sparse(p, 10)) == ["1.0", "1.0.0", "1.0.10", "1.0.10.0", "1.0.20"]


def test_planner_refuses_what_it_does_not_know(spark):
    p = I.postings(collection(spark, forest(6))).cache()
    for wrong in ({"algorithm": "naive_merg"}, {"algorithm": "naive_merge"}, {"semantics": "some"}, {"algorithm": "adaptive", "proximity": lambda w, n: n / w}, {"algorithm": "ranked_probe", "term_combine": "min"}):
        with pytest.raises(ValueError):
            P.search(p, "a b", **wrong)
    with pytest.raises(ValueError):
        S.terms_of([f"t{k}" for k in range(63)])
    for how in ({"decay": 0.3, "weights": {"a": 3.0}}, {"proximity": "one"}):
        best = [[(r["doc_id"], r["path"], round(r["score"], 9)) for r in P.search(p, "a b", 4, algorithm=a, **how).df.collect()] for a in ("scan_merge", "ranked_probe")]
        assert best[0] == best[1]


def test_importance_estimates(spark):
    docs = {d: {"0": "", "0.0": "", "0.1": ""} for d in range(5)}
    links = [(d, [0, 0], 0, [0, 1]) for d in range(1, 5)]
    c = collection(spark, docs, links)
    scores, deltas = A.authority(c, tol=1e-7)
    assert all(b <= 0.85 * a + 1e-12 for a, b in zip(deltas, deltas[1:], strict=False))
    exact = {r["id"]: r["score"] for r in scores.collect()}
    assert abs(sum(exact.values()) - 1) < 1e-9 and max(exact, key=exact.get) in ("0.0", "0.0.1")
    walked = {r["id"]: r["score"] for r in A.walked(c, walkers=400, steps=12).collect()}
    assert abs(sum(walked.values()) - 1) < 1e-9 and all(abs(walked[k] - exact[k]) < 0.015 for k in exact)
    # warm start: nothing left to do
    assert len(A.authority(c, tol=1e-6, start=scores)[1]) <= 2
    root = spark.createDataFrame([("0.0.1",)], "id string")
    hub = {r["id"]: (r["hub"], r["authority"]) for r in A.hubs_authorities(Collection(c.elements, c.occurrences, c.links), root, 15).collect()}
    assert max(hub, key=lambda k: hub[k][1]) == "0.0.1" and hub["1.0.0"][0] > 0.3


def test_context_and_fragments(spark):
    c = collection(spark, {1: {"0": "top", "0.0": "one", "0.0.0": "two three", "0.1": "four"}})
    r = spark.createDataFrame([(1, [0, 0])], "doc_id long, path array<int>")
    assert S.fragment(r, c.occurrences).first()["words"] == "one two three"
    assert {tuple(x["above"]) for x in S.context(r, c.elements, 1).collect()} == {(0,), (0, 0)}


def test_streams_drop_replays_and_late_rows(spark, tmp_path):
    rows = lambda xs: spark.createDataFrame([(i, t, 1, "view", 0.0, None) for i, t in xs], "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    at = str(tmp_path / "in")
    rows([(1, "2024-01-10 10:00:00"), (2, "2024-01-10 11:00:00"), (1, "2024-01-10 10:00:00")]).write.parquet(at)
    got = T.drained(T.arrivals(T.events(spark, at)), "append")
    assert sorted(r["event_id"] for r in got.collect()) == [1, 2]
    assert [(r["start"], r["n"]) for r in T.drained(T.sessions(T.events(spark, at)), "complete").collect()] == [("2024-01-10 10:00:00", 3)]
    # maintenance by micro-batches: what each brings goes to the caller
    seen = []
    T.maintained(T.events(spark, at), lambda batch, k: seen.append(batch.count()))
    assert sum(seen) == 3


def test_saved_paths_keep_order(spark):
    paths = [[0], [0, 127], [0, 128], [0, 128, 5], [0, 16512], [1], [200000], [2113664, 1]]
    df = spark.createDataFrame([(p,) for p in paths], "path array<int>")
    assert [r["path"] for r in df.orderBy(N.encode_pkey(F.col("path"))).collect()] == sorted(paths)
