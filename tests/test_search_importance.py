from nestsearch import catalog
from nestsearch.operators import authority as A
from nestsearch.sources.collection import with_occurrences


def test_registered_search_ranks_by_computed_importance(spark, monkeypatch):
    """Two like documents, one of them linked to: the fixed value ties them, the computed one does not."""
    e = spark.createDataFrame([(d, p, "x", t) for d in (1, 2, 3) for p, t in (([0], ""), ([0, 0], "see there" if d == 3 else "the of"))], "doc_id long, path array<int>, tag string, text string")
    links = spark.createDataFrame([(3, [0, 0], 2, [0, 0])], "src_doc long, src_path array<int>, dst_doc long, dst_path array<int>")
    c = with_occurrences(e, links)
    monkeypatch.setattr(catalog, "corpus", lambda *_: c)
    scores, _ = A.authority(c, "aggregate", catalog.D3, tol=0, max_iter=catalog.STEPS)
    own = {r["id"]: r["score"] for r in scores.collect()}
    got = {r["dewey"]: r["first_factor"] for r in catalog.queries()["scan_merge_authority"](spark, "").collect()}
    assert got == {k: round(2 * own[k], 9) for k in ("1.0.0", "2.0.0")} and got["2.0.0"] > got["1.0.0"]
