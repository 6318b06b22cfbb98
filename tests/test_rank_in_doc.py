from nestsearch import catalog


def test_every_document_is_ranked(spark, monkeypatch):
    """Ranks and quarters of all documents, whatever their ids, against loops."""
    docs = {1: [[0], [0, 0], [0, 1], [0, 1, 0], [0, 2]], 96: [[0]], 97: [[0], [0, 0]], 98: [[0], [0, 0], [0, 0, 0], [0, 0, 1], [0, 1], [0, 2]]}
    e = spark.createDataFrame([(d, p, f"t{d}-{p}") for d, ps in docs.items() for p in ps], "doc_id long, path array<int>, tag string")
    monkeypatch.setattr(catalog, "corpus", lambda *_: type("Corpus", (), {"elements": e}))
    want = set()
    for d, ps in docs.items():
        size, more = divmod(len(ps), 4)
        quarters = [q + 1 for q in range(4) for _ in range(size + (q < more))]
        for p, q in zip(sorted(ps), quarters, strict=True):
            want.add((d, f"t{d}-{p}", 1 + sum(len(x) < len(p) for x in ps), q))
    assert {tuple(x) for x in catalog.queries()["authority_rank_in_doc_all"](spark, "").collect()} == want
    assert {x["doc_id"] for x in catalog.queries()["authority_rank_in_doc"](spark, "").collect()} == {97}
