"""Importance by pieces (``operators/pieces.py``) against the steps over all elements."""

import random

import pytest

from nestsearch.operators import authority as A
from nestsearch.operators import pieces as Q
from nestsearch.sources import relational as R
from nestsearch.sources.collection import Collection

E = "doc_id long, path array<int>"
L = "src_doc long, src_path array<int>, dst_doc long, dst_path array<int>"


def forest(spark, missing=False):
    """One document with targets at several depths, small ones that refer to it, and targets that hold and refer to others."""
    rnd = random.Random(7)
    big = [[0], [0, 0], [0, 1], [0, 2]] + [[0, 0, k] for k in range(30)] + [[0, 0, k, j] for k in range(30) for j in range(k % 3)]
    for k in range(40):
        big += [[0, 1, k], [0, 1, k, 0]] + [[0, 1, k, 0, j] for j in range(rnd.randrange(5))]
    big += [[0, 2, 0], [0, 2, 0, 4], [0, 2, 0, 4, 1]]
    rows = [(1, p) for p in big]
    for doc in range(2, 60):
        rows += [(doc, [0])] + [(doc, [0, k]) for k in range(rnd.randrange(4))]
    links = [(1, rnd.choice([p for p in big if p[:2] == [0, 1] and len(p) > 2]), 1, [0, 0, rnd.randrange(30)]) for _ in range(150)]
    links += [(doc, [0], rnd.choice([1, 2, 3]), [0]) for doc in range(4, 60) if doc % 3]
    links += [(1, [0, 0, 5], 1, [0, 0, 6]), (2, [0], 3, [0]), (1, [0, 0], 1, [0, 0, 9]), (1, [0, 1, 3], 1, [0, 2, 0, 4])] + links[:20]
    return Collection(spark.createDataFrame(rows, E), None, spark.createDataFrame(links + [(1, [0, 1, 2], 1, [0, 9])] * missing, L))


def scored(c, variant, d, dangling="teleport"):
    return {r["id"]: r["score"] for r in A.authority(c, variant, d, tol=0, max_iter=6, dangling=dangling)[0].collect()}


@pytest.mark.parametrize("variant,d,dangling", [("aggregate", (0.35, 0.25, 0.25), "teleport"), ("bidirectional", (0.85,), "leak")])
def test_pieces_give_the_scores_of_the_steps_over_all_elements(spark, monkeypatch, variant, d, dangling):
    c = forest(spark)
    whole = scored(c, variant, d, dangling)
    gone = []
    monkeypatch.setattr(A, "FEW", 200)
    monkeypatch.setattr(Q, "PART", 50)
    monkeypatch.setattr(A, "by_pieces", lambda *a, f=A.by_pieces: gone.append(f(*a)) or gone[0])
    got = scored(c, variant, d, dangling)
    assert gone[0] is not None and got.keys() == whole.keys()
    assert max(abs(got[k] - whole[k]) for k in whole) < 1e-15


def test_a_missing_target_leaves_the_work_to_the_steps(spark, monkeypatch):
    c = forest(spark, missing=True)
    whole = scored(c, "aggregate", (0.35, 0.25, 0.25))
    monkeypatch.setattr(A, "FEW", 200)
    got = scored(c, "aggregate", (0.35, 0.25, 0.25))
    assert got.keys() == whole.keys() and max(abs(got[k] - whole[k]) for k in whole) < 1e-15


def test_shredding_without_texts_keeps_all_elements_and_links(spark, monkeypatch):
    d, kept = "/root/testdata/sf0.001", lambda c: (c.elements.select("doc_id", "path"), c.links)
    for limit in (R.MAX_KEYS, 0):
        monkeypatch.setattr(R, "MAX_KEYS", limit)
        for whole, bare in zip(kept(R.shred_orders(spark, d)), kept(R.shred_orders(spark, d, texts=False)), strict=True):
            assert whole.exceptAll(bare).isEmpty() and bare.exceptAll(whole).isEmpty()
