import pytest
from pyspark.sql import functions as F

from nestsearch import functions as N
from nestsearch import plans as P
from nestsearch.operators import authority as A
from nestsearch.operators import index as I
from nestsearch.operators import search as S
from nestsearch.sources.collection import Collection, with_occurrences

GUIDE = """0 guide|0.0 title river stones|0.1 editor mara lund|0.2 list|0.2.0 entry|0.2.0.0 title quartz and local maps|0.2.0.1 writer lund
0.2.0.2 note a survey tongue for stones|0.2.0.3 text|0.2.0.3.0 part early words about stones|0.2.0.3.1 part|0.2.0.3.1.0 sub the quartz tongue at first sight|0.2.1 entry|0.2.1.0 title tongue twisters"""


@pytest.fixture(scope="module")
def guide(spark):
    rows = [(1, *x.split(" ", 1)) for x in GUIDE.replace("\n", "|").split("|")] + [(2, "0", "guide"), (2, "0.0", "title quartz only")]
    e = spark.createDataFrame([(d, [int(k) for k in p.split(".")], t.split()[0], t) for d, p, t in rows], "doc_id long, path array<int>, tag string, text string")
    links = spark.createDataFrame([], "src_doc long, src_path array<int>, dst_doc long, dst_path array<int>")
    return I.postings(with_occurrences(e, links)).cache()


def got(df):
    return {(r["doc_id"], ".".join(map(str, r["path"]))): (round(r["first_factor"], 6), r["window"], round(r["score"], 6)) for r in df.collect()}


WANT = {
    "quartz tongue": {(1, "0.2.0.3.1.0"): (0.285714, 2, 0.285714), (1, "0.2.0"): (0.36, 10, 0.072)},
    "river lund": {(1, "0"): (0.6, 5, 0.24)},
    "quartz tongue stones": {(1, "0.2.0.3"): (0.381429, 6, 0.190714), (1, "0.2.0"): (0.54, 12, 0.135)},
    "river missing": {},
}


def test_guide_window_aggregate_and_stack_forms(guide):
    # importance of the fixture: 1 / number of id components, the document's included
    for q, want in WANT.items():
        t = S.terms_of(q)
        assert got(S.scored(guide, t)) == want
        assert got(S.scored(guide, t, form="aggregate")) == want
        assert got(S.stack_merge(guide, t)) == want


def test_probe_equals_scan(guide):
    for q in WANT:
        t = S.terms_of(q)
        assert got(P.ranked_probe(guide, t, 10, batch=1).df) == WANT[q]


def test_illegal_stop_is_refused(guide):
    assert P.stop_bound("avg", [1.0], [1.0], [1]) is None
    assert P.stop_bound("sum", [0.5], [1.0], [3]) == 1.5
    with pytest.raises(ValueError):
        P.search(guide, "quartz tongue", algorithm="ranked_probe", combine="avg")
    with pytest.raises(ValueError):
        S.terms_of("")


def test_path_keys(spark):
    for v, want in ((0, "00"), (127, "7F"), (128, "8000"), (16511, "BFFF"), (16512, "C00000"), (2113664, "E0000000")):
        assert spark.range(1).select(F.hex(N.encode_pkey(F.array(F.lit(v))))).first()[0] == want


def test_importance_fixture(spark):
    rows = [(1, [0]), (1, [0, 0]), (1, [0, 1]), (2, [0]), (2, [0, 0]), (3, [0])]
    e = spark.createDataFrame([(d, p, "t", "x") for d, p in rows], "doc_id long, path array<int>, tag string, text string")
    links = spark.createDataFrame([(1, [0, 0], 2, [0]), (2, [0, 0], 1, [0, 1])], "src_doc long, src_path array<int>, dst_doc long, dst_path array<int>")
    c = Collection(e, None, links)
    s, _ = A.authority(c, "aggregate", tol=0, max_iter=1)
    got = {r["id"]: round(r["score"], 6) for r in s.collect()}
    assert got == {"1.0": 0.181944, "1.0.0": 0.09537, "1.0.1": 0.178009, "2.0": 0.186343, "2.0.0": 0.213889, "3.0": 0.144444}
