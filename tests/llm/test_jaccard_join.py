import random

import pytest

pytest.importorskip("nestsearch.llm")
from nestsearch.llm import jaccard_join


def family(r, n, edits):
    base = [f"b{r.randrange(10**6)}" for _ in range(60)]
    out = []
    for _ in range(n):
        w = list(base)
        for _ in range(r.randrange(edits)):
            w[r.randrange(len(w))] = f"e{r.randrange(10**6)}"
        out.append(" ".join(w))
    return out


def shingles(t):
    w = (t or "").lower().split()
    return {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()


def links_of(texts):
    s = [shingles(t) for t in texts]
    return [{j for j in range(len(s)) if j != i and s[i] and s[j] and 100 * len(s[i] & s[j]) >= 75 * len(s[i] | s[j])} for i in range(len(s))]


def test_every_link_is_counted(spark):
    r = random.Random(7)
    texts = family(r, 40, 4) + family(r, 15, 3) + ["one two", "one two", "alone in here", None, ""]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = links_of(texts)
    members, links = jaccard_join.all_links(df, block=7)
    rows = members.collect()
    assert {x["doc_id"]: x["n_links"] for x in rows} == {i: len(x) for i, x in enumerate(want)}
    cls = {x["doc_id"]: x["class_id"] for x in rows}
    pairs = {frozenset((cls[i], cls[j])) for i, x in enumerate(want) for j in x if cls[i] != cls[j]}
    got = [frozenset((x["a"], x["b"])) for x in links.collect()]
    assert set(got) == pairs and len(got) == len(pairs)


def test_keep_one_keeps_one_row_of_each_component(spark):
    """Null and repeated ids, repeated rows and rows without words."""
    r = random.Random(9)
    fam, nulls, mixed = family(r, 6, 3), family(r, 5, 3), family(r, 4, 2)
    rows = [(i, t) for i, t in enumerate(fam)] + [(None, t) for t in nulls] + [(None, mixed[0]), (50, mixed[1]), (50, mixed[1]), (50, mixed[2]), (51, mixed[3])]
    rows += [(None, "a clean and unique text without id"), (60, "twice the very same row is here"), (60, "twice the very same row is here"), (70, "one id"), (70, "two texts of it"), (None, None), (None, ""), (80, ""), (80, " ")]
    df = spark.createDataFrame([(i, t, n % 3) for n, (i, t) in enumerate(rows)], "doc_id long, text string, k int")
    texts = [t for _, t in rows]
    want, group = links_of(texts), list(range(len(texts)))
    for _ in texts:
        group = [min([group[i], *(group[j] for j in want[i])]) for i in range(len(texts))]
    kept = jaccard_join.keep_one(df).collect()
    assert set(kept) <= set(df.collect()) and len(kept) == len(set(group))
    place = {}
    for i, t in enumerate(texts):
        place.setdefault((rows[i][0], t), group[i])
    found = [place[(x["doc_id"], x["text"])] for x in kept if x["text"] and x["text"].strip()]
    assert len(found) == len(set(found))
    for x in kept:
        if x["text"] and x["text"].strip():
            mine = [rows[i][0] for i in range(len(rows)) if group[i] == place[(x["doc_id"], x["text"])]]
            assert x["doc_id"] == min((i for i in mine if i is not None), default=None)


def test_sets_of_rows_without_ids_are_linked(spark):
    texts = family(random.Random(11), 6, 2)
    df = spark.createDataFrame([(None, t) for t in texts[:5]] + [(4, texts[5])], "doc_id long, text string")
    assert {x["component_id"] for x in jaccard_join.near_duplicates(df).collect()} == {4}


def test_size_estimates_do_not_grow_with_the_rounds(spark):
    """A path whose least neighbours lie far apart takes many rounds; the driver holds each plan's estimate as one number."""
    n = 1 << 7
    order = [int(f"{i:07b}"[::-1], 2) for i in range(n)]
    edges = spark.createDataFrame([(order[i], order[i + 1]) for i in range(n - 1)], "a long, b long")
    labels = jaccard_join.components(edges)
    assert labels.count() == n and labels.select("root").distinct().count() == 1
    assert labels._jdf.queryExecution().optimizedPlan().stats().sizeInBytes().bit_length() <= 128
