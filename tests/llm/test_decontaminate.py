import hashlib
import random

import pytest

pytest.importorskip("nestsearch.llm")
from nestsearch.llm import decontaminate


@pytest.mark.parametrize("most", [decontaminate.MAX_SEARCH_TERMS, 40])
def test_decontamination_in_slices_and_null_items(spark, monkeypatch, most):
    """Whole or in slices of 40 terms: the same spans and items; items without an id count as one."""
    monkeypatch.setattr(decontaminate, "MAX_SEARCH_TERMS", most)
    r = random.Random(3)
    word = lambda n: [f"w{r.randrange(40)}" for _ in range(n)]
    items = [(str(i) if i % 4 else None, word(r.randrange(1, 25))) for i in range(12)]
    items += [("3", items[3][1]), ("twin", items[5][1]), (None, word(12)), ("none", [])]
    docs = [word(40) + items[r.randrange(12)][1] + word(20) + items[r.randrange(12)][1][:12] for _ in range(30)] + [[], items[-2][1]]
    want = {}
    for d, w in enumerate(docs):
        hit, ids = set(), set()
        for i, v in items:
            for k in range(max(1, len(v) - 9) if v else 0):
                p = v[k : k + 10]
                at = [s for s in range(len(w) - len(p) + 1) if w[s : s + len(p)] == p]
                hit |= {x for s in at for x in range(s, s + len(p))}
                ids |= {i} if at else set()
        sha = hashlib.sha256(",".join(sorted(x for x in ids if x is not None)).encode()).hexdigest()
        want[d] = (len(w), len(hit), len(ids), sha, bool(hit))
    df = spark.createDataFrame([(d, " ".join(w)) for d, w in enumerate(docs)], "doc_id long, text string")
    bench = spark.createDataFrame([(i, " ".join(v)) for i, v in items], "item_id string, text string")
    assert {x[0]: tuple(x)[1:] for x in decontaminate.find_contamination(df, bench).collect()} == want
    assert {x[0] for x in decontaminate.keep_clean(df, bench).collect()} == {d for d, x in want.items() if not x[4]}
