import random
from pathlib import Path

from nestsearch import catalog, surface
from nestsearch import plans as P
from nestsearch.operators import authority as A
from nestsearch.operators import search as S
from nestsearch.sources.collection import Collection, no_links, with_occurrences


def test_descent_has_no_bound_on_rows(spark, monkeypatch):
    """More rows than a recursive query may return."""
    deep = spark.range(1, 4).selectExpr("0L doc_id", "transform(sequence(1, int(id)), x -> 0) path", "'x' tag", "cast(null as string) text")
    wide = spark.range(600_000).selectExpr("id + 1 doc_id", "explode(array(array(0), array(0, 0))) path", "'x' tag", "cast(null as string) text")
    monkeypatch.setattr(surface, "corpus", lambda *_: Collection(deep.unionByName(wide), None, no_links(spark)))
    got = {r["level"]: r["n"] for r in catalog.queries()["descend_recursive"](spark, "").collect()}
    assert got == {1: 600_001, 2: 600_001, 3: 1}


def left(spark) -> int:
    return len(list(Path(A.shared_folder(spark).removeprefix("file:")).iterdir()))


def graph_of(spark, seed):
    """Random documents, some of one element, and references, some of them to or from elements that are missing."""
    r, paths = random.Random(seed), {}
    for doc in range(12):
        paths[doc] = [(0,)]
        for _ in range(r.choice((0, 0, 2, 9))):
            above = r.choice(paths[doc])
            paths[doc].append((*above, sum(len(p) == len(above) + 1 and p[:-1] == above for p in paths[doc])))
    every = [(d, p) for d, ps in paths.items() for p in ps]
    links = [(*r.choice(every), *r.choice(every)) for _ in range(9)] + [(*every[0], 3, (0, 77)), (4, (0, 88), *every[-1])]
    e = spark.createDataFrame([(d, list(p), "x", None) for d, p in every], "doc_id long, path array<int>, tag string, text string")
    return every, set(links), Collection(e, None, spark.createDataFrame([(a, list(b), c, list(x)) for a, b, c, x in links], "src_doc long, src_path array<int>, dst_doc long, dst_path array<int>"))


def by_hand(every, links, d, steps):
    total, docs, here = sum(d), {x for x, _ in every}, set(every)
    jump = {v: 1 / len(docs) / sum(x == v[0] for x, _ in every) for v in every}
    kids = {v: [w for w in every if w[0] == v[0] and w[1][:-1] == v[1]] for v in every}
    outs = {v: [x[2:] for x in links if x[:2] == v] for v in every}
    score, changes = dict(jump), []
    for _ in range(steps):
        new = {v: (1 - total) * jump[v] for v in every}
        for v, s in score.items():
            ways = [(d[0], outs[v]), (d[1], kids[v]), (d[2], [(v[0], v[1][:-1])] if len(v[1]) > 1 else [])]
            live = sum(x for x, to in ways if to)
            for x, to in ways:
                for w in to:
                    if live and w in here:
                        new[w] += total * x / live * s / len(to)
            if not live:
                for w in every:
                    new[w] += total * jump[w] * s
        changes.append(sum(abs(new[v] - score[v]) for v in every))
        score = new
    return {".".join(map(str, (v[0], *v[1]))): s for v, s in score.items()}, changes


def test_importance_of_any_graph_and_one_state_on_disk(spark):
    every, links, c = graph_of(spark, 1)
    before = left(spark)
    got, _ = A.authority(c, tol=0, max_iter=4)
    assert left(spark) == before + 1
    want, _ = by_hand(every, links, (0.35, 0.25, 0.25), 4)
    own = {r["id"]: r["score"] for r in got.collect()}
    assert own.keys() == want.keys() and all(abs(own[k] - want[k]) < 1e-14 for k in want)
    few = c.elements.filter("size(path) = 2").select("doc_id", "path")
    assert {r["id"]: r["score"] for r in A.authority(c, tol=0, max_iter=4, of=few)[0].collect()} == {k: v for k, v in own.items() if k.count(".") == 2}


def test_settings_take_their_steps_together(spark):
    every, links, c = graph_of(spark, 3)
    settings = [(0.35, 0.25, 0.25), (0.7, 0.1, 0.05), (0.5, 0.35, 0.0)]
    before = left(spark)
    steps = A.steps_to(c, settings, tol=2e-2)
    assert left(spark) == before
    assert steps == [next(i for i, x in enumerate(by_hand(every, links, d, 60)[1], 1) if x < 2e-2) for d in settings]


def test_some_terms_keep_their_positions(spark):
    e = spark.createDataFrame([(1, [0], "x", "Of the one"), (1, [0, 0], "x", None), (1, [0, 1], "x", "the, of THE end"), (2, [0], "x", "one end")], "doc_id long, path array<int>, tag string, text string")
    key = lambda c: sorted((r["doc_id"], r["path"], r["term"], r["pos"]) for r in c.occurrences.collect())
    some = key(with_occurrences(e, no_links(spark), terms=["the", "of"]))
    assert some == [x for x in key(with_occurrences(e, no_links(spark))) if x[-2] in ("the", "of")] and len(some) == 5


def test_walk_leaves_no_older_steps(spark):
    _, _, c = graph_of(spark, 1)
    before = left(spark)
    got = A.walked(c, walkers=1, steps=4)
    # the nodes twice, the documents, and the visits
    assert left(spark) <= before + 4 and got.count() == c.elements.count()


def test_blocks_and_joins_give_what_loops_give(spark, monkeypatch):
    """The rest on the driver or, as large documents too, by joins; references from blocks lead to leaves inside documents."""
    every, links, c = graph_of(spark, 5)
    want, _ = by_hand(every, links, (0.35, 0.25, 0.25), 2)
    for few, big in ((A.FEW, A.B.BIG), (-1, 3)):
        monkeypatch.setattr(A, "FEW", few)
        monkeypatch.setattr(A.B, "BIG", big)
        got = {r["id"]: r["score"] for r in A.authority(c, tol=0, max_iter=2)[0].collect()}
        assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-14 for k in want)


def test_convergence_takes_no_job_a_step(spark):
    """As many jobs for 20 steps as for 5."""
    _, _, c = graph_of(spark, 1)
    tracker = spark.sparkContext.statusTracker()

    def jobs(name, steps):
        spark.sparkContext.setJobGroup(name, name)
        A.authority(c, tol=0, max_iter=steps)
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
        return len(tracker.getJobIdsForGroup(name))

    assert abs(jobs("five", 5) - jobs("twenty", 20)) <= 2


def test_paths_are_packed_and_unpacked(spark):
    rows = [(1, [0]), (1, [0, 5]), (2, [0]), (None, [0]), (1, [0, 5, 70000])]
    df = spark.createDataFrame(rows, "doc_id long, path array<int>").coalesce(1)
    runs = df.mapInArrow(A.B.runs(A.B.ELEMENT), A.B.RUN)
    assert [(r["doc_id"], r["n"], r["deep"]) for r in runs.collect()] == [(1, 2, 2), (2, 1, 1), (None, 1, 1), (1, 1, 3)]
    assert [(r["doc_id"], r["path"]) for r in runs.mapInArrow(A.B.paths, "doc_id long, path array<int>").collect()] == rows


def test_probe_reads_rounds_of_one_ranking(spark):
    """Results of the scan, the rounds by hand, and only the best rows left on disk."""
    r = random.Random(4)
    rows = [(t, doc, [0, k], r.randrange(1, 40) / 40, [5 * k + i]) for doc in range(60) for k in range(4) for i, t in enumerate("ab") if r.random() < 0.5]
    p = spark.createDataFrame(rows, "term string, doc_id long, path array<int>, authority double, positions array<int>")
    before = left(spark)
    got = P.ranked_probe(p, ["a", "b"], 10, batch=2)
    assert left(spark) == before + 1
    show = lambda df: [(x["doc_id"], x["path"], round(x["score"], 9)) for x in df.collect()]
    assert show(got.df) == show(S.top(S.scored(p, ["a", "b"]), 10))
    lists = {t: sorted((-x[3], x[1], x[2]) for x in rows if x[0] == t) for t in "ab"}
    at, spent, seen = 0, 0.0, set()
    for x in got.trace:
        to = min(2 ** (x["round"] + 1) - 2, *map(len, lists.values()))
        new = {e[1] for t in "ab" for e in lists[t][at:to]} - seen
        spent += 2 * (to - at) + 20 * len(new) + sum(e[1] in new for t in "ab" for e in lists[t])
        assert (x["read"], x["spent"]) == (to, spent) and abs(x["bound"] + sum(lists[t][to - 1][0] for t in "ab")) < 1e-12
        at, seen = to, seen | new
    assert len(got.trace) > 1


def test_changes_of_all_blocks_are_one_job(spark, monkeypatch):
    """Not a job for each task, one after the other."""
    _, _, c = graph_of(spark, 3)
    tracker, changed, jobs, parts = spark.sparkContext.statusTracker(), A.Alone.changed, [], []

    def counted(self, *how):
        parts.append(self.blocks.df.rdd.getNumPartitions())
        spark.sparkContext.setJobGroup("changed", "changed")
        out = changed(self, *how)
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
        jobs.append(len(tracker.getJobIdsForGroup("changed")))
        return out

    monkeypatch.setattr(A.Alone, "changed", counted)
    assert A.steps_to(c, [(0.35, 0.25, 0.25)], tol=0.5) and parts[0] > 1 and jobs[0] == 1
