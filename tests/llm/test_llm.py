import numpy as np
import pyarrow as pa
import pytest

pytest.importorskip("nestsearch.llm")
from nestsearch.llm import common as C
from nestsearch.llm import decontaminate, fingerprints, jaccard_join, packing, quality, repeats, token_counts

TEXTS = [None, "", " \n", "The quick brown fox. " * 60, "The quick brown fox. " * 60, "été 漢字 <|endoftext|> don't", "a", "x" * 3000]


@pytest.fixture
def docs(spark):
    return spark.createDataFrame([(i, t, "other", 1) for i, t in enumerate(TEXTS)] + [(None, "null id", "b", 2)], "doc_id long, text string, score string, k int")


def test_token_counts(docs):
    from nestsearch import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    got = {r["doc_id"]: r["n_tokens"] for r in token_counts.count_tokens(docs).collect()}
    assert all(got[i] == len(tok.encode(t or "", add_special_tokens=False).ids) for i, t in enumerate(TEXTS))


def test_packing_covers_each_id_once(docs):
    rows = packing.pack_documents(docs).collect()
    sizes, total = {}, {}
    for r in rows:
        sizes[r["sequence_id"]] = sizes.get(r["sequence_id"], 0) + r["length"]
        total.setdefault(r["doc_id"], [0, r["doc_tokens"]])[0] += r["length"]
    assert all(a == b for a, b in total.values()) and len(total) == len(TEXTS) + 1
    assert all(v & (v - 1) == 0 and v <= 2048 for v in sizes.values())


def test_near_duplicates(docs):
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.near_duplicates(docs).collect()}
    assert got[0] == (0, 0) and got[3] == got[4] == (4, 3) and got[6] == (1, 6)


def test_boundary_and_signatures_share():
    rng = np.random.default_rng(1)
    none = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    for n in (4, 8, 20, 60, 300):
        a = np.unique(rng.integers(0, 1 << 62, n).astype(np.uint64))
        b = np.unique(np.concatenate((a[: -(-6 * n // 7)], rng.integers(0, 1 << 62, n // 8).astype(np.uint64))))
        if jaccard_join.linked(a, b):
            assert len(np.intersect1d(jaccard_join.signatures(a, 16, *none), jaccard_join.signatures(b, 16, *none)))


def test_repeats_match_brute_force(docs):
    got = {r["doc_id"]: r["n_removed"] for r in repeats.remove_repeats(docs).collect()}
    assert got[3] == got[4] == len(TEXTS[3]) and got[7] == 3000 and got[0] == got[5] == 0


@pytest.mark.parametrize("hot", [0, 1000])
def test_repeats_match_every_window(spark, monkeypatch, hot):
    """Random texts of few symbols with shared passages, copies, overlaps and edits, against a count of all windows."""
    import hashlib
    from collections import Counter

    rng, depth = np.random.default_rng(5), repeats.DEPTH
    word = lambda n: "".join(rng.choice(list("ab c\u00e9"), n))
    shared, line, period = word(900), word(60), word(37)
    texts = [word(int(rng.integers(0, 300))) + shared[int(rng.integers(0, 400)) : int(rng.integers(420, 900))] + word(int(rng.integers(0, 300))) for _ in range(30)]
    texts += [word(150) + line + word(500) for _ in range(40)] + [period * 40, period * 15 + "x" + period * 15, shared, shared, shared[:-1] + "z", shared[200:], None, "", shared[:399]]
    raw = [(t or "").encode() for t in texts]
    seen = Counter(x[i : i + depth] for x in raw for i in range(len(x) - depth + 1))
    want = {}
    for d, x in enumerate(raw):
        gone = np.zeros(len(x) + 1, bool)
        for i in range(len(x) - depth + 1):
            if seen[x[i : i + depth]] > 1:
                gone[i : i + depth] = True
        kept = np.frombuffer(x, np.uint8)[~gone[:-1]].tobytes()
        want[d] = (len(x), int(gone.sum()), int((gone[:-1] & ~np.concatenate(([False], gone[:-1]))[:-1]).sum()), hashlib.sha256(kept).hexdigest())
    monkeypatch.setattr(repeats, "HOT", hot)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in repeats.remove_repeats(df).collect()}
    assert got == want


def test_phrase_positions(docs):
    idx = decontaminate.build_index(docs)
    hits = decontaminate.search_index(idx, ["quick brown"]).filter("doc_id = 3").count()
    assert hits == 60 and decontaminate.search_index(idx, ["fox the"], within=1).filter("doc_id = 3").count() > 0


def test_fingerprints(docs):
    got = {r["doc_id"]: r for r in fingerprints.compare_with_edits(docs).collect()}
    assert got[3]["fingerprint"] == got[4]["fingerprint"] and got[4]["near_next"] == 1.0 and got[0]["n_chars"] == 0


def test_empty_tables(spark, docs):
    none = docs.limit(0)
    assert token_counts.count_tokens(none).count() == packing.pack_documents(none).count() == repeats.remove_repeats(none).count() == 0
    assert jaccard_join.near_duplicates(none).count() == fingerprints.compare_with_edits(none).count() == 0


def test_quality_learns(spark):
    m = quality.Regularised(8)
    for _ in range(50):
        m.learn(np.array([1, 2]), np.array([1.0, 1.0]), 1)
        m.learn(np.array([3, 4]), np.array([1.0, 1.0]), 0)
    w = m.weights()
    assert w[1] > 0 > w[3]
    assert C.SPACE.sum() == 6


def test_tables_are_read_in_small_arrow_batches(spark, tmp_path):
    spark.range(3000, numPartitions=1).selectExpr("id AS doc_id", "repeat('word ', 1000) AS text").write.parquet(str(tmp_path / "documents.parquet"))

    def sizes():
        def run(batches):
            for b in batches:
                yield pa.RecordBatch.from_arrays([pa.array([b.nbytes])], ["n"])

        return [r.n for r in C.table(spark, str(tmp_path), "documents").mapInArrow(run, "n long").collect()]

    assert sum(sizes()) >= 15_000_000 and max(sizes()) < 2 * C.CHUNK
    held = spark.conf.get(C.BATCH)
    spark.conf.set(C.BATCH, "32m")  # the session's own size stays
    try:
        assert max(sizes()) > 2 * C.CHUNK
    finally:
        spark.conf.set(C.BATCH, held)
