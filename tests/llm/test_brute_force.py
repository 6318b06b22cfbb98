"""Operators 2, 5, 7, 9 and the pipeline against plain Python, with null, empty, long, repeated and clashing rows."""

import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

pytest.importorskip("nestsearch.llm")
from nestsearch.llm import common as C
from nestsearch.llm import language, packing, quality, secrets

LONG = "one long text of many words and marks, again " * 5000
ODD = [None, "", " \n\t", "12 34", LONG, "same row", "same row", "été à Zürich", "x"]
SCHEMA = "doc_id long, text string, lang string, score string, k int, lang_pred string, n_words int"


def odd_rows(spark, texts=ODD):
    """Null ids, repeated rows and columns named like results."""
    rows = [(i, t, "zz", "s", i, "p", 0) for i, t in enumerate(texts)] + [(None, "null id", None, None, None, None, None), (5, "same row", "zz", "s", 5, "p", 0)]
    return spark.createDataFrame(rows, SCHEMA)


def buffers(texts):
    raw = [(t or "").encode() for t in texts]
    return np.frombuffer(b"".join(raw), np.uint8), np.concatenate(([0], np.cumsum([len(x) for x in raw]))).astype(np.int64)


# ---- language


def code_length(train, text, seen):
    """Bits of a text under escapes by distinct successors, order 3 down to uniform."""
    low = lambda b: [x if x in seen else -1 for x in language.folded(np.frombuffer(b, np.uint8)).tolist()]
    trees = [defaultdict(Counter) for _ in range(4)]
    for t in train:
        s = [None] * 3 + low(t)
        for i in range(3, len(s)):
            for k in range(4):
                trees[k][tuple(s[i - k : i])][s[i]] += 1

    def share(s, i, k):
        if k < 0:
            return 1 / (len(seen) + 2)
        n = trees[k][tuple(s[i - k : i])]
        total, kinds = sum(n.values()), len(n)
        if not total:
            return share(s, i, k - 1)
        return n[s[i]] / (total + kinds) if n[s[i]] else kinds / (total + kinds) * share(s, i, k - 1)

    s = [None] * 3 + low(text)
    return sum(-math.log2(share(s, i, 3)) for i in range(3, len(s)))


def test_code_lengths():
    rng = np.random.default_rng(2)
    make = lambda letters, n: "".join(rng.choice(list(letters), n))
    texts = {"aa": [make("abcd e", 80) for _ in range(4)], "bb": [make("cdefé ", 60) for _ in range(5)] + [""]}
    trees = language.ContextTrees(texts)
    seen = set(language.folded(np.frombuffer("".join(x for v in texts.values() for x in v).encode(), np.uint8)).tolist())
    asked = ["", "abc", "CAFÉ zz", make("abcdefé ", 200), texts["aa"][0]]
    got = trees.bits(*buffers(asked))
    want = [[code_length([t.encode() for t in texts[k]], a.encode(), seen) for k in trees.langs] for a in asked]
    assert np.allclose(got, want, rtol=1e-4, atol=1e-3)


def test_language_of_odd_rows(spark):
    texts = {"en": ["the same row of words and marks"] * 3, "fr": ["été à la mer"] * 3}
    trees, seen = language.ContextTrees(texts), {x for v in texts.values() for t in v for x in t.encode()}
    rows = language.identify(odd_rows(spark), trees).collect()
    assert len(rows) == len(ODD) + 2 and all(0 <= r["score"] <= 1 for r in rows)
    by = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in rows}
    assert all(by[i] == ("und", 0.0) for i in range(4)) and by[5] == by[6]
    for i, t in [*list(enumerate(ODD))[4:], (None, "null id")]:
        bits = {k: code_length([x.encode() for x in v], t.encode(), seen) for k, v in texts.items()}
        assert by[i][0] == min(bits, key=bits.get)
    assert {r["lang_pred"] for r in language.identify(odd_rows(spark), language.ContextTrees({})).collect()} == {"und"}
    assert language.identify(odd_rows(spark).limit(0), trees).count() == 0


# ---- quality


def plain_score(text, w):
    tokens = re.findall(rb"[0-9A-Za-z\x80-\xff]+|[^0-9A-Za-z\x80-\xff\x20\x09-\x0d]+", (text or "").encode())
    h = [C.span_hashes(np.frombuffer(t, np.uint8), np.array([0]), np.array([len(t)]))[0] for t in tokens]
    at = [x for x in h]
    with np.errstate(over="ignore"):
        at += [C.mix(np.array([a * np.uint64(3) + b]))[0] for a, b in zip(h, h[1:])]
    at += [quality.REPEATED[0] for a, b in zip(h, h[1:]) if a == b] + [quality.REPEATED[1] for a, b in zip(h, h[2:]) if a == b]
    dot = sum(float(w[int(x >> np.uint64(64 - quality.BITS))]) for x in at) / math.sqrt(max(len(at), 1)) + float(w[-1])
    return 1 / (1 + math.exp(-dot))


def test_quality_scores():
    w = np.random.default_rng(3).normal(0, 0.5, (1 << quality.BITS) + 1).astype(np.float32)
    texts = [t for t in ODD if t != LONG] + [LONG[:3000], "a a b a b b, ,, . é é", "end.", "Start end"]
    assert np.allclose(quality.scores(*buffers(texts), w), [plain_score(t, w) for t in texts], atol=1e-6)


GOOD = "river stone garden letter winter market teacher window summer harbour story paper mountain kitchen evening silver".split()


def prose(rng, n=40):
    return " ".join(rng.choice(GOOD, n)) + "."


def junk(rng, n=15):
    return "!!! click $$$ buy now >>> " * n + str(rng.integers(1 << 30))


def labelled(spark, n=240):
    rng = np.random.default_rng(9)
    rows = [(i, junk(rng) if i % 4 == 0 else prose(rng)) for i in range(n)]
    return spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([(i, 0 if i % 4 == 0 else 1, None) for i in range(n)] + [(3, 1, None), (None, 1, None), (7, None, None)], "doc_id long, quality int, toxic int")


def test_quality_on_held_out_and_odd_rows(spark):
    docs, labels = labelled(spark)
    from pyspark.sql import functions as F

    w = quality.train(docs, labels, ~quality.unseen(F.col("doc_id")))
    got = {r["doc_id"]: r["predicted"] for r in quality.score(docs, w).collect()}
    held = [i for i in got if zlib.crc32(str(i).encode()) % 3 == 1]
    assert held and all(got[i] == (i % 4 != 0) for i in held)
    rows = quality.score(odd_rows(spark), w).collect()
    assert len(rows) == len(ODD) + 2 and all(0 <= r["score"] <= 1 for r in rows)
    none = quality.train(docs, labels.limit(0), ~quality.unseen(F.col("doc_id")))
    assert {(r["score"], r["predicted"]) for r in quality.score(odd_rows(spark), none).collect()} == {(0.5, 1)}
    assert quality.keep_good(odd_rows(spark), none).columns == odd_rows(spark).columns
    assert quality.score(docs.limit(0), w).count() == 0 and quality.keep_good(docs.limit(0), w).count() == 0


# ---- secrets


def plain_features(text):
    """Candidates with their features, by Python's own regular expressions."""
    found = list(re.finditer(secrets.CANDIDATE, text))
    edges = [0, *(x for m in found for x in m.span()), len(text)]
    for i, m in enumerate(found):
        c = m.group()
        # as far as the candidate before the last one, and the next candidate
        left = text[edges[max(2 * i - 3, 0)] if i > 1 else 0 : m.start()][-secrets.LEFT :]
        right = text[m.end() : found[i + 1].end() if i + 1 < len(found) else len(text)][: secrets.RIGHT]
        near, n = left.lower(), float(len(c))
        part = lambda p: len(re.findall(p, c)) / n  # noqa: B023, E731
        has = lambda p, t: float(bool(re.search(p, t, re.A)))
        yield m.start(), c, {
            "size": n,
            "digits": part("[0-9]"),
            "uppers": part("[A-Z]"),
            "lowers": part("[a-z]"),
            "marks": part("[^A-Za-z0-9]"),
            "turns": part("(?<=[a-z])(?=[^a-z])|(?<=[A-Z])(?=[^A-Z])|(?<=[0-9])(?=[^0-9])"),
            "kinds": len(set(c)) / n,
            "hexes": has(r"^([0-9a-f]+|[0-9A-F]+)\Z", c),
            "worded": 1.0 - len(re.sub("(" + "|".join(secrets.WORDS) + ")", "", c.lower())) / n,
            "pathlike": float("/" in c or bool(re.search(r"(://[^\s?]*|[/\\.])\Z", near, re.A)) or bool(re.search(r"^[/.][a-z]", right))),
            "secretword": has(secrets.SECRET_WORDS + r"[^a-z]{0,6}\Z", near),
            "plainword": has("(^|[^a-z])" + secrets.PLAIN_WORDS + r"[^a-z]{0,6}\Z", near),
            "assigned": has(r"[=:]\s*[\"']?\Z", left),
            "quoted": float(bool(re.search("[\"']\\Z", left)) and right[:1] in ('"', "'") and right != ""),
            "named": has("^[\"']?\\s*[:=]", right),
        }


def test_secret_scan(spark):
    import duckdb

    rng = np.random.default_rng(4)
    word = lambda n, of="abcdef0123456789": "".join(rng.choice(list(of), n))
    texts = [*ODD, f'token = "{word(40)}" and commit {word(40)}', f"API_KEY={word(24)}&password={word(20, 'ABCxyz019')}== id={word(18)}", f"é漢 {word(32)}. " * 3, "AKIA" + word(16, "ABCDEF0123") + " " + word(17)]
    sql = secrets.forest_sql(secrets.labelled_findings(spark))
    docs = odd_rows(spark, texts)
    got = sorted((r["doc_id"], r["start"], r["length"], r["score"]) for r in secrets.scan(docs, secrets.compiled(sql)).collect() if r["doc_id"] is not None)
    want, each = [], [(d, *x) for d, t in [*enumerate(texts), (5, "same row")] for x in plain_features(t or "")]
    plain_sql = re.sub(r"(?<=[0-9])D\b", "", sql)
    for d, start, c, f in each:
        values = ", ".join(f"{f[k]!r}::DOUBLE AS {k}" for k in secrets.FEATURES)
        score = duckdb.execute(f"SELECT {plain_sql} FROM (SELECT {values})").fetchone()[0]
        if score >= secrets.CUT:
            want.append((d, start, len(c), score))
    assert want and [x[:3] for x in got] == [x[:3] for x in sorted(want)]
    assert np.allclose([x[3] for x in got], [x[3] for x in sorted(want)], atol=1e-5)
    shown = secrets.redact(docs, secrets.compiled(sql))
    assert shown.columns == docs.columns and shown.count() == docs.count() and secrets.scan(docs.limit(0), secrets.compiled(sql)).count() == 0
    hidden = {r["doc_id"]: r["text"] for r in shown.collect()}
    for d, t in enumerate(texts):
        for _, start, n, _ in sorted((x for x in want if x[0] == d), reverse=True):
            t = t[:start] + secrets.REDACTED + t[start + n :]
        assert hidden[d] == t


# ---- packing


def library_ids():
    from nestsearch import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    return lambda t: np.array(tok.encode(t or "", add_special_tokens=False).ids + [packing.END_ID], np.uint32)


def check_pieces(rows, texts):
    """``texts``: by doc_id; every id once, each piece's own crc, sequences without gaps."""
    ids, pieces, sequences = library_ids(), defaultdict(list), defaultdict(list)
    for r in rows:
        pieces[r["doc_id"]].append(r)
        sequences[r["sequence_id"]].append((r["offset"], r["length"]))
    assert set(pieces) == set(texts)
    for d, t in texts.items():
        want, at = ids(t), 0
        for r in sorted(pieces[d], key=lambda r: r["start"]):
            assert (r["start"], r["doc_tokens"]) == (at, len(want)) and r["ids_crc32"] == zlib.crc32(want[at : at + r["length"]].astype("<u4").tobytes())
            at += r["length"]
        assert at == len(want)
    for s in sequences.values():
        end = 0
        for offset, length in sorted(s):
            assert offset == end
            end += length
        assert end == packing.LONGEST or end & (end - 1) == 0


def test_pieces_are_the_library_ids(spark):
    texts = [*ODD, "<|endoftext|> a<|x", " odd space　", "two  spaces\n\n and  tabs\t\t."]
    rows = [(i, t, "clash", 1) for i, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, sequence_id string, start int")
    check_pieces(packing.pack_documents(docs).collect(), dict(enumerate(texts)))


# ---- pipeline


def shingles(text):
    w = re.findall(rb"[^\x20\x09-\x0d]+", re.sub(rb"[A-Z]", lambda m: m.group().lower(), (text or "").encode()))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def leaked(text, items):
    words = lambda t: re.findall(rb"[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", re.sub(rb"[A-Z]", lambda m: m.group().lower(), (t or "").encode()))
    w = words(text)
    for item in map(words, items):
        n = min(10, len(item))
        own = {tuple(item[i : i + n]) for i in range(len(item) - n + 1)} if n else set()
        if any(tuple(w[i : i + n]) in own for i in range(len(w) - n + 1)):
            return True
    return False


def write_tables(spark, folder, docs, labels, items):
    docs.write.parquet(f"{folder}/documents.parquet")
    labels.write.parquet(f"{folder}/labels.parquet")
    items.write.parquet(f"{folder}/benchmark.parquet")


def test_pipeline(spark, tmp_path):
    from pyspark.sql import functions as F

    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    rng = np.random.default_rng(6)
    docs, labels = labelled(spark, 160)
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    question = "which harbour did the silver letter reach before winter came over the mountain"
    texts |= {200: texts[1], 201: texts[2] + " one more", 202: prose(rng) + " " + question + " " + prose(rng), 203: f'{prose(rng)} token = "{"0a1b2c3d" * 5}" {prose(rng)}', 204: None, 205: "", 206: "river", 207: " ".join(prose(rng, 200) for _ in range(60)), 208: texts[3][: len(texts[3]) // 3]}
    rows = [(i, t, None if i % 7 else "en", "web", 0) for i, t in texts.items()]
    repeated = [x for x in rows if x[0] in (5, 203)]
    docs = spark.createDataFrame(rows + repeated, "doc_id long, text string, lang string, source string, n_chars long")
    items = spark.createDataFrame([("q1", question.upper()), ("q2", None), ("q3", ""), (None, "never to be found")], "item_id string, text string")
    write_tables(spark, tmp_path, docs, labels, items)
    w = quality.train(docs, labels, ~quality.unseen(F.col("doc_id")))
    kept = {i: t for i, t in texts.items() if plain_score(t, w) >= 0.5}
    assert not any(i % 4 == 0 for i in kept if i < 160)
    sets, root = {i: shingles(t) for i, t in kept.items()}, {i: i for i in kept}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(kept)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            same = len(sets[a] & sets[b])
            if same and 100 * same >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    unique = {i for i in ids if find(i) == i}
    assert not {200, 201} & unique
    clean = {i: kept[i] for i in unique if not leaked(kept[i], [question, "never to be found"])}
    assert 202 not in clean and 203 in clean
    left = spark.createDataFrame(list(clean.items()), "doc_id long, text string")
    final = {r["doc_id"]: r["text"] for r in secrets.redact(left, secrets.trained(spark)).collect()}
    assert secrets.REDACTED in final[203]
    check_pieces(corpus_pipeline.run(spark, str(tmp_path)).collect(), final)


def test_pipeline_of_empty_tables(spark, tmp_path):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    docs, labels = labelled(spark, 4)
    items = spark.createDataFrame([("q", "x")], "item_id string, text string")
    write_tables(spark, tmp_path, docs.limit(0), labels.limit(0), items.limit(0))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_ids_are_the_librarys_and_marks_after_words_are_encoded_once():
    from nestsearch import _tokenizer_assets

    path, r = _tokenizer_assets.path("byte_bpe_50k.json"), random.Random(5)
    ids = packing.Ids(path)
    plain = lambda t: ids.tok.encode(t, add_special_tokens=False).ids
    texts = ["".join(r.choice("abZ'sStTdrevelm  \n\t.,-_01é́ß中\x1c<|>") for _ in range(r.randrange(40))) for _ in range(3000)] + ["a <|endoftext|>b, c"]
    raw = [t.encode() for t in texts]
    got = ids.each(np.frombuffer(b"".join(raw), np.uint8), np.cumsum([0, *map(len, raw)]))
    assert [x.tolist() for x in got] == [plain(t) for t in texts]
    words = sorted({" " + w for t in texts for w in t.split()})
    pool, size = ids.words([w.encode() for w in words])
    assert [x.tolist() for x in np.split(pool, np.cumsum(size)[:-1])] == [plain(w) for w in words]
    ids, made = packing.Ids(path), []
    encode = ids.encode
    ids.encode = lambda x: made.extend(x) or encode(x)
    raw = b" stone, stone. stone; stone! stone"
    list(ids.each(np.frombuffer(raw, np.uint8), np.array([0, len(raw)])))
    assert sorted(made) == sorted([" stone", ",", ".", ";", "!"])
