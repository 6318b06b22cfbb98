"""What a worker remembers of units: few bytes each, and the library's ids whatever it has forgotten."""

import random
import tracemalloc

import pytest

pytest.importorskip("nestsearch.llm")
import numpy as np

from nestsearch.llm import common as C
from nestsearch.llm import packing


def made(ids, texts):
    raw = [t.encode() for t in texts]
    return [x.tolist() for x in ids.each(np.frombuffer(b"".join(raw), np.uint8), np.cumsum([0, *map(len, raw)]))]


def test_a_remembered_unit_takes_few_bytes():
    from nestsearch import _tokenizer_assets

    ids, n = packing.Ids(_tokenizer_assets.path("byte_bpe_50k.json")), 30_000
    made(ids, ["warm up"])
    tracemalloc.start()
    for k in range(3):
        made(ids, [" ".join(f"{i}" for i in range(k * n // 3, (k + 1) * n // 3))])
    held = tracemalloc.get_traced_memory()[0]
    tracemalloc.stop()
    assert held < 100 * n


def test_what_is_forgotten_is_encoded_again(monkeypatch):
    from nestsearch import _tokenizer_assets

    monkeypatch.setattr(packing, "_CACHE", 20)
    r, ids = random.Random(1), packing.Ids(_tokenizer_assets.path("byte_bpe_50k.json"))
    for _ in range(30):
        texts = ["".join(r.choice("abcS ,.é") for _ in range(r.randrange(30))) for _ in range(8)] + ["x" * 100 + " y"]
        assert made(ids, texts) == [ids.tok.encode(t, add_special_tokens=False).ids for t in texts]
        assert len(ids.seen.name) <= 40 and (np.diff(ids.seen.name.astype(object)) > 0).all()
    words = [b"stone", b"<|x", b"s1,2", "é".encode(), b"y" * 80]
    data = np.frombuffer(b"".join(words), np.uint8)
    ends = np.cumsum(list(map(len, words)))
    for _ in range(2):
        pool, size = ids.spaced(data, ends - list(map(len, words)), ends, np.arange(5, dtype=np.uint64))
        assert [x.tolist() for x in np.split(pool, np.cumsum(size)[:-1])] == [ids.tok.encode(" " + w.decode(), add_special_tokens=False).ids for w in words]


def test_merges_of_many_units_equal_the_library():
    from nestsearch import _tokenizer_assets

    r, ids = random.Random(2), packing.Ids(_tokenizer_assets.path("byte_bpe_50k.json"))
    parts = ["th", "e", "ing", "a", "aa", "ón", "é", "ß", "Ā", "×", "÷", "Ʉ", "ɐ", "ꝏ", "1", "'", "Q", "z"]
    words = sorted({"".join(r.choice(parts) for _ in range(r.randrange(1, 12))) for _ in range(3000)} | {"a" * 31, "a" * 32, "é" * 16})
    words += [" " + w for w in words]
    raw = [w.encode() for w in words]
    data, ends = np.frombuffer(b"".join(raw), np.uint8), np.cumsum(list(map(len, raw)))
    starts = ends - list(map(len, raw))
    plain = ids.merges.plain(data, starts, ends)
    assert [len(w.encode()) <= 32 and all(c in "abcdefghijklmnopqrstuvwxyzQóéßĀ" for c in w.removeprefix(" ")) for w in words] == plain.tolist()
    pool, size = ids.merges.encode(data, starts[plain], ends[plain])
    want = [ids.tok.encode(w, add_special_tokens=False).ids for w, own in zip(words, plain, strict=True) if own]
    assert [x.tolist() for x in np.split(pool, np.cumsum(size)[:-1])] == want


def test_a_table_has_the_values_of_its_keys():
    r = np.random.default_rng(4)
    keys = np.unique(np.concatenate(([0, 1, 0xFFFFFFFF], r.integers(0, 1 << 32, 5000))).astype(np.uint32))
    table = C.Table(keys[::2], np.arange(len(keys[::2]), dtype=np.int32), np.int32(-1))
    assert (table.of(keys[::2]) == np.arange(len(keys[::2]))).all() and (table.of(keys[1::2]) == -1).all()
    assert (C.Table(keys[:0], np.zeros(0, np.int32), np.int32(-1)).of(keys) == -1).all()


def test_words_of_like_hashes_are_told_apart(monkeypatch):
    data, starts = np.frombuffer(b"abacabcb", np.uint8), np.arange(8)
    for names in ({97: 9, 98: 2, 99: 1 << 60}, {97: 8, 98: 9, 99: 10}, {97: 5, 98: 1, 99: 3}):
        monkeypatch.setattr(C, "span_hashes", lambda d, s, e, n=names: np.array([n[x] for x in d[s].tolist()], np.uint64))
        one, inverse, hashes = C.distinct(data, starts, starts + 1)
        assert hashes.tolist() == sorted(names.values())
        assert [names[x] for x in data[one].tolist()] == hashes.tolist() and (data[one][inverse] == data).all()
