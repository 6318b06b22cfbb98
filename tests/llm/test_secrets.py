import pytest

pytest.importorskip("nestsearch.llm")
from nestsearch.llm import secrets

KEPT = [
    "commit 0123456789abcdef0123456789abcdef01234567",
    "internationalization of the telecommunication",
    "handler=default_request_handler",
    "----------------------------------",
    "see https://example.com/2024/some-long-title-page.html",
    None,
    "",
]
HIDDEN = [
    ("API_KEY=abcd1234efgh5678ijkl", "API_KEY=[SECRET]"),
    ("token=ghp_16C7e42F292c6912E7710c838347Ae178B4a", "token=[SECRET]"),
    ("AWS_SECRET_ACCESS_KEY=wJalrXUtnFEMI/K7MDENG/bPxRfiCYzz8pLqKEY", "AWS_SECRET_ACCESS_KEY=[SECRET]"),
    ("GET https://api.example.com/v1/items?token=abcd1234efgh5678ijkl&page=2", "GET https://api.example.com/v1/items?token=[SECRET]&page=2"),
    ('token = "0123456789abcdef0123456789abcdef"', 'token = "[SECRET]"'),
    ("password: qWbTzKpLmXvNcRtYsDfG", "password: [SECRET]"),
]


def test_unquoted_query_quoted_and_digitless_secrets(spark):
    forest = secrets.trained(spark)
    texts = [*KEPT, *(a for a, _ in HIDDEN)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["text"] for r in secrets.redact(df, forest).collect()}
    assert [got[i] for i in range(len(texts))] == [*KEPT, *(b for _, b in HIDDEN)]
    for r in secrets.scan(df, forest).collect():
        text, shown = HIDDEN[r["doc_id"] - len(KEPT)]
        assert r["start"] == shown.index("[SECRET]") and r["length"] == len(text) - len(shown) + len("[SECRET]")
