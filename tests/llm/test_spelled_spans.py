"""Personal data without a digit or an @."""

import random

import pytest

from novelscan.llm import pii


@pytest.mark.parametrize("text,kind,said", [
    ("write to john at mail.example.com about it", "email", "john at mail.example.com"),
    ("the password=quenzumi was set", "secret", "quenzumi"),
    ('so token: "terlaco" it is', "secret", "terlaco"),
    ("api_key: whestrath and more", "secret", "whestrath"),
])
def test_spans_without_digits(spark, text, kind, said):
    assert [(k, text[a:b]) for k, a, b in pii.field_spans(text, pii.trained_field())] == [(kind, said)]
    df = spark.createDataFrame([(1, text), (2, "they met at noon and the key was lost")], "doc_id long, text string")
    found = {r.doc_id: [(s.kind, text[s.start : s.end]) for s in r.spans] for r in pii.find_spans(df).collect()}
    assert found == {1: [(kind, said)], 2: []}
    assert {r.doc_id: r.text for r in pii.redact(df).collect()}[1] == text.replace(said, f"<{kind.upper()}>")


def test_every_true_span_is_a_candidate():
    rng = random.Random(99)
    for _ in range(400):
        text, spans = pii.example(rng)
        w = pii.Window(text, [m.span() for m in pii._TOKEN.finditer(text)])
        assert {(a, b) for a, b, _ in spans} <= {(w.tokens[i][0], w.tokens[j - 1][1]) for i, j in w.cands}
