"""Redaction goes by the spans that were found, not by token values."""

from dyadfactor.llm import pii


def test_found_token_inside_a_card_number(spark, monkeypatch):
    def only(found, trusted):
        return found.where("kind = 0 and value = '411111'").selectExpr("id", "th", "s", "e", "1 as as_kind")

    monkeypatch.setattr(pii, "accepted", only)
    rows = [(1, "code 411111 and card 411111 1111111111 é a.b@example.com end"), (2, None), (3, "nothing")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.text for r in pii.redact(docs).collect()}
    assert got == {1: "code [EMAIL] and card [CARD] é [EMAIL] end", 2: None, 3: "nothing"}


def test_only_texts_with_spans_are_joined(spark, monkeypatch):
    written = []
    stored = pii.stored
    monkeypatch.setattr(pii, "stored", lambda f: (x := stored(f), written.append(x))[0])
    rows = [(i, f"text {i}") for i in range(50)] + [(50, "to a.b@example.com"), (50, "to 1.2.3.4"), (None, "from c@d.org")]
    got = pii.redact(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted(r.text for r in got) == sorted([*[t for _, t in rows[:50]], "to [EMAIL]", "to [IP]", "from [EMAIL]"])
    assert written[-1].count() == 3
