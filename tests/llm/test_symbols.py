"""The sharded symbol model against a plain dictionary model."""

import re

import pytest

from dyadfactor.llm import perplexity, symbols
from tests.llm.test_ngrams import plain_model


def units(text):
    return list(re.sub("[\x00-\x20\x7f\x85\xa0]+", " ", (text or "").lower()).strip(" "))


FOLDS = [["the cat sat on the mat", "The cat\tran  on and on", "", "日本 語 日本 語 😀"], ["a dog sat on the cat", "the dog", " a dog sat\n", None]]
TEXTS = ["the cat sat on the dog", "on and on", "ÄÖ unseen 1234 words", "日本 語 😀", "tttttttt", "a", "", " \t", None, "x" * 5000, "the dog", "the dog"]


@pytest.mark.parametrize("hot", [1 << 20, 40, 0])
def test_bits_are_those_of_the_definition(spark, hot):
    """Alike whether every n-gram is looked up where the text is read, some are, or none."""
    trusted = spark.createDataFrame([(f, t) for f, many in enumerate(FOLDS) for t in many], "fold int, text string")
    rows = spark.createDataFrame(list(enumerate(TEXTS)), "rid long, text string")
    for order in (2, 5):
        model = [plain_model([units(t) for t in f], order) for f in FOLDS]
        got = {r.rid: r for r in symbols.scored(rows, trusted, order, hot).collect()}
        assert len(got) == len(TEXTS)
        for i, t in enumerate(TEXTS):
            assert got[i].n_symbols == len(units(t))
            if units(t):
                assert (got[i].b0, got[i].b1) == pytest.approx([m(units(t)) for m in model], rel=1e-9)


def test_counts_flush(spark, monkeypatch):
    monkeypatch.setattr(symbols, "HELD_GRAMS", 16)
    trusted = spark.createDataFrame([(f, t) for f, many in enumerate(FOLDS) for t in many], "fold int, text string")
    rows = spark.createDataFrame([(0, TEXTS[0])], "rid long, text string")
    got = symbols.scored(rows, trusted, 3).first()
    assert (got.b0, got.b1) == pytest.approx([plain_model([units(t) for t in f], 3)(units(TEXTS[0])) for f in FOLDS], rel=1e-9)


def test_edges(spark):
    schema = "doc_id long, text string, lang string, id int, n0 int, key string"
    docs = spark.createDataFrame([(1, "good text here", "en", 1, 1, "k"), (1, "good text here", "en", 1, 1, "k"), (2, None, None, None, None, None), (None, "", "xx", 0, 0, ""), (3, "\x01\x02 \x7f", "en", 0, 0, "")], schema)
    labels = spark.createDataFrame([(1, 1)], "doc_id long, quality int")
    got = perplexity.classify(docs, labels).collect()
    assert len(got) == 5 and [r.kept for r in got if r.id == 1] == [True, True]
    assert all(r.perplexity is None and not r.kept for r in got if r.id != 1)
    assert perplexity.classify(docs.limit(0), labels).count() == 0
    assert perplexity.classify(docs, labels.limit(0)).count() == 5
