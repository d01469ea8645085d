"""The sharded word model against a plain dictionary model."""

import collections
import math

import pytest
from pyspark.sql import functions as F

from dyadfactor.llm import ngrams, perplexity


def plain_model(train, order):
    """Bits of a list of units under an interpolated modified Kneser-Ney model of such lists, straight from its definition."""
    pad = lambda t: ["<"] * (order - 1) + t + [">"]
    counts = {order: collections.Counter()}
    for t in train:
        w = pad(t) if t else []
        counts[order].update(tuple(w[i : i + order]) for i in range(len(w) - order + 1))
    for k in range(order - 1, 0, -1):
        counts[k] = collections.Counter(g[1:] for g in counts[k + 1])
    cut = {}
    for k, c in counts.items():
        n = [sum(v == i for v in c.values()) for i in range(5)]
        y = n[1] / (n[1] + 2 * n[2]) if n[1] else 0
        cut[k] = [0] + [min(max(i - (i + 1) * y * n[i + 1] / n[i] if n[i] else i / 2, 0.05), i - 0.05) for i in (1, 2, 3)]

    def p(g):
        k = len(g)
        if k == 0:
            return 1 / (len(counts[1]) + 1)
        same = {h: v for h, v in counts[k].items() if h[:-1] == g[:-1]}
        if not same:
            return p(g[1:])
        d = lambda v: cut[k][min(v, 3)]
        own = counts[k][g] - d(counts[k][g]) if g in counts[k] else 0
        return (own + sum(map(d, same.values())) * p(g[1:])) / sum(same.values())

    def bits(text):
        w = pad(text)
        return -sum(math.log2(p(tuple(w[i : i + order]))) for i in range(len(w) - order + 1))

    return bits


def plain_bits(train, text, order):
    """The same for texts, by words."""
    return plain_model([t.lower().split() for t in train], order)(text.lower().split())


def test_bits_are_those_of_the_definition(spark):
    folds = [["the cat sat on the mat", "The cat ran on and on and on", "", "日本 語 日本 語"], ["a dog sat on the cat", "the dog", "a dog sat"]]
    texts = ["the cat sat on the dog", "on and on", "unseen words only", "日本 語", "the the the the", "a", "", " \t", None]
    trusted = spark.createDataFrame([(f, t) for f, many in enumerate(folds) for t in [*many, None]], "rid long, text string")
    rows = spark.createDataFrame(list(enumerate(texts)), "rid long, text string")
    for order in (2, 3, 4):
        got = {r.rid: r for r in ngrams.bits(rows, trusted, order).collect()}
        assert set(got) == {i for i, t in enumerate(texts) if t and t.split()}
        for i, r in got.items():
            assert r.n_words == len(texts[i].split())
            assert (r.b0, r.b1) == pytest.approx([plain_bits(f, texts[i], order) for f in folds], rel=1e-9)


def test_scores_use_letters_and_words_of_any_number(spark):
    """Words of letters outside every bounded alphabet still differ, and no trusted text is scored by its own counts."""
    signs = [chr(0x4E00 + i) for i in range(3000)]
    docs = [(i, " ".join(signs[(i * 7 + j) % 3000] for j in range(60)), "zh") for i in range(400)]
    strange = [(1000, " ".join(reversed(docs[0][1].split())), "zh"), (1001, " ".join(chr(0x8000 + j) for j in range(60)), "zh")]
    labels = spark.createDataFrame([(i, 1) for i in range(400)], "doc_id long, quality int")
    frame = spark.createDataFrame(docs + strange, "doc_id long, text string, lang string")
    got = {r.id: r for r in perplexity.classify(frame, labels, unit="word").collect()}
    middle = sorted(got[i].perplexity for i in range(400))[200]
    assert got[1001].perplexity > got[1000].perplexity > 2 * middle
    assert got[0].n_symbols == 60 and sum(got[i].kept for i in range(400)) > 390 and not got[1001].kept


def test_model_is_sharded_rows(spark):
    """The model's state is rows that grow with the trusted texts."""
    few = spark.createDataFrame([(i % 2, f"w{i} w{i + 1} w{i + 2}") for i in range(50)], "rid long, text string")
    many = spark.createDataFrame([(i % 2, f"w{i} w{i + 1} w{i + 2}") for i in range(500)], "rid long, text string")
    a, b = (ngrams.model(x)[0] for x in (few, many))
    assert b.count() > 8 * a.count() and b.groupBy("key").count().where(F.col("count") > 1).count() == 0
