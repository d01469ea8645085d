"""Operators 2, 4, 5, 7, 8 and 9: brute force, round trips and held-out accuracy on whole small tables."""

import collections
import math
import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from dyadfactor.llm import bpe, embeddings, licenses, packing, perplexity, quality_rules, queries, symbols, toxicity

SMALL = "/root/testdata/sf0.001"
MEDIUM = "/root/testdata/sf0.01"
BLANK = re.compile(r"[ \t-\r]+")


def rows_of(spark, d=SMALL):
    return [(r.doc_id, r.text) for r in spark.read.parquet(f"{d}/documents.parquet").collect()]


def brute_quality(i, t):
    w = [x for x in BLANK.split(t or "") if x]
    c = collections.Counter(zip(w, w[1:], w[2:], strict=False))
    g = [False] * len(w)
    for a in range(len(w) - 2):
        if c[tuple(w[a : a + 3])] > 1:
            g[a : a + 3] = [True] * 3
    seen, dup = set(), 0
    for line in (t or "").split("\n"):
        if re.search(r"[^ \t-\r]", line):
            dup += line in seen
            seen.add(line)
    n, r = len(w), sum(g)
    return (i, n, sum(map(len, w)), sum(x in "#*$%&|<>" for x in t or ""), dup, r, n < 50 or 100 * r > 50 * n)


def test_quality_counts(spark):
    odd = [(900, None), (901, ""), (902, "a b a b a b a"), (903, "x y z\n\nx y z\n \n "), (904, "é | # * $" * 40), (904, "é | # * $" * 40), (905, " ".join(f"w{i % 90}" for i in range(4000))), (None, "a b")]
    rows = rows_of(spark) + odd
    got = quality_rules.judge(spark.createDataFrame(rows, "doc_id long, text string").withColumn("kept", F.lit(1))).collect()
    assert sorted([tuple(r)[:7] for r in got], key=str) == sorted([brute_quality(*r) for r in rows], key=str)
    assert all(not r.kept for r in got if r.base_failed)


def test_quality_keeps_good_texts(spark):
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{MEDIUM}/labels.parquet").collect()}
    got = {r.doc_id: r for r in queries.op5_quality_rules(spark, MEDIUM).collect()}
    good = [got[i].kept for i, q in labels.items() if q and not got[i].base_failed]
    bad = [got[i].kept for i, q in labels.items() if not q]
    assert np.mean(good) > 0.98 and np.mean(bad) < 0.2


def brute_license(i, t):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
    w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)
    hits = [(label, a) for p, label in licenses.BASE.items() for a in range(len(w)) if tuple(w[a : a + len(p)]) == p]
    at = [a for _, a in hits]
    return (i, len(w), len(hits), min(at, default=None), max(at, default=None), ",".join(sorted({x for x, _ in hits})))


def test_licenses(spark):
    odd = [(900, None), (901, ""), (902, "MIT License. the general-public license; mit\nlicense"), (903, "Licensed under the Apache License, Version 2.0"), (904, "x y Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without limits"), (906, "the license permission software copy of granted person charge files hereby free deal any is to a documentation in associated this obtaining and without restriction"), (907, "w " * 60_000 + "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"), (905, "license " * 500), (905, "license " * 500)]
    rows = rows_of(spark) + odd
    got = licenses.scan(spark.createDataFrame(rows, "doc_id long, text string").withColumn("labels", F.lit(1))).collect()
    assert sorted([tuple(r)[:6] for r in got], key=str) == sorted([brute_license(*r) for r in rows], key=str)
    by = {r.id: r for r in got}
    assert by[906].labels == "" and by[907].labels == "bsd" and licenses.scan(spark.createDataFrame(odd, "doc_id long, text string").limit(0)).count() == 0
    assert by[903].labels == "apache" and by[903].score > 0.9 and by[904].labels == "mit" and by[904].base_labels == "" and by[900].score == 0
    assert all(set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) and 0 <= r.score <= 1 for r in got)


def test_toxicity_on_held_out_rows(spark):
    labels = {r.doc_id: r.toxic for r in spark.read.parquet("/root/testdata/sf0.1/labels.parquet").collect()}
    got = [r for r in queries.op2_toxicity(spark, "/root/testdata/sf0.1").collect() if r.held_out and r.doc_id in labels]
    hit = sum(r.predicted and labels[r.doc_id] for r in got)
    assert hit / sum(r.predicted for r in got) > 0.95 and hit / sum(labels[r.doc_id] for r in got) > 0.85
    assert all(0 <= r.score <= 1 for r in got)


def test_folding_and_exceptions(spark):
    fold = toxicity.folder()
    assert fold("STυP1D").split() == fold("stupid").split() and fold("mоr0n clöwn").split() == fold("moron clown").split()
    tree = toxicity.automaton({" trash ", fold("idiot")}, ("trash can",))
    assert not toxicity.matches(tree, fold("a trash can")) and toxicity.matches(tree, fold("1d10t, trash!"))


def plain_matches(terms, exceptions, folded):
    """The longest term at each place, unless an exception phrase covers it."""
    at = {}
    for t in terms:
        for i in range(len(folded)):
            if folded.startswith(t, i) and len(t) > len(at.get(i, "")):
                at[i] = t
    spans = [(i, i + len(p)) for p in exceptions for i in range(len(folded)) if folded.startswith(p, i)]
    return collections.Counter(t for i, t in at.items() if not any(a <= i and i + len(t) <= b for a, b in spans))


def test_matches_against_brute_force():
    rng = np.random.default_rng(5)
    fold = toxicity.folder()
    vocabulary = ["trash", "can", "bin", "idiot", "no", "tra", "trashy", "x"]
    terms = {" trash ", " tra", " idiot ", " no"}
    phrases = ("trash can", "no idiot", "can trash bin", "idiot no idiot")
    folded_phrases = [f" {' '.join(fold(p).split())} " for p in phrases]
    tree = toxicity.automaton([t[0] + fold(t).strip() + t[-1] if t.endswith(" ") else " " + fold(t).strip() for t in terms], phrases)
    own = [t[0] + fold(t).strip() + t[-1] if t.endswith(" ") else " " + fold(t).strip() for t in terms]
    for _ in range(300):
        folded = fold(" ".join(rng.choice(vocabulary, rng.integers(0, 12))))
        assert toxicity.matches(tree, folded) == plain_matches(own, folded_phrases, folded)


def test_many_exceptions_take_linear_time():
    import time

    fold = toxicity.folder()
    tree = toxicity.automaton([" trash "], ("trash can",))
    took = []
    for n in (4_000, 16_000):
        text = fold("trash can trash " * n)
        began = time.process_time()
        assert sum(toxicity.matches(tree, text).values()) == n
        took.append(time.process_time() - began)
    assert took[1] < 12 * took[0] + 0.1


def test_toxicity_edges(spark):
    docs = spark.createDataFrame([(1, None), (1, None), (2, ""), (3, "you idiot moron scum trash"), (None, "fine")], "doc_id long, text string")
    none = spark.createDataFrame([], "doc_id long, toxic int")
    got = {r.id: r.score for r in toxicity.score(docs, toxicity.fit(docs, none)).collect()}
    assert got[3] > 0.5 > got[2] == got[1] == got[None]


def test_code_points():
    points, first = symbols.code_points(np.frombuffer("aé€\U0001f600".encode(), np.uint8), np.array([0, 1, 10]))
    assert points.tolist() == [97, 0xE9, 0x20AC, 0x1F600] and first.tolist() == [0, 1, 4]


def test_quality_classifier(spark):
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{MEDIUM}/labels.parquet").collect()}
    got = {r.doc_id: r.kept for r in queries.op7_quality_classifier(spark, MEDIUM).collect()}
    assert np.mean([got[i] for i, q in labels.items() if q]) > 0.97 and np.mean([got[i] for i, q in labels.items() if not q]) < 0.3
    docs = spark.createDataFrame([(1, None, None), (2, "", "en"), (3, "some words", "en"), (3, "some words", "en")], "doc_id long, text string, lang string")
    none = spark.createDataFrame([], "doc_id long, quality int")
    odd = [(r.id, r.perplexity is None, r.kept) for r in perplexity.classify(docs.withColumn("bits", F.lit(1)), none).collect()]
    assert sorted(odd) == [(1, True, False), (2, True, False), (3, False, True), (3, False, True)]


def brute_vectors(ids, vectors, threshold=0.9):
    v = np.asarray(vectors, float)
    v = v / np.linalg.norm(v, axis=1, keepdims=True)
    near = v @ v.T >= threshold
    np.fill_diagonal(near, False)
    label = np.array(ids)
    while True:
        new = np.where(near, label[None, :], label[:, None]).min(1)
        if (new == label).all():
            return near.sum(1), label
        label = new


def test_embeddings_against_all_pairs(spark, monkeypatch):
    monkeypatch.setattr(embeddings, "PART_ROWS", 300)
    rng = np.random.default_rng(3)
    v = rng.standard_normal((1500, 32))
    v[:700] = v[0] + 0.25 * rng.standard_normal((700, 32))
    v[700:760] = v[700] + 0.2 * rng.standard_normal((60, 32))
    v = v.astype(np.float32)
    ids = (np.arange(1500) * 7 % 1501).tolist()
    frame = spark.createDataFrame([(i, x.tolist()) for i, x in zip(ids, v, strict=True)], "vec_id long, embedding array<float>")
    n, label = brute_vectors(ids, v)
    got = {r.id: (r.n_links, r.component, r.kept) for r in embeddings.near_duplicates(frame).collect()}
    found = sum(x[0] for x in got.values())
    assert found >= 0.999 * n.sum() and all(got[i][0] <= m for i, m in zip(ids, n.tolist(), strict=True))
    assert np.mean([got[i][1] == c for i, c in zip(ids, label.tolist(), strict=True)]) > 0.995


def test_embedding_edges(spark):
    rows = [(1, [1.0, 0.0]), (2, [2.0, 0.0]), (2, [2.0, 0.0]), (3, None), (4, [0.0, 0.0]), (5, [float("nan"), 1.0]), (6, [1.0, 0.0, 0.0]), (7, []), (8, [float("inf"), 0.0]), (None, [1.0, 0.0]), (9, [None, 1.0])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("id", F.lit(0))
    got = {(r.id, r.n_links, r.component, r.kept) for r in embeddings.near_duplicates(frame).collect()}
    alone = {(i, 0, i, True) for i in (3, 4, 5, 6, 7, 8, 9)}
    assert got == alone | {(1, 1, 1, True), (2, 1, 1, False), (None, 0, None, True)}
    assert embeddings.near_duplicates(frame.where("vec_id > 99")).count() == 0


def test_equal_vectors_and_repeated_ids(spark):
    """Equal vectors link without being compared; an id with two vectors keeps both; double precision decides."""
    edge = [0.9, math.sqrt(1 - 0.81)]
    rows = [(i, [1.0, 0.0]) for i in range(300)] + [(1000, edge), (1001, [0.9 - 1e-9, math.sqrt(1 - (0.9 - 1e-9) ** 2)]), (7, [0.0, 1.0]), (None, [1.0, 0.0])]
    got = collections.defaultdict(list)
    for r in embeddings.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect():
        got[r.id].append((r.n_links, r.component))
    # the second edge vector is below the threshold for the many, not for the first edge vector
    near = 300 * (0.9 >= 0.9)
    assert got[0] == [(299 + 1, 0)] and got[1000] == [(near + 1, 0)] and got[1001] == [(1, 0)]
    assert sorted(got[7]) == [(0, 7), (300, 0)] and len(got[None]) == 1


def test_split_groups_agree(spark, monkeypatch):
    rng = np.random.default_rng(8)
    v = rng.standard_normal((400, 16))
    v[:150] = v[0] + 0.15 * rng.standard_normal((150, 16))
    frame = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, embedding array<double>")
    whole = sorted(tuple(r) for r in embeddings.near_duplicates(frame).collect())
    monkeypatch.setattr(embeddings, "PART_ROWS", 40)
    assert sorted(tuple(r) for r in embeddings.near_duplicates(frame).collect()) == whole
    assert sum(r[1] for r in whole) == brute_vectors(list(range(400)), v)[0].sum()


def test_packing_kernel():
    rng = np.random.default_rng(1)
    lengths = np.minimum(rng.geometric(0.004, 3000), 1024)
    bin_of, offset, final = packing.pack(lengths, (256, 512, 1024), 8)
    fill = np.bincount(bin_of, lengths)
    assert (fill <= final).all() and set(final) <= {256, 512, 1024} and lengths.sum() / final.sum() > 0.99
    for b in range(len(final)):
        own = np.flatnonzero(bin_of == b)
        spans = sorted((offset[i], offset[i] + lengths[i]) for i in own)
        assert spans[0][0] == 0 and all(x[1] == y[0] for x, y in zip(spans, spans[1:], strict=False))
    assert all(not any(s >= f for s in (256, 512, 1024) if s < c) for f, c in zip(fill, final, strict=True))


def best_fit(lengths, capacity):
    """Plain best fit decreasing with one bin size: the number of bins."""
    room = []
    for x in sorted(lengths, reverse=True):
        fits = [i for i, r in enumerate(room) if r >= x]
        if fits:
            i = min(fits, key=lambda i: room[i])
            room[i] -= x
        else:
            room.append(capacity - x)
    return len(room)


def test_one_capacity_is_plain_best_fit():
    rng = np.random.default_rng(2)
    for _ in range(20):
        lengths = rng.integers(1, 200, 150)
        _, _, final = packing.pack(lengths, (200,), 0)
        assert len(final) == best_fit(lengths.tolist(), 200)


def test_several_capacities_waste_no_more_than_one():
    rng = np.random.default_rng(4)
    lengths = np.minimum(rng.geometric(0.01, 500), 512)
    several = packing.pack(lengths, (128, 256, 512), 8)[2].sum()
    assert several <= best_fit(lengths.tolist(), 512) * 512


def test_packing_in_tokens(spark):
    rows = [(1, "some words, here"), (2, None), (3, ""), (4, "token " * 9000), (4, "token " * 9000), (None, "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("piece", F.lit("clash"))
    codec = bpe.Codec(bpe.read_spec(queries.vocabulary_path()))
    got = packing.pack_documents(docs, vocabulary=queries.vocabulary_path()).collect()
    have = collections.Counter()
    for r in got:
        have[r.id] += r.length
        assert r.bin_id is None or r.offset + r.length <= r.capacity <= 8192
    want = collections.Counter()
    for i, t in rows:
        want[i] += len(codec.encode(t or ""))
    assert have == want and packing.pack_documents(docs.limit(0), vocabulary=queries.vocabulary_path()).count() == 0


def test_packing_covers_all_words(spark):
    rows = rows_of(spark) + [(900, None), (901, ""), (902, "w " * 20_000), (902, "w " * 20_000), (None, "a b c")]
    got = packing.pack_documents(spark.createDataFrame(rows, "doc_id long, text string").withColumn("length", F.lit(1)), shard_pieces=100).collect()
    want = collections.Counter()
    for i, t in rows:
        want[i] += len((t or "").split(" ")) if i == 902 and False else len([x for x in BLANK.split(t or "") if x])
    have = collections.Counter()
    fill = collections.Counter()
    for r in got:
        have[r.id] += r.length
        if r.bin_id is not None:
            fill[r.bin_id] += r.length
            assert r.offset + r.length <= r.capacity
    assert have == want and all(math.isfinite(x) for x in fill.values())
    assert {r.id for r in got if r.bin_id is None} >= {900, 901}


def test_licenses_look_up_only_texts_with_the_words_of_a_phrase(monkeypatch):
    idf = {w: 1.0 + len(w) for w in licenses.vocabulary()}
    texts = ["the use of this file and the rights to copy it in any form under the terms of the work " * 20, None, ""]
    texts += [text for passages in licenses.TEMPLATES.values() for text, _ in passages] + ["limitation without including " * 9 + "merge distribute sublicense publish"]
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array(texts)], names=["id", "text"])
    looked, look = [], licenses.Index.look
    monkeypatch.setattr(licenses.Index, "look", lambda self, words, present: (looked.append(words), look(self, words, present))[1])
    run = lambda: [r for x in licenses._scan(idf)([batch]) for r in x.to_pylist()]
    got = run()
    assert len(looked) == len(texts) - 3 and got[0]["labels"] == "" and all(r["labels"] for r in got[3:-1])
    monkeypatch.setattr(licenses.Index, "may_hold", lambda self, present: True)
    assert run() == got and len(looked) == 2 * len(texts) - 5
