"""Operators 3, 6 and 10 against brute force on whole small tables."""

import hashlib
import re

import pytest
from pyspark.sql import functions as F

from dyadfactor.llm import bpe, queries, simhash, spans

SMALL = "/root/testdata/sf0.001"
BLANK = re.compile(r"[ \t-\r]+")


def words(text):
    return [w for w in BLANK.split(text or "") if w]


def brute_spans(rows, k=13):
    first = {}
    for i, t in rows:
        w = words(t)
        for a in range(len(w) - k + 1):
            key = tuple(w[a : a + k])
            first[key] = min(first.get(key, i), i) if i is not None else first.get(key, float("inf"))
    out = []
    for i, t in rows:
        w = words(t)
        gone = [False] * len(w)
        for a in range(len(w) - k + 1):
            if i is not None and first[tuple(w[a : a + k])] < i:
                gone[a : a + k] = [True] * k
        left = " ".join(x for x, g in zip(w, gone) if not g)
        out.append((i, len(w), sum(gone), hashlib.sha256(left.encode()).hexdigest()))
    return sorted(out, key=str)


def test_spans_match_brute_force_on_documents(spark):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()]
    got = sorted(map(tuple, queries.op10_substring_dedup(spark, SMALL).collect()), key=str)
    assert got == brute_spans(rows)
    assert sum(r[2] for r in got) > 0


def test_spans_edge_cases(spark):
    a = " ".join(f"w{i}" for i in range(60))
    rows = [
        (5, a), (3, a + " tail"), (9, "x y " + a + " z"), (9, "x y " + a + " z"), (1, None), (2, ""), (4, " \t\n"),
        (7, "r " * 400), (8, "r " * 90 + "s " * 30), (None, a), (11, a.replace("w30", "é ")), (12, "short text"),
    ]
    frame = spark.createDataFrame(rows, "id long, text string").withColumn("bucket", F.lit(1))
    got = spans.remove_repeated_spans(frame, "id", "text", keep_text=False)
    assert sorted(map(tuple, got.collect()), key=str) == brute_spans(rows)
    assert spans.remove_repeated_spans(frame.where("id > 99"), "id").count() == 0


def brute_print(text, seed=42):
    import xxhash

    w = [x.lower() if x.isascii() else "".join(c.lower() if "A" <= c <= "Z" else c for c in x) for x in words(text)]
    if not w:
        return 0
    grams = [" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))]
    h = [xxhash.xxh64_intdigest(g.encode(), seed) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_classes(prints, radius=4):
    parent = {i: i for i, _ in prints}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for n, (i, a) in enumerate(prints):
        for j, b in prints[n + 1 :]:
            if (a ^ b).bit_count() <= radius:
                x, y = sorted((find(i), find(j)))
                parent[y] = x
    return {i: find(i) for i in parent}


def test_simhash_matches_brute_force_on_documents(spark):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()]
    prints = [(i, brute_print(t)) for i, t in rows]
    classes = brute_classes(prints)
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in queries.op6_simhash(spark, SMALL).collect()}
    assert got == {i: (f"{p:016x}", classes[i]) for i, p in prints}
    assert len(set(classes.values())) < len(classes)


def test_simhash_edge_cases(spark):
    rows = [(4, None), (2, ""), (9, " \n"), (7, "One"), (6, "one"), (6, "one"), (5, "a b c d e f"), (None, "one")]
    got = simhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").withColumn("fp", F.lit("x")))
    by = {(r.id, r.component) for r in got.collect()}
    assert by == {(4, 2), (2, 2), (9, 2), (7, 6), (6, 6), (5, 5), (None, None)}


@pytest.mark.parametrize("size", [30, 700, 5000])
def test_group_index_equals_pairs(size):
    import numpy as np

    rng = np.random.default_rng(size)
    base = rng.integers(0, 2**63, max(2, size // 40), dtype=np.uint64)
    v = base[rng.integers(0, len(base), size)]
    for _ in range(5):
        v = v ^ (np.uint64(1) << rng.integers(0, 64, size).astype(np.uint64))
    v = np.unique(v)
    rank = v.copy()
    for s in (1, 2, 4, 8, 16, 32):
        rank ^= rank >> np.uint64(s)
    v = v[np.argsort(rank)]
    root = simhash.group_roots(v, 4)
    label = np.arange(len(v))
    near = np.bitwise_count(v[:, None] ^ v[None, :]) <= 4
    while True:
        new = np.where(near, label[None, :], len(v)).min(1)
        if (new == label).all():
            break
        label = new
    assert (root == label).all()


@pytest.fixture(scope="module")
def tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(queries.vocabulary_path())


TEXTS = ["", " ", "Hello  world", "a<|endoftext|>b", "it's 12½ été\n\n\tx  ", "\U0001f600你好 \u0000\x7f", "z" * 3000, "  lead", "<|endoftext|>", "a b\x85c\xa0 d"]


def test_bpe_equals_library_and_round_trips(tokenizer):
    codec = bpe.Codec(bpe.read_spec(queries.vocabulary_path()))
    for t in TEXTS:
        want = tokenizer.encode(t, add_special_tokens=False).ids
        assert codec.encode(t) == want
        assert codec.decode(want) == tokenizer.decode(want, skip_special_tokens=False)


def test_bpe_on_documents(spark, tokenizer):
    want = set()
    for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect():
        ids = tokenizer.encode(r.text or "", add_special_tokens=False).ids
        back = tokenizer.decode(ids, skip_special_tokens=False)
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        want.add((r.doc_id, len(ids), sha(",".join(map(str, ids))), sha(back)))
    assert set(map(tuple, queries.op3_bpe(spark, SMALL).collect())) == want


def test_bpe_frames(spark):
    frame = spark.createDataFrame([(1, "some text"), (1, "some text"), (2, None), (3, "")], "doc_id long, text string").withColumn("ids", F.lit(0))
    path = queries.vocabulary_path()
    coded = bpe.encode(frame, path)
    back = sorted(map(tuple, bpe.decode(coded, path).collect()), key=str)
    assert back == sorted([(1, "some text"), (1, "some text"), (2, None), (3, "")], key=str)
    assert bpe.digests(frame.where("doc_id > 9"), path).count() == 0


def test_wide_groups_go_through_the_tree(spark, monkeypatch):
    """Links of a few thousand values that share blocks, against all pairs, for each number of fixed blocks."""
    import numpy as np

    from dyadfactor.llm.common import components

    rng = np.random.default_rng(3)
    base = rng.integers(0, 1 << 63, 40, dtype=np.uint64)
    values = np.unique(np.concatenate([base ^ np.uint64(sum(1 << int(b) for b in rng.choice(64, k, replace=False))) for k in (0, 1, 2, 3, 4, 5, 6, 8) for _ in range(4)]))
    frame = spark.createDataFrame([(int(v.view(np.int64)), i) for i, v in enumerate(values)], "fp long, rep long")
    near = np.bitwise_count(values[:, None] ^ values[None, :]) <= 4
    label = np.arange(len(values))
    while True:
        new = np.where(near, label[None, :], len(values)).min(1)
        if (new == label).all():
            break
        label = new
    for most, keep in ((4096, 1), (0, 1), (-1, 4)):
        monkeypatch.setattr(simhash, "GROUP_VALUES", most)
        assert simhash.kept_blocks(len(values), 4) == keep
        part = {r.node: r.component for r in components(simhash.near_links(frame)).collect()}
        assert [part.get(i, i) for i in range(len(values))] == label.tolist()


def test_token_counts_equal_the_library(tokenizer):
    from dyadfactor._tokenizer_assets import path

    codec = bpe.Codec(bpe.read_spec(path("byte_bpe_50k.json")))
    texts = ["", " ", "  a  b\n\n c", "it's  don't\t\tx ", "é 12\u00a034 \u2003 z", "<|endoftext|> a <|endoftext|>b", "x\x1cy \x1f z", "a" * 3000 + "  " * 500]
    for t in texts * 2:
        assert codec.size(t) == len(tokenizer.encode(t, add_special_tokens=False).ids)
