"""The pipeline's near-copy stage against brute force over five-word shingles."""

import numpy as np

import corpus_pipeline as cp
from dyadfactor.llm import nearcopies
from tests.llm.test_text_ops import brute_classes, brute_print, words

SMALL = "/root/testdata/sf0.001"


def shingles(text):
    w = ["".join(c.lower() if "A" <= c <= "Z" else c for c in x) for x in words(text)]
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def similar(rows, least=0.8):
    sets = [(i, s) for i, t in rows if (s := shingles(t))]
    return {(a, b) for n, (a, s) in enumerate(sets) for b, t in sets[n + 1 :] if len(s & t) >= least * len(s | t)}


def classes(ids, edges):
    label = {i: i for i in ids}
    while True:
        new = dict(label)
        for a, b in edges:
            new[a] = new[b] = min(new[a], new[b])
        if new == label:
            return label
        label = new


def test_stage_catches_similarity_of_0_8(spark):
    rows = spark.read.parquet(f"{SMALL}/documents.parquet").select(*cp.COLUMNS).collect()
    base = [f"w{i}" for i in range(100)]
    text = {5001: " ".join(base), 5002: " ".join(["x", *base[1:50], "y", *base[51:]]), 5003: " ".join(base[:12] + ["q"] * 88), 5004: "Only two", 5005: "only TWO", 5006: "", 5007: None}
    docs = spark.createDataFrame([*map(tuple, rows), *[(i, t, "en", "s", 1) for i, t in text.items()]], "doc_id long, text string, lang string, source string, n_chars long")
    pairs = [(r.doc_id, r.text) for r in docs.collect()]
    edges = similar(pairs)
    prints = brute_classes([(i, brute_print(t)) for i, t in pairs])
    assert (5001, 5002) in edges and any(prints[a] != prints[b] for a, b in edges)
    want = classes(prints, edges | set(prints.items()))
    got = sorted(r.doc_id for r in cp.drop_near_copies(spark, docs, SMALL).collect())
    assert got == sorted(set(want.values()))


def test_links_beyond_the_smallest_member(spark):
    """A chain: neighbours are similar, its ends are not; the smallest member of a band is not similar to all."""
    base = [f"w{i}" for i in range(400)]
    rows = [(n, " ".join(base[: 400 - 35 * n] + [f"z{i}" for i in range(35 * n)])) for n in range(6)]
    rows = [((n * 5) % 6 + 10, t) for n, t in rows]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    ids = [i for i, _ in rows]
    got = classes(ids, [tuple(r) for r in nearcopies.links(frame).collect()])
    assert got == classes(ids, similar(rows))


def edited(n, length=45, seed=3):
    """Texts of one base, each with one word changed: similar below 0.8 unless the same or near words are meant."""
    rng = np.random.default_rng(seed)
    base = [f"w{i}" for i in range(length)]
    at = rng.integers(0, length, n)
    return [(i + 1, " ".join([*base[:p], f"x{i}", *base[p + 1 :]])) for i, p in enumerate(at.tolist())]


def test_large_group_of_near_copies_makes_no_row_per_pair(spark, monkeypatch):
    rows = edited(240)
    pairs = []
    verified = nearcopies._verified
    monkeypatch.setattr(nearcopies, "_verified", lambda p, *rest: (pairs.append(p.count()), verified(p, *rest))[1])
    ids = [i for i, _ in rows]
    got = classes(ids, [tuple(r) for r in nearcopies.links(spark.createDataFrame(rows, "doc_id long, text string")).collect()])
    want = classes(ids, similar(rows))
    assert got == want and 1 < len(set(want.values())) < 240
    assert sum(pairs) < 30 * 240 < 240 * 239 // 2


def test_known_links_are_not_needed_again(spark):
    rows = edited(60, seed=4)
    known = [(1, i) for i in range(2, 31)]
    got = nearcopies.links(spark.createDataFrame(rows, "doc_id long, text string"), known=spark.createDataFrame(known, "a long, b long"))
    ids = [i for i, _ in rows]
    assert classes(ids, [*known, *[tuple(r) for r in got.collect()]]) == classes(ids, [*known, *similar(rows)])


def test_parities_deny_no_link():
    rng = np.random.default_rng(7)
    sets, size = [], []
    for n in (1, 3, 15, 16, 17, 60, 64, 70, 900, 1100):
        base = rng.integers(0, 1 << 63, n).astype(np.uint64)
        for lost in (0, 0.05, 0.1, 0.11, 0.2):
            sets.append(np.unique(np.concatenate([base[int(lost * n) :], rng.integers(0, 1 << 63, int(lost * n)).astype(np.uint64)])))
    size = np.array([len(x) for x in sets])
    near = nearcopies._may_link(size, [nearcopies._parities(x) for x in sets], 0.8)
    every, denied = np.arange(len(sets)), 0
    for i in every:
        may = near(i, every)
        for j in every:
            same = len(np.intersect1d(sets[i], sets[j]))
            assert may[j] or same < 0.8 * (size[i] + size[j] - same)
            denied += not may[j]
    assert denied > 1000


def test_forest_of_parts_against_brute_force():
    """Pairs that share no spanning edge are still decided: the exact search alone, on groups of several parts."""
    import pyarrow as pa

    rng = np.random.default_rng(9)
    base = rng.integers(0, 1 << 63, 60).astype(np.uint64)
    own = [np.unique(np.concatenate([base[rng.random(60) > 0.08], rng.integers(0, 1 << 63, 3).astype(np.uint64)])) for _ in range(80)]
    part = rng.integers(0, 40, 80)
    batch = pa.RecordBatch.from_arrays([pa.array(np.repeat([1, 2], 40)), pa.array(np.arange(80)), pa.array(part), pa.array([x.view(np.int64) for x in own], pa.list_(pa.int64()))], names=["cluster", "rep", "part", "own"])
    got = [(a, b) for x in nearcopies._decided(0.8)([batch.slice(0, 13), batch.slice(13, 40), batch.slice(53)]) for a, b in zip(x.column(0).to_pylist(), x.column(1).to_pylist(), strict=True)]
    together = [(a, b) for g in (range(40), range(40, 80)) for a in g for b in g if part[a] == part[b]]
    linked = [(a, b) for g in (range(40), range(40, 80)) for a in g for b in g if len(s := np.intersect1d(own[a], own[b])) >= 0.8 * (len(own[a]) + len(own[b]) - len(s))]
    assert got and set(got) <= set(linked)
    assert classes(range(80), together + got) == classes(range(80), together + linked)
