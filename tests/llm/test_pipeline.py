"""The five stages over whole small tables: each decision against brute force on that stage's own input."""

import collections

import corpus_pipeline as cp
from dyadfactor.llm import bpe, toxicity
from dyadfactor.llm.common import stored
from dyadfactor.llm.queries import vocabulary_path
from tests.llm.test_pii import plain
from tests.llm.test_text_ops import brute_classes, brute_print, words

SMALL = "/root/testdata/sf0.001"


def five_word_sets(text):
    w = ["".join(c.lower() if "A" <= c <= "Z" else c for c in x) for x in words(text)]
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def test_stages(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    seen = {}
    for name, stage in cp.STAGES:
        before = docs.collect()
        docs = stored(stage(spark, docs, SMALL))
        seen[name] = (before, docs.collect(), docs.columns)
    for name, (_, _, columns) in seen.items():
        assert name == "best_fit_packing" or tuple(columns) == cp.COLUMNS

    before, after, _ = seen["toxicity"]
    labels = spark.read.parquet(f"{SMALL}/labels.parquet")
    model = toxicity.fit(spark.createDataFrame(before), labels.where(toxicity.in_training()))
    score = {r.id: r.score for r in toxicity.score(spark.createDataFrame(before), model).collect()}
    assert {r.doc_id for r in after} == {i for i, s in score.items() if s < cp.TOXIC_SCORE}

    before, after, _ = seen["simhash_near_dedup"]
    near = brute_classes([(r.doc_id, brute_print(r.text)) for r in before])
    sets = {r.doc_id: five_word_sets(r.text) for r in before}
    holds = collections.defaultdict(list)
    for i, own in sets.items():
        for x in own:
            holds[x].append(i)
    same = collections.Counter((a, b) for ids in holds.values() for a in ids for b in ids if a < b)
    near_sets = [(a, b) for (a, b), n in same.items() if n >= 0.8 * (len(sets[a]) + len(sets[b]) - n)]
    label = dict(near)
    moved = True
    while moved:
        moved = False
        for a, b in near_sets + list(near.items()):
            low = min(label[a], label[b])
            moved |= low < label[a] or low < label[b]
            label[a] = label[b] = low
    assert near_sets and sorted(r.doc_id for r in after) == sorted(set(label.values()))

    before, after, _ = seen["substring_dedup"]
    k, first = 13, {}
    for r in before:
        w = words(r.text)
        for a in range(len(w) - k + 1):
            key = tuple(w[a : a + k])
            first[key] = min(first.get(key, r.doc_id), r.doc_id)
    want = {}
    for r in before:
        w = words(r.text)
        gone = set()
        for a in range(len(w) - k + 1):
            if first[tuple(w[a : a + k])] < r.doc_id:
                gone.update(range(a, a + k))
        left = [x for n, x in enumerate(w) if n not in gone]
        if left or not gone:
            want[r.doc_id] = " ".join(left) if gone else r.text
    assert {r.doc_id: r.text for r in after} == want

    before, after, _ = seen["pii"]
    text = {r.doc_id: r.text for r in after}
    assert set(text) == {r.doc_id for r in before}
    assert not any(plain(t) for t in text.values())
    assert all(text[r.doc_id] == r.text for r in before if not plain(r.text) and "[SECRET]" not in text[r.doc_id])

    before, after, _ = seen["best_fit_packing"]
    have = collections.Counter()
    for r in after:
        have[r.doc_id] += r.length
    codec = bpe.Codec(bpe.read_spec(vocabulary_path()))
    assert have == collections.Counter({r.doc_id: len(codec.encode(r.text)) for r in before})


def test_null_and_repeated_rows(spark):
    schema = "doc_id long, text string, lang string, source string, n_chars long, id string"
    rows = [(1, None, None, None, None, "x"), (2, "", "en", "s", 0, "x"), (3, "a b c", "en", "s", 5, "x"), (3, "a b c", "en", "s", 5, "x"), (None, "d e f g h", None, None, None, None)]
    docs = spark.createDataFrame(rows, schema)
    for _, stage in cp.STAGES[:-1]:
        out = stage(spark, docs, SMALL)
        assert tuple(out.columns) == cp.COLUMNS and out.where("doc_id is null").count() == 1 and out.where("doc_id = 3").count() >= 1
        assert stage(spark, docs.limit(0), SMALL).count() == 0
    assert cp.STAGES[-1][1](spark, docs, SMALL).count() == 5 and cp.STAGES[-1][1](spark, docs.limit(0), SMALL).count() == 0


def test_rows_that_share_an_id_only_stay(spark):
    rows = [(1, "a b c d e f g", "en", "s", 1), (1, "quite another text", "en", "s", 1), (1, "quite another text", "en", "s", 1), (2, "a b c d e f g", "en", "s", 1), (3, "a b c d e f g", "en", "s", 1)]
    out = cp.drop_near_copies(spark, spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long"), SMALL)
    assert sorted((r.doc_id, r.text) for r in out.collect()) == [(1, "a b c d e f g"), (1, "quite another text"), (2, "a b c d e f g")]
