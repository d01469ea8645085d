"""Operator 2: toxicity by a weighted lexicon, matched with an Aho-Corasick automaton.

Texts are folded first: case, accents, look-alike letters of other scripts, digit and sign
substitutions, and everything that is not a letter or digit becomes a blank.  The lexicon
holds whole words and word beginnings.  It starts from a few plain insults and is weighted
and extended by smoothed log odds over a bounded sample of labelled training rows; a small
logistic model of the matched weight, alone and relative to the text's length, gives the
score.  Matches inside exception phrases do not count.
"""

from __future__ import annotations

import math
from bisect import bisect_right
from collections import Counter
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadfactor.llm.common import stored

#: Labelled rows that a lexicon is learned from, about and at most (a hash share of the labels).
SAMPLE_ROWS = 20_000
#: Plain insults in English, German, French and Spanish, and phrases in which one is harmless.
SEEDS = (
    "stupid", "idiot", "moron", "scum", "worthless", "disgusting", "pathetic", "trash", "loser", "clown", "retard", "imbecile",
    "dummkopf", "trottel", "abschaum", "widerlich", "crétin", "abruti", "minable", "estúpido", "imbécil", "asqueroso",
)
EXCEPTIONS = ("trash can", "trash bin", "trash bag", "trash collection", "clown fish", "circus clown", "not stupid", "no idiot", "pond scum", "soap scum")
PREFIX = range(4, 11)

# Letters of other scripts and signs that look like Latin letters, and the letter each stands for.
LOOKALIKES = {
    "а": "a", "в": "b", "с": "c", "ԁ": "d", "е": "e", "һ": "h", "і": "i", "ј": "j", "к": "k", "м": "m", "н": "h", "о": "o",
    "р": "p", "ѕ": "s", "т": "t", "у": "y", "х": "x", "ѵ": "v", "α": "a", "β": "b", "ε": "e", "ι": "i", "κ": "k", "ν": "v",
    "ο": "o", "ρ": "p", "τ": "t", "υ": "u", "χ": "x", "ω": "w", "ı": "i", "ł": "l", "ø": "o", "đ": "d",
}
SUBSTITUTES = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "9": "g", "l": "i"}
SIGNS = {"@": "a", "$": "s", "!": "i", "|": "i", "€": "e"}


class Folding(dict):
    """Code point -> folded string, filled as characters are met."""

    def __missing__(self, point):
        import unicodedata

        got = []
        for c in unicodedata.normalize("NFKD", chr(point)).lower():
            c = LOOKALIKES.get(c, c)
            c = SUBSTITUTES.get(c, c)
            if c.isalnum():
                got.append(c)
            elif not unicodedata.combining(c) and c not in "\u200b\u200c\u200d\ufeff\u00ad":
                got.append(" ")
        self[point] = "".join(got)
        return self[point]


def folder():
    import re

    points = Folding()
    signs = re.compile(r"(?<=[^\W\d_])[@$!|€](?=[^\W\d_])")

    def fold(text: str) -> str:
        if any(s in text for s in SIGNS):
            text = signs.sub(lambda m: SIGNS[m[0]], text)
        return f" {text.translate(points)} "

    return fold


def terms_of(folded: str) -> set[str]:
    """A text's distinct words and word beginnings, as they stand in folded text: ' word ' and ' begin'."""
    out = set()
    for w in set(folded.split()):
        out.add(f" {w} ")
        for k in PREFIX:
            if k > len(w):
                break
            out.add(" " + w[:k])
    return out


def _count_terms(chosen=None):
    def run(batches):
        fold = folder()
        total = Counter()
        for batch in batches:
            for text in batch.column(0).to_pylist():
                found = terms_of(fold(text or ""))
                total.update(found if chosen is None else found & chosen)
                if len(total) > 500_000:
                    yield pa.RecordBatch.from_arrays([pa.array(list(total)), pa.array(list(total.values()), pa.int64())], names=["term", "n"])
                    total = Counter()
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.string()), pa.array(list(total.values()), pa.int64())], names=["term", "n"])

    return run


def weight(a: float, b: float, na: float, nb: float) -> float:
    """Lower bound of the log odds that a document with the term is toxic against clean."""
    odds = math.log((a + 0.5) / (na + 1)) - math.log((b + 0.5) / (nb + 1))
    return odds - math.sqrt(1 / (a + 0.5) + 1 / (b + 0.5))


LEAST_WEIGHT, LEAST_DOCS = 1.0, 3


def prune(counts: dict[str, tuple[int, int]], na: int, nb: int) -> dict[str, tuple[int, int]]:
    """Terms worth keeping; a longer term goes where a beginning of it is as telling."""
    good = {t: weight(a, b, na, nb) for t, (a, b) in counts.items() if a >= LEAST_DOCS}
    good = {t: w for t, w in good.items() if w >= LEAST_WEIGHT}
    kept: dict[str, float] = {}
    for t in sorted(good, key=len):
        word = t.rstrip()
        before = [kept[word[:k]] for k in range(1, len(word) + (t != word)) if word[:k] in kept]
        if not before or good[t] > max(before) + 0.5:
            kept[t] = good[t]
    return {t: counts[t] for t in sorted(kept)}


def automaton(lexicon, exceptions=EXCEPTIONS):
    import ahocorasick

    fold = folder()
    tree = ahocorasick.Automaton()
    for t in lexicon:
        tree.add_word(t, (t, False))
    for p in exceptions:
        folded = f" {' '.join(fold(p).split())} "
        tree.add_word(folded, (folded, True))
    tree.make_automaton()
    return tree


def matches(tree, folded: str) -> dict[str, int]:
    """Matched terms with counts; of several terms at one word only the longest counts."""
    at, quiet = {}, []
    for end, (t, exempt) in tree.iter(folded):
        begin = end - len(t) + 1
        if exempt:
            quiet.append((begin, end))
        elif len(t) > len(at.get(begin, "")):
            at[begin] = t
    found = Counter()
    quiet.sort()
    starts, reach = [a for a, _ in quiet], list(accumulate((b for _, b in quiet), max))
    for begin, t in at.items():
        k = bisect_right(starts, begin) - 1  # of the phrases that start no later, the one that reaches farthest
        if k < 0 or reach[k] < begin + len(t) - 1:
            found[t] += 1
    return found


def features(found: dict[str, int], words: int, of) -> list[float]:
    """Matched weight, the same by length, and the strongest term; ``of`` gives a term's weight."""
    w = [of(t) for t in found]
    w = [x for x in w if x > 0]
    total = sum(w)
    return [min(total, 40.0) / 10, 4 * total / math.sqrt(words + 16), max(w, default=0.0) / 4, 1.0]


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge=0.05, steps=60) -> list[float]:
    """Newton's method with a small ridge; labels are taken to be wrong one time in a hundred."""
    target = np.where(y > 0, 0.99, 0.01)
    beta = np.zeros(x.shape[1])
    beta[-1] = -2.0
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        g = x.T @ (p - target) + ridge * beta
        h = (x * (p * (1 - p))[:, None]).T @ x + (ridge + 1e-6) * np.eye(len(beta))
        step = np.linalg.solve(h, g)
        beta -= step * min(1.0, 4 / (np.abs(step).max() + 1e-12))
        if np.abs(step).max() < 1e-8:
            break
    return beta.tolist()


def _training_features(lexicon, na, nb):
    """Features of training rows, each row's own share taken out of the counts first."""

    def run(batches):
        fold, tree = folder(), automaton(lexicon)
        for batch in batches:
            x, ys = [], batch.column(1).to_pylist()
            for text, y in zip(batch.column(0).to_pylist(), ys, strict=True):
                folded = fold(text or "")

                def own(t, y=y):
                    a, b = lexicon[t]
                    a, b = (a - 1, b) if y else (a, b - 1)
                    return weight(a, max(b, 0), na - y, nb - 1 + y) if a >= LEAST_DOCS - 1 else 0.0

                x.append(features(matches(tree, folded), folded.count(" "), own))
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.list_(pa.float64())), pa.array(ys, pa.int32())], names=["x", "y"])

    return run


def fit(docs: DataFrame, labels: DataFrame, id_col="doc_id", text_col="text", sample_rows=SAMPLE_ROWS) -> dict:
    """Lexicon and score model from labelled rows (``labels``: id, toxic), about ``sample_rows`` of them.

    Without labelled rows, or with one class only, the seed terms and a fixed model are used.  An id
    labelled more than once is toxic if any of its labels is; null ids and labels are left out; rows
    that repeat an id count as often as they stand; a term's ties need no order, as all terms stay.
    """
    known = labels.select(F.col(id_col).alias("id"), F.col("toxic").cast("int").alias("y")).where("id is not null and y in (0, 1)")
    known = known.groupBy("id").agg(F.max("y").alias("y"))
    total = known.count()
    share = min(1.0, sample_rows / max(total, 1))
    picked = known.where(F.pmod(F.xxhash64(F.lit("sample"), "id"), F.lit(1 << 20)) < int(share * (1 << 20)))
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    # at most about sample_rows ids of a few bytes each, whatever the size of the tables
    sample = stored(rows.join(F.broadcast(picked), "id").select("text", "y"))
    size = {r.y: r.n for r in sample.groupBy("y").agg(F.count("*").alias("n")).collect()}
    na, nb = size.get(1, 0), size.get(0, 0)
    fold = folder()
    seeds = {f" {w} " for s in SEEDS for w in fold(s).split()}
    plain = {t: (max(8, na // 40), 0) for t in seeds}
    fixed = [1.0, 0.5, 3.0, -2.5]
    if not na or not nb:
        return {"lexicon": plain, "na": max(na, 100), "nb": max(nb, 1000), "beta": fixed}
    schema = "term string, n long"
    toxic = sample.where("y = 1").select("text").mapInArrow(_count_terms(), schema).groupBy("term").agg(F.sum("n").alias("n"))
    top = toxic.where(F.col("n") >= LEAST_DOCS).collect()  # terms of three texts or more of the bounded sample
    counts = {r.term: r.n for r in top} | {t: 0 for t in seeds if t not in {r.term for r in top}}
    clean = sample.where("y = 0").select("text").mapInArrow(_count_terms(frozenset(counts)), schema)
    absent = {r.term: r.n for r in clean.groupBy("term").agg(F.sum("n").alias("n")).collect()}
    both = {t: (n + (2 if t in seeds else 0), absent.get(t, 0)) for t, n in counts.items()}
    lexicon = prune(both, na, nb) or plain
    got = sample.mapInArrow(_training_features(lexicon, na, nb), "x array<double>, y int").collect()
    x, y = np.array([r.x for r in got]), np.array([r.y for r in got])
    return {"lexicon": lexicon, "na": na, "nb": nb, "beta": fit_logistic(x, y)}


def _score(model):
    def run(batches):
        fold, tree = folder(), automaton(model["lexicon"])
        of = {t: weight(a, b, model["na"], model["nb"]) for t, (a, b) in model["lexicon"].items()}.__getitem__
        beta = model["beta"]
        for batch in batches:
            out = []
            for text in batch.column(1):
                folded = fold(text.as_py() or "")
                z = sum(a * b for a, b in zip(beta, features(matches(tree, folded), folded.count(" "), of), strict=True))
                out.append(1 / (1 + math.exp(-max(-30.0, min(30.0, z)))))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.float64())], names=["id", "score"])

    return run


def score(docs: DataFrame, model: dict, id_col="doc_id", text_col="text") -> DataFrame:
    """(id, score from 0 to 1): one row per row, repeated ones too, from the whole text however long.

    Null and empty texts get the score of no match.  Null ids are scored like any other, extra
    columns are ignored, and an empty input gives no rows.
    """
    two = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    return two.mapInArrow(_score(model), f"id {two.schema['id'].dataType.simpleString()}, score double")


def in_training(id_col="doc_id"):
    """Rows that labels may be learned from: crc32 of the id as text, modulo 4, is not 2 (null ids never)."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 != 2, F.lit(False))
