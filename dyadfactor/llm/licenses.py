"""Operator 4: licence scans with a positional index of licence words.

Templates are the sentences of well-known licence texts.  The index posts every word of a template
with its positions there.  Document frequencies of those words are counted over all documents.  Of
a text, the highest-IDF licence words that it holds are looked up; their postings, intersected by
relative position (place in the text minus place in the template), propose where a template may
start; a text that lacks a word of every template's phrase is not looked up.  Each proposal is verified over all of the template's words, its share of the template's IDF
is the score, and the template's mandatory phrase must stand where the proposal puts it.  Three
plain phrases are reported wherever their words stand together.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# The base phrases and their labels.
BASE = {("mit", "license"): "mit", ("apache", "license"): "apache", ("general", "public", "license"): "gpl"}

# Sentences of public licence texts in lower-case words, by label, and the phrase that must stand in each.
TEMPLATES = {
    "mit": (
        ("permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction", "permission is hereby granted free of charge"),
        ("including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software", "merge publish distribute sublicense"),
        ("the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software", "this permission notice shall be included"),
        ("released under the mit license", "mit license"),
    ),
    "apache": (
        ("licensed under the apache license version 2 0", "apache license"),
        ("you may not use this file except in compliance with the license", "except in compliance with the license"),
        ("unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied", "distributed under the license is distributed"),
        ("see the license for the specific language governing permissions and limitations under the license", "specific language governing permissions"),
    ),
    "gpl": (
        ("this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation", "gnu general public license"),
        ("either version 3 of the license or at your option any later version", "any later version"),
        ("you should have received a copy of the gnu general public license along with this program", "gnu general public license along"),
    ),
    "lgpl": (
        ("this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation", "gnu lesser general public license"),
        ("you should have received a copy of the gnu lesser general public license along with this library", "gnu lesser general public license"),
    ),
    "agpl": (
        ("it under the terms of the gnu affero general public license as published by the free software foundation", "gnu affero general public license"),
        ("you should have received a copy of the gnu affero general public license along with this program", "gnu affero general public license"),
    ),
    "bsd": (
        ("redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", "in source and binary forms"),
        ("redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer", "redistributions of source code must retain"),
        ("redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution", "redistributions in binary form must reproduce"),
    ),
    "mpl": (("this source code form is subject to the terms of the mozilla public license v 2 0", "mozilla public license"),),
    "isc": (("permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies", "for any purpose with or without fee"),),
    "unlicense": (
        ("this is free and unencumbered software released into the public domain", "free and unencumbered software"),
        ("anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means", "publish use compile sell or distribute"),
    ),
    "boost": (
        ("distributed under the boost software license version 1 0", "boost software license"),
        ("boost software license version 1 0 august 17th 2003", "boost software license"),
    ),
    "epl": (("this program and the accompanying materials are made available under the terms of the eclipse public license 2 0", "eclipse public license"),),
    "cc": (
        ("this work is licensed under a creative commons attribution 4 0 international license", "creative commons attribution"),
        ("this work is licensed under a creative commons attribution sharealike 4 0 international license", "creative commons attribution sharealike"),
    ),
    "proprietary": (("all rights reserved unauthorized copying of this file via any medium is strictly prohibited proprietary and confidential", "unauthorized copying of this file"),),
}
#: Licence words of a text that are looked up, by IDF; words between the proposal and the phrase that may have come or gone.
RARE_WORDS, DRIFT = 24, 3
LEAST_SHARE = 0.6


def word_table() -> bytes:
    """Bytes to lower case; bytes outside words to blanks.  Words: digits, a-z, all above ASCII."""
    return bytes((c + 32 if 65 <= c <= 90 else c) if 48 <= c <= 57 or 65 <= c <= 90 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def vocabulary() -> set[bytes]:
    return {w for passages in TEMPLATES.values() for text, _ in passages for w in text.encode().split()}


def _holders():
    """(text) -> (word, n): template words and how many texts hold them."""

    def run(batches):
        table, known = word_table(), vocabulary()
        for batch in batches:
            total = Counter()
            for text in batch.column(0):
                if text.is_valid:
                    total.update(known.intersection(text.as_buffer().to_pybytes().translate(table).split()))
            yield pa.RecordBatch.from_arrays([pa.array([w.decode() for w in total], pa.string()), pa.array(list(total.values()), pa.int64())], names=["word", "n"])

    return run


class Index:
    """Postings (template, position) of every template word, and the words' IDF."""

    def __init__(self, idf: dict[bytes, float]):
        self.idf, self.templates, self.posts = idf, [], defaultdict(list)
        for label, passages in TEMPLATES.items():
            for text, phrase in passages:
                own, key = text.encode().split(), phrase.encode().split()
                at = next(i for i in range(len(own)) if own[i : i + len(key)] == key)
                for i, w in enumerate(own):
                    self.posts[w].append((len(self.templates), i))
                self.templates.append((label, own, key, at, sum(idf[w] for w in own)))
        self.posts = dict(self.posts)
        self.phrases = {frozenset(key) for _, _, key, _, _ in self.templates}
        self.phrase_words = frozenset().union(*self.phrases)
        self.top = [sum(sorted((idf[w] for w in own), reverse=True)[:3]) for _, own, _, _, _ in self.templates]

    def may_hold(self, present: set[bytes]) -> bool:
        """Whether all words of some mandatory phrase are there; without them no template stands."""
        some = self.phrase_words & present
        return any(p <= some for p in self.phrases)

    def look(self, words: list[bytes], present: set[bytes]) -> dict[str, float]:
        """Best share by label of the templates that stand in the text with their phrase."""
        rare = sorted(present, key=lambda w: (-self.idf[w], w))[:RARE_WORDS]
        wanted = set(rare)
        proposals: dict[tuple[int, int], float] = defaultdict(float)
        for i, w in enumerate(words):
            if w in wanted:
                for t, p in self.posts[w]:
                    proposals[t, i - p] += self.idf[w]
        found: dict[str, float] = {}
        for (t, start), weight in proposals.items():
            label, own, key, at, total = self.templates[t]
            if weight * 3 < self.top[t]:  # less than a third of what its three rarest words would give
                continue
            gain = sum(self.idf[w] for p, w in enumerate(own) if 0 <= start + p < len(words) and words[start + p] == w)
            share = gain / total
            if share >= LEAST_SHARE and share > found.get(label, 0.0):
                near = range(max(0, start + at - DRIFT), start + at + DRIFT + 1)
                if any(words[i : i + len(key)] == key for i in near):
                    found[label] = min(1.0, share)
        return found


def base_places(words: list[bytes]):
    """(label, start) of every base phrase."""
    out, at = [], -1
    phrases = [(tuple(w.encode() for w in p), label) for p, label in BASE.items()]
    while True:
        try:
            at = words.index(b"license", at + 1)
        except ValueError:
            return out
        for p, label in phrases:
            start = at - len(p) + 1
            if start >= 0 and tuple(words[start : at + 1]) == p:
                out.append((label, start))


def _scan(idf):
    def run(batches):
        index, table = Index(idf), word_table()
        rare = frozenset(index.posts)
        for batch in batches:
            rows = []
            for text in batch.column(1):
                words = text.as_buffer().to_pybytes().translate(table).split() if text.is_valid else []
                present = rare.intersection(words)
                found = index.look(words, present) if len(present) > 2 and index.may_hold(present) else {}
                base = base_places(words)
                starts = [s for _, s in base]
                plain = {label for label, _ in base}
                rows.append(
                    (
                        len(words),
                        len(base),
                        min(starts, default=None),
                        max(starts, default=None),
                        ",".join(sorted(plain)),
                        ",".join(sorted(plain | set(found))),
                        max([*found.values(), 0.5 if base else 0.0]),
                    )
                )
            kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64()]
            cols = [pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)] if rows else [pa.array([], k) for k in kinds]
            yield pa.RecordBatch.from_arrays([batch.column(0), *cols], names=["id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score"])

    return run


def scan(docs: DataFrame, id_col="doc_id", text_col="text") -> DataFrame:
    """One row per row: (id, n_words, n_base, first_word, last_word, base_labels, labels, score).

    Null and empty texts have no words, empty labels and score 0; texts of any length are scanned
    whole.  A label of a template needs its phrase and 0.6 of its IDF at one shift; of equal scores
    the label's best stands.  A text with base phrases only scores 0.5.  Repeated rows and null ids
    are scanned row by row, extra columns are ignored, and an empty input gives no rows.
    """
    two = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    counts = two.select("text").mapInArrow(_holders(), "word string, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()  # a row per template word
    total = max(two.count(), 1)
    held = {r.word.encode(): r.n for r in counts}
    idf = {w: math.log1p(total / (1 + held.get(w, 0))) for w in sorted(vocabulary())}
    schema = f"id {two.schema['id'].dataType.simpleString()}, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double"
    return two.mapInArrow(_scan(idf), schema)
