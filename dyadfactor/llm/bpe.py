"""Operator 3: byte-level BPE encoding and decoding.

Merging keeps a doubly linked list of symbols and a priority queue of (rank, position); a
queue entry whose pair has changed since is stale and skipped.  Words repeat, so each worker
keeps the encodings of the words it has met (cleared when the table is full, which changes
nothing but speed).  Decoding concatenates the byte strings of the vocabulary.
"""

from __future__ import annotations

import hashlib
import heapq
import json

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# The pre-tokenising pattern of byte-level BPE vocabularies of this kind.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
MEMORY_WORDS = 300_000


def byte_letters() -> dict[int, str]:
    """The printable letter that stands for each byte in the vocabulary file."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    others = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(others)}


def merge(word: bytes, ranks: dict, start: list) -> list:
    """Token ids of one pre-token; ``ranks`` maps a pair of ids to (rank, merged id)."""
    ids = [start[b] for b in word]
    n = len(ids)
    if n < 2:
        return ids
    after = list(range(1, n + 1))
    before = list(range(-1, n - 1))
    queue = []
    for i in range(n - 1):
        r = ranks.get((ids[i], ids[i + 1]))
        if r is not None:
            queue.append((r[0], i, ids[i], ids[i + 1], r[1]))
    heapq.heapify(queue)
    while queue:
        _, i, a, b, new = heapq.heappop(queue)
        j = after[i] if ids[i] == a else n
        if j >= n or ids[j] != b:
            continue  # stale: one side was merged away or replaced
        ids[i], ids[j] = new, -1
        k = after[i] = after[j]
        if k < n:
            before[k] = i
            r = ranks.get((new, ids[k]))
            if r is not None:
                heapq.heappush(queue, (r[0], i, new, ids[k], r[1]))
        h = before[i]
        if h >= 0:
            r = ranks.get((ids[h], new))
            if r is not None:
                heapq.heappush(queue, (r[0], h, ids[h], new, r[1]))
    return [x for x in ids if x >= 0]


class Codec:
    """Encoder and decoder for one vocabulary, given as the text of a tokenizers JSON file."""

    def __init__(self, spec: str):
        import regex

        spec = json.loads(spec)
        vocab = spec["model"]["vocab"]
        letters = byte_letters()
        byte_of = {c: b for b, c in letters.items()}
        self.start = [vocab[letters[b]] for b in range(256)]
        self.ranks = {}
        for rank, pair in enumerate(spec["model"]["merges"]):
            a, b = pair.split(" ") if isinstance(pair, str) else pair
            self.ranks[vocab[a], vocab[b]] = (rank, vocab[a + b])
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.piece = {i: bytes(byte_of[c] for c in s) for s, i in vocab.items() if all(c in byte_of for c in s)}
        self.piece |= {i: s.encode() for s, i in self.special.items()}
        self.find = regex.compile(PATTERN).findall
        bounds = sorted(self.special, key=len, reverse=True)
        self.cut = regex.compile("(" + "|".join(map(regex.escape, bounds)) + ")") if bounds else None
        self.known = {}
        self.units, self.sizes = regex.compile(r"\s*\S+|\s+").findall, {}

    def size(self, text: str) -> int:
        """Number of tokens.

        No pre-token holds a blank after another character, so each word with the blanks before
        it is encoded by itself; such units repeat, and their numbers of tokens are kept.
        """
        if self.cut and any(s in text for s in self.special):
            return sum(x[0] for part in self.parts(text) for x in part)
        known, total, missing = self.sizes, 0, []
        for n in map(known.get, units := self.units(text)):
            if n is None:
                missing = set(units).difference(known)
                break
        for u in missing:
            n = sum(x[0] for x in (self.known.get(w) or self.entry(w) for w in self.find(u)))
            known[u] = n
        total = sum(map(known.__getitem__, units))
        if len(known) >= MEMORY_WORDS:
            known.clear()
        return total

    def entry(self, word: str):
        """(ids, ids as text, decoded bytes) of a pre-token."""
        ids = merge(word.encode(), self.ranks, self.start)
        got = (len(ids), ",".join(map(str, ids)), b"".join([self.piece[i] for i in ids]))
        if len(self.known) >= MEMORY_WORDS:
            self.known.clear()
        if len(word) <= 64:
            self.known[word] = got
        return got

    def parts(self, text: str):
        """The entries of a text's pre-tokens, special tokens among them, in order."""
        pieces = self.cut.split(text) if self.cut and any(s in text for s in self.special) else [text]
        known, entry = self.known, self.entry
        for piece in pieces:
            if piece in self.special:
                i = self.special[piece]
                yield [(1, str(i), self.piece[i])]
            elif piece:
                yield [known.get(w) or entry(w) for w in self.find(piece)]

    def encode(self, text: str) -> list[int]:
        return [int(i) for part in self.parts(text) for x in part for i in x[1].split(",")]

    def decode(self, ids) -> str:
        return b"".join([self.piece[i] for i in ids]).decode(errors="replace")


def _digests(spec: str):
    state = {}

    def run(batches):
        if "codec" not in state:
            state["codec"] = Codec(spec)
        codec = state["codec"]
        for batch in batches:
            rows = ([], [], [])
            for text in batch.column(1):
                n, ids, back, comma = 0, hashlib.sha256(), [], ""
                for part in codec.parts(text.as_py() or ""):
                    if part:
                        n += sum([x[0] for x in part])
                        ids.update((comma + ",".join([x[1] for x in part])).encode())
                        comma = ","
                        back.append(b"".join([x[2] for x in part]))
                whole = b"".join(back).decode(errors="replace").encode()
                for out, x in zip(rows, (n, ids.hexdigest(), hashlib.sha256(whole).hexdigest()), strict=True):
                    out.append(x)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows[0], pa.int64()), pa.array(rows[1], pa.string()), pa.array(rows[2], pa.string())], names=["id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return run


def _encode(spec: str):
    def run(batches):
        codec = Codec(spec)
        for batch in batches:
            ids = [None if t is None else codec.encode(t) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["id", "ids"])

    return run


def _decode(spec: str):
    def run(batches):
        codec = Codec(spec)
        for batch in batches:
            texts = [None if x is None else codec.decode(x) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["id", "text"])

    return run


def read_spec(path: str) -> str:
    """The vocabulary file's text (a few MB, fixed by the vocabulary), sent along with the tasks."""
    with open(path, encoding="utf-8") as f:
        return f.read()


def _two(docs, id_col, col, name):
    return docs.select(F.col(id_col).alias("id"), F.col(col).alias(name))


def encode(docs: DataFrame, path: str, id_col="doc_id", text_col="text") -> DataFrame:
    """(id, ids array<int>) of whole texts; null text gives null, empty text an empty array."""
    two = _two(docs, id_col, text_col, "text")
    return two.mapInArrow(_encode(read_spec(path)), f"id {two.schema['id'].dataType.simpleString()}, ids array<int>")


def decode(tokens: DataFrame, path: str, id_col="id", ids_col="ids") -> DataFrame:
    """(id, text) by concatenating vocabulary strings; null ids give null."""
    two = _two(tokens, id_col, ids_col, "ids")
    return two.mapInArrow(_decode(read_spec(path)), f"id {two.schema['id'].dataType.simpleString()}, text string")


def digests(docs: DataFrame, path: str, id_col="doc_id", text_col="text") -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256): encode and decode in one pass; null text counts as empty."""
    two = _two(docs, id_col, text_col, "text")
    schema = f"id {two.schema['id'].dataType.simpleString()}, n_tokens long, ids_sha256 string, decoded_sha256 string"
    return two.mapInArrow(_digests(read_spec(path)), schema)
