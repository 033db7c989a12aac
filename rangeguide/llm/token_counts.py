"""Token counts by rank-synchronous merging of ragged arrays.

New pieces of a slice of texts are held as one flat array of symbols with the number of the piece that
each belongs to.  In every round each piece finds its own lowest-ranked pair, and all pieces merge all
their non-overlapping occurrences of it at once.  Pieces with no pair left drop out; what counts in the
end is how many symbols survive.  Counts of short pieces are kept from slice to slice, up to a bound.

Null text: an empty text, no tokens.  Null id, rows that repeat an id or a whole row: one result for each row.  Very
long texts are read whole, one to a slice.  Other columns are not read.  Empty table: no rows.
"""

from __future__ import annotations

import json
import re
from itertools import filterfalse

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import runtime, tokenizer_files
from .words import process_cache, slices

FILE = "byte_bpe_50k.json"
LIMIT = 512
SCHEMA = "doc_id long, n_bytes long, n_tokens long"


def byte_letters() -> list[str]:
    """The printable stand-in of each byte in files of this kind."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out, extra = [""] * 256, 0
    for b in range(256):
        if b in plain:
            out[b] = chr(b)
        else:
            out[b] = chr(256 + extra)
            extra += 1
    return out


class Merges:
    """Pair keys in ascending order with the rank and the outcome of each."""

    def __init__(self, file: str):
        with open(file, encoding="utf-8") as f:
            whole = json.load(f)
        model = whole["model"]
        vocab = model["vocab"]
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.base = max(vocab.values()) + 1
        left, right = (np.array([vocab[p[k]] for p in pairs], dtype=np.int64) for k in (0, 1))
        made = np.array([vocab[a + b] for a, b in pairs], dtype=np.int64)
        key = left * self.base + right
        order = np.argsort(key, kind="stable")
        self.keys, self.ranks, self.made = key[order], order.astype(np.int64), made[order]
        self.special = [t["content"] for t in whole.get("added_tokens", [])]
        self.symbol = np.array([vocab[c] for c in byte_letters()], dtype=np.int64)

    NONE = np.iinfo(np.int64).max

    def rank(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        key = left * self.base + right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        found = self.keys[at] == key
        return np.where(found, self.ranks[at], self.NONE), self.made[at]

    def count(self, pieces: list[bytes]) -> np.ndarray:
        """Symbols that survive in each piece."""
        size = np.array([len(p) for p in pieces], dtype=np.int64)
        out = np.zeros(len(pieces), dtype=np.int64)
        symbol = self.symbol[np.frombuffer(b"".join(pieces), dtype=np.uint8)]
        owner = np.repeat(np.arange(len(pieces)), size)
        while len(symbol):
            side = owner[1:] == owner[:-1]
            rank = np.full(len(symbol), self.NONE)
            made = np.zeros(len(symbol), dtype=np.int64)
            at = np.flatnonzero(side)
            rank[at], made[at] = self.rank(symbol[at], symbol[at + 1])
            first = np.flatnonzero(np.r_[True, ~side])
            best = np.minimum.reduceat(rank, first)
            length = np.diff(np.r_[first, len(symbol)])
            done = best == self.NONE
            out[owner[first[done]]] = length[done]
            chosen = (rank == np.repeat(best, length)) & (rank != self.NONE)
            # of neighbouring chosen pairs (a run of one symbol) every other one merges, from the left
            run = np.flatnonzero(chosen)
            new = np.r_[True, np.diff(run) > 1] if len(run) else np.zeros(0, bool)
            place = np.arange(len(run)) - np.maximum.accumulate(np.where(new, np.arange(len(run)), 0)) if len(run) else run
            run = run[place % 2 == 0]
            symbol[run] = made[run]
            keep = np.repeat(~done, length)
            keep[run + 1] = False
            symbol, owner = symbol[keep], owner[keep]
        return out


class Counter:
    """Tokens of whole texts."""

    def __init__(self, file: str, bound: int = 600_000):
        self.merges, self.bound = Merges(file), bound
        self.split = tokenizer_files.splitter("tokenizers")
        self.known: dict[str, int] = {}
        special = re.compile("|".join(map(re.escape, self.merges.special))) if self.merges.special else None
        self.special, self.cut = (special.search, special.split) if special else (None, None)

    def pieces(self, text: str | None) -> tuple[list[str], int]:
        """Pieces to merge, and how many special strings (one token each) stood between them."""
        if not text:
            return [], 0
        if self.special is None or not self.special(text):
            return self.split(text), 0
        parts = self.cut(text)
        return [p for part in parts for p in self.split(part)], len(parts) - 1

    def __call__(self, texts: list[str | None]) -> list[int]:
        known = self.known
        if len(known) > self.bound:
            known.clear()
        cut = [self.pieces(t) for t in texts]
        new: set[str] = set()
        for c, _ in cut:
            new.update(filterfalse(known.__contains__, c))
        if new:
            listed = list(new)
            known.update(zip(listed, self.merges.count([p.encode() for p in listed]).tolist(), strict=True))
        out = [sum(map(known.__getitem__, c)) + n for c, n in cut]
        for p in new:
            if len(p) > 64:
                del known[p]
        return out


def counter(file: str) -> Counter:
    cache = process_cache()
    if ("counter", file) not in cache:
        cache["counter", file] = Counter(file)
    return cache["counter", file]


def token_counts(docs: DataFrame, file: str | None = None) -> DataFrame:
    """Bytes and tokens of each whole text."""
    place = file or tokenizer_files.path(FILE)

    def run(batches):
        count = counter(place)
        for whole in batches:
            for batch in slices(whole, "text", 4 << 20):
                texts = batch.column(1).to_pylist()
                size = [len(t.encode()) if t else 0 for t in texts]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(size, pa.int64()), pa.array(count(texts), pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    return runtime.arrow_map(runtime.id_text(docs), run, SCHEMA)


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts for all of documents, and which exceed the limit."""
    return token_counts(runtime.documents(spark, sf_dir)).withColumn("over_limit", F.col("n_tokens") > LIMIT)
