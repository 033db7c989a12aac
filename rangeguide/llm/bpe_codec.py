"""Byte-level BPE encoding and decoding by prefix dynamic programming.

Every byte prefix of a piece has exactly one valid encoding, so it has one valid last token.  The
table holds that token for each prefix.  A token t that ends at i fits if it starts where the last
token p of the prefix before it ends, and p followed by t is how the bytes of both are encoded.
Reading the table backwards gives the ids.  Appending bytes only adds entries; after an edit, entries
are computed anew from the edit on and only until a run of them, as long as the longest token,
equals the old ones.

Null text: an empty text, no ids.  Null id, rows that repeat an id or a whole row: one result for each row.  Very long
texts are read whole, one to a slice.  Other columns are not read.  Empty table: no rows.
"""

from __future__ import annotations

import hashlib
from array import array

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import runtime, tokenizer_files
from .words import process_cache, slices

FILE = "byte_bpe_multi_50k.tiktoken"
SCHEMA = "doc_id long, ids binary, decoded binary"


class Vocabulary:
    """Ranks, and which pairs of tokens may stand side by side."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.longest = max(map(len, ranks))
        self.bytes_of = {v: k for k, v in ranks.items()}
        self.fits: dict[tuple[int, int], bool] = {}
        self.own: dict[bytes, int] = {}  # tokens that merging reaches
        self.halves: dict[int, tuple[int, int] | None] = {}

    def merge(self, data: bytes, until: int = 1) -> list[int]:
        """Plain merging of a short piece, lowest rank and leftmost first, down to `until` parts."""
        ranks, parts = self.ranks, [data[i : i + 1] for i in range(len(data))]
        while len(parts) > until:
            best, at = None, -1
            for i in range(len(parts) - 1):
                r = ranks.get(parts[i] + parts[i + 1])
                if r is not None and (best is None or r < best):
                    best, at = r, i
            if best is None:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return [ranks[p] for p in parts]

    def token(self, data: bytes) -> int:
        """The rank of bytes that are a token which merging reaches, else -1."""
        got = self.own.get(data)
        if got is None:
            got = self.ranks.get(data, -1)
            if got >= 0:
                if self.merge(data) != [got]:
                    got = -1
                self.own[data] = got
        return got

    def split(self, t: int) -> tuple[int, int] | None:
        """The two tokens that merged last into t; None for a single byte."""
        if t not in self.halves:
            data = self.bytes_of[t]
            self.halves[t] = tuple(self.merge(data, 2)) if len(data) > 1 else None
        return self.halves[t]

    def pair(self, left: int, right: int) -> bool:
        """Is the encoding of both tokens' bytes these two tokens?

        Merges are undone from the last one back.  At each point the parts next to the border must not
        have been mergeable before what is undone next came about (on equal terms the left merge is first).
        """
        got = self.fits.get((left, right))
        if got is not None:
            return got
        a, b, before = left, right, 1 << 60
        ranks, bytes_of = self.ranks, self.bytes_of
        while True:
            joined = ranks.get(bytes_of[a] + bytes_of[b])
            if joined is not None and joined < before:
                got = False
                break
            sa, sb = self.split(a), self.split(b)
            if sa is None and sb is None:
                got = True
                break
            if sb is None or (sa is not None and a > b):
                before, a = a, sa[1]
            else:
                before, b = b + 1, sb[0]
        if len(self.fits) > 1_000_000:
            self.fits.clear()
        self.fits[left, right] = got
        return got

    def encode(self, data: bytes) -> list[int]:
        """Ids of one piece: the table's entries without keeping the table."""
        token, pair, longest = self.token, self.pair, self.longest
        own, fits, ranks = self.own, self.fits, self.ranks
        last, begin = [], []
        for end in range(1, len(data) + 1):
            for start in range(end - longest if end > longest else 0, end):
                piece = data[start:end]
                if piece not in ranks:
                    continue
                t = own.get(piece)
                if t is None:
                    t = token(piece)
                if t < 0:
                    continue
                if start:
                    p = last[start - 1]
                    ok = fits.get((p, t))
                    if not (pair(p, t) if ok is None else ok):
                        continue
                last.append(t)
                begin.append(start)
                break
            else:
                raise ValueError("the vocabulary lacks a byte")
        out, at = [], len(data)
        while at:
            out.append(last[at - 1])
            at = begin[at - 1]
        return out[::-1]


class PrefixTable:
    """The last token of each prefix of one piece."""

    def __init__(self, vocabulary: Vocabulary, data: bytes = b""):
        self.vocabulary, self.data, self.last = vocabulary, b"", array("i")
        self.append(data)

    def _last(self, end: int) -> int:
        v, data, last = self.vocabulary, self.data, self.last
        for start in range(max(0, end - v.longest), end):
            piece = data[start:end]
            if piece in v.ranks:
                t = v.token(piece)
                if t >= 0 and (start == 0 or v.pair(last[start - 1], t)):
                    return t
        raise ValueError("the vocabulary lacks a byte")

    def append(self, more: bytes) -> None:
        first = len(self.data)
        self.data += more
        for end in range(first + 1, len(self.data) + 1):
            self.last.append(self._last(end))

    def replace(self, start: int, stop: int, new: bytes) -> int:
        """Put `new` in place of data[start:stop]; returns how many entries were computed."""
        old, tail = self.last, self.data[stop:]
        self.data = self.data[:start] + new + tail
        self.last = old[:start]
        shift = start + len(new) - stop
        same = done = 0
        for end in range(start + 1, len(self.data) + 1):
            if same >= self.vocabulary.longest and end - 1 >= start + len(new) + self.vocabulary.longest:
                self.last.extend(old[end - 1 - shift :])
                break
            t = self._last(end)
            done += 1
            self.last.append(t)
            before = end - 1 - shift
            same = same + 1 if before >= stop and old[before] == t else 0
        return done

    def ids(self) -> list[int]:
        out, at = [], len(self.data)
        while at:
            t = self.last[at - 1]
            out.append(t)
            at -= len(self.vocabulary.bytes_of[t])
        return out[::-1]


class PieceCache(dict):
    """Ids of pieces as little-endian 32-bit integers; emptied when it has grown to its bound."""

    def __init__(self, vocabulary: Vocabulary, bound: int = 700_000):
        super().__init__()
        self.vocabulary, self.bound = vocabulary, bound

    def __missing__(self, piece: str) -> bytes:
        data = piece.encode()
        rank = self.vocabulary.ranks.get(data)
        ids = [rank] if rank is not None else self.vocabulary.encode(data)
        out = b"".join(i.to_bytes(4, "little") for i in ids)
        if len(data) <= 64:
            if len(self) >= self.bound:
                self.clear()
            self[piece] = out
        return out


class Codec:
    """Encodes and decodes whole texts."""

    def __init__(self, file: str):
        self.vocabulary = Vocabulary(tokenizer_files.load_ranks(file))
        self.split = tokenizer_files.splitter("tiktoken")
        self.pieces = PieceCache(self.vocabulary)
        size = max(self.vocabulary.bytes_of) + 1
        self.tokens = [self.vocabulary.bytes_of.get(i, b"") for i in range(size)]

    def encode(self, text: str) -> bytes:
        return b"".join(map(self.pieces.__getitem__, self.split(text)))

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, memoryview(ids).cast("I").tolist() if ids else ()))


def codec(file: str) -> Codec:
    cache = process_cache()
    if ("codec", file) not in cache:
        cache["codec", file] = Codec(file)
    return cache["codec", file]


def encode(docs: DataFrame, file: str | None = None) -> DataFrame:
    """Ids of each whole text (as little-endian 32-bit integers) and the bytes they decode to."""
    place = file or tokenizer_files.path(FILE)

    def run(batches):
        c = codec(place)
        for whole in batches:
            for batch in slices(whole, "text", 4 << 20):
                ids = [c.encode(t) if t else b"" for t in batch.column(1).to_pylist()]
                decoded = [c.decode(x) for x in ids]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.binary()), pa.array(decoded, pa.binary())], names=["doc_id", "ids", "decoded"])

    return runtime.arrow_map(runtime.id_text(docs), run, SCHEMA)


def sha256_hex(data: bytes) -> str:
    return hashlib.sha256(data).hexdigest()


def op5_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts and digests of ids and of the decoded bytes, for all of documents."""
    e = encode(runtime.documents(spark, sf_dir))
    return e.select(
        "doc_id",
        (F.length("ids") / 4).cast("long").alias("n_tokens"),
        F.sha2("ids", 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )
