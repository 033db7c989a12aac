"""Substring dedup by difference-cover anchors.

A window is `WINDOW` consecutive words.  Of the positions in a document only those whose number
modulo `PERIOD` lies in the difference cover are hashed, over `ANCHOR` words.  For any two
positions some offset below PERIOD brings both onto the cover, so two equal windows always share
an anchor at the same offset inside both (ANCHOR + PERIOD - 1 = WINDOW).

Phase 1: anchors meet by hash; those that occur twice are sent back to their documents.
Phase 2: a repeated anchor extends to the windows around it that hold it.  These windows, and no
others, are hashed in full (96 bits) and meet by hash; all but the first by (doc_id, position) are
marked.  Phase 3: marks go back to their documents and the words they cover are removed.

Whole copies: each document of WINDOW words or more also sends one row for its whole sequence of words.
All windows of a copy start earlier in the first document with that sequence, so a copy goes as a whole
and sends no windows.

Hot anchors and windows: within a batch of documents, only one row for each hash goes to the shuffle;
the rest of the batch's occurrences are known to be repeated on the spot.  The shuffled rows
of one hash are then as many as there are batches with it, and a reducer streams over its sorted
rows without holding a group.

Null or empty text: no words, nothing removed.  Fewer than WINDOW words: kept whole.  Null id: kept
whole and not compared.  Rows that repeat an id are one document: equal windows at the same place of such rows do not
remove each other, and marks hold for every row of the id.  Empty table: no rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import runtime
from .words import U, Words, inside, lean, mix, slices, windows

WINDOW = 20
PERIOD = 13
COVER = (0, 1, 3, 9)  # every difference modulo 13 is one of two of these
ANCHOR = WINDOW - PERIOD + 1
SLICE = 8 << 20

ONE, MANY, KNOWN = 0, 1, 2  # single in its batch; stands for several of its batch; one of those
COPY = -1  # in the place of a position: the document as a whole


def _first_row(keys: tuple[np.ndarray, ...]) -> tuple[np.ndarray, np.ndarray]:
    """Row numbers, and for each row the number of the first row with its key."""
    n = len(keys[0])
    first, _ = _first_of(keys)
    order = np.lexsort((np.arange(n), *keys))
    leader = np.empty(n, dtype=np.int64)
    leader[order] = order[np.maximum.accumulate(np.where(first[order], np.arange(n), 0))] if n else order
    return np.arange(n), leader


def _same_place(row: np.ndarray, leader: np.ndarray, ids: np.ndarray, place: np.ndarray) -> np.ndarray:
    """Is the row the first of its key, or a copy of it from a row that repeats its id."""
    return (row == leader) | ((ids == ids[leader]) & (place == place[leader]))


def _positions(w: Words) -> np.ndarray:
    """Position of each word in its own text."""
    return np.arange(len(w)) - np.repeat(w.first[:-1], w.counts())


def _first_of(keys: tuple[np.ndarray, ...]) -> tuple[np.ndarray, np.ndarray]:
    """For each row: is it the first with its key (rows being in order), and is its key repeated."""
    n = len(keys[0])
    order = np.lexsort((np.arange(n), *keys))
    new = np.ones(n, dtype=bool)
    same = np.ones(max(n - 1, 0), dtype=bool)
    for k in keys:
        s = k[order]
        same &= s[1:] == s[:-1]
    new[1:] = ~same
    again = ~new
    again[:-1] |= ~new[1:] if n else again[:-1]
    first, repeated = np.empty(n, bool), np.empty(n, bool)
    first[order], repeated[order] = new, again
    return first, repeated


def _by_id(batch: pa.RecordBatch) -> pa.RecordBatch:
    """Rows with an id, in the order of ids, so that the first in the batch is the first by (id, position)."""
    ids = batch.column(0)
    if ids.null_count:
        batch = batch.filter(ids.is_valid())
        ids = batch.column(0)
    v = ids.to_numpy()
    if len(v) > 1 and (v[1:] < v[:-1]).any():
        batch = batch.take(pa.array(np.argsort(v, kind="stable")))
    return batch


def _sequences(w: Words, hashes: np.ndarray) -> np.ndarray:
    """One hash for each document's whole sequence of words."""
    with np.errstate(over="ignore"):
        placed = mix(hashes + mix(_positions(w).astype(np.uint64) + U(77)))
        total = np.zeros(len(w) + 1, dtype=np.uint64)
        np.cumsum(placed, out=total[1:])
        return mix((total[w.first[1:]] - total[w.first[:-1]]) ^ mix(w.counts().astype(np.uint64)))


def _anchors(batches):
    cover = np.zeros(PERIOD, dtype=bool)
    cover[list(COVER)] = True
    for whole in batches:
        for batch in slices(whole, "text", SLICE):
            batch = _by_id(batch)
            w = Words(batch.column(1))
            ids, hashes = batch.column(0).to_numpy(), w.hashes()
            long = np.flatnonzero(w.counts() >= WINDOW)
            sequence = _sequences(w, hashes)[long]
            row, leader = _first_row((sequence,))
            copy = np.zeros(len(w.first) - 1, dtype=bool)
            copy[long] = ids[long] != ids[long[leader]]
            run = windows(hashes, ANCHOR)
            place, doc = _positions(w)[: len(run)], w.doc_of()[: len(run)]
            ok = inside(w.first, ANCHOR) & cover[place % PERIOD] & (w.counts()[doc] >= WINDOW) & ~copy[doc]
            key, place, doc = run[ok], place[ok], doc[ok]
            first, repeated = _first_of((key,))
            state = np.where(repeated, np.where(first, MANY, KNOWN), ONE).astype(np.int8)
            at = np.where(first, key, mix(key + place.astype(np.uint64)))  # known ones may go anywhere
            doc_key = np.where(copy[long], mix(sequence + row.astype(np.uint64)), sequence)
            doc_state = np.where(copy[long], KNOWN, ONE).astype(np.int8)
            columns = (
                np.r_[at, doc_key].view(np.int64),
                np.r_[ids[doc], ids[long]],
                np.r_[place, np.full(len(long), COPY)].astype(np.int32),
                np.r_[state, doc_state],
            )
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["key", "doc_id", "place", "state"])


def _sorted_groups(batches, n_keys: int):
    """Batches of rows sorted by their keys, each paired with the state carried from the one before:
    yields (batch, new: first row of its key or not, the last key so far)."""
    last = None
    for b in batches:
        if b.num_rows == 0:
            continue
        keys = [b.column(i).to_numpy() for i in range(n_keys)]
        new = np.ones(b.num_rows, dtype=bool)
        new[1:] = np.logical_or.reduce([k[1:] != k[:-1] for k in keys])
        new[0] = last is None or any(k[0] != x for k, x in zip(keys, last, strict=True))
        last = [k[-1] for k in keys]
        yield b, new


def _repeated(batches):
    """Of rows sorted by key and id: anchors whose key is repeated, and documents that are copies of an earlier one.

    The first row of a key waits for its successor if that may come in the next batch.
    """
    lean()
    held, leader = None, None
    for b, new in _sorted_groups(batches, 1):
        ids, place, state = (b.column(i).to_numpy() for i in (1, 2, 3))
        whole, known = place == COPY, state == KNOWN
        follows = np.zeros(len(new), dtype=bool)
        follows[:-1] = ~new[1:]
        at = np.maximum.accumulate(np.where(new, np.arange(len(new)), -1))
        first_id = np.where(at >= 0, ids[at], leader if leader is not None else 0)
        leader = first_id[-1]
        keep = np.where(whole, known | (~new & (ids != first_id)), ~new | follows | (state != ONE))
        if held is not None and not new[0]:
            yield held
        held = None
        if not keep[-1] and not known[-1] and not whole[-1]:
            held = b.slice(b.num_rows - 1, 1).select([1, 2])
        yield b.select([1, 2]).filter(pa.array(keep))


def _pack(batches):
    """Places of one document, sorted, as 32-bit integers in one binary value."""
    lean()
    last, held = None, []

    def row():
        data = np.concatenate(held).astype(np.int32).tobytes()
        return pa.RecordBatch.from_arrays([pa.array([last], pa.int64()), pa.array([data], pa.binary())], names=["doc_id", "places"])

    for b in batches:
        if b.num_rows == 0:
            continue
        ids, place = b.column(0).to_numpy(), b.column(1).to_numpy()
        cut = np.flatnonzero(ids[1:] != ids[:-1]) + 1
        starts = [0, *cut.tolist()]
        done_ids, done = [], []
        for low, high in zip(starts, [*cut.tolist(), len(ids)], strict=True):
            if last is not None and ids[low] != last:
                done_ids.append(last)
                done.append(np.concatenate(held).astype(np.int32).tobytes())
                held = []
            last = int(ids[low])
            held.append(place[low:high])
        if done:
            yield pa.RecordBatch.from_arrays([pa.array(done_ids, pa.int64()), pa.array(done, pa.binary())], names=["doc_id", "places"])
    if last is not None:
        yield row()


def _packed(places: DataFrame) -> DataFrame:
    """One row for each document: its places, packed.  A document's places are bounded by its text."""
    dealt = places.repartition("doc_id").sortWithinPartitions("doc_id", "place")
    return dealt.mapInArrow(_pack, "doc_id long, places binary")


def _flags(w: Words, places: list[bytes | None]) -> np.ndarray:
    """Over all words of a slice: is there a listed place.  COPY lists every start of a window."""
    out = np.zeros(len(w) + 1, dtype=bool)
    for first, size, data in zip(w.first[:-1].tolist(), w.counts().tolist(), places, strict=True):
        if data:
            at = np.frombuffer(data, dtype=np.int32)
            if at[0] == COPY:
                out[first : first + max(size - WINDOW + 1, 0)] = True
            else:
                out[first + at[at < size]] = True
    return out[:-1]


def _windows(batches):
    """Rows (doc_id, text, places of repeated anchors): hashes of the windows that hold such an anchor."""
    for whole in batches:
        for batch in slices(whole, "text", SLICE):
            batch = _by_id(batch)
            w = Words(batch.column(1))
            anchor = _flags(w, batch.column(2).to_pylist())
            total = np.zeros(len(anchor) + 1, dtype=np.int64)
            np.cumsum(anchor, out=total[1:])
            fit = inside(w.first, WINDOW)
            n = len(fit)
            fit &= total[PERIOD : PERIOD + n] > total[:n]
            at = np.flatnonzero(fit)
            pair = [windows(w.hashes(seed), WINDOW)[at] for seed in (0, 1)]
            place, ids = _positions(w)[at], batch.column(0).to_numpy()[w.doc_of()[at]]
            first = _same_place(*_first_row((pair[1], pair[0])), ids, place)
            state = np.where(first, ONE, KNOWN).astype(np.int8)
            a = np.where(first, pair[0], mix(pair[0] + place.astype(np.uint64)))
            half = (pair[1] >> U(32)).astype(np.uint32).view(np.int32)
            yield pa.RecordBatch.from_arrays(
                [pa.array(a.view(np.int64)), pa.array(half), pa.array(ids), pa.array(place.astype(np.int32)), pa.array(state)],
                names=["key", "key2", "doc_id", "place", "state"],
            )


def _not_first(batches):
    """Of window rows sorted by hash, id and place, those that lie after the first of their hash."""
    lean()
    held = (0, 0)
    for b, new in _sorted_groups(batches, 2):
        ids, place = b.column(2).to_numpy(), b.column(3).to_numpy()
        at = np.maximum.accumulate(np.where(new, np.arange(len(new)), -1))
        first_id = np.where(at >= 0, ids[at], held[0])
        first_place = np.where(at >= 0, place[at], held[1])
        held = (first_id[-1], first_place[-1])
        keep = (ids != first_id) | (place != first_place) | (b.column(4).to_numpy() == KNOWN)
        yield b.select([2, 3]).filter(pa.array(keep))


def marks(docs: DataFrame) -> DataFrame:
    """(doc_id, places): the starts of each document's windows that also start earlier (COPY: all of them)."""
    read = runtime.id_text(docs)
    extended = runtime.cut(_packed(_again(read)))
    copied = F.col("places") == F.lit(np.int32(COPY).tobytes())
    whole = extended.select("doc_id", F.when(F.substring("places", 1, 4) == F.lit(np.int32(COPY).tobytes()), F.lit(np.int32(COPY).tobytes())).otherwise(F.col("places")).alias("places"))
    later = runtime.cut(_packed(_later(read.join(whole.where(~copied), "doc_id").select("doc_id", "text", "places"))))
    return later.unionByName(whole.where(copied))


def _again(read: DataFrame) -> DataFrame:
    """(doc_id, place) of repeated anchors, and of copies."""
    anchors = read.mapInArrow(_anchors, "key long, doc_id long, place int, state byte")
    met = anchors.repartition("key").sortWithinPartitions("key", "doc_id")
    return met.mapInArrow(_repeated, "doc_id long, place int")


def _later(held: DataFrame) -> DataFrame:
    """(doc_id, place) of windows that start earlier elsewhere."""
    full = held.mapInArrow(_windows, "key long, key2 int, doc_id long, place int, state byte")
    ordered = full.repartition("key", "key2").sortWithinPartitions("key", "key2", "doc_id", "place")
    return ordered.mapInArrow(_not_first, "doc_id long, place int")


def _removed(w: Words, places: list[bytes | None]) -> np.ndarray:
    """Over all words of a slice: is it covered by a marked window."""
    start = _flags(w, places)
    cover = np.zeros(len(w) + WINDOW, dtype=np.int32)
    at = np.flatnonzero(start)
    cover[at] += 1
    cover[at + WINDOW] -= 1
    return np.cumsum(cover)[: len(w)] > 0


def _digest(batches):
    for whole in batches:
        for batch in slices(whole, "text", 4 << 20):
            w = Words(batch.column(1))
            gone = _removed(w, batch.column(2).to_pylist())
            raw = w.data.tobytes()
            removed, shas = [], []
            for low, high in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True):
                keep = np.flatnonzero(~gone[low:high]) + low
                removed.append(high - low - len(keep))
                kept = b" ".join([raw[s:e] for s, e in zip(w.starts[keep].tolist(), w.ends[keep].tolist(), strict=True)])
                shas.append(hashlib.sha256(kept).hexdigest())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(w.counts(), pa.int64()), pa.array(removed, pa.int64()), pa.array(shas)], names=["doc_id", "n_words", "n_removed", "kept_sha256"]
            )


def _rewrite(batches):
    """Kept words with their own white space; a gap of removed words leaves what stood before it."""
    for whole in batches:
        for batch in slices(whole, "_text", 4 << 20):
            w = Words(batch.column(1))
            gone = _removed(w, batch.column(2).to_pylist())
            raw = w.data.tobytes()
            texts = []
            old = batch.column(1).to_pylist()
            for k, (low, high) in enumerate(zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True)):
                if not gone[low:high].any():
                    texts.append(old[k])
                    continue
                parts = []
                for i in range(low, high):
                    if not gone[i]:
                        begin = int(w.ends[i - 1]) if i > low else int(w.at[k])
                        parts.append(raw[begin : int(w.ends[i])])
                texts.append(b"".join(parts).lstrip(b" \t\n\v\f\r").decode())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["_row", "text"])


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of each document, how many were removed, and a digest of the kept ones, for all of documents."""
    docs = runtime.documents(spark, sf_dir)
    found = marks(docs)
    both = runtime.id_text(docs).join(found, "doc_id", "left").select("doc_id", "text", "places")
    return both.mapInArrow(_digest, "doc_id long, n_words long, n_removed long, kept_sha256 string")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: every document with its repeated passages taken out of text (n_chars follows).

    A document of which nothing is left stays as an empty text.
    """
    found = marks(docs).select(F.col("doc_id").alias("_id"), F.col("places").alias("_places"))
    rest = [c for c in docs.columns if c != "text"]
    row = F.struct(*[F.col(f"`{c}`") for c in rest])
    both = docs.join(found, docs["doc_id"].cast("long") == F.col("_id"), "left").select(row.alias("_row"), F.col("text").alias("_text"), "_places")
    kind = both.schema["_row"].dataType.simpleString()
    new = both.mapInArrow(_rewrite, f"_row {kind}, text string")
    out = [F.col("text") if c == "text" else F.col(f"_row.`{c}`").alias(c) for c in docs.columns]
    new = new.select(*out)
    return new.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else new
