"""Language-model scores: an interpolated modified Kneser-Ney bigram model counted in Spark.

Counting.  Words of training texts become 64-bit hashes.  Each batch of texts counts its own bigrams first;
these counts then travel as sorted arrays, dealt by the hash of the whole bigram, so that buckets are even
however frequent a word is.  What a bucket knows of each word (how often it ends a bigram, which is how
often it occurs, its predecessors there, the counts that start with it there) is added up over buckets afterwards.
A bigram's hash can be undone given its second word, so only the gaps between sorted hashes and the second words travel.

Storing.  A bucket's bigrams become one file of sorted 64-bit keys with their counts and, for those seen
once, one of sorted keys alone; the words become files by range of hash with count, number of predecessors and what the bigrams that start with
them take from their mass.  The files lie in the shared folder and grow with the corpus; workers map
them into memory and look keys up by binary search.

All bigrams are stored, those seen once too.  `stored_from=2` prunes: bigrams seen once are counted
(discounts, predecessors, mass) but not stored, and their mass stays with the lower order.

P(w | v) = max(c(vw) - D, 0) / c(v) + backoff(v) * P(w)
P(w)     = max(pre(w) - D', 0) / sum pre + backoff' / (V + 1)

D depends on the count (1, 2, 3 and more) and comes from counts of counts; an unknown word gets the
last term, after an unknown word P(w) is all there is.  A text is its words and one end, after a start.

Null or empty text: the end alone.  Null id: not held out, used for training.  Empty table: no rows.
No training text at all: every word is unknown and P(w) = 1 / (V + 1) with V = 0.  Rows that repeat an id, or a
whole row, are counted and scored as often as they occur.  Very long texts are read whole, one to a slice.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import runtime
from .store import Store
from .words import U, Words, lean, mix, slices

START = U(0x53544152545F5F31)
END = U(0x454E445F5F5F5F31)
SLICE = 12 << 20
BUCKET_BYTES = 9 << 20  # of text, some 1.5 million bigrams
SHARD_WORDS = 1_000_000

BIGRAM = np.dtype([("key", "<u8"), ("count", "<u4")])
SINGLE = np.dtype("<u8")
WORD_COLUMNS = ("n", "pre", "kept", "one", "two", "more")
SCORES = "doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double"


# -- tokens ------------------------------------------------------------------------------------------


def tokens(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Token hashes of all texts (words, then an end each), what stands before each, and n+1 offsets."""
    w = Words(texts, lower=True)
    n = len(w.first) - 1
    at = w.first + np.arange(n + 1)
    out = np.empty(len(w) + n, dtype=np.uint64)
    out[at[1:] - 1] = END
    word = np.ones(len(out), dtype=bool)
    word[at[1:] - 1] = False
    out[word] = w.hashes()
    before = np.empty_like(out)
    before[1:] = out[:-1]
    before[at[:-1]] = START
    return out, before, at


PAIR = 0x9FB21C651E98DF25


def pair_key(before: np.ndarray, word: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix(before * U(PAIR) + word)


def _unshift(x: np.ndarray, by: int) -> np.ndarray:
    """Undoes x ^ (x >> by)."""
    out, done = x, by
    while done < 64:
        out = x ^ (out >> U(by))
        done += by
    return out


def first_words(key: np.ndarray, word: np.ndarray) -> np.ndarray:
    """The first words of bigrams, from their hashes and second words (undoes pair_key)."""
    x = key
    with np.errstate(over="ignore"):
        for by, factor in ((31, 0x94D049BB133111EB), (27, 0xBF58476D1CE4E5B9)):
            x = _unshift(x, by) * U(pow(factor, -1, 1 << 64))
        return (_unshift(x, 30) - word) * U(pow(PAIR, -1, 1 << 64))


def bucket_of(key: np.ndarray, n: int) -> np.ndarray:
    """Bucket of each bigram: a range of its key, so that no word, however frequent, makes a large bucket."""
    return ((key >> U(32)) * U(n) >> U(32)).astype(np.int32)


# -- counting ------------------------------------------------------------------------------------------


def _pack(keys: np.ndarray, words: np.ndarray, times: np.ndarray) -> bytes:
    """Bigrams sorted by hash in one value, those seen once first: for both kinds how many, the width of their gaps,
    gaps, second words; then the counts of the others."""
    out = []
    for part in (times == 1, times > 1):
        k = keys[part]
        gaps = np.diff(k, prepend=U(0))
        width = max(1, (int(gaps[1:].max() if len(k) > 1 else 0).bit_length() + 7) // 8)
        small = np.ascontiguousarray(gaps[1:].astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]) if len(k) > 1 else np.zeros(0, np.uint8)
        out += [len(k).to_bytes(4, "little"), width.to_bytes(1, "little"), k[:1].astype("<u8").tobytes(), small.tobytes(), words[part].tobytes()]
    return b"".join([*out, times[times > 1].astype("<u4").tobytes()])


def _unpack(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes, second words and counts."""
    keys, words, at = [], [], 0
    for _ in range(2):
        n, width, at = int.from_bytes(data[at : at + 4], "little"), data[at + 4], at + 5
        gaps = np.zeros((n, 8), np.uint8)
        if n:
            gaps[0] = np.frombuffer(data, np.uint8, 8, at)
            gaps[1:, :width] = np.frombuffer(data, np.uint8, (n - 1) * width, at + 8).reshape(-1, width)
            at += 8 + (n - 1) * width
        with np.errstate(over="ignore"):
            keys.append(np.cumsum(gaps.view("<u8").ravel(), dtype=np.uint64))
        words.append(np.frombuffer(data, "<u8", n, at))
        at += 8 * n
    times = np.r_[np.ones(len(keys[0]), np.uint32), np.frombuffer(data, "<u4", len(keys[1]), at)]
    return np.concatenate(keys), np.concatenate(words), times


def _count_bigrams(buckets: int):
    def run(batches):
        for whole in batches:
            for batch in slices(whole, "text", SLICE):
                word, before, _ = tokens(batch.column(0))
                key, at, times = np.unique(pair_key(before, word), return_index=True, return_counts=True)
                word, bucket = word[at], bucket_of(key, buckets)  # buckets ascend with keys
                del before, at
                cut = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]]) if len(bucket) else np.zeros(0, int)
                ends = np.r_[cut[1:], len(bucket)]
                blobs = [_pack(key[a:b], word[a:b], times[a:b]) for a, b in zip(cut, ends, strict=False)]
                yield pa.RecordBatch.from_arrays([pa.array(bucket[cut]), pa.array(blobs, pa.binary())], names=["bucket", "blob"])

    return run


STATS = "hash long, n long, kept long, pre_one long, two_more long"
LOW = 0xFFFFFFFF  # a word has fewer than 2**32 neighbours, so two counts of them share a number


def _merge_bucket(store: Store, stored_from: int, bucket: int, blobs: list[bytes]) -> pa.RecordBatch:
    """Write one bucket's file; rows of STATS: counts and predecessors by word, mass by context.

    The row without a hash has counts of counts: how many bigrams are seen once, twice, three and four times.
    """
    key, word, times = (np.concatenate(x) for x in zip(*map(_unpack, blobs), strict=True))
    order = np.argsort(key, kind="stable")
    key = key[order]
    at = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
    times = np.add.reduceat(times[order], at, dtype=np.int64)
    key, word = key[at], word[order[at]]
    del order, at
    keep = times >= stored_from
    single = keep & (times == 1)
    store.write(f"singles-{bucket}", key[single])
    more = keep & ~single
    out = np.empty(int(more.sum()), dtype=BIGRAM)
    out["key"], out["count"] = key[more], np.minimum(times[more], 0xFFFFFFFF)
    store.write(f"bigrams-{bucket}", out)
    del out, single, more
    c, n = times[keep], len(word)
    hashes, of = np.unique(np.r_[word, first_words(key[keep], word[keep])], return_inverse=True)
    ends, starts = of[:n], of[n:]

    def total(which: np.ndarray, weight: np.ndarray | None = None) -> np.ndarray:
        return np.bincount(which, weights=weight, minlength=len(hashes)).astype(np.int64)

    columns = (total(ends, times), total(starts, c), total(ends) << 32 | total(starts, c == 1), total(starts, c == 2) << 32 | total(starts, c >= 3))
    counts = [np.r_[col, [int((times == k).sum())]] for k, col in enumerate(columns, 1)]
    named = pa.concat_arrays([pa.array(hashes.view(np.int64)), pa.array([None], pa.int64())])
    return pa.RecordBatch.from_arrays([named, *(pa.array(x) for x in counts)], names=["hash", "n", "kept", "pre_one", "two_more"])


def _merge_bigrams(store: Store, stored_from: int):
    def run(batches):
        lean()
        last, held = None, []
        for b in batches:
            for bucket, blob in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if last is not None and bucket != last:
                    yield _merge_bucket(store, stored_from, last, held)
                    held = []
                last = bucket
                held.append(blob)
        if held:
            yield _merge_bucket(store, stored_from, last, held)

    return run


WORD = np.dtype([("hash", "<u8"), *((c, "<i8") for c in WORD_COLUMNS)])


def _write_words(store: Store):
    """Rows (shard, hash, WORD_COLUMNS) sorted by shard and hash; returns what the discounts need."""

    def flush(shard: int, held: list[pa.RecordBatch]) -> pa.RecordBatch:
        t = pa.Table.from_batches(held).combine_chunks()
        columns = [t.column(i).to_numpy() for i in range(1, 2 + len(WORD_COLUMNS))]
        out = np.empty(len(columns[0]), dtype=WORD)
        for name, values in zip(WORD.names, columns, strict=True):
            out[name] = values.view(np.uint64) if name == "hash" else values
        out.sort(order="hash")
        store.write(f"words-{shard}", out)
        pre = out["pre"]
        row = [int(pre.sum()), *(int((pre == k).sum()) for k in (1, 2, 3, 4)), int((pre >= 3).sum())]
        return pa.RecordBatch.from_arrays([pa.array([x], pa.int64()) for x in row], names=["total", "p1", "p2", "p3", "p4", "p3up"])

    def run(batches):
        lean()
        last, held = None, []
        for b in batches:
            if b.num_rows == 0:
                continue
            shard = b.column(0).to_numpy()
            cut = np.flatnonzero(shard[1:] != shard[:-1]) + 1
            for low, high in zip([0, *cut.tolist()], [*cut.tolist(), len(shard)], strict=True):
                if last is not None and shard[low] != last:
                    yield flush(last, held)
                    held = []
                last = int(shard[low])
                held.append(b.slice(low, high - low))
        if held:
            yield flush(last, held)

    return run


def discounts(n1: float, n2: float, n3: float, n4: float) -> tuple[float, float, float]:
    """Discounts for counts 1, 2 and 3 or more from counts of counts (0.5, 1, 1.5 where they say nothing)."""
    if not n1 or not n2:
        return 0.5, 1.0, 1.5
    y = n1 / (n1 + 2 * n2)
    d1 = 1 - 2 * y * n2 / n1
    d2 = 2 - 3 * y * n3 / n2
    d3 = 3 - 4 * y * n4 / n3 if n3 else 1.5
    return tuple(min(max(d, 0.0), float(k)) for k, d in ((1, d1), (2, d2), (3, d3)))


# -- the model -----------------------------------------------------------------------------------------


class Model:
    """Where the arrays are, and the few numbers that all scores need."""

    def __init__(self, store: Store, n: int, v: int, texts: int, buckets: int, shards: int, high: tuple, low: tuple, pre: int, spare: float):
        self.store, self.n, self.v, self.texts = store, n, v, texts
        self.buckets, self.shards = buckets, shards
        self.high, self.low, self.pre, self.spare = high, low, pre, spare

    def words(self, hashes: np.ndarray) -> np.ndarray:
        """Rows of WORD for sorted distinct hashes (zeros if unknown)."""
        out = np.zeros(len(hashes), dtype=WORD)
        shard = (hashes >> U(32)) * U(self.shards) >> U(32)
        cut = np.searchsorted(shard, np.arange(self.shards + 1))
        for k in range(self.shards):
            part = hashes[cut[k] : cut[k + 1]]
            if len(part):
                out[cut[k] : cut[k + 1]] = _lookup(self.store.read(f"words-{k}", WORD), "hash", part)
        return out

    def bigrams(self, key: np.ndarray) -> np.ndarray:
        """Counts of sorted distinct bigrams (0 if not stored)."""
        out = np.zeros(len(key), dtype=np.int64)
        cut = np.searchsorted(bucket_of(key, self.buckets), np.arange(self.buckets + 1))
        for k in np.flatnonzero(cut[1:] > cut[:-1]).tolist():
            part, of = key[cut[k] : cut[k + 1]], out[cut[k] : cut[k + 1]]
            of[:] = _lookup(self.store.read(f"bigrams-{k}", BIGRAM), "key", part)["count"]
            rest = of == 0
            of[rest] = _among(self.store.read(f"singles-{k}", SINGLE), part[rest])
        return out

    def unigram(self, word: np.ndarray) -> np.ndarray:
        """P(w) of rows of WORD."""
        if not self.pre:
            return np.full(len(word), 1.0 / (self.v + 1))
        d = np.array([0.0, *self.low])[np.minimum(word["pre"], 3)]
        return np.maximum(word["pre"] - d, 0) / self.pre + self.spare / (self.v + 1)

    def backoff(self, context: np.ndarray, total: np.ndarray) -> np.ndarray:
        """Mass that a context leaves to the lower order; 1 if it is unknown."""
        d1, d2, d3 = self.high
        taken = context["kept"] - d1 * context["one"] - d2 * context["two"] - d3 * context["more"]
        return np.where(total > 0, 1 - taken / np.maximum(total, 1), 1.0)

    def score(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Tokens, known tokens, base score and log10 probability of each text."""
        word, before, at = tokens(texts)
        hashes, of = np.unique(np.concatenate([word, before]), return_inverse=True)
        rows = self.words(hashes)
        w_of, v_of = of[: len(word)], of[len(word) :]
        base = np.log10((rows["n"] + 1) / (self.n + self.v + 1))
        key, first, pair_of = np.unique(pair_key(before, word), return_index=True, return_inverse=True)
        w, v = rows[w_of[first]], rows[v_of[first]]
        total = np.where(before[first] == START, self.texts, v["n"])
        c = np.zeros(len(key), dtype=np.int64)
        may = (w["n"] > 0) & (total > 0)
        c[may] = self.bigrams(key[may])
        d = np.array([0.0, *self.high])[np.minimum(c, 3)]
        p = np.maximum(c - d, 0) / np.maximum(total, 1) + self.backoff(v, total) * self.unigram(w)
        log = np.log10(p)
        n = len(at) - 1
        doc = np.repeat(np.arange(n), np.diff(at))
        known = np.bincount(doc, weights=rows["n"][w_of] > 0, minlength=n).astype(np.int64)
        return np.diff(at), known, np.bincount(doc, weights=base[w_of], minlength=n), np.bincount(doc, weights=log[pair_of], minlength=n)


def _lookup(table: np.ndarray, field: str, wanted: np.ndarray) -> np.ndarray:
    """Rows of a sorted table for sorted wanted keys; zeros where there is none."""
    out = np.zeros(len(wanted), dtype=table.dtype)
    if len(table):
        keys = table[field]
        at = np.minimum(np.searchsorted(keys, wanted), len(table) - 1)
        found = keys[at] == wanted
        out[found] = table[at[found]]
    return out


def _among(keys: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Whether each wanted key is one of the sorted keys."""
    if not len(keys):
        return np.zeros(len(wanted), dtype=bool)
    return keys[np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)] == wanted


def split(docs: DataFrame) -> DataFrame:
    """doc_id, text and whether the document is held out."""
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 7 == 2, F.lit(False))
    return runtime.id_text(docs).withColumn("held_out", held)


def fit(docs: DataFrame, stored_from: int = 1) -> Model:
    """Count the texts of docs (all of them) and write the model to the shared folder."""
    spark = docs.sparkSession
    store = Store(runtime.scratch_folder(spark, "lm"))
    texts = docs.select("text")
    size = texts.agg(F.sum(F.octet_length("text")) + F.count(F.lit(1))).first()[0] or 0
    buckets = max(1, -(-size // BUCKET_BYTES))
    blobs = texts.mapInArrow(_count_bigrams(buckets), "bucket int, blob binary")
    stats = blobs.repartition(buckets, "bucket").sortWithinPartitions("bucket").mapInArrow(_merge_bigrams(store, stored_from), STATS)
    summed = runtime.cut(stats.groupBy("hash").agg(*[F.sum(c).alias(c) for c in ("n", "kept", "pre_one", "two_more")]))
    ones = summed.where("hash is null").first()
    high = discounts(*ones[1:]) if ones else discounts(0, 0, 0, 0)
    known = summed.where("hash is not null")
    is_end = F.col("hash") == F.lit(int(END.astype(np.int64)))
    total, kinds, n_texts = (int(x or 0) for x in known.agg(F.sum("n"), F.count_if(F.col("n") > 0), F.sum(F.when(is_end, F.col("n")))).first())
    shards = max(1, -(-kinds // SHARD_WORDS))
    shard = F.expr(f"cast(shiftrightunsigned(shiftrightunsigned(hash, 32) * {shards}L, 32) as int)")
    low_half = lambda c: F.col(c).bitwiseAND(F.lit(LOW))
    halves = {"pre": F.shiftrightunsigned("pre_one", 32), "kept": F.col("kept"), "one": low_half("pre_one"), "two": F.shiftrightunsigned("two_more", 32), "more": low_half("two_more")}
    ranged = known.select(shard.alias("shard"), "hash", "n", *[v.alias(k) for k, v in halves.items()])
    seen = ranged.repartition(shards, "shard").sortWithinPartitions("shard").mapInArrow(_write_words(store), "total long, p1 long, p2 long, p3 long, p4 long, p3up long")
    with runtime.freeing(spark):
        pre, p1, p2, p3, p4, p3up = (int(x or 0) for x in seen.agg(*[F.sum(c) for c in seen.columns]).first())
    runtime.drop(summed)
    low = discounts(p1, p2, p3, p4)
    spare = (low[0] * p1 + low[1] * p2 + low[2] * p3up) / pre if pre else 1.0
    return Model(store, total, kinds, n_texts, buckets, shards, high, low, pre, spare)


def score(docs: DataFrame, model: Model) -> DataFrame:
    """Scores of docs (doc_id, text, held_out)."""

    def run(batches):
        for whole in batches:
            for batch in slices(whole, "text", 4 << 20):
                got = model.score(batch.column(1))
                kinds = (pa.int64(), pa.int64(), pa.float64(), pa.float64())
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0), batch.column(2), *(pa.array(x, k) for x, k in zip(got, kinds, strict=True))],
                    names=["doc_id", "held_out", "n_tokens", "n_known", "base_score", "score"],
                )

    return docs.select("doc_id", "text", "held_out").mapInArrow(run, SCORES)


def perplexity(n_tokens: F.Column, log10_score: F.Column) -> F.Column:
    return F.pow(F.lit(10.0), -log10_score / n_tokens)


def op8_kneser_ney(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scores of all documents by a model of those that are not held out."""
    docs = split(runtime.documents(spark, sf_dir))
    model = fit(docs.where(~F.col("held_out")))
    out = score(docs, model)
    return out.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(model.n).cast("long").alias("train_tokens"), "base_score", "score")
