"""Quality classifier: ordinal cumulative-link regression on graded ratings.

A document's grade is 0, 1 or 2: one point for good quality, one for not being toxic (columns
quality and toxic of labels).  Its text gives hashed features (which words, lower-cased and
stripped of ASCII punctuation and digits, it contains) and a few shares of counts.  One weight vector
is shared by all grades, and ordered thresholds cut the score:

    P(grade <= k) = logistic(threshold_k - w . x)

The expected grade ranks documents; the tail probability P(grade = 2) selects them.

The model is fitted by AdaGrad on at most `SAMPLE` labelled documents, those with the smallest
hash of their ids (a documented bound; every document is scored).  Null label values count as 0
points for quality and as not toxic.  No labelled rows: weights of zero, all documents kept.
Null or empty text: no words; the shares are zero.  Empty table: no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import runtime
from .quality_rules import text_counts
from .words import LETTERS, U, Words, mix, slices

BITS = 18
SAMPLE = 20_000
GRADES = 3
DENSE = ("repeats", "symbols", "lines", "upper", "bangs", "short", "variety", "length", "one")
SCORES = "doc_id long, expected_grade double, p_tail double"


def features(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashed words present in each text (sorted, end to end), n+1 offsets, and the dense shares."""
    w = Words(texts, table=LETTERS)
    doc = w.doc_of()
    slot = (mix(w.hashes() ^ U(0x6F7264)) >> U(64 - BITS)).astype(np.int64)
    pair = np.unique(doc.astype(np.int64) << BITS | slot)
    at = np.searchsorted(pair >> BITS, np.arange(len(texts) + 1))
    c = text_counts(texts)
    n = np.maximum(c["n_words"], 1)
    dense = [
        c["n_repeat_words"] / n,
        np.minimum(c["n_symbols"] / n, 1),
        c["n_dup_lines"] / np.maximum(c["n_lines"], 1),
        c["n_upper"] / np.maximum(c["n_letters"], 1),
        np.minimum(c["n_bangs"] / n, 2),
        c["n_short"] / n,
        c["n_unique"] / n,
        np.minimum(np.log1p(c["n_words"]) / 8, 1),
        np.ones(len(n)),
    ]
    return (pair & ((1 << BITS) - 1)).astype(np.int32), at, np.stack(dense, axis=1)


def logistic(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -60, 60)))


class CumulativeLink:
    """Weights and ordered thresholds.  The first threshold is free, the others add positive steps."""

    def __init__(self):
        self.words = np.zeros(1 << BITS, dtype=np.float32)
        self.dense = np.zeros(len(DENSE))
        self.start, self.steps = -1.0, np.zeros(GRADES - 2)

    def thresholds(self) -> np.ndarray:
        return self.start + np.r_[0.0, np.cumsum(np.exp(self.steps))]

    def latent(self, slots: np.ndarray, at: np.ndarray, dense: np.ndarray) -> np.ndarray:
        total = np.r_[0.0, np.cumsum(self.words[slots], dtype=np.float64)]
        return (total[at[1:]] - total[at[:-1]]) + dense @ self.dense

    def at_most(self, latent: np.ndarray) -> np.ndarray:
        """P(grade <= k), documents x (GRADES - 1)."""
        return logistic(self.thresholds()[None, :] - latent[:, None])

    def fit(self, slots: np.ndarray, at: np.ndarray, dense: np.ndarray, grade: np.ndarray, rounds: int = 12, batch: int = 32, rate: float = 0.2, ridge: float = 3e-3, min_docs: int = 12) -> None:
        """Minimise the negative log-likelihood by AdaGrad over shuffled batches (fixed seed)."""
        often = np.bincount(slots, minlength=1 << BITS) >= min_docs  # words of fewer texts only fit noise
        keep = often[slots]
        at = np.r_[0, np.cumsum(keep)][at]
        slots = slots[keep]
        draw = np.random.default_rng(7)
        sums = [np.full_like(x, 1e-6) for x in (self.words.astype(float), self.dense, np.zeros(GRADES - 1))]
        for _ in range(rounds):
            order = draw.permutation(len(grade))
            for low in range(0, len(order), batch):
                rows = order[low : low + batch]
                size = at[rows + 1] - at[rows]
                of = np.repeat(np.arange(len(rows)), size)
                offset = np.arange(len(of)) - np.repeat(np.cumsum(size) - size, size)
                part = slots[np.repeat(at[rows], size) + offset]
                z = np.bincount(of, weights=self.words[part], minlength=len(rows)) + dense[rows] @ self.dense
                below = np.c_[np.zeros(len(rows)), self.at_most(z), np.ones(len(rows))]
                k, i = grade[rows], np.arange(len(rows))
                hi, lo = below[i, k + 1], below[i, k]
                p = np.maximum(hi - lo, 1e-9)
                slope_hi, slope_lo = hi * (1 - hi), lo * (1 - lo)
                g = (slope_hi - slope_lo) / p  # of -log p by the latent score
                t = np.zeros((len(rows), GRADES + 1))
                t[i, k + 1] -= slope_hi / p
                t[i, k] += slope_lo / p
                t = t[:, 1:GRADES].mean(axis=0)
                steps = np.exp(self.steps)
                free = np.r_[t.sum(), [t[j + 1 :].sum() * steps[j] for j in range(GRADES - 2)]]
                touched, where = np.unique(part, return_inverse=True)
                gw = np.bincount(where, weights=g[of], minlength=len(touched)) / len(rows) + ridge * self.words[touched]
                gd = g @ dense[rows] / len(rows)
                sums[0][touched] += gw**2
                sums[1] += gd**2
                sums[2] += free**2
                self.words[touched] -= rate * gw / np.sqrt(sums[0][touched])
                self.dense -= rate * gd / np.sqrt(sums[1])
                move = rate * free / np.sqrt(sums[2])
                self.start -= move[0]
                self.steps -= move[1:]

    def predict(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Expected grade and probability of the top grade."""
        below = self.at_most(self.latent(*features(texts)))
        return (1 - below).sum(axis=1), 1 - below[:, -1]


def graded(labels: DataFrame, bound: int = SAMPLE) -> DataFrame:
    """(doc_id, grade) of at most `bound` labelled documents, the ones with the smallest hash of the id."""
    points = F.coalesce(F.col("quality"), F.lit(0)) + 1 - F.coalesce(F.col("toxic"), F.lit(0))
    grade = F.greatest(F.least(points, F.lit(GRADES - 1)), F.lit(0)).cast("int")
    one = labels.where("doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.min(grade).alias("grade"))
    return one.orderBy(F.xxhash64("doc_id"), "doc_id").limit(bound)


def _sample(batches):
    for whole in batches:
        for batch in slices(whole, "text", 4 << 20):
            slots, at, dense = features(batch.column(1))
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    pa.array([slots[a:b].tobytes() for a, b in zip(at[:-1], at[1:], strict=True)], pa.binary()),
                    pa.array([d.tobytes() for d in dense], pa.binary()),
                ],
                names=["grade", "slots", "dense"],
            )


def fit(docs: DataFrame, labels: DataFrame, bound: int = SAMPLE) -> CumulativeLink:
    """Fit on the sample; what reaches the driver is bounded by it (distinct words of its texts)."""
    model = CumulativeLink()
    some = runtime.id_text(docs).join(F.broadcast(graded(labels, bound)), "doc_id").select("grade", "text")
    rows = some.mapInArrow(_sample, "grade int, slots binary, dense binary").toArrow()
    if rows.num_rows:
        table = sorted(zip(*(rows.column(i).to_pylist() for i in range(3)), strict=True))
        grade = np.array([r[0] for r in table], dtype=np.int64)
        slots = [np.frombuffer(r[1], np.int32) for r in table]
        at = np.r_[0, np.cumsum([len(s) for s in slots])]
        dense = np.array([np.frombuffer(r[2]) for r in table])
        model.fit(np.concatenate(slots), at, dense, grade)
    else:
        model.start = -5.0
        model.steps[:] = -5.0
    return model


def score(docs: DataFrame, model: CumulativeLink) -> DataFrame:
    """doc_id, expected_grade, p_tail of every document."""
    # 2**BITS weights: one megabyte, whatever the corpus
    shared = docs.sparkSession.sparkContext.broadcast((model.words, model.dense, model.start, model.steps))

    def run(batches):
        fitted = CumulativeLink()
        fitted.words, fitted.dense, fitted.start, fitted.steps = shared.value
        for whole in batches:
            for batch in slices(whole, "text", 4 << 20):
                grade, tail = fitted.predict(batch.column(1))
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(grade, pa.float64()), pa.array(tail, pa.float64())], names=["doc_id", "expected_grade", "p_tail"])

    return runtime.id_text(docs).mapInArrow(run, SCORES)


def op10_ordinal_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Expected grade and tail probability of all documents; kept: the top grade is the likelier outcome."""
    docs = runtime.documents(spark, sf_dir)
    model = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    out = score(docs, model)
    return out.select("doc_id", F.round("expected_grade", 6).alias("expected_grade"), F.round("p_tail", 6).alias("p_tail"), (F.col("p_tail") >= 0.5).alias("kept"))
