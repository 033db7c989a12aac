"""Quality rules by weak supervision.

Rules look at a text's counts and vote good (1), bad (0) or abstain (-1).  How far a rule can be
trusted is not written down: expectation-maximisation estimates each rule's accuracy on good and
on bad texts, and the share of good texts, from how the rules agree and disagree over the whole
corpus.  A text is kept if its posterior probability of being good is at least one half and it does
not fail the base rules.

What EM reads is the number of documents with each pattern of votes.  There are 3**rules patterns
at most, whatever the corpus's size, so these counts (not documents) go to the driver and the
posterior of each pattern comes back as a literal map.

Null or empty text: no words, so the base rules fail and it is not kept.  Null id: judged like any other.  Rows that
repeat an id or a whole row: each is counted and judged by itself.  Very long texts are read whole.  Other columns
are not read, so their names do not matter.  Empty table: no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import runtime
from .words import SPACE, U, Words, mix, slices, windows, inside

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_letters", "n_bangs", "n_short", "n_unique", "n_bare", "n_tailed")
SCHEMA = "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS)
WINDOW = 5

_SYMBOL = np.zeros(256, dtype=bool)
_SYMBOL[list(b"#*$%&|<>")] = True
_MARK = np.zeros(256, dtype=bool)  # ends of words that running text has seldom
_MARK[list(b"#*$%&|<>!=+~^@/")] = True


def _per_text(flags: np.ndarray, at: np.ndarray) -> np.ndarray:
    total = np.zeros(len(flags) + 1, dtype=np.int64)
    np.cumsum(flags, out=total[1:])
    return total[at[1:]] - total[at[:-1]]


def _lines(data: bytes) -> tuple[int, int]:
    """Lines with a word, and how many of them equal an earlier one."""
    seen = [x for x in data.split(b"\n") if x.strip()]
    return len(seen), len(seen) - len(set(seen))


def text_counts(texts: pa.Array) -> dict[str, np.ndarray]:
    """The counts of COUNTS for each text."""
    w = Words(texts)
    data, at = w.data, w.at
    head = (data & 0xC0) != 0x80
    out = {"n_words": w.counts()}
    out["word_chars"] = _per_text(head & ~SPACE[data], at)
    out["n_symbols"] = _per_text(_SYMBOL[data], at)
    raw = data.tobytes()
    lines = [_lines(raw[a:b]) for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
    out["n_lines"], out["n_dup_lines"] = np.array(lines, dtype=np.int64).reshape(-1, 2).T
    h, doc = w.hashes(), w.doc_of()
    salt = mix(doc.astype(np.uint64) + U(1))
    covered = np.zeros(len(h) + 1, dtype=np.int64)
    run = windows(h, WINDOW)
    ok = inside(w.first, WINDOW)
    with np.errstate(over="ignore"):
        _, where, times = np.unique((run + salt[: len(run)])[ok], return_inverse=True, return_counts=True)
        first = np.flatnonzero(ok)[times[where] > 1]
        np.add.at(covered, first, 1)
        np.add.at(covered, first + WINDOW, -1)
        out["n_repeat_words"] = _per_text(np.cumsum(covered)[:-1] > 0, w.first)
        unique = np.unique(mix(h + salt), return_index=True)[1]
    out["n_unique"] = np.bincount(doc[unique], minlength=len(texts))
    upper = (data >= 65) & (data <= 90)
    out["n_upper"] = _per_text(upper, at)
    out["n_letters"] = _per_text(upper | ((data >= 97) & (data <= 122)), at)
    out["n_bangs"] = _per_text(data == 33, at)
    letter = (upper | ((data >= 97) & (data <= 122)) | (data >= 128)).astype(np.int64)
    total = np.r_[0, np.cumsum(letter)]
    bare = total[w.ends] == total[w.starts]
    out["n_bare"] = _per_text(bare, w.first)
    out["n_short"] = _per_text(((w.ends - w.starts) <= 3) & ~bare, w.first)
    out["n_tailed"] = _per_text(_MARK[data[w.ends - 1]], w.first)
    return out


def _count(batches):
    for whole in batches:
        for batch in slices(whole, "text", 1 << 20):
            got = text_counts(batch.column(1))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(got[c], pa.int64()) for c in COUNTS)], names=["doc_id", *COUNTS])


def counts(docs: DataFrame) -> DataFrame:
    """Counts of each whole text, one row for each document."""
    return runtime.arrow_map(runtime.id_text(docs), _count, SCHEMA)


def base_failed() -> F.Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def _rule(bad: F.Column, good: F.Column) -> F.Column:
    return F.when(bad, F.lit(0)).when(good, F.lit(1)).otherwise(F.lit(-1))


def rules() -> dict[str, F.Column]:
    """Votes as expressions over COUNTS: 0 bad, 1 good, -1 abstain."""
    n = F.col("n_words")

    def share(x: str, of: str = "n_words") -> F.Column:
        return F.when(F.col(of) > 0, F.col(x) / F.col(of)).otherwise(0.0)

    never = F.lit(False)
    return {
        "length": _rule(n < 10, n >= 60),
        "symbols": _rule(share("n_symbols") > 0.1, never),
        "bare_words": _rule(share("n_bare") > 0.1, never),
        "marked_ends": _rule(share("n_tailed") > 0.25, never),
        "repeats": _rule(share("n_repeat_words") > 0.2, never),
        "lines": _rule(share("n_dup_lines", "n_lines") > 0.3, never),
        "shouting": _rule(share("n_upper", "n_letters") > 0.4, never),
        "case": _rule(share("n_upper", "n_letters") > 0.3, (n > 0) & (share("n_upper", "n_letters") < 0.1)),
        "bangs": _rule(share("n_bangs") > 0.2, never),
        "word_length": _rule((share("word_chars") < 2.5) | (share("word_chars") > 12), (share("word_chars") >= 3.5) & (share("word_chars") <= 7)),
        "short_words": _rule((n >= 20) & (share("n_short") < 0.12), share("n_short") > 0.25),
        "variety": _rule((n >= 20) & (share("n_unique") < 0.2), (n >= 20) & (share("n_unique") > 0.45)),
        "plain_ends": _rule(share("n_tailed") > 0.15, (n > 0) & (share("n_tailed") < 0.02)),
    }


def fit_label_model(votes: np.ndarray, weight: np.ndarray, rounds: int = 200, prior: float = 0.8, strength: float = 20.0) -> tuple[np.ndarray, np.ndarray, float]:
    """Expectation-maximisation for rules that vote independently given the truth.

    votes: patterns x rules of -1, 0, 1; weight: documents with that pattern.  Returns the
    accuracy of each rule on bad and on good texts (rules x 2) and the share of good texts.
    A weak Beta prior (mean 0.8) keeps the two classes from trading places and rules with few
    votes from running to 0 or 1.
    """
    spoke = votes >= 0
    accuracy = np.full((votes.shape[1], 2), 0.8)
    share = prior
    for _ in range(rounds):
        good = posterior(votes, accuracy, share)
        old = accuracy.copy()
        for k in (0, 1):
            mass = (weight * (good if k else 1 - good))[:, None] * spoke
            accuracy[:, k] = ((mass * (votes == k)).sum(0) + 0.8 * strength) / (mass.sum(0) + strength)
        share = ((weight * good).sum() + prior * strength) / (weight.sum() + strength)
        if np.abs(accuracy - old).max() < 1e-9:
            break
    return accuracy, np.array(share), float(share)


def posterior(votes: np.ndarray, accuracy: np.ndarray, share: float) -> np.ndarray:
    """Probability of being good for each pattern of votes."""
    accuracy = np.clip(accuracy, 1e-6, 1 - 1e-6)
    log = np.tile(np.log([1 - share, share]), (len(votes), 1))
    for k in (0, 1):
        right, wrong = np.log(accuracy[:, k]), np.log(1 - accuracy[:, k])
        log[:, k] += np.where(votes == k, right, np.where(votes >= 0, wrong, 0)).sum(1)
    return 1 / (1 + np.exp(np.clip(log[:, 0] - log[:, 1], -700, 700)))


_PATTERN = "_votes"


def _voted(counted: DataFrame) -> DataFrame:
    return counted.withColumn(_PATTERN, F.concat(*[(r + 1).cast("string") for r in rules().values()]))


def fit(counted: DataFrame) -> DataFrame:
    """(_votes, p_good): the posterior of each pattern of votes that occurs."""
    seen = _voted(counted).groupBy(_PATTERN).count().collect()  # 3**rules rows at most
    rows = [("-", 0.0)]
    if seen:
        votes = np.array([[int(c) - 1 for c in r[0]] for r in seen])
        accuracy, _, share = fit_label_model(votes, np.array([r[1] for r in seen], dtype=float))
        rows = [(r[0], float(g)) for r, g in zip(seen, posterior(votes, accuracy, share), strict=True)]
    return counted.sparkSession.createDataFrame(rows, f"{_PATTERN} string, p_good double")


def judge(counted: DataFrame, posteriors: DataFrame, threshold: float = 0.5) -> DataFrame:
    """Add base_failed, p_good and kept to a table of counts."""
    out = _voted(counted).join(F.broadcast(posteriors), _PATTERN, "left").drop(_PATTERN)  # 3**rules rows at most
    failed = base_failed()
    return out.withColumn("base_failed", failed).withColumn("kept", ~failed & (F.coalesce("p_good", F.lit(0.0)) >= threshold))


def quality(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """One row for each document: its counts, base_failed, p_good, kept.  Counts are written once."""
    counted = runtime.cut(counts(docs))
    return judge(counted, fit(counted), threshold)


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality verdicts for all of documents."""
    return quality(runtime.documents(spark, sf_dir)).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", F.round("p_good", 6).alias("p_good")
    )


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the documents that are kept, with the columns they came with.

    Texts are counted twice, once for the patterns of votes and once beside the rows: nothing the size of
    the corpus is written in between, no join is needed, and repeated ids do no harm.
    """
    posteriors = fit(counts(docs))
    return judge(counts_with_rows(docs), posteriors).where("kept").select(*[F.col(f"_row.`{c}`").alias(c) for c in docs.columns])


def counts_with_rows(docs: DataFrame) -> DataFrame:
    """Counts beside each whole row of docs (as column _row)."""
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), F.col("text").cast("string").alias("text"))

    def run(batches):
        for whole in batches:
            for batch in slices(whole, "text", 1 << 20):
                got = text_counts(batch.column(1))
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(got[c], pa.int64()) for c in COUNTS)], names=["_row", *COUNTS])

    kind = packed.schema["_row"].dataType.simpleString()
    return packed.mapInArrow(run, f"_row {kind}, " + ", ".join(f"{c} long" for c in COUNTS))
