"""Verdicts, scores, boundaries and the whole pipeline against plain versions of them."""

import collections
import itertools
import math
import re

import numpy as np
import pyarrow as pa
import pytest
from conftest_llm import ODD
from test_operators import base_spans, components, rows, words

import corpus_pipeline
from rangeguide.llm import components as graph
from rangeguide.llm import kneser_ney, length_buckets, near_duplicates, ordinal_quality, pii, quality_rules


def test_packing_boundaries_have_the_least_padding(spark):
    """The query's own boundaries against a plain dynamic programme over single lengths."""
    draw = np.random.default_rng(3)
    docs = [(i, "x" * int(n)) for i, n in enumerate(np.r_[draw.integers(1, 40, 200), draw.integers(300, 1000, 100)])]
    got = rows(length_buckets.pack(spark.createDataFrame(docs, "doc_id long, text string"), buckets=5))
    lengths = sorted(len(t) + 1 for _, t in docs)
    count = collections.Counter(lengths)
    tops = sorted(count)

    def cost(i, j):
        return sum(count[x] * (tops[j - 1] - x) for x in tops[i:j])

    best = {0: 0}
    for _ in range(5):
        best = {j: min(best[i] + cost(i, j) for i in best if i < j) for j in range(1, len(tops) + 1) if any(i < j for i in best)}
    assert sum(r["padding"] for r in got) == best[len(tops)]
    assert sorted(r["n_tokens"] for r in got) == lengths


def plain_votes(spark, folder):
    counted = quality_rules.counts(spark.read.parquet(f"{folder}/documents.parquet"))
    names = list(quality_rules.rules())
    got = counted.select("doc_id", "n_words", "n_repeat_words", *[r.alias(k) for k, r in quality_rules.rules().items()]).collect()
    return [(r["doc_id"], r["n_words"] < 10 or 100 * r["n_repeat_words"] > 20 * r["n_words"], tuple(r[k] for k in names)) for r in got]


def plain_posteriors(votes):
    """Expectation-maximisation one document at a time, with the priors that the operator documents."""
    share, n = 0.8, len(votes[0])
    right = [[0.8, 0.8] for _ in range(n)]
    for _ in range(200):
        good = []
        for v in votes:
            odds = math.log(share) - math.log(1 - share)
            for k, x in enumerate(v):
                if x >= 0:
                    odds += math.log(right[k][1] if x == 1 else 1 - right[k][1]) - math.log(right[k][0] if x == 0 else 1 - right[k][0])
            good.append(1 / (1 + math.exp(-odds)))
        old = [list(r) for r in right]
        for k in range(n):
            for c in (0, 1):
                mass = [g if c else 1 - g for g, v in zip(good, votes, strict=True) if v[k] >= 0]
                agree = [g if c else 1 - g for g, v in zip(good, votes, strict=True) if v[k] == c]
                right[k][c] = (sum(agree) + 16.0) / (sum(mass) + 20.0)
        share = (sum(good) + 16.0) / (len(votes) + 20.0)
        if max(abs(a - b) for r, o in zip(right, old, strict=True) for a, b in zip(r, o, strict=True)) < 1e-9:
            break
    return good


@pytest.mark.parametrize("which", ["odd", "real"])
def test_quality_verdicts(spark, odd, real, which):
    folder = odd if which == "odd" else real[0]
    seen = plain_votes(spark, folder)
    good = plain_posteriors([v for _, _, v in seen])
    want = sorted(((d, not failed and g >= 0.5, round(g, 4)) for (d, failed, _), g in zip(seen, good, strict=True)), key=repr)
    got = sorted(((r["doc_id"], r["kept"], round(r["p_good"], 4)) for r in rows(quality_rules.op3_quality_rules(spark, folder))), key=repr)
    assert [x[:2] for x in got] == [x[:2] for x in want]
    assert all(abs(a[2] - b[2]) < 2e-3 for a, b in zip(got, want, strict=True))


def test_ordinal_scores(spark, odd):
    """Scores of the fitted model, from words in plain dictionaries and shares counted one text at a time."""
    docs, labels = spark.read.parquet(f"{odd}/documents.parquet"), spark.read.parquet(f"{odd}/labels.parquet")
    model = ordinal_quality.fit(docs, labels.withColumn("quality", labels["quality"] * 1))
    model.words += np.linspace(-0.5, 0.5, len(model.words), dtype=np.float32)  # so that every word counts
    low, high = model.thresholds()
    slot = {}
    want = []
    for d, t in ODD:
        t = t or ""
        w, b = words(t), t.encode()
        seen = set(re.findall(rb"[a-z\x80-\xff]+", bytes(x + 32 if 65 <= x <= 90 else x for x in b)))
        for x in seen - slot.keys():
            try:
                slot[x] = int(ordinal_quality.features(pa.array([x.decode()]))[0][0])
            except UnicodeDecodeError:
                slot[x] = None
        if any(slot[x] is None for x in seen):
            continue
        n = max(len(w), 1)
        windows = collections.Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
        hit = {j for i in range(len(w) - 4) if windows[tuple(w[i : i + 5])] > 1 for j in range(i, i + 5)}
        lines = [x for x in b.split(b"\n") if x.strip()]
        letters = sum(chr(x).isalpha() for x in b if x < 128)
        bare = [all(x < 128 and not chr(x).isalpha() for x in v) for v in w]
        dense = [
            len(hit) / n, min(sum(b.count(c) for c in b"#*$%&|<>") / n, 1), (len(lines) - len(set(lines))) / max(len(lines), 1),
            sum(65 <= x <= 90 for x in b) / max(letters, 1), min(b.count(b"!") / n, 2), sum(len(v) <= 3 and not e for v, e in zip(w, bare, strict=True)) / n,
            len(set(w)) / n, min(math.log1p(len(w)) / 8, 1), 1.0,
        ]
        z = sum(float(model.words[k]) for k in {slot[x] for x in seen}) + sum(a * c for a, c in zip(dense, model.dense, strict=True))
        p0, p1 = (1 / (1 + math.exp(-(c - z))) for c in (low, high))
        want.append((repr(d), t, 2 - p0 - p1, 1 - p1))
    scored = {(repr(r["doc_id"])): r for r in rows(ordinal_quality.score(docs, model))}
    assert len(want) >= len(ODD) - 2
    for d, _, grade, tail in want:
        assert scored[d]["expected_grade"] == pytest.approx(grade, abs=1e-4) and scored[d]["p_tail"] == pytest.approx(tail, abs=1e-4)


def test_pii_spans_hold_the_base_and_do_not_overlap_what_was_added(spark, odd):
    for r, (_, t) in zip(sorted(rows(pii.op1_pii(spark, odd)), key=lambda r: repr(r["doc_id"])), sorted(ODD, key=lambda x: repr(x[0])), strict=True):
        spans = [tuple(x.split(":")) for x in r["spans"].split(",")] if r["spans"] else []
        spans = [(int(a), pii.KINDS.index(k), int(e)) for k, a, e in spans]
        base = base_spans(t or "")
        assert set(base) <= set(spans)
        added = [s for s in spans if s not in base]
        assert not any(a < f and b < e for a, _, e in added for b, _, f in base)
        assert not any(a[0] < b[2] and b[0] < a[2] for a, b in itertools.combinations(added, 2))


def test_pii_of_a_text_full_of_spans(spark):
    kinds = ["a.b{}@c.example", "10.0.{}.1", "Tel. (482) 555-{:04d}", "+1 (482) 555-{:04d}"]
    text = " and ".join(kinds[i % 4].format(i % 250) for i in range(20_000))
    got = pii.stage(spark, spark.createDataFrame([(1, text)], "doc_id long, text string"), "").first()["text"]
    assert got.count("[") == 20_000 and got.startswith("[EMAIL] and [IP] and Tel. [PHONE] and [PHONE] and ") and "555" not in got


def test_stars_have_the_same_components():
    draw = np.random.default_rng(1)
    for n, m in ((10, 8), (1000, 900), (20_000, 24_000)):
        a, b = draw.integers(0, n, m), draw.integers(0, n, m)
        a, b = a[a != b], b[a != b]
        parent = list(range(n))

        def find(x, parent=parent):
            while parent[x] != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        for x, y in zip(a.tolist(), b.tolist(), strict=True):
            x, y = find(x), find(y)
            parent[max(x, y)] = min(x, y)
        got = dict(zip(*(x.tolist() for x in graph.stars(a, b)), strict=True))
        assert all(got.get(x, x) == find(x) for x in {*a.tolist(), *b.tolist()})


def test_components_of_chains_hubs_and_small_chunks(spark, monkeypatch):
    monkeypatch.setattr(graph, "CHUNK", 7)
    chain = [(i, i + 1) for i in range(100, 160)]
    hub = [(500 + i, 400) for i in range(1, 90)] + [(430, 589), (2, 400)]
    loop = [(7, 7), (None, 3), (9, 8), (8, 9)]
    got = {r["node"]: r["root"] for r in graph.components(spark.createDataFrame(chain + hub + loop, "a long, b long").repartition(5)).collect()}
    assert all(got[i] == 100 for i in range(100, 161))
    assert got[400] == got[430] == got[550] == got[2] == 2 and got[9] == 8 and 7 not in got and 3 not in got


def test_members_that_miss_the_hub_are_found(spark, monkeypatch):
    """A chain of near copies (each linked to the next only), far beyond one block: the hub reaches few of them."""
    monkeypatch.setattr(near_duplicates, "SMALL", 4)
    monkeypatch.setattr(near_duplicates, "BLOCK_DOCS", 6)
    monkeypatch.setattr(near_duplicates, "REGISTER_BLOCK", 8)
    w = [f"w{i}" for i in range(300)]
    docs = []
    for d in range(40):
        docs.append((d * 7 % 41, " ".join(w)))
        w[(d * 6) % 300 : (d * 6) % 300 + 4] = [f"n{d}x{j}" for j in range(4)]
    got = rows(near_duplicates.near_duplicates(spark.createDataFrame(docs, "doc_id long, text string")))
    assert sorted((r["doc_id"], r["n_shingles"], r["component_id"], r["kept"]) for r in got) == sorted(components(docs))


def test_pipeline_and_then_every_query_of_the_session(spark, odd):
    """run() against plain versions of its stages; the language model after it, in the same driver."""
    seen = plain_votes(spark, odd)
    good = dict(zip((repr(d) for d, _, _ in seen), plain_posteriors([v for _, _, v in seen]), strict=True))
    failed = {repr(d): f for d, f, _ in seen}
    docs = [(d, t) for d, t in ODD if not failed[repr(d)] and good[repr(d)] >= 0.5]
    stay = {repr(d) for d, _, _, k in components(docs, 80) if k}
    docs = sorted(((d, t) for d, t in docs if repr(d) in stay), key=lambda x: (x[0] is None, x[0] or 0))
    starts, lengths = {}, []
    for d, t in docs:
        w = words(t)
        gone = [False] * len(w)
        for i in range(len(w) - 19):
            if d is not None and starts.setdefault(tuple(w[i : i + 20]), (d, i)) not in ((d, i),):
                gone[i : i + 20] = [True] * 20
        kept = [x for x, g in zip(w, gone, strict=True) if not g]
        lengths.append((repr(d), kept, any(gone)))
    out = rows(corpus_pipeline.run(spark, odd))
    assert sorted(repr(r["doc_id"]) for r in out) == sorted(d for d, _, _ in lengths)
    text = {repr(d): t for d, t in docs}
    size = {repr(r["doc_id"]): r["n_tokens"] for r in out}
    for d, kept, cut in lengths:
        if not cut and not base_spans(text[d]):
            assert size[d] == len(text[d].encode()) + 1
        if cut:
            assert len(b" ".join(kept)) * 0.9 <= size[d] <= len(text[d].encode())
    assert all(r["padding"] == r["bucket_tokens"] - r["n_tokens"] >= 0 for r in out)
    assert kneser_ney.op8_kneser_ney(spark, odd).count() == len(ODD)
