"""Each operator against a brute-force version, on real rows and on odd ones."""

import collections
import math
import re
import zlib

import pytest
from conftest_llm import ODD, sha  # noqa: F401

from rangeguide.llm import bpe_codec, kneser_ney, length_buckets, media, near_duplicates, ordinal_quality, pii, quality_rules, queries, substring_dedup, token_counts, tokenizer_files


def words(t):
    return (t or "").encode().split()


@pytest.fixture(params=["odd", "real"])
def data(request, odd, real):
    return (odd, ODD) if request.param == "odd" else real


def rows(df):
    return [r.asDict() for r in df.collect()]


def by_id(got, columns):
    return sorted((tuple(r[c] for c in columns) for r in got), key=repr)


@pytest.mark.parametrize("name", sorted(queries.queries()))
def test_empty_table(spark, empty, name):
    assert queries.queries()[name](spark, empty).count() == 0


# -- PII ---------------------------------------------------------------------------------------------


def base_spans(t):
    out = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t):
        if all(int(x) <= 255 for x in m.group().split(".")):
            out.append((m.start(), 1, m.end()))
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
        d = re.sub("[ -]", "", m.group())
        if 12 <= len(d) <= 19 and sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(d))) % 10 == 0:
            out.append((m.start(), 2, m.end()))
    for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t):
        if 9 <= sum(c in "0123456789" for c in m.group()) <= 15:
            out.append((m.start(), 3, m.end()))
    return sorted(out)


def test_pii(spark, data):
    folder, docs = data
    want = []
    for d, t in docs:
        s = base_spans(t or "")
        shown = ",".join(f"{pii.KINDS[k]}:{a}:{e}" for a, k, e in s)
        want.append((d, *[sum(k == j for _, j, _ in s) for k in range(4)], sha(shown.encode())))
    got = rows(pii.op1_pii(spark, folder))
    assert by_id(got, ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256"]) == sorted(want, key=repr)


def test_pii_plan_is_native(spark, real):
    plan = pii.op1_pii(spark, real[0])._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


def test_pii_added_spans(spark):
    texts = [(1, "Tel. (482) 555-7163 please"), (2, "mail john.doe (at) example (dot) com now"), (3, "published 12.05.2020 on page 12-14"), (4, "invoice no. 978-3-16-148410")]
    got = {r["doc_id"]: r["text"] for r in pii.stage(spark, spark.createDataFrame(texts, "doc_id long, text string"), "").collect()}
    assert got[1] == "Tel. [PHONE] please" and got[2] == "mail [EMAIL] now"
    assert got[3] == texts[2][1] and got[4] == texts[3][1]


# -- media -------------------------------------------------------------------------------------------


def test_media(spark, data):
    folder, docs = data
    want = []
    for d, t in docs:
        b = (t or "").encode()
        p = b + b"\xff" * (max(576, -(-len(b) // 576) * 576) - len(b))
        w = media.encode_wav(p)
        assert media.decode_wav(w) == p
        want.append((d, len(b), len(p), sha(p), zlib.crc32(p[-32:]), len(w), sha(w)))
    got = rows(media.op2_media_columns(spark, folder))
    assert by_id(got, ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256"]) == sorted(want, key=repr)
    of = collections.defaultdict(set)
    text = dict(docs)
    for r in got:
        of[text[r["doc_id"]] or ""].add(r["feature"])
    assert all(len(x) == 1 for x in of.values())


# -- quality rules -------------------------------------------------------------------------------------


def test_quality_counts(spark, data):
    folder, docs = data
    want = []
    for d, t in docs:
        t = t or ""
        w = words(t)
        n = len(w)
        seen = collections.Counter(tuple(w[i : i + 5]) for i in range(n - 4))
        hit = [False] * n
        for i in range(n - 4):
            if seen[tuple(w[i : i + 5])] > 1:
                hit[i : i + 5] = [True] * 5
        lines = [x for x in t.split("\n") if x.encode().strip()]
        rep = sum(hit)
        failed = n < 10 or 100 * rep > 20 * n
        want.append((d, n, sum(len(x.decode()) for x in w), sum(t.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), rep, failed))
    got = rows(quality_rules.op3_quality_rules(spark, folder))
    assert by_id(got, ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"]) == sorted(want, key=repr)
    assert all(not (r["kept"] and r["base_failed"]) for r in got)


def test_label_model_finds_accuracies():
    import numpy as np

    draw = np.random.default_rng(1)
    truth = draw.random(20_000) < 0.7
    right = np.array([0.9, 0.8, 0.75, 0.6, 0.85])
    votes = np.where(draw.random((20_000, 5)) < right, truth[:, None], ~truth[:, None]).astype(int)
    votes[draw.random(votes.shape) < 0.3] = -1
    accuracy, _, share = quality_rules.fit_label_model(votes, np.ones(len(votes)))
    assert abs(share - 0.7) < 0.03 and np.abs(accuracy.mean(axis=1) - right).max() < 0.03


# -- near duplicates -------------------------------------------------------------------------------------


def components(docs, percent=85):
    sets = {}
    for d, t in docs:
        w = (t or "").encode().lower().split()
        sets[d] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()
    ids = sorted(d for d in sets if d is not None)
    root = {d: d for d in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, a in enumerate(ids):
        for b in ids[:i]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return [(d, len(sets[d]), find(d) if d is not None else None, d is None or find(d) == d) for d, _ in docs]


def test_near_duplicates(spark, data):
    folder, docs = data
    got = rows(near_duplicates.op4_near_duplicates(spark, folder))
    assert by_id(got, ["doc_id", "n_shingles", "component_id", "kept"]) == sorted(components(docs), key=repr)


def test_large_group_goes_through_blocks(spark, monkeypatch, tmp_path):
    import random

    draw = random.Random(2)
    base = [f"w{i}" for i in range(120)]
    docs = []
    for d in range(150):
        w = list(base)
        for _ in range(draw.randint(0, 8)):
            w[draw.randrange(120)] = f"n{draw.randrange(10**6)}"
        docs.append((d, " ".join(w)))
    monkeypatch.setattr(near_duplicates, "SMALL", 8)
    monkeypatch.setattr(near_duplicates, "BLOCK_DOCS", 40)
    df = spark.createDataFrame(docs, "doc_id long, text string")
    got = rows(near_duplicates.near_duplicates(df))
    assert by_id(got, ["doc_id", "n_shingles", "component_id", "kept"]) == sorted(components(docs), key=repr)


def test_estimates_are_close():
    import numpy as np
    import pyarrow as pa

    a = " ".join(f"a{i}" for i in range(2000))
    b = " ".join(f"a{i}" for i in range(400, 2400))
    values, at = near_duplicates.shingle_sets(pa.array([a, b, "z " + a]))
    regs = near_duplicates.registers(values, at)
    n = np.diff(at).astype(float)
    truth = len(set(values[: at[1]]) & set(values[at[1] : at[2]])) / len(set(values[: at[2]]))
    assert abs(near_duplicates.estimate(regs[0], regs[1], n[0], n[1]) - truth) < 0.15
    assert list(near_duplicates.leading_zeros(np.array([0, 1, 2**63, 2**40], dtype=np.uint64))) == [64, 63, 0, 23]


# -- tokenizers ------------------------------------------------------------------------------------------


def test_bpe_codec(spark, data):
    import tiktoken

    folder, docs = data
    ranks = tokenizer_files.load_ranks(tokenizer_files.path(bpe_codec.FILE))
    lib = tiktoken.Encoding("own", pat_str=tokenizer_files.pattern(), mergeable_ranks=ranks, special_tokens={})
    want = []
    for d, t in docs:
        ids = lib.encode_ordinary(t or "")
        want.append((d, len(ids), sha(b"".join(i.to_bytes(4, "little") for i in ids)), sha((t or "").encode())))
    got = rows(bpe_codec.op5_bpe_codec(spark, folder))
    assert by_id(got, ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]) == sorted(want, key=repr)


def test_prefix_table_appends_and_edits():
    import random

    vocabulary = bpe_codec.Vocabulary(tokenizer_files.load_ranks(tokenizer_files.path(bpe_codec.FILE)))
    draw = random.Random(5)
    text = "".join(draw.choice("etaoinshr") for _ in range(400)).encode()
    whole = bpe_codec.PrefixTable(vocabulary, text)
    assert whole.ids() == vocabulary.merge(text)
    grown = bpe_codec.PrefixTable(vocabulary)
    for i in range(0, 400, 37):
        grown.append(text[i : i + 37])
    assert grown.ids() == whole.ids()
    for start, stop, new in ((100, 103, b"zzz"), (0, 5, b""), (390, 394, b"qqqqqq"), (200, 200, b"inserted")):
        edited = text[:start] + new + text[stop:]
        table = bpe_codec.PrefixTable(vocabulary, text)
        done = table.replace(start, stop, new)
        assert table.data == edited and table.ids() == vocabulary.merge(edited)
        assert done < len(edited)


def test_token_counts(spark, data):
    from tokenizers import Tokenizer

    folder, docs = data
    lib = Tokenizer.from_file(tokenizer_files.path(token_counts.FILE))
    want = [(d, len((t or "").encode()), n := len(lib.encode(t or "", add_special_tokens=False).ids), n > 512) for d, t in docs]
    got = rows(token_counts.op9_token_counts(spark, folder))
    assert by_id(got, ["doc_id", "n_bytes", "n_tokens", "over_limit"]) == sorted(want, key=repr)


# -- packing -----------------------------------------------------------------------------------------------


def test_packing(spark, data):
    folder, docs = data
    got = rows(length_buckets.op6_length_buckets(spark, folder))
    want = sorted(((d, len((t or "").encode()) + 1) for d, t in docs), key=repr)
    assert by_id(got, ["doc_id", "n_tokens"]) == want
    batches = collections.defaultdict(list)
    for r in got:
        assert r["padding"] == r["bucket_tokens"] - r["n_tokens"] >= 0
        batches[r["batch"]].append(r)
    for b in batches.values():
        assert len({r["slot"] for r in b}) == len(b) and len({r["bucket"] for r in b}) == 1
        assert len(b) == 1 or len(b) * b[0]["bucket_tokens"] <= length_buckets.BUDGET


def test_boundaries_are_optimal():
    import itertools

    import numpy as np

    lengths = [3, 3, 4, 9, 10, 10, 11, 30, 31, 100]
    count = collections.Counter(lengths)
    bins = np.array([(k, n, k * n, k) for k, n in sorted(count.items())], dtype=np.int64)
    for k in (1, 2, 3, 4):
        tops = sorted(count)
        best = min(sum(min(t for t in (*c, tops[-1]) if t >= x) - x for x in lengths) for c in itertools.combinations(tops, k - 1))
        assert length_buckets.choose(bins, k).padding == best


# -- substring dedup -----------------------------------------------------------------------------------------


def test_substring_dedup(spark, data):
    folder, docs = data
    docs = list(dict(sorted(((d, t) for d, t in docs if d is not None), key=lambda x: x[0])).items()) + [(d, t) for d, t in docs if d is None]
    seen, want = set(), {}
    for d, t in docs:
        w = words(t)
        gone = [False] * len(w)
        for i in range(len(w) - 19):
            key = tuple(w[i : i + 20])
            if d is not None and key in seen:
                gone[i : i + 20] = [True] * 20
            if d is not None:
                seen.add(key)
        kept = [x for x, g in zip(w, gone, strict=True) if not g]
        want[d] = (d, len(w), sum(gone), sha(b" ".join(kept)))
    got = rows(substring_dedup.op7_substring_dedup(spark, folder))
    assert all(tuple(r[c] for c in ("doc_id", "n_words", "n_removed", "kept_sha256")) == want[r["doc_id"]] for r in got)


def test_cover_and_period():
    p = substring_dedup.PERIOD
    assert {(a - b) % p for a in substring_dedup.COVER for b in substring_dedup.COVER} == set(range(p))


# -- language model --------------------------------------------------------------------------------------------


def reference_model(docs, stored_from):
    tokens = [(d, (t or "").encode().lower().split() + [b"\0end"]) for d, t in docs]
    held = [d is not None and zlib.crc32(str(d).encode()) % 7 == 2 for d, _ in tokens]
    c, pairs, texts = collections.Counter(), collections.Counter(), 0
    for (_, t), h in zip(tokens, held, strict=True):
        if not h:
            texts += 1
            c.update(t)
            pairs.update(zip([b"\0start", *t[:-1]], t, strict=True))
    n, v = sum(c.values()), len(c)
    total = {**c, b"\0start": texts}
    pre = collections.Counter(w for _, w in pairs)
    coc, low_coc = collections.Counter(pairs.values()), collections.Counter(pre.values())
    high = (0, *kneser_ney.discounts(*[coc[k] for k in (1, 2, 3, 4)]))
    low = (0, *kneser_ney.discounts(*[low_coc[k] for k in (1, 2, 3, 4)]))
    spare = sum(low[min(k, 3)] * m for k, m in low_coc.items()) / len(pairs)
    taken = collections.Counter()
    for (a, _), k in pairs.items():
        if k >= stored_from:
            taken[a] += k - high[min(k, 3)]

    def p(a, w):
        one = max(pre[w] - low[min(pre[w], 3)], 0) / len(pairs) + spare / (v + 1)
        m = total.get(a, 0)
        if not m:
            return one
        k = pairs.get((a, w), 0)
        k = k if k >= stored_from else 0
        return max(k - high[min(k, 3)], 0) / m + (1 - taken[a] / m) * one

    out = []
    for (d, t), h in zip(tokens, held, strict=True):
        base = sum(math.log10((c[w] + 1) / (n + v + 1)) for w in t)
        out.append((d, h, len(t), sum(c[w] > 0 for w in t), n, base, sum(math.log10(p(a, w)) for a, w in zip([b"\0start", *t[:-1]], t, strict=True))))
    return out, p, c


@pytest.mark.parametrize("stored_from", [1, 2])
def test_kneser_ney(spark, data, stored_from):
    folder, docs = data
    want, p, c = reference_model(docs, stored_from)
    split = kneser_ney.split(spark.read.parquet(f"{folder}/documents.parquet"))
    model = kneser_ney.fit(split.where("not held_out"), stored_from)
    got = [tuple(r) for r in kneser_ney.score(split, model).collect()]
    assert len(got) == len(want)
    key = lambda x: (str(x[0]), x[2])
    for g, w in zip(sorted(got, key=key), sorted(want, key=key), strict=True):
        assert g[:4] == w[:4] and g[4] == pytest.approx(w[5], abs=1e-6) and g[5] == pytest.approx(w[6], abs=1e-6)
    assert model.n == want[0][4]
    for a in list(c)[:2]:
        assert sum(p(a, w) for w in c) + p(a, b"\1unknown") == pytest.approx(1)


# -- quality classifier ----------------------------------------------------------------------------------------


def test_ordinal_held_out(spark):
    import numpy as np
    import pyarrow as pa

    from pyspark.sql import functions as F

    folder = "/root/testdata/sf0.1"
    t = spark.read.parquet(f"{folder}/documents.parquet").join(spark.read.parquet(f"{folder}/labels.parquet"), "doc_id").orderBy("doc_id").select("text", "quality", "toxic", F.lit(1)).collect()
    grade = np.array([r[1] + 1 - r[2] for r in t])
    slots, at, dense = ordinal_quality.features(pa.array([r[0] for r in t]))
    held = np.arange(len(t)) % 4 == 0
    train = np.flatnonzero(~held)
    model = ordinal_quality.CumulativeLink()
    model.fit(np.concatenate([slots[at[i] : at[i + 1]] for i in train]), np.r_[0, np.cumsum(at[train + 1] - at[train])], dense[train], grade[train])
    below = model.at_most(model.latent(slots, at, dense))
    guess = (below < 0.5).sum(axis=1)
    assert (guess == grade)[held].mean() > 0.88
    assert (1 - below[held & (grade == 2), -1] >= 0.5).mean() > 0.97
    assert np.all(np.diff(model.thresholds()) > 0)


def test_ordinal_rows(spark, odd):
    got = rows(ordinal_quality.op10_ordinal_quality(spark, odd))
    assert sorted(map(repr, (r["doc_id"] for r in got))) == sorted(repr(d) for d, _ in ODD)
    assert all(0 <= r["p_tail"] <= 1 and 0 <= r["expected_grade"] <= 2 for r in got)
