"""The registered queries do the whole job, not a cut of it."""

import math

import pytest
from conftest_llm import ODD
from test_operators import reference_model

from rangeguide.llm import kneser_ney, near_duplicates


def test_registered_model_stores_bigrams_seen_once(spark, odd):
    want, _, _ = reference_model(ODD, 1)
    got = [(r["doc_id"], r["n_tokens"], r["score"]) for r in kneser_ney.op8_kneser_ney(spark, odd).collect()]
    key = lambda x: (str(x[0]), x[1])
    for g, w in zip(sorted(got, key=key), sorted(((x[0], x[2], x[6]) for x in want), key=key), strict=True):
        assert g[:2] == w[:2] and g[2] == pytest.approx(w[2], abs=1e-6)


def test_stage_links_from_80_percent_and_the_query_from_85(spark):
    """Two of 100 words replaced: 86 of 106 shingles are shared, 81 percent."""
    docs = []
    for d in range(5):
        w = [f"d{d}w{i}" for i in range(100)]
        docs.append((2 * d, " ".join(w)))
        w[30], w[60] = "other", "another"
        docs.append((2 * d + 1, " ".join(w)))
    df = spark.createDataFrame(docs, "doc_id long, text string")
    assert sorted(r["doc_id"] for r in near_duplicates.stage(spark, df, "").collect()) == [0, 2, 4, 6, 8]
    assert all(r["kept"] for r in near_duplicates.near_duplicates(df).collect())


@pytest.mark.parametrize("percent", [80, 85])
def test_estimate_hardly_drops_a_pair_at_the_threshold(percent):
    t, n = percent / 100, near_duplicates.BUCKETS
    low = near_duplicates.slack(t) * n
    assert sum(math.comb(n, i) * t**i * (1 - t) ** (n - i) for i in range(n) if i < low) < 1e-11


def test_workers_give_memory_back(spark):
    """What a slice's arrays took is not kept by the worker: 200 arrays of 8 MB, freed in another order, leave little."""

    def run(batches):
        import gc
        import re

        import numpy as np
        import pyarrow as pa

        from rangeguide.llm.words import slices

        def held():
            gc.collect()
            return int(re.search(r"RssAnon:\s+(\d+)", open("/proc/self/status").read())[1]) // 1024

        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                np.ones(3 << 20)  # raises the C library's own threshold as it is freed
                before = held()
                arrays = [np.ones(1 << 20) for _ in range(50)]
                keep, tables = [np.ones(100) for _ in range(50)], [pa.array(x) for x in arrays[::5]]
                del arrays, tables
                yield pa.RecordBatch.from_arrays([pa.array([held() - before])], names=["mb"])
                del keep

    texts = spark.createDataFrame([("a b c",)], "text string")
    assert max(r["mb"] for r in texts.mapInArrow(run, "mb long").collect()) < 40
