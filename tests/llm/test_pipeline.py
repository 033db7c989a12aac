"""The pipeline against its parts, stage by stage."""

from conftest_llm import ODD
from test_operators import components

import corpus_pipeline
from rangeguide.llm import quality_rules


def test_stages_on_odd_rows(spark, odd, tmp_path):
    docs = spark.read.parquet(f"{odd}/documents.parquet")
    columns = docs.columns
    seen = {}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, odd).write.parquet(str(tmp_path / str(k)))
        docs = spark.read.parquet(str(tmp_path / str(k)))
        if k < len(corpus_pipeline.STAGES) - 1:
            assert docs.columns == columns, name
        seen[name] = [r.asDict() for r in docs.collect()]
    verdict = {r["doc_id"]: r["kept"] for r in quality_rules.op3_quality_rules(spark, odd).collect()}
    kept = [(d, t) for d, t in ODD if verdict[d]]
    assert sorted(map(repr, (r["doc_id"] for r in seen["quality_rules"]))) == sorted(repr(d) for d, _ in kept)
    stay = sorted(repr(d) for d, _, _, k in components(kept) if k)
    assert sorted(repr(r["doc_id"]) for r in seen["near_duplicates"]) == stay
    assert len(seen["substring_dedup"]) == len(seen["pii"]) == len(seen["length_buckets"]) == len(stay)
    text = {r["doc_id"]: r["text"] for r in seen["substring_dedup"]}
    assert "shared1 " in text[10] and "shared1 " not in text[11] and text[11].startswith("mine0 ")
    final = {r["doc_id"]: r["text"] for r in seen["pii"]}
    if 14 in final:
        assert "[EMAIL]" in final[14] and "[CARD]" in final[14] and "@" not in final[14].replace("[", "")


def test_run(spark, real):
    out = corpus_pipeline.run(spark, real[0])
    assert 0 < out.count() <= len(real[1]) and "batch" in out.columns
