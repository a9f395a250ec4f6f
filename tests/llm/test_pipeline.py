from collections import Counter, defaultdict

import corpus_pipeline
from recurra.llm import packing


def test_stages_on_odd_rows(spark, odd_wide, nothing, tmp_path):
    for name, df in (("odd", odd_wide), ("nothing", nothing)):
        docs = df
        for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
            out = stage(spark, docs, "")
            if k < len(corpus_pipeline.STAGES) - 1:
                assert out.columns == df.columns
            path = str(tmp_path / f"{name}{k}")
            out.write.parquet(path)
            docs = spark.read.parquet(path)
        assert (docs.count() == 0) == (name == "nothing")


def test_run_takes_effect(spark):
    sf = "/root/testdata/sf0.01"
    rows = corpus_pipeline.run(spark, sf).collect()
    at = defaultdict(int)
    for r in rows:
        at[r.sequence_id] += r.length
    assert max(at.values()) <= packing.CAPACITY
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    groups = Counter(texts[d] for d in {r.doc_id for r in rows})
    assert max(groups.values()) == 1 and len(groups) < len(set(texts.values()))
