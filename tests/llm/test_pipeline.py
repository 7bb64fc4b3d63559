import corpus_pipeline
from shapeclean.llm import simhash_golay
from shapeclean.llm.common import written


def test_stages(spark):
    sf = "/root/testdata/sf0.01"
    docs, seen = spark.read.parquet(f"{sf}/documents.parquet"), []
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES:
        before, docs = docs, written(stage(spark, docs, sf))
        seen.append((name, before.count(), docs.count()))
        if name == "simhash_near_dedup":
            again = simhash_golay.near_duplicates(docs)
            assert again.where("doc_id <> component_id").count() == 0
        if name != "packing":
            assert docs.columns == columns
    assert [a for a, _, _ in seen] == ["quality_rules", "line_dedup", "simhash_near_dedup", "decontamination", "packing"]
    assert all(b >= c for _, b, c in seen[:4]) and seen[0][1] > seen[0][2] > 700


def test_stages_on_an_empty_table(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = written(stage(spark, docs, sf))
        assert docs.count() == 0
