import corpus_pipeline
from loopsql.llm.common import staged

COLUMNS = list(corpus_pipeline.COLUMNS)


def test_stages_in_order(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        docs = staged(stage(spark, docs, data), f"test-{name}")
        kept[name] = docs
        if name != "packing":
            assert docs.columns == COLUMNS
        if name in ("language", "near_duplicates"):
            assert docs.exceptAll(before.select(*COLUMNS)).count() == 0
        if name == "secrets":
            assert docs.count() == before.count()
            assert docs.where("text rlike 'token = \"[0-9a-f]{40}'").count() == 0
            changed = docs.exceptAll(before.select(*COLUMNS))
            assert changed.count() == before.where("text rlike 'token = \"[0-9a-f]{40}'").count()
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language", "near_duplicates", "secrets", "mixing", "packing"]
    assert kept["packing"].count() == kept["mixing"].count()
    assert kept["near_duplicates"].select("text").distinct().count() == kept["near_duplicates"].count()
    assert kept["language"].count() >= 0.98 * spark.read.parquet(f"{data}/documents.parquet").count()


def test_run_takes_edges(spark, docs, tmp_path):
    docs.select(*COLUMNS).write.parquet(f"{tmp_path}/documents.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).columns == ["doc_id", "length", "bucket_length", "batch_id", "place"]


def test_run_on_an_empty_table(spark, no_docs, tmp_path):
    no_docs.select(*COLUMNS).write.parquet(f"{tmp_path}/documents.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
