import corpus_pipeline as cp
from countgrove.llm import decontaminate, line_dedup, near_dedup
from countgrove.llm.support import keep


def test_stages(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    assert [n for n, _ in cp.STAGES] == ["quality", "near_dedup", "substring_dedup", "decontamination", "bpe"]
    held, before = docs, docs
    for name, stage in cp.STAGES:
        before, held = held, keep(stage(spark, held, data), f"test-{name}")
        if name != "bpe":
            assert held.columns == docs.columns and [f.dataType for f in held.schema] == [f.dataType for f in docs.schema]
        if name == "near_dedup":
            groups = near_dedup.near_duplicates(before).where("kept").select("doc_id")
            assert sorted(r[0] for r in groups.collect()) == sorted(r[0] for r in held.select("doc_id").collect())
        if name == "substring_dedup":
            assert held.count() == before.count() and held.where("n_chars <> length(text)").count() == 0
            assert line_dedup.remove_repeats(held, removed_col="again").where("size(again) > 0").count() <= 2
        if name == "decontamination":
            assert decontaminate.find_leaks(held, spark.read.parquet(f"{data}/benchmark.parquet")).count() == 0
    assert held.count() == before.count() and {"doc_id", "n_tokens", "ids"} <= set(held.columns)
    assert cp.run(spark, data).count() == held.count()


def test_null_rows_pass(spark, data):
    docs = spark.createDataFrame([(1, None, None, None, None), (None, "some words here", "en", "s", 15), (2, "", "en", "s", 0)], spark.read.parquet(f"{data}/documents.parquet").schema)
    for _, stage in cp.STAGES[1:]:
        docs = keep(stage(spark, docs, data), "test-nulls")
    assert docs.count() == 3
