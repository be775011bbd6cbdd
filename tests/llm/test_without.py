"""Rows that go leave without a shuffle of the texts that stay."""

import pytest

import corpus_pipeline
from typednet.llm import common


@pytest.mark.parametrize("stretches", [8192, 0])
def test_exactly_the_named_keys_go(spark, monkeypatch, stretches):
    monkeypatch.setattr(common, "GONE_STRETCHES", stretches)
    rows = spark.range(0, 70_000).selectExpr("id as x", "shiftleft(id % 3, 40) + id div 3 * 5 as row_key")
    keys = [r.row_key for r in rows.collect()]
    lost = {k for i, k in enumerate(keys) if i % 7 == 0 or 100 < i < 130} | {3, (1 << 40) + 1}
    gone = spark.createDataFrame([(k,) for k in lost for _ in range(2)], "row_key long")
    got = common.without(rows, gone)
    assert got.columns == ["x", "row_key"]
    assert sorted(r.row_key for r in got.collect()) == sorted(k for k in keys if k not in lost)
    assert common.without(rows, gone.limit(0)).count() == 70_000


@pytest.mark.parametrize("stage", ["near_duplicates", "decontamination"])
def test_a_stage_does_not_shuffle_its_texts(spark, tmp_path, stage):
    """The keys to go were joined with all rows, which dealt every text out by its key."""
    text = " ".join(f"w{i}" for i in range(40))
    rows = [(i, text if i % 4 == 0 else f"{i} " + " ".join(f"v{i}x{j}" for j in range(30)), "en", "s", 9) for i in range(40)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([("b", text)], "item_id string, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        out = dict(corpus_pipeline.STAGES)[stage](spark, spark.read.parquet(f"{tmp_path}/documents.parquet"), str(tmp_path))
        plan = out._jdf.queryExecution().executedPlan().toString()
        assert "Exchange hashpartitioning" not in plan
        assert sorted(r.doc_id for r in out.collect()) == [i for i in range(40) if i % 4 or (stage == "near_duplicates" and i == 0)]
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
