"""Rewritten shards where rows repeat."""

from pyspark.sql import functions as F

from mediator.llm import resharding


def test_repeated_rows_get_slots_of_their_own(spark, tmp_path):
    rows = [(i % 7 if i % 5 else None, f"text {i % 7} " * (1 + i % 7)) for i in range(120)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    plan = resharding.reshard(docs, F.pmod(F.crc32(F.col("text").cast("binary")), F.lit(3)), 3, 4).persist()
    affected = resharding.rewrite(docs, plan, str(tmp_path / "out"))
    got = spark.read.parquet(str(tmp_path / "out")).collect()
    want = [r for r in plan.collect() if r["shard"] in affected]
    assert affected and sorted((r["shard"], r["slot"]) for r in got) == sorted((r["shard"], r["slot"]) for r in want)
    for s in affected:
        assert sorted(r["slot"] for r in got if r["shard"] == s) == list(range(sum(r["shard"] == s for r in want)))
