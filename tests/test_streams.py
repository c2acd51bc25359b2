"""Late rows, keyed state and standing problems."""

from pyspark.sql import functions as F

from mediator.operators import synopsis
from mediator.streaming import resolve, signatures, state

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def stream_of(spark, tmp_path, *batches):
    """One file a micro-batch."""
    for k, rows in enumerate(batches):
        df = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp"))
        df.coalesce(1).write.mode("append").parquet(str(tmp_path / f"in/{k}"))
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))


def event(n, ts, user=1, kind="click"):
    return n, f"2024-01-{ts}", user, kind, 1.0, f'{{"k": {n}}}'


def test_late_rows_are_dropped_by_windows_and_merged_by_signatures(spark, tmp_path):
    events = stream_of(spark, tmp_path, [event(1, "01 10:00:00"), event(2, "05 10:00:00")], [event(3, "05 11:00:00")], [event(4, "01 11:00:00"), event(5, "09 10:00:00")], [event(6, "12 10:00:00")])
    got = signatures.run_once(spark, signatures.window_coverage(events), "late_windows", "append")
    days = {r["start"].day: r["n_events"] for r in got.collect()}
    assert days[1] == 1 and days[5] == 2  # event 4 came after its day was closed
    whole = signatures.run_once(spark, signatures.running_signature(events, 16), "late_signature", "complete")
    batch = synopsis.build(spark.read.schema(SCHEMA).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in")).transform(signatures.as_tuples).select("source_id", "tuple_key"), 16)
    assert sorted(map(tuple, whole.select(*batch.columns).collect())) == sorted(map(tuple, batch.collect()))


def test_keyed_state_is_the_signature(spark, tmp_path):
    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        events = stream_of(spark, tmp_path, [event(i, "01 10:00:00", i % 3) for i in range(30)], [event(i, "02 10:00:00", i % 3) for i in range(30, 60)])
        tuples = signatures.as_tuples(events).select("source_id", "tuple_key")
        got = signatures.run_once(spark, state.stateful_signature(tuples, 16).withColumn("n", F.size("words")), "keyed_state", "update")
        last = {}
        for r in got.collect():
            last[r["source_id"]] = [a | b for a, b in zip(last.get(r["source_id"], [0] * 16), r["words"], strict=True)]
        batch = synopsis.build(signatures.as_tuples(spark.read.schema(SCHEMA).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))).select("source_id", "tuple_key"), 16)
        want = {}
        for r in batch.collect():
            want.setdefault(r["source_id"], [0] * 16)[r["bucket"]] = r["bits"]
        assert last == want
    finally:
        spark.conf.set(provider, before)


def test_solved_again_when_the_data_move(spark, tmp_path):
    first = [event(i, "01 10:00:00", 1 + i % 3) for i in range(40)]
    events = stream_of(spark, tmp_path, first, [(99, "2024-01-02", 1, "click", 1.0, first[0][5])], [event(i, "03 10:00:00", 4) for i in range(100, 300)])
    rows = sorted(resolve.run(spark, events, m=2, least_change=0.2).collect(), key=lambda r: r["batch"])
    assert [r["solved"] for r in rows] == [True, False, True] and rows[0]["sources"] == rows[1]["sources"] and '"4"' in rows[2]["sources"]
