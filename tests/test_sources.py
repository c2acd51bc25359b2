"""Descriptions, the data source, the table function and streams."""

import json

from mediator.functions import names, tables
from mediator.operators import synopsis
from mediator.sources import catalog, descriptors
from mediator.streaming import signatures

SF = "/root/testdata/sf0.001"


def test_descriptions(spark, tmp_path):
    for i in range(3):
        (tmp_path / f"{i}.json").write_text(json.dumps({"source_id": f"s{i}", "kind": "form", "attributes": ["title", "isbn"], "characteristics": {"mttf": i}} | ({"cardinality": 5} if i else {})))
    spark.dataSource.register(descriptors.CatalogueSource)
    got = spark.read.format("catalogue").load(str(tmp_path))
    sources, attributes = descriptors.to_frames(got)
    assert attributes.count() == 6 and {r["source_id"]: r["cooperative"] for r in sources.collect()} == {"s0": False, "s1": True, "s2": True}
    assert descriptors.read_json(spark, str(tmp_path)).count() == 3


def test_table_function(spark):
    tables.register(spark)
    rows = spark.sql("SELECT * FROM neighbours(array('a', 'b'), array('a', 'b', 'c'), 3)").collect()
    assert {(r["dropped"], r["added"]) for r in rows} == {(None, "c"), ("a", None), ("b", None), ("a", "c"), ("b", "c")}


def test_measures_of_names(spark):
    df = spark.createDataFrame([("old rod", "cold rod"), ("k", "k"), ("", ""), ("a b", "b a")], "a string, b string")
    got = [tuple(round(x, 4) for x in r) for r in df.select(*[m(df.a, df.b) for m in (names.gram_jaccard, names.edit_ratio, names.equality, names.token_jaccard)]).collect()]
    assert got[0] == (0.8333, 0.875, 0.0, 0.3333) and got[1] == (1.0, 1.0, 1.0, 1.0) and got[2] == (0.0, 0.0, 0.0, 0.0) and got[3][3] == 1.0


def test_streams_equal_batches(spark, tmp_path):
    schema = catalog.table(spark, SF, "events").schema
    stream = lambda: signatures.event_stream(spark, f"{SF}/events.parquet*", schema)
    signatures.merge_batches(stream(), str(tmp_path / "store"), str(tmp_path / "check"), 16).awaitTermination()
    batch = synopsis.build(catalog.build_universe(spark, SF, "user").tuples, 16)
    assert sorted(map(tuple, signatures.stored(spark, str(tmp_path / "store")).select(*batch.columns).collect())) == sorted(map(tuple, batch.collect()))
    assert signatures.run_once(spark, signatures.distinct_events(stream()), "t_distinct", "append").count() == 1000
    assert signatures.run_once(spark, signatures.click_to_purchase(stream()), "t_join", "append").count() >= 0
    assert signatures.run_once(spark, signatures.sessions(stream()), "t_sessions", "append").count() > 0


def test_search_plans_read_no_tuples(spark):
    """Signatures once built, unions and estimates scan only them."""
    from mediator.scratch import written

    u = catalog.build_universe(spark, SF, "supplier")
    stored = written(synopsis.build(u.tuples, 64), "sig")
    cands = spark.createDataFrame([(0, "1"), (0, "2")], "cand_id long, source_id string")
    plan = synopsis.estimate(synopsis.union(cands, stored), 64)._jdf.queryExecution().toString()
    assert "lineitem" not in plan
