"""Queries over the given tables' catalogue have Spark read these tables."""

from mediator import queries
from mediator.sources import catalog

SF = "/root/testdata/sf0.001"


def test_catalogue_counts_values(spark):
    attributes = queries._native(spark, SF)[0].collect()
    for t in ("orders", "documents", "labels"):
        df = catalog.table(spark, SF, t)
        want = df.agg(*[queries.F.count(c).alias(c) for c in df.columns]).first().asDict()
        assert {r["name"]: r["n_values"] for r in attributes if r["source_id"] == t} == want
    assert [r["attr_id"] for r in sorted(attributes, key=lambda r: r["attr_id"])] == list(range(63))


def test_examples_come_from_tables(spark, monkeypatch):
    read = []
    table = catalog.table
    for module in (queries, catalog):
        monkeypatch.setattr(module, "table", lambda s, d, n: read.append(n) or table(s, d, n))
    for name, wanted in (("ga_validity", {"lineitem", "part"}), ("match_flag_stop", {"documents"}), ("match_example", set(catalog.TABLES))):
        read.clear()
        queries.QUERIES[name](spark, SF)
        assert set(read) == wanted
