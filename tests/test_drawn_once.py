"""Work of drawn universes and of signatures on the driver."""

import numpy as np

from mediator.plans import workload
from mediator.plans.problem import Problem
from mediator.sources.catalog import Universe


def test_tuples_are_drawn_without_a_shuffle_of_them(spark):
    u = workload.universe(spark, 30, 0.001)
    plan = u.tuples.groupBy("source_id").count()._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 2  # the 700 sources: their ranks, and their tasks
    kept = workload.stored(u)
    assert sorted(kept.sources.collect()) == sorted(u.sources.collect())
    assert all(r["cardinality"] > 0 for r in kept.sources.collect())


def test_signatures_reach_the_driver_packed(spark, monkeypatch):
    rows = [(f"s{i}", b, -(1 << 63) if b == 7 else (1 << b) - 1) for i in range(5) for b in range(8)]
    signatures = spark.createDataFrame(rows, "source_id string, bucket int, bits long")
    sources = spark.createDataFrame([(f"s{i}", "x", 10, True, {}) for i in range(5)], "source_id string, kind string, cardinality long, cooperative boolean, characteristics map<string,double>")
    none = spark.createDataFrame([], "attr_id long, source_id string, pos int, name string, members array<string>, data_type string")
    collect, sizes = type(none).collect, []
    monkeypatch.setattr(type(none), "collect", lambda df: sizes.append(len(got := collect(df))) or got)
    p = Problem.of(Universe(sources, none, none.select("source_id"), {"signatures": signatures}), b=8, fold=8, matching=False)
    assert max(sizes) <= 5  # rows of sources, not of buckets
    assert np.array_equal(p.words, np.array([[b % 2**64 for _, _, b in rows[:8]]] * 5, dtype=np.uint64))
