"""Every byte is in the flow problem, large rows too."""

import numpy as np
from pyspark.sql import functions as F

from mediator.llm import resharding


def test_large_units_follow_the_flows():
    flows = {(0, 0): 10, (0, 1): 10}
    assert resharding.place_large([(0, 4), (0, 10), (0, 6)], flows, [10, 10]) == ([1, 0, 1], [0, 0])
    assert resharding.place_large([(0, 9), (0, 5), (0, 3)], flows, [10, 10]) == ([0, 1, 1], [1, 2])
    assert resharding.place_large([(0, 40)], {(0, 0): 20, (0, 1): 20}, [20, 20]) == ([0], [0, 0])


def test_all_bytes_are_in_the_flow_problem(spark, monkeypatch):
    rng = np.random.default_rng(4)
    rows = [(i, "x" * int(n) + str(i), int(rng.choice(3, p=[0.6, 0.3, 0.1]))) for i, n in enumerate(rng.pareto(1.2, 600) * 40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, old int")
    solved, solve = [], resharding.min_cost_flow
    monkeypatch.setattr(resharding, "min_cost_flow", lambda supply, room, cost: solved.append(list(supply)) or solve(supply, room, cost))
    plan = resharding.reshard(docs, F.col("old"), 3, 5).collect()
    by_old, total = [sum(r["size"] for r in plan if r["old"] == i) for i in range(3)], sum(r["size"] for r in plan)
    assert solved[0] == by_old
    sizes = [sum(r["size"] for r in plan if r["shard"] == j) for j in range(5)]
    large = max(r["size"] for r in plan)
    assert max(sizes) <= max(total / 5, large) + total / 1000
    least = sum(max(0, b - total // 5 - 1) for b in by_old)
    assert sum(r["size"] for r in plan if r["shard"] != r["old"]) <= least + large
