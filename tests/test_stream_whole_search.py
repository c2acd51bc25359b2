"""Standing problems are searched in full, however many sources a stream has."""

import numpy as np
from pyspark.sql import functions as F

from mediator.model import ProblemSpec
from mediator.plans import search
from mediator.plans.problem import Problem
from mediator.streaming import resolve

from test_streams import SCHEMA

WEIGHTS = {"cardinality": 0.3, "coverage": 0.5, "redundancy": 0.2}


def _neighbours(p, at):
    """Scores of all sets with one source added, dropped or swapped, one by one."""
    out = sorted(set(range(len(p))) - at)
    sets = [at - {d} for d in at if len(at) > 1] + [at - {d} | {a} for d in at for a in out]
    return {c: float(p.data_part(np.array([sorted(c)]), np.array([p.size(p.union_words(c))]), WEIGHTS)[0]) for c in sets}


def test_the_best_of_all_swaps_is_taken():
    """More swaps than FULL_SWAPS, over signatures."""
    rng = np.random.default_rng(3)
    n, m = 6_900, 3
    words = np.left_shift(np.uint64(1), rng.geometric(0.5, (n, 16)).clip(1, 40).astype(np.uint64)) * (rng.random((n, 16)) < 0.4)
    p = Problem([str(i) for i in range(n)], rng.integers(1, 60, n), np.arange(n) % 9 > 0, words.astype(np.uint64), False, {}, {}, [], matching=False)
    w = search.Walk(p, ProblemSpec(m, WEIGHTS))
    at = frozenset((1, 50, 3_000))
    assert len(w.moves(at)) == m * (n - m) + m > search.FULL_SWAPS
    every = _neighbours(p, at)
    _, new, q = w.best_neighbour(at)
    assert np.isclose(q, max(every.values()), atol=1e-12) and np.isclose(every[new], q, atol=1e-12)


def test_no_size_of_the_stream_ends_its_search(spark, tmp_path, monkeypatch):
    """70,000 users: the greedy start alone scores more than 200,000 sets. The walk goes on until its moves or steps end it."""
    user = F.col("id") % 70_000
    kinds = F.pmod(F.xxhash64("id"), F.lit(5_000))
    rows = spark.range(140_000).select(F.col("id").alias("event_id"), F.lit("2024-01-01").cast("timestamp").alias("ts"), user.alias("user_id"), F.lit("view").alias("event_type"), F.lit(1.0).alias("value"), kinds.cast("string").alias("props"))
    rows.write.parquet(str(tmp_path / "in"))
    solved = []

    def kept(problem, spec, *args, **options):
        solved.append((problem, search.solve(problem, spec, *args, **options)))
        return solved[-1][1]

    monkeypatch.setattr(resolve, "solve", kept)
    row = resolve.run(spark, spark.readStream.schema(SCHEMA).parquet(str(tmp_path / "in")), m=3).first()
    (p, found), = solved
    assert row["n_sources"] == len(p) == 70_000 and row["solved"]
    steps = [move for _, move, _, _ in found.trace]
    assert len(steps) > 3 and all(">" in x for x in steps[1:])
    assert found.evaluations > 3 * (70_000 - 2) + 3 * 3 * (70_000 - 3)  # all additions of the start, all swaps of three steps
