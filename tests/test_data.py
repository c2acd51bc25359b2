"""Synopses, quality functions and searches."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from mediator import queries as Q
from mediator.model import ProblemSpec, rebalance, validate_weights
from mediator.operators import qef, synopsis
from mediator.plans import measures, search
from mediator.plans.problem import Problem
from mediator.plans.session import Session

SF = "/root/testdata/sf0.001"


def tuples(spark, sets):
    return spark.createDataFrame([(s, str(k)) for s, ks in sets.items() for k in ks], "source_id string, tuple_key string")


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_signature_of_a_union_is_the_or(spark):
    a, b = range(0, 500), range(300, 900)
    own = synopsis.build(tuples(spark, {"a": a, "b": b}), 64)
    both = synopsis.build(tuples(spark, {"u": set(a) | set(b)}), 64)
    cands = spark.createDataFrame([(0, "a"), (0, "b")], "cand_id long, source_id string")
    assert rows(synopsis.union(cands, own).select("bucket", "bits")) == rows(both.select("bucket", "bits"))
    assert rows(synopsis.merge(own, own)) == rows(own)
    assert rows(synopsis.fold(synopsis.build(tuples(spark, {"a": a}), 256), 256, 64)) == rows(synopsis.build(tuples(spark, {"a": a}), 64))


def test_estimates_within_the_published_error(spark):
    t = tuples(spark, {f"s{n}": range(n) for n in (10, 300, 3000, 20000)})
    est = {r["source_id"]: r["n_hat"] for r in synopsis.estimate(synopsis.build(t), key="source_id").collect()}
    assert all(abs(est[f"s{n}"] - n) / n <= 0.07 for n in (10, 300, 3000, 20000))


def test_scores_of_equal_disjoint_and_silent_sources(spark):
    t = tuples(spark, {"a": range(10), "b": range(10), "c": range(10, 20), "d": range(5)})
    sources = spark.createDataFrame([("a", 10, True), ("b", 10, True), ("c", 10, True), ("d", 5, False)], "source_id string, cardinality long, cooperative boolean")
    cands = spark.createDataFrame([(0, "a"), (0, "b"), (1, "a"), (1, "c"), (2, "a"), (3, "d"), (4, "a"), (4, "d")], "cand_id long, source_id string")
    shared = t.filter("source_id <> 'd'")
    got = {r["cand_id"]: r for r in qef.data_scores(cands, sources, synopsis.exact_union(cands, shared), shared.agg(F.count_distinct("tuple_key").alias("u"))).collect()}
    assert [got[k]["redundancy"] for k in range(5)] == [0.0, 1.0, 1.0, 0.0, 1.0]
    assert [got[k]["coverage"] for k in range(5)] == [0.5, 1.0, 0.5, 0.0, 0.5]
    one = sources.withColumn("characteristics", F.create_map(F.lit("q"), F.lit(3.0)))
    assert {r["value"] for r in qef.wsum(cands, one, "q").collect()} == {1.0}


def test_weights():
    with pytest.raises(ValueError):
        validate_weights({"a": 0.5, "b": 0.6})
    assert abs(sum(rebalance({"a": 0.2, "b": 0.3, "c": 0.5}, "a", 0.7).values()) - 1) < 1e-12
    with pytest.raises(ValueError):
        ProblemSpec(3, pin_gas=((1, 2), (2, 3)))


@pytest.fixture(scope="module")
def problem(spark):
    return Problem.of(Q._first_suppliers(spark, "/root/testdata/sf0.01"), {"acctbal": "higher"}, exact=True)


WEIGHTS = {"matching": 0.25, "cardinality": 0.25, "coverage": 0.2, "redundancy": 0.15, "acctbal": 0.15}


def best(problem, spec):
    import itertools

    w = search.Walk(problem, spec)
    sets = [frozenset(s) for k in range(1, spec.m + 1) for s in itertools.combinations(range(w.n), k) if w.pinned <= set(s)]
    return max(w.q(s) for s in sets)


def test_tabu_reaches_the_optimum_and_none_exceeds_it(problem):
    spec = ProblemSpec(4, WEIGHTS)
    top = best(problem, spec)
    for name, method in search.METHODS.items():
        found = method(problem, spec, 0, **({"budget": 400} if name in ("local", "anneal", "swarm") else {}))
        if name != "take_all":
            assert len(found.sources) <= 4 and found.q <= top + 1e-9
        assert all(-1e-9 <= x <= 1 + 1e-9 for x in found.scores.values())
    assert abs(search.tabu(problem, spec, 0).q - top) < 1e-9
    assert search.tabu(problem, spec, 3).sources == search.tabu(problem, spec, 3).sources


def test_optimum_moves_as_the_problem_does(problem):
    by_m = [best(problem, ProblemSpec(m, WEIGHTS)) for m in (1, 2, 3)]
    assert by_m == sorted(by_m)
    assert best(problem, ProblemSpec(3, WEIGHTS, pin_sources=frozenset({"0", "1"}))) <= by_m[2] + 1e-12
    pinned = search.tabu(problem, ProblemSpec(3, WEIGHTS, pin_sources=frozenset({"0", "1"})))
    assert {"0", "1"} <= set(pinned.sources)


def test_session(problem, spark):
    s = Session(problem, ProblemSpec(4, WEIGHTS), max_iter=10)
    first = s.solve()
    kept = first.gas[0][0]
    second = s.pin_ga(0).pin_source(first.sources[0]).solve()
    assert any(set(kept) <= set(m) for m, _, _ in second.gas) and first.sources[0] in second.sources
    assert set(s.diff(0, 1)) == {"sources", "gas"} and s.report()["q"] == second.q and s.frame(spark).count() == 2
    s.weight("cardinality", 0.9)
    assert s.solve().scores["cardinality"] >= second.scores["cardinality"] - 1e-9


def test_ga_scores():
    gold = {1: "t", 2: "t", 3: "a", 4: "a", 5: None}
    got = measures.ga_scores([(1, 2), (3, 5)], gold, {1: "x", 2: "y", 3: "x", 4: "y", 5: "z"})
    assert (got["true_gas"], got["attributes_in_true_gas"], got["missed"], got["false_gas"]) == (1, 2, 1, 1)


def test_problem_size_is_checked():
    with pytest.raises(ValueError):
        Problem._check(10**12)


def test_signature_estimates_agree_between_plan_and_task(spark):
    t = tuples(spark, {"a": range(2000)})
    sig = synopsis.build(t, 256)
    words = np.zeros(256, dtype=np.uint64)
    for r in sig.collect():
        words[r["bucket"]] = r["bits"]
    p = Problem(["a"], [2000], [True], words[None, :], False, {}, {}, [])
    assert abs(p.size(words) - synopsis.estimate(sig, 256, key="source_id").first()["n_hat"]) < 1e-6
