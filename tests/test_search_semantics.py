"""What a problem asks for: thresholds, constraints, quality of constraint GAs, infeasibility, linkage, missing values, own quality functions."""

import math
import random

import numpy as np
import pytest

from mediator.functions.names import gram_jaccard, local_gram_jaccard
from mediator.model import ProblemSpec
from mediator.operators import clustering as C
from mediator.operators import qef
from mediator.plans import search
from mediator.plans.problem import INFEASIBLE, Problem
from mediator.plans.session import Session
from mediator.sources import catalog
from test_matching import random_case

W = {"matching": 0.5, "cardinality": 0.5}


def problem(names, edges, least_theta=0.5, characteristics=None, cards=None):
    """One attribute a source, named names."""
    n = len(names)
    words = np.array([[1 << i] for i in range(n)], dtype=np.uint64)
    return Problem([f"s{i}" for i in range(n)], cards or [10] * n, [True] * n, words, True, characteristics or {}, {i: i for i in range(n)}, edges, dict(enumerate(names)), least_theta)


def test_lower_theta_finds_more():
    p = problem("ab", [(0, 1, 0.6)])
    assert p.match([0, 1], ProblemSpec(2, W))[0] == 0.0
    assert p.match([0, 1], ProblemSpec(2, W, theta=0.5))[0] == 0.6
    s = Session(p, ProblemSpec(2, W))
    assert s.solve().gas == [] and len(s.set(theta=0.55).solve().gas) == 1
    for ask in (lambda: p.match([0, 1], ProblemSpec(2, W, theta=0.4)), lambda: search.tabu(p, ProblemSpec(2, W, theta=0.4))):
        with pytest.raises(ValueError):
            ask()


def test_quality_of_constraint_gas_needs_no_edge():
    p = problem(["f_name", "f_number", "zzz"], [])
    spec = ProblemSpec(3, W, pin_gas=((0, 1),))
    f1, gas = p.match([0, 1, 2], spec)
    assert f1 == local_gram_jaccard("f_name", "f_number") > 0 and gas[0][2]


def test_no_schema_for_ga_constraints_is_infeasible():
    p = problem("abc", [(0, 1, 0.9)])
    spec = ProblemSpec(3, W, pin_sources=frozenset({"s2"}), pin_gas=((0, 1),))
    assert p.match([0, 1, 2], spec) == (INFEASIBLE, [])
    for method in search.METHODS:
        found = search.solve(p, spec, method)
        assert not found.feasible and (found.sources == () or method == "take_all") and found.gas == []
    assert p.match([0, 1, 2], spec.edit(pin_gas=())) == (0.0, [])
    free = ProblemSpec(2, {"cardinality": 1.0}, pin_gas=((0, 1),))  # no weight on matching: the constraint holds all the same
    assert set(search.solve(p, free).sources) == {"s0", "s1"}


@pytest.mark.parametrize("linkage,retire,stop", [("max", "drop", "flag"), ("mean", "freeze", "fixpoint"), ("min", "freeze", "flag"), ("mean", "drop", "fixpoint")])
def test_variants_locally_and_in_rounds(spark, linkage, retire, stop):
    rows, edges, cands, want = [], [], [], {}
    for k in range(4):
        attrs, pairs = random_case(k + 50)
        rows += [(a + 100 * k, f"{k}-{s}", 0, "x", ["x"], "string") for a, s in attrs.items()]
        edges += [(a + 100 * k, b + 100 * k, s) for a, b, s in pairs]
        cands += [(k, f"{k}-{s}") for s in set(attrs.values())]
        want[k] = sorted(m for m, _ in C.match_local(attrs, pairs, 0.75, (), stop, linkage, retire))
    at, ed, ca = spark.createDataFrame(rows, catalog.ATTRIBUTES), spark.createDataFrame(edges, "a long, b long, sim double"), spark.createDataFrame(cands, "cand_id long, source_id string")
    found: dict = {k: {} for k in want}
    for r in C.match_many(ca, at, ed, retire=retire, stop=stop, linkage=linkage).collect():
        found[r["cand"]].setdefault(r["ga_id"], []).append(r["attr_id"] - 100 * r["cand"])
    assert {k: sorted(tuple(sorted(m)) for m in v.values()) for k, v in found.items()} == want


def test_search_honours_linkage():
    p = problem("abc", [(0, 1, 0.8), (1, 2, 0.9)])
    assert [m for m, _, _ in p.match([0, 1, 2], ProblemSpec(3, W))[1]] == [(0, 1, 2)]
    assert [m for m, _, _ in p.match([0, 1, 2], ProblemSpec(3, W, linkage="min"))[1]] == [(1, 2)]


def test_missing_characteristics_in_plan_and_search(spark):
    values = np.array([5.0, np.nan, 9.0, 7.0])
    p = problem("abcd", [], characteristics={"x": (values, "higher")}, cards=[1, 2, 3, 4])
    rows = [(f"s{i}", "t", c, True, {} if math.isnan(v) else {"x": float(v)}) for i, (c, v) in enumerate(zip([1, 2, 3, 4], values, strict=True))]
    sources = spark.createDataFrame(rows, "source_id string, kind string, cardinality long, cooperative boolean, characteristics map<string,double>")
    sets = {0: (0, 1), 1: (1,), 2: (1, 2, 3)}
    cands = spark.createDataFrame([(k, f"s{i}") for k, s in sets.items() for i in s], "cand_id long, source_id string")
    got = {r["cand_id"]: r["x"] for r in qef.score(cands, sources, {"x": ("wsum", "x")}).collect()}
    for k, s in sets.items():
        assert abs(got[k] - p.scores(np.array([s]), np.array([1.0]), {"x": 1.0})["x"][0]) < 1e-12


def test_aggregates_equal_the_plans(spark):
    values, cards = np.array([5.0, 1.0, 9.0, 7.0]), [1, 2, 3, 4]
    rows = [(f"s{i}", "t", c, True, {"x": float(v)}) for i, (c, v) in enumerate(zip(cards, values, strict=True))]
    sources = spark.createDataFrame(rows, "source_id string, kind string, cardinality long, cooperative boolean, characteristics map<string,double>")
    cands = spark.createDataFrame([(0, "s0"), (0, "s2"), (1, "s1")], "cand_id long, source_id string")
    for how in ("mean", "min", "max", "total", ("share", 4.0)):
        p = problem("abcd", [], characteristics={"x": (values, how)}, cards=cards)
        name, limit = how if isinstance(how, tuple) else (how, 0.0)
        got = {r["cand_id"]: r["value"] for r in qef.aggregate(cands, sources, "x", name, limit).collect()}
        for k, s in ((0, (0, 2)), (1, (1,))):
            assert abs(got[k] - p.scores(np.array([s]), np.array([1.0]), {"x": 1.0})["x"][0]) < 1e-12


def test_own_quality_function_steers_the_search(spark):
    p = problem("abcdef", [], cards=[10, 1, 1, 1, 1, 10])
    s = Session(p, ProblemSpec(2, {"cardinality": 1.0}))
    assert set(s.solve().sources) == {"s0", "s5"}
    s.add_qef("middle", lambda sets, _: np.where(sets >= 0, (sets == 2) | (sets == 3), False).sum(axis=1) / 2, 0.9)
    assert set(s.solve().sources) == {"s2", "s3"} and abs(sum(s.spec.weights.values()) - 1) < 1e-9
    found = search.walks(spark, p, [("", "tabu", s.spec, 0)]).first()
    assert found["feasible"] and found["sources"] == '["s2", "s3"]'
    with pytest.raises(ValueError):
        search.solve(p, ProblemSpec(2, {"nothing of this name": 1.0}))


def test_edit_and_unpin_gas():
    p = problem(["aaa", "aab", "ccc", "ccd"], [(0, 1, 0.9), (2, 3, 0.8)])
    s = Session(p, ProblemSpec(4, W))
    assert [m for m, _, _ in s.solve().gas] == [(0, 1), (2, 3)]
    s.edit_ga(0, add=[2], remove=[1])
    assert s.spec.pin_gas == ((0, 2),)
    assert [m for m, _, _ in s.solve().gas] == [(0, 1, 2, 3)]
    s.unpin_ga([0])
    assert s.spec.pin_gas == () and len(s.solve().gas) == 2


def test_annealing_through_infeasible_sets():
    rng = random.Random(3)
    p = problem("abcdefgh", [], cards=[rng.randrange(1, 50) for _ in range(8)])
    spec = ProblemSpec(3, {"cardinality": 1.0}, pin_sources=frozenset({"s1"}))
    found = search.anneal(p, spec, budget=1500)
    assert any(move == "infeasible" for _, move, _, _ in found.trace)
    assert "s1" in found.sources and len(found.sources) <= 3
    assert abs(found.q - search.tabu(p, spec).q) < 1e-9


def test_one_budget_of_match_calls():
    p = problem("abcdefgh", [(i, i + 1, 0.8) for i in range(7)])
    for method in ("tabu", "local", "anneal", "swarm"):
        assert search.solve(p, ProblemSpec(3, W), method, max_matches=40).effort["match_calls"] <= 40 + 3


def test_local_similarity_is_the_plans(spark):
    names = ["", "k", "id", "f_name", "Prénom", "prenoms", "f_names"]
    rows = spark.createDataFrame([(a, b) for a in names for b in names], "a string, b string")
    for r in rows.select("a", "b", gram_jaccard(rows["a"], rows["b"]).alias("s")).collect():
        assert abs(r["s"] - local_gram_jaccard(r["a"], r["b"])) < 1e-12
