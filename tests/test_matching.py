"""Constrained clustering: worked cases, invariants, and the three forms against each other."""

import random

import pytest

from mediator.operators import clustering as C
from mediator.operators import similarity_join, validity
from mediator.sources import catalog


def frame(spark, names, sources=None):
    return catalog.attributes_frame(spark, [(s, 0, n, [n], "string") for n, s in zip(names, sources or [f"w{i}" for i in range(len(names))], strict=True)])


def gas(df, key="ga_id"):
    out = {}
    for r in df.collect():
        out.setdefault(r[key], set()).add(r["attr_id"])
    return sorted(tuple(sorted(m)) for m in out.values())


def random_case(seed):
    rng = random.Random(seed)
    attrs = {i: f"s{rng.randrange(6)}" for i in range(rng.randrange(4, 14))}
    pairs = [(a, b, rng.choice((0.75, 0.8, 0.8, 0.9, 1.0))) for a in attrs for b in attrs if a < b and attrs[a] != attrs[b] and rng.random() < 0.4]
    return attrs, pairs


def test_rounds_equal_the_sequential_queue(spark):
    cases = [random_case(s) for s in range(12)]
    attributes, edges, cands, shift = [], [], [], 0
    for k, (attrs, pairs) in enumerate(cases):
        attributes += [(a + shift, f"{k}-{s}", 0, "x", ["x"], "string") for a, s in attrs.items()]
        edges += [(a + shift, b + shift, s) for a, b, s in pairs]
        cands += [(k, f"{k}-{s}") for s in set(attrs.values())]
        shift += 100
    at, ed, ca = spark.createDataFrame(attributes, catalog.ATTRIBUTES), spark.createDataFrame(edges, "a long, b long, sim double"), spark.createDataFrame(cands, "cand_id long, source_id string")
    rounds, blocks = (f(ca, at, ed).collect() for f in (C.match_many, C.match_blocks))
    assert {(r["cand"], r["ga_id"], r["attr_id"]) for r in rounds} == {(r["cand"], r["ga_id"], r["attr_id"]) for r in blocks}
    for k, (attrs, pairs) in enumerate(cases):
        want = sorted(tuple(a + 100 * k for a in m) for m, _ in C.match_local(attrs, pairs, 0.75))
        got = {}
        for r in rounds:
            if r["cand"] == k:
                got.setdefault(r["ga_id"], []).append(r["attr_id"])
        assert sorted(tuple(sorted(m)) for m in got.values()) == want
        for m in want:
            assert len({attrs[a - 100 * k] for a in m}) == len(m)


@pytest.mark.parametrize("stop,n", [("fixpoint", 1), ("flag", 2)])
def test_stop_rule(spark, stop, n):
    at = frame(spark, ("abcdefghij", "abcdefghijk", "abcdefghijklm", "abcdefghijklmn"))
    edges = similarity_join.edges(at, 0.75)
    assert len(gas(C.match(at, edges, stop=stop))) == n
    one = at.selectExpr("0L AS cand_id", "source_id")
    assert len(gas(C.match_many(one, at, edges, stop=stop))) == n


def test_bridge_and_constraints(spark):
    at = frame(spark, ("f_name", "prenom", "f_names", "prenoms", "other"))
    edges = similarity_join.edges(at, 0.75)
    assert gas(C.match(at, edges)) == [(0, 2), (1, 3)]
    pin = spark.createDataFrame([(0, 0), (0, 1)], "ga_id long, attr_id long")
    for f in (C.match, lambda a, e, constraints: C.match(a, e, constraints=constraints, prune=True)):
        assert gas(f(at, edges, constraints=pin)) == [(0, 1, 2, 3)]
    alone = spark.createDataFrame([(0, 4)], "ga_id long, attr_id long")
    med = C.match(at, edges, constraints=alone)
    assert (4,) in gas(med)
    q = {r["ga_id"]: r["quality"] for r in C.ga_quality(med, edges).collect()}
    assert q[4] == 0.0 and abs(q[0] - 0.8) < 1e-9


def test_same_source_and_short_names(spark):
    at = frame(spark, ("title", "title", "title"), ("a", "a", "b"))
    assert gas(C.match(at, similarity_join.edges(at, 0.75))) == [(0, 2)]
    at = frame(spark, ("k", "k", "", ""))
    assert gas(C.match(at, similarity_join.edges(at, 0.75))) == [(0, 1)]


def test_beta_and_null_schema(spark):
    med = spark.createDataFrame([(1, 1, "a", False), (1, 2, "b", False), (2, 3, "a", False), (2, 4, "b", False), (2, 5, "c", False), (3, 6, "a", True), (3, 7, "c", True)], "ga_id long, attr_id long, source_id string, from_constraint boolean")
    assert sorted({r["ga_id"] for r in C.apply_beta(med, 3).collect()}) == [2, 3]
    pins = lambda s: spark.createDataFrame([(s,)], "source_id string")
    assert C.finish(med, pins("a")).count() == 7 and C.finish(med, pins("zzz")).count() == 0


def test_fewer_edges_at_a_higher_threshold(spark):
    rows = [r for t in catalog.TABLES[:8] for r in catalog.elements(catalog.table(spark, "/root/testdata/sf0.001", t).schema, t)]
    at = catalog.attributes_frame(spark, rows)
    low, high = ({(r["a"], r["b"]) for r in similarity_join.edges(at, x).collect()} for x in (0.6, 0.8))
    assert high < low
    assert low == {(r["a"], r["b"]) for r in similarity_join.edges(at, 0.6, "brute").collect()}


def test_validity(spark):
    med = spark.createDataFrame([(1, 10, "a"), (1, 11, "a"), (2, 10, "a"), (2, 20, "b")], "ga_id long, attr_id long, source_id string")
    assert [r["ga_id"] for r in validity.invalid_gas(med).collect()] == [1]
    assert [r["attr_id"] for r in validity.shared_attributes(med).collect()] == [10]
    assert [r["source_id"] for r in validity.unspanned(med, spark.createDataFrame([("a",), ("z",)], "source_id string")).collect()] == ["z"]
    one, two = spark.createDataFrame([(1, 1), (1, 2)], "ga_id long, attr_id long"), spark.createDataFrame([(5, 1), (5, 2), (5, 3)], "ga_id long, attr_id long")
    assert validity.uncovered(one, two).count() == 0 and validity.uncovered(two, one).count() == 1
