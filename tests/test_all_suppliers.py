"""Search over all suppliers against every set of a small universe, and candidate sets drawn from all sources."""

import itertools

import numpy as np

from mediator import queries
from mediator.model import ProblemSpec
from mediator.plans import search
from mediator.plans.problem import Problem, TupleSets

SF = "/root/testdata/sf0.001"


def test_search_finds_the_optimum(spark):
    p = Problem.of(queries._all_suppliers(spark, SF), {"acctbal": "higher"}, exact=True)
    assert len(p.ids) == 10
    for name, pins in (("tabu_all_suppliers", ()), ("tabu_constrained_all_suppliers", ("0", "1"))):
        sets = [c for k in range(1, queries.CHOOSE + 1) for c in itertools.combinations(range(10), k) if {p.index[x] for x in pins} <= set(c)]
        q = {c: float(p.data_part(np.array([c]), np.array([p.size(p.union_words(c))]), queries.SEARCH_WEIGHTS)[0]) for c in sets}
        assert queries.QUERIES[name](spark, SF).first()["q"] == round(max(q.values()), 6)


def test_all_suppliers_are_candidates(spark):
    larger = SF.replace("sf0.001", "sf0.01")
    found = queries.QUERIES["tabu_all_suppliers"](spark, larger).first()["sources"]
    assert any(int(x) >= queries.TWELVE for x in found.split(","))


def test_sets_are_drawn_from_all(spark):
    sources = queries._all_suppliers(spark, SF.replace("sf0.001", "sf0.01")).sources
    rows = queries._drawn_sets(spark, sources).collect()
    sets = [frozenset(r["source_id"] for r in rows if r["cand_id"] == k) for k in range(19)]
    assert [len(s) for s in sets] == [n for n in (1, 2, 5, 10, 20, 50) for _ in range(3)] + [100] and len(rows) == sum(map(len, sets))
    assert len(set(sets)) == 19  # the draws of one size differ
    assert len(frozenset().union(*sets[:18])) > 80


def test_every_swap_is_decided_beyond_the_sample():
    """More swaps than FULL_SWAPS, in a problem whose bitmaps and edges would not fit: the neighbour taken is the best of all."""
    rng = np.random.default_rng(5)
    n, m = 6_000, 4
    own = [np.unique(rng.integers(0, 3_000, int(k))) for k in rng.integers(5, 40, n)]
    lengths = np.array([len(x) for x in own])
    words = TupleSets(np.cumsum(lengths) - lengths, lengths, np.concatenate(own).astype(np.uint32), len(np.unique(np.concatenate(own))))
    p = Problem([str(i) for i in range(n)], lengths, np.arange(n) % 7 > 0, words, True, {"acctbal": (rng.normal(size=n), "higher")}, {}, [], matching=False)
    w = search.Walk(p, ProblemSpec(m, queries.SEARCH_WEIGHTS))
    at = frozenset((1, 50, 77, 3_000))
    moves = w.moves(at)
    assert len(moves) == m * (n - m) + m > search.FULL_SWAPS
    sets = [sorted(w.apply(at, x)) for x in moves]
    sizes = np.array([len(set().union(*[own[i] for i in c if i % 7])) for c in sets])
    brute = p.data_part(w.sets(at, moves), sizes, queries.SEARCH_WEIGHTS)
    assert np.array_equal(w.data(at, moves), brute)
    allowed = lambda x: x[:, 1] % 2 == 0
    aspire = float(np.sort(brute)[-3])
    for ok, limit in ((None, np.inf), (allowed, np.inf), (allowed, aspire)):
        may = (brute > limit) | (True if ok is None else ok(moves))
        move, new, q = w.best_neighbour(at, ok, limit)
        assert q == brute[may].max() and new == frozenset(sets[int(np.argmax(np.where(may, brute, -1.0)))])


def test_no_edges_where_none_are_weighed(spark, monkeypatch):
    monkeypatch.setattr("mediator.operators.similarity_join.edges", None)
    assert queries.QUERIES["top_cardinality_all_suppliers"](spark, SF).count() == 1
