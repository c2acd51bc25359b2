"""Matching by names against the queue over all edges."""

import numpy as np
import pytest

from mediator.functions.names import local_gram_jaccard
from mediator.operators import clustering as C


@pytest.mark.parametrize("seed", range(30))
def test_same_gas_as_the_queue(seed):
    rng = np.random.default_rng(seed)
    words = ["old box", "cold box", "gold box", "old boxes", "red lamp", "red lamps", "Red lamp", "tin", "tins", "zinc", ""]
    n, s = int(rng.integers(2, 60)), int(rng.integers(2, 25))
    attrs = {int(a): f"s{rng.integers(s)}" for a in rng.permutation(n)}
    names = {a: words[int(rng.integers(len(words)))] for a in attrs}
    borne = sorted(set(names.values()) - {""})
    pairs = [(x, y, local_gram_jaccard(x, y)) for i, x in enumerate(borne) for y in borne[i:] if local_gram_jaccard(x, y) >= 0.4]
    sim = {frozenset((x, y)): v for x, y, v in pairs}
    edges = [(a, b, sim[frozenset((names[a], names[b]))]) for a in attrs for b in attrs if a < b and attrs[a] != attrs[b] and frozenset((names[a], names[b])) in sim]
    for theta in (0.4, 0.75):
        assert C.match_local_names(attrs, names, pairs, theta) == [m for m, _ in C.match_local(attrs, edges, theta)]


def test_work_does_not_grow_with_the_square():
    """A hundred thousand attributes of ten names: five hundred million edges, which no task could hold."""
    attrs = {a: a // 2 for a in range(100_000)}
    names = {a: f"name {a % 10}" for a in attrs}
    found = C.match_local_names(attrs, names, [(f"name {i}", f"name {i}", 1.0) for i in range(10)], 0.75)
    assert [len(m) for m in found] == [10_000] * 10


def test_queries_read_no_edges(spark, monkeypatch):
    from mediator import queries

    monkeypatch.setattr("mediator.operators.similarity_join.edges", None)
    assert queries.QUERIES["match_supplier"](spark, "/root/testdata/sf0.001").count() > 0
