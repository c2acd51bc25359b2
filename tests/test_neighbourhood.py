"""The swap neighbourhood of a search step."""

import numpy as np

from mediator.model import ProblemSpec
from mediator.plans.problem import Problem
from mediator.plans.search import Walk


def _problem(n):
    words = np.left_shift(np.uint64(1), np.arange(n, dtype=np.uint64) % np.uint64(64)).reshape(n, 1)
    return Problem([f"s{i:04d}" for i in range(n)], np.arange(1, n + 1), np.ones(n, bool), words, True, {}, {}, [])


def test_all_swaps_up_to_20_000():
    for n, m in ((200, 50), (700, 20)):
        moves = Walk(_problem(n), ProblemSpec(m, {"cardinality": 1.0}), swap_sample=300).moves(frozenset(range(m)))
        swaps = {tuple(x) for x in moves.tolist() if min(x) >= 0}
        assert swaps == {(d, a) for d in range(m) for a in range(m, n)}


def test_the_best_swap_is_taken():
    w = Walk(_problem(700), ProblemSpec(20, {"cardinality": 1.0}))
    assert w.best_neighbour(frozenset(range(20)))[0].tolist() == [0, 699]
