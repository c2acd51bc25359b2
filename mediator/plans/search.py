"""Search for the best set of sources: tabu search and what it is compared with.

A method walks over one Problem; walks of several seeds run as tasks of one job (walks()). Constraints shape the moves: pinned
sources are never dropped and no set has more than m sources, so forbidden regions are never made; only annealing walks through
them, at a penalty. Sets without a schema that holds the GA constraints are infeasible and never an answer.
All neighbours of a set, however many, are scored on data and characteristics; matching runs only for those whose bound
(matching at the largest similarity there is) still beats the best found. Over exact tuple sets without matching, sizes are bounded
first and counted only where the bound reaches the best. All methods can be held to one number of match calls,
the costly part of a score (max_matches).
"""

from __future__ import annotations

import copy
import json
import math
import pickle
import time

import numpy as np
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession

from ..model import ProblemSpec, Solution
from .problem import INFEASIBLE, Problem


#: Up to so many swaps are scored even where a sample is asked for (swap_sample); without it all are.
FULL_SWAPS = 20_000
#: Neighbours whose sets and scores are in memory at once.
BLOCK = 1 << 16


class Walk:
    """Scoring with memory and counters, and the moves, for one method and seed."""

    def __init__(self, problem: Problem, spec: ProblemSpec, seed: int = 0, budget: int = 200_000, swap_sample: int | None = None, max_matches: int | None = None, prune: bool = True):
        if spec.theta < problem.least_theta:
            raise ValueError(f"edges were kept from a similarity of {problem.least_theta} on; build the problem with a smaller least_theta")
        self.p, self.spec, self.rng = problem, spec, np.random.default_rng(seed)
        self.pinned = frozenset(problem.index[s] for s in spec.effective_sources(problem.source_of))
        if len(self.pinned) > spec.m:
            raise ValueError("more pinned sources than m allows")
        self.n, self.m, self.budget, self.swap_sample = len(problem.ids), min(spec.m, len(problem.ids)), budget, swap_sample
        self.w = spec.weights.get("matching", 0.0)
        self.plain = problem.exact and not self.w and not spec.pin_gas  # the data decide, and sizes can be bounded
        if not problem.matching and (self.w or spec.pin_gas):
            raise ValueError("the problem was built without attributes and edges")
        self.memo: dict[frozenset, float] = {}
        self.matches: dict[frozenset, float] = {}
        self.evaluations = self.match_calls = self.pruned = 0  # pruned: scored although the bound ruled them out (prune=False)
        self.trace: list[tuple] = []
        self.max_matches, self.prune, self.began = max_matches or math.inf, prune, time.perf_counter()
        self.best, self.best_q = None, INFEASIBLE

    def spent(self) -> bool:
        return self.match_calls >= self.max_matches

    def f1(self, chosen: frozenset) -> float:
        if chosen not in self.matches:
            self.match_calls += 1
            self.matches[chosen] = self.p.match(chosen, self.spec)[0]
        return self.matches[chosen]

    def whole(self, chosen: frozenset, data: float) -> float:
        """Data scores with matching; matching runs even without a weight where GA constraints must hold."""
        if not self.w and not self.spec.pin_gas:
            return data
        f1 = self.f1(chosen)
        return INFEASIBLE if f1 == INFEASIBLE else data + self.w * f1

    def q(self, chosen: frozenset) -> float:
        if chosen not in self.memo:
            self.evaluations += 1
            sets = np.array([sorted(chosen)])
            data = self.p.data_part(sets, np.array([self.p.size(self.p.union_words(chosen))]), self.spec.weights)[0]
            self.memo[chosen] = self.whole(chosen, float(data))
        return self.memo[chosen]

    def note(self, chosen: frozenset, move: str) -> float:
        q = self.q(chosen)
        if q > self.best_q + 1e-12:
            self.best, self.best_q = chosen, q
        self.trace.append((len(self.trace), move, q, self.best_q))
        return q

    def start(self, greedy: bool = True) -> frozenset:
        chosen = set(self.pinned)
        if greedy:
            while len(chosen) < self.m:
                moves = self.moves(frozenset(chosen), add=True, drop=False, swap=False)
                first = self.top(frozenset(chosen), moves)[0] if self.plain else int(np.argmax(self.data(frozenset(chosen), moves)))
                chosen.add(int(moves[first][1]))
        else:
            rest = self.outside(chosen)
            chosen |= set(self.rng.choice(rest, min(len(rest), self.m - len(chosen)), replace=False).tolist())
        return frozenset(chosen)

    def outside(self, chosen) -> np.ndarray:
        """Sources not in chosen, in order."""
        return np.delete(np.arange(self.n), sorted(chosen))

    def moves(self, chosen: frozenset, add: bool = True, drop: bool = True, swap: bool = True) -> np.ndarray:
        """(dropped, added) rows, -1 for none."""
        out = self.outside(chosen)
        free = np.array(sorted(chosen - self.pinned), dtype=int)
        rows = []
        if add and len(chosen) < self.m and len(out):
            rows.append(np.stack([np.full(len(out), -1), out], axis=1))
        if drop and len(chosen) > 1 and len(free):
            rows.append(np.stack([free, np.full(len(free), -1)], axis=1))
        if swap and len(free) and len(out):
            pairs = np.stack([np.repeat(free, len(out)), np.tile(out, len(free))], axis=1)
            if self.swap_sample and not self.plain and len(pairs) > max(FULL_SWAPS, self.swap_sample):
                pairs = pairs[np.sort(self.rng.choice(len(pairs), self.swap_sample, replace=False))]
            rows.append(pairs)
        return np.concatenate(rows) if rows else np.zeros((0, 2), dtype=int)

    def data(self, chosen: frozenset, moves: np.ndarray) -> np.ndarray:
        """Data scores of all neighbours, from the unions without one source each (prefix OR suffix)."""
        if self.p.exact:
            self.evaluations += len(moves)
            return self.p.data_part(self.sets(chosen, moves), self.counted(moves, self.rests(chosen, moves)), self.spec.weights)
        order = sorted(chosen)
        words = np.where(self.p.cooperative[order][:, None], self.p.words[order], np.uint64(0)) if order else self.p.words[:0]
        b = self.p.words.shape[1]
        before, after = np.zeros((len(order) + 1, b), dtype=np.uint64), np.zeros((len(order) + 1, b), dtype=np.uint64)
        for i in range(len(order)):
            before[i + 1] = before[i] | words[i]
            after[len(order) - 1 - i] = after[len(order) - i] | words[len(order) - 1 - i]
        place = {s: i for i, s in enumerate(order)}
        unions = np.zeros(len(moves))
        for d in np.unique(moves[:, 0]).tolist():
            rows = np.flatnonzero(moves[:, 0] == d)
            rest = before[-1] if d < 0 else before[place[d]] | after[place[d] + 1]
            added = moves[rows, 1]
            for a in range(0, len(rows), 512):
                own = added[a : a + 512]
                more = np.where(((own >= 0) & self.p.cooperative[own])[:, None], self.p.words[own], np.uint64(0))
                unions[rows[a : a + 512]] = self.p.size(rest | more)
        self.evaluations += len(moves)
        out = np.zeros(len(moves))
        for a in range(0, len(moves), BLOCK):
            out[a : a + BLOCK] = self.p.data_part(self.sets(chosen, moves[a : a + BLOCK]), unions[a : a + BLOCK], self.spec.weights)
        return out

    def sets(self, chosen: frozenset, moves: np.ndarray) -> np.ndarray:
        """Each neighbour's sources, the added one last, then -1."""
        order = sorted(chosen)
        sets = np.full((len(moves), len(order) + 1), -1)
        for d in np.unique(moves[:, 0]).tolist():
            rows, base = np.flatnonzero(moves[:, 0] == d), [s for s in order if s != d]
            sets[rows[:, None], np.arange(len(base))] = base
            sets[rows, len(base)] = moves[rows, 1]
        return sets

    def rests(self, chosen: frozenset, moves: np.ndarray) -> dict[int, np.ndarray]:
        """Tuples that stay when a source is dropped, by that source."""
        return {d: self.p.union_words(sorted(chosen - {d})) for d in np.unique(moves[:, 0]).tolist()}

    def counted(self, moves: np.ndarray, rests: dict[int, np.ndarray], bound: bool = False) -> np.ndarray:
        """Union sizes of all neighbours, or bounds from above: all tuples of the added source as new ones."""
        out = np.zeros(len(moves))
        for d in np.unique(moves[:, 0]).tolist():
            rows = np.flatnonzero(moves[:, 0] == d)
            out[rows] = len(rests[d])
            rows = rows[(moves[rows, 1] >= 0) & self.p.cooperative[moves[rows, 1]]]
            added = moves[rows, 1]
            out[rows] += self.p.words.lengths[added] if bound else self.p.words.beyond(added, rests[d])
        return out

    def top(self, chosen: frozenset, moves: np.ndarray, ok: np.ndarray | None = None, aspire: float = math.inf, block: int = 256):
        """(place, score) of the first of the best moves that are ok or better than aspire, by data alone; None if there is none.

        A larger union never lowers a score, so bounds of unions bound scores; moves are counted from the largest bound down to the best score."""
        sets, rests = self.sets(chosen, moves), self.rests(chosen, moves)
        bounds = self.p.data_part(sets, self.counted(moves, rests, bound=True), self.spec.weights)
        order, best = np.argsort(-bounds, kind="stable"), None
        for a in range(0, len(order), block):
            if best is not None and bounds[order[a]] < best[1]:
                break
            own = order[a : a + block]
            data = self.p.data_part(sets[own], self.counted(moves[own], rests), self.spec.weights)
            self.evaluations += len(own)
            for i in np.flatnonzero((data > aspire) | (True if ok is None else ok[own])).tolist():
                if best is None or (-data[i], own[i]) < (-best[1], best[0]):
                    best = (int(own[i]), float(data[i]))
        return best

    def apply(self, chosen: frozenset, move) -> frozenset:
        d, a = int(move[0]), int(move[1])
        return frozenset((chosen - {d}) | ({a} if a >= 0 else set()))

    def best_neighbour(self, chosen: frozenset, allowed=None, aspire: float = math.inf):
        """Best allowed neighbour, or a forbidden one better than aspire: (move, set, q)."""
        moves = self.moves(chosen)
        if not len(moves):
            return None
        if self.plain:
            found = self.top(chosen, moves, None if allowed is None else allowed(moves), aspire)
            if found is None:
                return None
            new = self.apply(chosen, moves[found[0]])
            self.memo[new] = found[1]
            return moves[found[0]], new, found[1]
        data = self.data(chosen, moves)
        ok = np.ones(len(moves), dtype=bool) if allowed is None else allowed(moves)
        best = None
        for i in np.argsort(-data, kind="stable"):
            bound = data[i] + self.w * self.p.top_sim
            if best is not None and bound <= best[2] + 1e-12:
                if self.prune:
                    break
                self.pruned += 1
            if not ok[i] and bound <= aspire:
                continue
            new = self.apply(chosen, moves[i])
            q = self.whole(new, float(data[i]))
            self.memo[new] = q
            if (ok[i] or q > aspire) and (best is None or q > best[2] + 1e-12):
                best = (moves[i], new, q)
            if self.evaluations > self.budget or self.spent():
                break
        return best

    def result(self) -> Solution:
        effort = {"match_calls": self.match_calls, "needless": self.pruned, "seconds": time.perf_counter() - self.began}
        return self.p.solution(self.best, self.spec, self.trace, self.evaluations, **effort)


def tabu(problem, spec, seed=0, budget=200_000, max_iter=60, patience=20, tenure=7, random_tenure=True, aspiration=True, restarts=0, start=None, **options) -> Solution:
    """Tabu search. After patience steps without gain it ends, or starts anew from a random set up to restarts times."""
    w = Walk(problem, spec, seed, budget, **options)
    at = frozenset(problem.index[s] for s in start) | w.pinned if start else w.start(greedy=seed % 2 == 0)
    w.note(at, "start")
    until = np.zeros((2, w.n), dtype=int)  # a dropped source may not return, an added one not leave, before this step
    idle = 0
    for step in range(1, max_iter + 1):
        def allowed(moves):
            d, a = moves[:, 0], moves[:, 1]
            return ~((a >= 0) & (until[0][a] >= step)) & ~((d >= 0) & (until[1][d] >= step))

        found = w.best_neighbour(at, allowed, w.best_q if aspiration else math.inf)
        if found is None and not restarts or w.evaluations > budget or w.spent():
            break
        before = w.best_q
        if found is not None:
            move, at, _ = found
            hold = step + tenure + (int(w.rng.integers(0, int(math.sqrt(w.m)) + 1)) if random_tenure else 0)
            if move[0] >= 0:
                until[0][move[0]] = hold
            if move[1] >= 0:
                until[1][move[1]] = hold
            w.note(at, f"{move[0]}>{move[1]}")
        idle = 0 if w.best_q > before else idle + 1
        if idle >= patience or found is None:
            if not restarts:
                break
            restarts, idle, at = restarts - 1, 0, w.start(False)
            until[:] = 0
            w.note(at, "restart")
    return w.result()


def _random_move(w: Walk, at: frozenset, held: frozenset | None = None, most: int | None = None):
    """held: sources that stay, the pinned ones by default; most: sources a set may have, m by default."""
    free, out = sorted(at - (w.pinned if held is None else held)), w.n - len(at)
    kinds = [k for k, ok in (("add", len(at) < (most or w.m) and out), ("drop", len(at) > 1 and free), ("swap", free and out)) if ok]
    if not kinds:
        return at
    kind = kinds[int(w.rng.integers(len(kinds)))]
    d = int(w.rng.choice(free)) if kind != "add" else -1
    a = int(w.rng.choice(out)) if kind != "drop" else -1  # its place among those outside
    for s in sorted(at) if a >= 0 else ():
        a += a >= s
    return w.apply(at, (d, a))


def local(problem, spec, seed=0, budget=4000, noise=0.05, stall=60, **options) -> Solution:
    """Stochastic local search: random improving moves, at times any move, restarts when stalled."""
    w = Walk(problem, spec, seed, budget, **options)
    at = w.start(False)
    q, idle = w.note(at, "start"), 0
    while len(w.trace) < budget and not w.spent():
        new = _random_move(w, at)
        value = w.q(new)
        if value > q or w.rng.random() < noise:
            idle = 0 if value > q else idle + 1
            at, q = new, w.note(new, "move")
        else:
            idle += 1
            w.trace.append((len(w.trace), "stay", q, w.best_q))
        if idle >= stall:
            at, idle = w.start(False), 0
            q = w.note(at, "restart")
    return w.result()


def anneal(problem, spec, seed=0, budget=4000, t0=0.05, cooling=0.97, penalty=0.05, growth=1.1, **options) -> Solution:
    """Constrained simulated annealing: states may miss pinned sources or exceed m, at a penalty for each that grows as it cools. Without one, moves stay feasible."""
    w = Walk(problem, spec, seed, budget, **options)
    at, t, most = w.start(False), t0, w.m + max(1, w.m // 5) if penalty else w.m

    def broken(chosen: frozenset) -> int:
        return len(w.pinned - chosen) + max(0, len(chosen) - w.m)

    def value(chosen: frozenset) -> float:
        return w.q(chosen) - (penalty * n if (n := broken(chosen)) else 0.0)

    w.note(at, "start")
    for step in range(1, budget):
        new = _random_move(w, at, frozenset() if penalty else w.pinned, most)
        old, now = value(at), value(new)
        if now >= old or w.rng.random() < math.exp((now - old) / max(t, 1e-9)):
            at = new
            if broken(at):
                w.trace.append((step, "infeasible", now, w.best_q))
            else:
                w.note(at, "move")
        else:
            w.trace.append((step, "stay", old, w.best_q))
        if step % max(10, w.n // 4) == 0:
            t *= cooling
            penalty *= growth
        if w.spent():
            break
    return w.result()


def swarm(problem, spec, seed=0, budget=4000, particles=30, inertia=0.7, c1=1.4, c2=1.4, **options) -> Solution:
    """Binary particle swarm; positions are repaired to the pinned sources and the m likeliest others."""
    w = Walk(problem, spec, seed, budget, **options)
    velocity = w.rng.normal(size=(particles, w.n))

    def repaired(v):
        likely = 1 / (1 + np.exp(-v))
        picked = w.rng.random(w.n) < likely
        picked[sorted(w.pinned)] = True
        rank = np.where(picked, likely, -1.0)
        rank[sorted(w.pinned)] = 2.0
        near = np.flatnonzero(rank >= np.partition(rank, w.n - w.m)[w.n - w.m])  # the m largest and their equals
        top = [int(i) for i in near[np.argsort(-rank[near], kind="stable")][: w.m] if rank[i] >= 0]
        return frozenset(top or [int(np.argmax(likely))])

    def marked(chosen):
        x = np.zeros(w.n)
        x[sorted(chosen)] = 1.0
        return x

    position = [repaired(v) for v in velocity]
    own = [(w.note(x, "start"), x) for x in position]
    while len(w.trace) < budget and not w.spent():
        lead = w.best or position[0]
        for i in range(particles):
            x, mine, best = map(marked, (position[i], own[i][1], lead))
            velocity[i] = np.clip(inertia * velocity[i] + c1 * w.rng.random(w.n) * (mine - x) + c2 * w.rng.random(w.n) * (best - x), -6, 6)
            position[i] = repaired(velocity[i])
            if w.spent():
                break
            q = w.note(position[i], "fly")
            if q > own[i][0]:
                own[i] = (q, position[i])
    return w.result()


def greedy(problem, spec, seed=0, **options) -> Solution:
    """Best addition until m sources are in, with matching."""
    w = Walk(problem, spec, seed, **options)
    at = w.pinned
    while len(at) < w.m:
        moves = w.moves(at, drop=False, swap=False)
        if w.plain:
            at = w.apply(at, moves[w.top(at, moves)[0]])
            w.note(at, "add")
            continue
        data = w.data(at, moves)
        at = max(((w.whole(new := w.apply(at, mv), float(x)), float(x), -int(mv[1]), new) for x, mv in zip(data, moves, strict=True)), key=lambda x: x[:3])[3]
        w.note(at, "add")
    return w.result()


def _fixed(choose):
    def method(problem, spec, seed=0, **options) -> Solution:
        w = Walk(problem, spec, seed)
        w.note(choose(w), "choose")
        return w.result()

    return method


def _top(w: Walk) -> frozenset:
    order = [i for i in np.argsort(-w.p.cardinality, kind="stable").tolist() if i not in w.pinned]
    return w.pinned | frozenset(order[: w.m - len(w.pinned)])


top_cardinality, random_choice = _fixed(_top), _fixed(lambda w: w.start(False))


def take_all(problem, spec, seed=0, **options) -> Solution:
    """Traditional integration: every source, whatever m is."""
    return problem.solution(range(len(problem.ids)), spec)


METHODS = {"tabu": tabu, "local": local, "anneal": anneal, "swarm": swarm, "greedy": greedy, "top_cardinality": top_cardinality, "random": random_choice, "take_all": take_all}


WALK = "label string, method string, seed int, q double, sources string, gas string, scores string, trace string, evaluations long, match_calls long, needless long, seconds double, feasible boolean"


def walks(spark: SparkSession, problem: Problem, jobs: list[tuple[str, str, ProblemSpec, int]], **options) -> DataFrame:
    """One task for each job (label, method, spec, seed), with the columns of WALK. The problem is broadcast; its size was checked."""
    rest = copy.copy(problem)
    rest.words = None  # the bulk goes by itself, so that no task holds it twice
    words, shared = spark.sparkContext.broadcast(problem.words), spark.sparkContext.broadcast(cloudpickle.dumps((rest, jobs, options)))

    def run(batches):
        import pandas as pd

        problem, jobs, options = pickle.loads(shared.value)
        problem.words = words.value
        for batch in batches:
            for k in batch["job"]:
                label, method, spec, seed = jobs[k]
                s = METHODS[method](problem, spec, seed, **options.get(method, {}))
                gas = [[list(map(int, m)), float(q), bool(c)] for m, q, c in s.gas]
                row = (label, method, seed, float(s.q), json.dumps(list(s.sources)), json.dumps(gas), json.dumps(s.scores), json.dumps(s.trace), int(s.evaluations))
                effort = (s.effort.get("match_calls", 0), s.effort.get("needless", 0), s.effort.get("seconds", 0.0), s.feasible)
                yield pd.DataFrame([row + effort], columns=[c.split()[0] for c in WALK.split(", ")])

    ids = spark.createDataFrame([(i,) for i in range(len(jobs))], "job int").repartition(len(jobs), "job")
    return ids.mapInPandas(run, WALK)


def solve(problem: Problem, spec: ProblemSpec, method: str = "tabu", **options) -> Solution:
    return METHODS[method](problem, spec, **options)
