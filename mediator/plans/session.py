"""The user's loop: solve, look, edit the result into constraints, solve again."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession

from ..model import ProblemSpec, Solution, rebalance
from .problem import Problem
from .search import solve


class Session:
    def __init__(self, problem: Problem, spec: ProblemSpec, **options):
        self.problem, self.spec, self.options = problem, spec, options
        self.history: list[tuple[ProblemSpec, Solution]] = []

    def solve(self, method: str = "tabu") -> Solution:
        """Starts from the last solution where its sources still may be chosen."""
        options = dict(self.options)
        if self.history and method == "tabu":
            pinned = self.spec.effective_sources(self.problem.source_of)
            last = [s for s in self.history[-1][1].sources if s not in pinned]
            options["start"] = [*pinned, *last[: self.spec.m - len(pinned)]]
        found = solve(self.problem, self.spec, method, **options)
        self.history.append((self.spec, found))
        return found

    def set(self, **changes) -> Session:
        self.spec = self.spec.edit(**changes)
        return self

    def weight(self, name: str, value: float) -> Session:
        return self.set(weights=rebalance(self.spec.weights, name, value))

    def pin_source(self, source) -> Session:
        return self.set(pin_sources=self.spec.pin_sources | {source})

    def unpin_source(self, source) -> Session:
        return self.set(pin_sources=self.spec.pin_sources - {source})

    def pin_ga(self, n: int) -> Session:
        """Keep GA n of the last solution as a constraint."""
        return self.add_ga(self.history[-1][1].gas[n][0])

    def edit_ga(self, n: int, add=(), remove=()) -> Session:
        """GA n of the last solution, with attributes added or taken out, as a constraint. One that comes from a constraint takes its place."""
        old = set(self.history[-1][1].gas[n][0])
        return self.unpin_ga(old).add_ga((old | set(add)) - set(remove))

    def add_ga(self, attributes) -> Session:
        """Attributes that must be together; constraints they touch become one with them."""
        new, rest = set(attributes), []
        for ga in self.spec.pin_gas:
            if new & set(ga):
                new |= set(ga)
            else:
                rest.append(ga)
        return self.set(pin_gas=(*rest, tuple(sorted(new))))

    def unpin_ga(self, attributes) -> Session:
        """Without the constraints that hold any of the attributes."""
        return self.set(pin_gas=tuple(ga for ga in self.spec.pin_gas if not set(ga) & set(attributes)))

    def add_qef(self, name: str, score, weight: float) -> Session:
        """A quality function of the user's own; the others' weights shrink in proportion."""
        self.problem.add_qef(name, score)
        rest = {n: w for n, w in self.spec.weights.items() if n != name}
        total = sum(rest.values()) or 1.0
        return self.set(weights={n: w * (1 - weight) / total for n, w in rest.items()} | {name: weight})

    def report(self) -> dict:
        spec, s = self.history[-1]
        return {"feasible": s.feasible, "sources": s.sources, "q": s.q, "scores": s.scores, "gas": [{"attributes": m, "quality": q, "pinned": c} for m, q, c in s.gas], "weights": spec.weights}

    def diff(self, i: int, j: int) -> dict:
        """Sources and GAs in one of two iterations only."""
        a, b = self.history[i][1], self.history[j][1]
        return {"sources": sorted(set(a.sources) ^ set(b.sources)), "gas": sorted({m for m, _, _ in a.gas} ^ {m for m, _, _ in b.gas})}

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(i, json.dumps({"m": p.m, "theta": p.theta, "weights": p.weights, "pins": sorted(map(str, p.pin_sources))}), float(s.q), [str(x) for x in s.sources]) for i, (p, s) in enumerate(self.history)]
        return spark.createDataFrame(rows, "iteration int, spec string, q double, sources array<string>")

    def save(self, spark: SparkSession, path: str) -> None:
        self.frame(spark).write.mode("append").parquet(path)
