"""The problem a user poses, and its answer."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

#: The default weights and matching threshold of the experiments.
DEFAULT_WEIGHTS = {"matching": 0.25, "cardinality": 0.25, "coverage": 0.2, "redundancy": 0.15, "mttf": 0.15}
DEFAULT_THETA = 0.75


def validate_weights(weights: dict[str, float]) -> dict[str, float]:
    if any(not 0 <= w <= 1 for w in weights.values()) or abs(sum(weights.values()) - 1) > 1e-9:
        raise ValueError("weights lie between 0 and 1 and sum to 1")
    return weights


def rebalance(weights: dict[str, float], name: str, value: float) -> dict[str, float]:
    """name at value, all others equal shares of the rest."""
    rest = (1 - value) / max(1, len(weights) - 1)
    return validate_weights({n: value if n == name else rest for n in weights})


def scaled(weights: dict[str, float], factors: dict[str, float]) -> dict[str, float]:
    """Weights times factors, brought back to sum 1."""
    raw = {n: w * factors.get(n, 1.0) for n, w in weights.items()}
    total = sum(raw.values())
    return {n: w / total for n, w in raw.items()}


@dataclass(frozen=True)
class ProblemSpec:
    """pin_sources: source ids that must be chosen; pin_gas: sets of attribute ids that must stay together."""

    m: int
    weights: dict[str, float] = field(default_factory=lambda: dict(DEFAULT_WEIGHTS))
    theta: float = DEFAULT_THETA
    beta: int = 1
    pin_sources: frozenset = frozenset()
    pin_gas: tuple = ()
    beta_policy: str = "filter"
    retire: str = "freeze"
    stop: str = "fixpoint"
    linkage: str = "max"

    def __post_init__(self):
        validate_weights(self.weights)
        seen: set = set()
        for ga in self.pin_gas:
            if not ga or seen & set(ga):
                raise ValueError("GA constraints are non-empty and share no attribute")
            seen |= set(ga)

    def edit(self, **changes) -> ProblemSpec:
        return replace(self, **changes)

    def effective_sources(self, source_of: dict) -> frozenset:
        """The pinned sources and those of the pinned GAs' attributes."""
        for ga in self.pin_gas:
            sources = [source_of[a] for a in ga]
            if len(set(sources)) != len(sources):
                raise ValueError("a GA has at most one attribute of each source")
        return frozenset(self.pin_sources) | {source_of[a] for ga in self.pin_gas for a in ga}


@dataclass
class Solution:
    sources: tuple
    q: float
    scores: dict[str, float]
    gas: list[tuple]
    trace: list[tuple] = field(default_factory=list)
    evaluations: int = 0
    feasible: bool = True
    effort: dict = field(default_factory=dict)
