"""The catalogue-size form of a problem, which search tasks hold: numbers and signatures of N sources, never their tuples."""

from __future__ import annotations

import itertools
import math
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.names import local_gram_jaccard
from ..model import ProblemSpec, Solution
from ..operators import similarity_join, synopsis
from ..operators.clustering import match_local
from ..scratch import written
from ..sources.catalog import Universe

MAX_BYTES = 512_000_000
#: Attributes and edges that a search task may hold.
MAX_ATTRIBUTES, MAX_EDGES = 1_000_000, 5_000_000
INFEASIBLE = -math.inf
#: A quality function of a user: sets of source indexes (K, k), -1 for none, and the problem, to K scores in [0, 1].
SetScore = Callable[[np.ndarray, "Problem"], np.ndarray]


class TupleSets:
    """Tuple numbers of each source, all in one array; source i holds lengths[i] of them, each once, from starts[i] on. universe: how many different ones the cooperative sources hold."""

    def __init__(self, starts: np.ndarray, lengths: np.ndarray, keys: np.ndarray, universe: int):
        self.starts, self.lengths, self.keys, self.universe = starts, lengths, keys, universe
        self.nbytes = starts.nbytes + lengths.nbytes + keys.nbytes

    @classmethod
    def of(cls, tuples: DataFrame, cooperative: DataFrame, at: dict[str, int]) -> TupleSets:
        """Packed on executors; the driver takes the packed sets one after the other."""
        rows = tuples.select("source_id", F.col("tuple_key").cast("long").alias("k"))
        shared = rows.join(cooperative, "source_id", "left_semi").agg(F.count_distinct("k")).first()[0]
        low, high, n = rows.agg(F.coalesce(F.min("k"), F.lit(0)), F.coalesce(F.max("k"), F.lit(0)), F.count("k")).first()
        kind = np.dtype(">u4" if low >= 0 and high < 1 << 32 else ">i8")
        Problem._check(n * kind.itemsize)
        digits = F.transform(F.collect_list("k"), lambda k: F.lpad(F.hex(k), 2 * kind.itemsize, "0"))
        packed = written(rows.groupBy("source_id").agg(F.unhex(F.array_join(digits, "")).alias("keys")), "tuple-sets")
        starts, lengths, keys, done = np.zeros(len(at), np.int64), np.zeros(len(at), np.int64), np.empty(n, kind.newbyteorder("=")), 0
        for r in packed.toLocalIterator():
            own = np.frombuffer(r["keys"], dtype=kind)
            keys[done : done + len(own)] = own
            starts[at[r["source_id"]]], lengths[at[r["source_id"]]] = done, len(own)
            done += len(own)
        return cls(starts, lengths, keys, shared)

    def union(self, chosen) -> np.ndarray:
        parts = [self.keys[self.starts[i] : self.starts[i] + self.lengths[i]] for i in chosen]
        return np.unique(np.concatenate(parts)) if parts else self.keys[:0]

    def beyond(self, sources: np.ndarray, rest: np.ndarray, most: int = 1 << 20) -> np.ndarray:
        """How many tuples each source has that rest, sorted, has not; some most tuples are looked up at once."""
        out = self.lengths[sources].copy()
        if not len(rest):
            return out
        ends = np.cumsum(out)
        at = 0
        while at < len(sources):
            to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most, side="right")))
            own, n = sources[at:to], self.lengths[sources[at:to]]
            row = np.repeat(np.arange(len(own)), n)
            keys = self.keys[np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(self.starts[own], n)]
            there = rest[np.minimum(np.searchsorted(rest, keys), len(rest) - 1)] == keys
            out[at:to] -= np.bincount(row[there], minlength=len(own))
            at = to
        return out


class Problem:
    """edges: all pairs of similarity least_theta or more, so that any theta from there on can be asked for."""

    def __init__(self, ids, cardinality, cooperative, words, exact, characteristics, attributes, edges, names: dict | None = None, least_theta: float = 0.0, matching: bool = True):
        """words: (N, b) signature words, or TupleSets if exact. matching: attributes and edges were read; without them no spec may ask for schemas. characteristics: name -> (values, nan where missing; how), see
        aggregated(). attributes: attr_id -> source index; edges: (a, b, sim); names: attr_id -> name, for similarities below least_theta."""
        self.ids, self.cardinality, self.cooperative, self.words, self.exact = list(ids), np.asarray(cardinality, float), np.asarray(cooperative, bool), words, exact
        self.characteristics, self.attributes, self.edges, self.matching = characteristics, attributes, sorted(edges), matching
        self.index = {s: i for i, s in enumerate(self.ids)}
        self.source_of = {a: self.ids[i] for a, i in attributes.items()}
        self.total = self.cardinality.sum()
        self.by_source: dict[int, list] = {}
        for a, i in attributes.items():
            self.by_source.setdefault(i, []).append(a)
        self.touching: dict = {}
        for e in self.edges:
            self.touching.setdefault((min(attributes[e[0]], attributes[e[1]]), max(attributes[e[0]], attributes[e[1]])), []).append(e)
        self.names, self.least_theta = names or {}, least_theta
        self.top_sim = max((e[2] for e in self.edges), default=least_theta)
        self.similarity: Callable[[str, str], float] = local_gram_jaccard
        self.by_theta: dict[float, dict] = {}
        self.qefs: dict[str, SetScore] = {}
        if exact:
            self.universe = float(words.universe)
        else:
            own = words[self.cooperative]
            self.universe = float(self.size(np.bitwise_or.reduce(own, axis=0)) if len(own) else 0.0)
        for name, (values, how) in characteristics.items():
            self.qefs[name] = aggregated(values, how)

    def add_qef(self, name: str, score: SetScore) -> None:
        """A quality function of the user's own; it counts where a spec gives it a weight. It travels to the tasks of a search, so it must not hold a session."""
        self.qefs[name] = score

    def __len__(self) -> int:
        return len(self.ids)

    def nbytes(self) -> dict[str, int]:
        """What a search task holds: signatures, and edges and attributes at some 100 bytes each."""
        return {"signatures": self.words.nbytes, "catalogue": 100 * (len(self.edges) + len(self.attributes))}

    @classmethod
    def of(cls, universe: Universe, characteristics: dict | None = None, least_theta: float = 0.5, exact: bool = False, b: int = 4096, fold: int = 256, matching: bool = True) -> Problem:
        """characteristics: name -> higher or lower is better, or (aggregate, threshold). Signatures are built from the tuples once and folded to fewer bitmaps for the search.
        matching=False leaves out attributes and edges, for searches whose specs neither weigh matching nor pin GAs: nothing reads them there."""
        sources = sorted(universe.sources.collect(), key=lambda r: r["source_id"])
        ids = [r["source_id"] for r in sources]
        at = {s: i for i, s in enumerate(ids)}
        if exact:
            words = TupleSets.of(universe.tuples, universe.sources.filter("cooperative").select("source_id"), at)
        else:
            cls._check(len(ids) * fold * 8)
            built = universe.extra.get("signatures")
            built = synopsis.build(universe.tuples, b) if built is None else built
            words = np.zeros((len(ids), fold), dtype=np.uint64)
            row = np.dtype([("bucket", ">u4"), ("bits", ">u8")])  # a source's buckets in one value, taken by the driver one source after the other
            one = F.concat(F.lpad(F.hex("bucket"), 8, "0"), F.lpad(F.hex("bits"), 16, "0"))
            packed = (synopsis.fold(built, b, fold) if fold < b else built).groupBy("source_id").agg(F.unhex(F.array_join(F.collect_list(one), "")).alias("rows"))
            for r in written(packed, "packed-signatures").toLocalIterator():
                own = np.frombuffer(r["rows"], dtype=row)
                words[at[r["source_id"]], own["bucket"]] = own["bits"]
        value = lambda r, n: (r["characteristics"] or {}).get(n)
        numbers = {n: (np.array([np.nan if value(r, n) is None else float(value(r, n)) for r in sources]), how) for n, how in (characteristics or {}).items()}
        if not matching:
            return cls(ids, [r["cardinality"] for r in sources], [r["cooperative"] for r in sources], words, exact, numbers, {}, [], {}, least_theta, False)
        rows = [r for r in _bounded(universe.attributes, MAX_ATTRIBUTES, "attributes") if r["source_id"] in at]
        attributes = {r["attr_id"]: at[r["source_id"]] for r in rows}
        found = _bounded(similarity_join.edges(universe.attributes, least_theta), MAX_EDGES, "edges")
        edges = [(r["a"], r["b"], r["sim"]) for r in found if r["a"] in attributes and r["b"] in attributes]
        return cls(ids, [r["cardinality"] for r in sources], [r["cooperative"] for r in sources], words, exact, numbers, attributes, edges, {r["attr_id"]: r["name"] for r in rows}, least_theta)

    @staticmethod
    def _check(size: int) -> None:
        if size > MAX_BYTES:
            raise ValueError(f"signatures of {size} bytes are more than a search task may hold; fold them further")

    def size(self, words: np.ndarray):
        """Sizes of unions given by their words, over the last axis; of one union's tuples if exact."""
        if self.exact:
            return len(words)
        b = words.shape[-1]
        r = np.bitwise_count((~words & (words + np.uint64(1))) - np.uint64(1)).sum(axis=-1) / b
        empty = (words == 0).sum(axis=-1)
        bias = b / synopsis.PHI * (2.0**r - 2.0 ** (-synopsis.BIAS * r))
        linear = b * np.log(b / np.maximum(empty, 1))
        return np.where((empty > 0) & (linear < 2.5 * b), linear, bias)

    def data_part(self, sets: np.ndarray, unions: np.ndarray, weights: dict[str, float]) -> np.ndarray:
        """Weighted data and characteristic scores. sets: (K, k) source indexes, -1 for none; unions: their sizes."""
        s = self.scores(sets, unions, weights)
        return sum((s[n] * w for n, w in weights.items() if n != "matching"), np.zeros(len(sets)))

    def scores(self, sets: np.ndarray, unions: np.ndarray, weights) -> dict[str, np.ndarray]:
        there = sets >= 0
        card = np.where(there, self.cardinality[sets], 0.0)
        shares = there & self.cooperative[sets]
        k, shared, total = shares.sum(axis=1), np.where(shares, card, 0).sum(axis=1), card.sum(axis=1)
        out = {"cardinality": total / self.total, "coverage": np.where(k > 0, np.clip(unions / max(self.universe, 1e-9), 0, 1), 0.0)}
        out["redundancy"] = np.where(k == 0, 0.0, np.where(k == 1, 1.0, np.clip((k - shared / np.maximum(unions, 1e-9)) / np.maximum(k - 1, 1), 0, 1)))
        for name, score in self.qefs.items():
            if name in weights:
                out[name] = np.clip(score(sets, self), 0.0, 1.0)
        if unknown := set(weights) - set(out) - {"matching"}:
            raise ValueError(f"no quality function named {', '.join(sorted(unknown))}")
        return out

    def union_words(self, chosen) -> np.ndarray:
        own = [i for i in chosen if self.cooperative[i]]
        if self.exact:
            return self.words.union(own)
        return np.bitwise_or.reduce(self.words[own], axis=0) if own else np.zeros_like(self.words[0])

    def _between(self, theta: float) -> dict:
        """Edges of theta or more by their two sources."""
        if theta < self.least_theta:
            raise ValueError(f"edges were kept from a similarity of {self.least_theta} on; build the problem with a smaller least_theta")
        if theta not in self.by_theta:
            kept = {k: [e for e in es if e[2] >= theta] for k, es in self.touching.items()}
            self.by_theta[theta] = {k: es for k, es in kept.items() if es}
        return self.by_theta[theta]

    def match(self, chosen, spec: ProblemSpec) -> tuple[float, list[tuple]]:
        """(F1, GAs) of the sources chosen: mean GA quality.

        If a pinned source stays without a GA, or a GA is too small where beta_policy rejects it, there is no schema: quality 0, but
        INFEASIBLE where GA constraints are set, as no schema contains them then.
        """
        if not self.matching:
            raise ValueError("the problem was built without attributes and edges")
        chosen = sorted(chosen)
        between = self._between(spec.theta)
        attrs = {a: i for i in chosen for a in self.by_source.get(i, ())}
        pairs = [e for n, i in enumerate(chosen) for j in chosen[n + 1 :] for e in between.get((i, j), ())]
        none = (INFEASIBLE if spec.pin_gas else 0.0), []
        if any(a not in attrs for ga in spec.pin_gas for a in ga):
            return none
        found = match_local(attrs, pairs, spec.theta, spec.pin_gas, spec.stop, spec.linkage, spec.retire)
        if spec.beta > 1:
            if spec.beta_policy == "reject" and any(len(m) < spec.beta and not s for m, s in found):
                return none
            found = [(m, s) for m, s in found if len(m) >= spec.beta or s]
        reached = {attrs[a] for m, _ in found for a in m}
        if any(self.index[s] not in reached for s in spec.pin_sources):
            return none
        if not found:
            return 0.0, []
        best = {m: 0.0 for m, _ in found}
        home = {a: m for m, _ in found for a in m}
        for a, b, sim in pairs:
            if home.get(a) is not None and home.get(a) == home.get(b):
                best[home[a]] = max(best[home[a]], sim)
        for m, seeded in found:
            if seeded and best[m] == 0.0:  # a constraint's attributes may be less similar than any edge
                best[m] = max((self.similarity(self.names[a], self.names[b]) for a, b in itertools.combinations(m, 2) if a in self.names and b in self.names), default=0.0)
        return math.fsum(best.values()) / len(best), [(m, best[m], s) for m, s in found]

    def solution(self, chosen, spec: ProblemSpec, trace=(), evaluations: int = 0, **effort) -> Solution:
        """The answer for a set of sources; none: no feasible one was found."""
        if chosen is None:
            return Solution((), INFEASIBLE, {}, [], list(trace), evaluations, feasible=False, effort=effort)
        sets = np.array([sorted(chosen)])
        s = {n: float(v[0]) for n, v in self.scores(sets, np.array([self.size(self.union_words(chosen))]), spec.weights).items()}
        f1, gas = self.match(chosen, spec) if spec.weights.get("matching") or spec.pin_gas else (0.0, [])
        feasible = f1 > INFEASIBLE
        s["matching"] = f1 if feasible else 0.0
        q = sum(w * s[n] for n, w in spec.weights.items()) if feasible else INFEASIBLE
        return Solution(tuple(self.ids[i] for i in sorted(chosen)), q, s, gas, list(trace), evaluations, feasible=feasible, effort=effort)


def _bounded(df: DataFrame, most: int, what: str) -> list:
    rows = df.limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"more than {most} {what}: too many for a search task")
    return rows


def aggregated(values: np.ndarray, how) -> SetScore:
    """A characteristic over sets. how: higher or lower (mean by cardinality of the values, scaled by their range over all sources; a missing
    value counts as the worst), mean, min, max (scaled alike, of the values there are), total (share of the sum over all) or
    ("share", t): sources with a value over t."""
    known = ~np.isnan(values)
    low, high = (values[known].min(), values[known].max()) if known.any() else (0.0, 0.0)
    scaled = np.ones_like(values) if high == low else (high - values if how == "lower" else values - low) / (high - low)
    if high != low:
        scaled = np.where(known, scaled, 0.0)
    kind, limit = how if isinstance(how, tuple) else (how, 0.0)

    def weighted(sets, problem):
        there = sets >= 0
        card = np.where(there, problem.cardinality[sets], 0.0)
        return np.where(there, scaled[sets] * card, 0).sum(axis=1) / np.maximum(card.sum(axis=1), 1e-9)

    def plain(sets, problem):
        there = (sets >= 0) & known[sets]
        n = np.maximum(there.sum(axis=1), 1)
        if kind == "mean":
            out = np.where(there, scaled[sets], 0).sum(axis=1) / n
        elif kind == "min":
            out = np.where(there, scaled[sets], np.inf).min(axis=1)
        elif kind == "max":
            out = np.where(there, scaled[sets], -np.inf).max(axis=1)
        elif kind == "total":
            out = np.where(there, values[sets], 0).sum(axis=1) / max(values[known].sum(), 1e-9)
        else:
            out = (there & (values[sets] > limit)).sum(axis=1) / n
        return np.where(there.any(axis=1), out, 0.0)

    return weighted if kind in ("higher", "lower") else plain
