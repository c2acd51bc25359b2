"""Constrained clustering of attributes into global attributes (GAs), for many candidate sets of sources at once.

State is a table (cand, cluster, attr_id, source_id, seeded). A round merges, best similarity first, pairs of clusters that
share no source, each cluster at most once. The pairs that come first at both their ends can be merged together
without changing what a sequential queue would do, so a round is a few such passes, each one shuffle.
Clusters without a similar partner are done: with single linkage a merge gives none a new partner.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import written
from .similarity_join import fan_out

MEMBERS = ("cand", "cluster", "attr_id", "source_id", "seeded")


def seed(candidates: DataFrame, attributes: DataFrame, constraints: DataFrame | None = None) -> DataFrame:
    """One cluster for each GA constraint (ga_id, attr_id), one for every other attribute; a cluster's id is its least attribute."""
    own = candidates.select(F.col("cand_id").alias("cand"), "source_id").join(attributes.select("attr_id", "source_id"), "source_id")
    if constraints is None:
        return own.select("cand", F.col("attr_id").alias("cluster"), "attr_id", "source_id", F.lit(False).alias("seeded"))
    least = constraints.groupBy("ga_id").agg(F.min("attr_id").alias("least"))
    tied = constraints.join(least, "ga_id").select("attr_id", "least")
    return own.join(F.broadcast(tied), "attr_id", "left").select("cand", F.coalesce("least", "attr_id").alias("cluster"), "attr_id", "source_id", F.col("least").isNotNull().alias("seeded"))


def cluster_edges(members: DataFrame, edges: DataFrame, theta: float, linkage: str = "max") -> DataFrame:
    """(cand, c1, c2, sim) with c1 < c2; min and mean linkage count pairs without an edge as 0."""
    left = members.select("cand", F.col("cluster").alias("x"), F.col("attr_id").alias("a"))
    right = members.select("cand", F.col("cluster").alias("y"), F.col("attr_id").alias("b"))
    met = edges.filter(F.col("sim") >= theta).join(left, "a").join(right, ["cand", "b"]).filter("x <> y")
    grouped = met.groupBy("cand", F.least("x", "y").alias("c1"), F.greatest("x", "y").alias("c2"))
    if linkage == "max":
        return grouped.agg(F.max("sim").alias("sim"))
    sizes = members.groupBy("cand", "cluster").agg(F.count(F.lit(1)).alias("n"))
    one = sizes.select("cand", F.col("cluster").alias("c1"), F.col("n").alias("n1"))
    two = sizes.select("cand", F.col("cluster").alias("c2"), F.col("n").alias("n2"))
    counted = grouped.agg(F.count(F.lit(1)).alias("k"), F.sum("sim").alias("total"), F.min("sim").alias("low")).join(one, ["cand", "c1"]).join(two, ["cand", "c2"])
    full = F.col("n1") * F.col("n2")
    sim = F.when(F.col("k") == full, F.col("low")).otherwise(0.0) if linkage == "min" else F.col("total") / full
    return counted.withColumn("sim", sim).filter(F.col("sim") >= theta).select("cand", "c1", "c2", "sim")


def conflicts(members: DataFrame) -> DataFrame:
    """Pairs of clusters that share a source."""
    one = members.select("cand", "source_id", F.col("cluster").alias("c1"))
    two = members.select("cand", "source_id", F.col("cluster").alias("c2"))
    return one.join(two, ["cand", "source_id"]).filter("c1 < c2").select("cand", "c1", "c2").distinct()


def greedy_round(valid: DataFrame) -> DataFrame:
    """Merges (cand, c1, c2) of one round."""
    left, merged = written(valid, "pairs"), None
    while True:
        rank = F.struct((-F.col("sim")).alias("s"), "c1", "c2")
        ends = left.select("cand", F.col("c1").alias("c"), rank.alias("r")).unionAll(left.select("cand", F.col("c2").alias("c"), rank.alias("r")))
        first = ends.groupBy("cand", "c").agg(F.min("r").alias("r")).select("cand", F.col("r.c1").alias("c1"), F.col("r.c2").alias("c2"))
        chosen = written(first.groupBy("cand", "c1", "c2").agg(F.count(F.lit(1)).alias("n")).filter("n = 2").drop("n"), "merges")
        merged = chosen if merged is None else merged.unionAll(chosen)
        used = chosen.select("cand", F.col("c1").alias("c")).unionAll(chosen.select("cand", F.col("c2").alias("c")))
        rest = left.join(used.withColumnRenamed("c", "c1"), ["cand", "c1"], "left_anti").join(used.withColumnRenamed("c", "c2"), ["cand", "c2"], "left_anti")
        left = written(rest.select("cand", "c1", "c2", "sim"), "pairs")
        if left.first() is None:
            return merged


def match_many(candidates: DataFrame, attributes: DataFrame, edges: DataFrame, theta: float = 0.75, constraints: DataFrame | None = None, retire: str = "freeze", stop: str = "fixpoint", linkage: str = "max", prune: bool = True, max_rounds: int = 1000, stats: list | None = None) -> DataFrame:
    """(cand, ga_id, attr_id, source_id, from_constraint) of all candidates (cand_id, source_id).

    stats takes (round, attributes under consideration, pairs of clusters compared, merges) of each round.

    retire: "freeze" keeps finished clusters of two attributes or more, "drop" drops what did not merge in the last round
    unless it waits for a partner. stop: "fixpoint" when nothing merges, "flag" when no cluster waits for a merged one.
    prune: leave out clusters without a similar partner between rounds (the result is the same).
    """
    members = written(seed(candidates, attributes, constraints), "members")
    finished = None
    for n in range(1, max_rounds + 1):
        pairs = written(cluster_edges(members, edges, theta, linkage), "cluster-edges")
        if prune and retire == "freeze":
            met = pairs.select("cand", F.col("c1").alias("cluster")).unionAll(pairs.select("cand", F.col("c2").alias("cluster"))).distinct()
            done = members.join(met, ["cand", "cluster"], "left_anti").select(*MEMBERS)
            finished = written(done if finished is None else finished.unionAll(done), "finished")
            members = written(members.join(met, ["cand", "cluster"], "left_semi").select(*MEMBERS), "members")
        valid = pairs.join(conflicts(members), ["cand", "c1", "c2"], "left_anti").select("cand", "c1", "c2", "sim")
        merges = written(greedy_round(valid), "round")
        if stats is not None:
            stats.append((n, members.count(), pairs.count(), merges.count()))
        merging = merges.select("cand").distinct()
        idle = members.join(merging, "cand", "left_anti").select(*MEMBERS)  # candidates in which nothing merges any more
        idle = idle.filter("seeded") if retire == "drop" and stop == "fixpoint" else idle
        finished = written(idle if finished is None else finished.unionAll(idle), "finished")
        if merges.first() is None:
            return _gas(finished)
        both = merges.select("cand", F.col("c1").alias("cluster")).unionAll(merges.select("cand", F.col("c2").alias("cluster")))
        waiting = _waiting(pairs, merges, both)
        moved = merges.select("cand", F.col("c2").alias("cluster"), F.col("c1").alias("to"))
        after = members.join(merging, "cand", "left_semi").join(moved, ["cand", "cluster"], "left").select("cand", F.coalesce("to", "cluster").alias("cluster"), "attr_id", "source_id", "seeded")
        held = after.groupBy("cand", "cluster").agg(F.max("seeded").alias("s"))
        after = after.join(held, ["cand", "cluster"]).select("cand", "cluster", "attr_id", "source_id", F.col("s").alias("seeded"))
        if retire == "drop":
            alive = merges.select("cand", F.col("c1").alias("cluster")).unionAll(waiting).distinct().withColumn("alive", F.lit(True))
            after = after.join(alive, ["cand", "cluster"], "left").filter("alive OR seeded").select(*MEMBERS)
        members = written(after, "members")
        if stop == "flag":
            going = written(waiting.select("cand").distinct(), "going")
            finished = written(finished.unionAll(members.join(going, "cand", "left_anti").select(*MEMBERS)), "finished")
            members = written(members.join(going, "cand", "left_semi").select(*MEMBERS), "members")
    return _gas(members.unionAll(finished))


def _gas(out: DataFrame) -> DataFrame:
    sizes = out.groupBy("cand", "cluster").agg(F.count(F.lit(1)).alias("n"))
    return out.join(sizes, ["cand", "cluster"]).filter("n > 1 OR seeded").select("cand", F.col("cluster").alias("ga_id"), "attr_id", "source_id", F.col("seeded").alias("from_constraint"))


def _waiting(pairs: DataFrame, merges: DataFrame, both: DataFrame) -> DataFrame:
    """Unmerged clusters that come, in the queue's order, after the merge that took their partner."""
    rank = F.struct((-F.col("sim")).alias("s"), "c1", "c2")
    ranked = pairs.withColumn("r", rank)
    taken = ranked.join(merges, ["cand", "c1", "c2"], "left_semi")
    took = taken.select("cand", F.col("c1").alias("c"), F.col("r").alias("t")).unionAll(taken.select("cand", F.col("c2").alias("c"), F.col("r").alias("t")))
    ends = ranked.select("cand", F.col("c1").alias("c"), F.col("c2").alias("cluster"), "r").unionAll(ranked.select("cand", F.col("c2").alias("c"), F.col("c1").alias("cluster"), "r"))
    return ends.join(took, ["cand", "c"]).filter("r > t").select("cand", "cluster").distinct().join(both, ["cand", "cluster"], "left_anti")


def match_blocks(candidates: DataFrame, attributes: DataFrame, edges: DataFrame, theta: float = 0.75, constraints: DataFrame | None = None, stop: str = "fixpoint", linkage: str = "max", retire: str = "freeze") -> DataFrame:
    """match_many, one candidate to a task: for many candidates each of which fits one."""
    members = seed(candidates, attributes, constraints)
    left, right = members.select(F.col("attr_id").alias("a"), F.col("cand").alias("k")), members.select(F.col("attr_id").alias("b"), F.col("cand").alias("k"))
    near = edges.filter(F.col("sim") >= theta).join(left, "a").join(right, ["k", "b"]).select("k", "a", "b", "sim")

    def run(own, pairs):
        import pandas as pd

        tied = own[own["seeded"]].groupby("cluster")["attr_id"].apply(list).tolist()
        sources = dict(zip(own["attr_id"], own["source_id"], strict=True))
        found = match_local(sources, list(zip(pairs["a"], pairs["b"], pairs["sim"], strict=True)), theta, tied, stop, linkage, retire)
        cand = own["cand"].iloc[0] if len(own) else 0
        return pd.DataFrame([(cand, m[0], a, sources[a], s) for m, s in found for a in m], columns=["cand", "ga_id", "attr_id", "source_id", "from_constraint"])

    return members.groupBy("cand").cogroup(near.groupBy("k")).applyInPandas(run, "cand long, ga_id long, attr_id long, source_id string, from_constraint boolean")


MAX_TASK_EDGES = 1_000_000


def match(attributes: DataFrame, edges: DataFrame, theta: float = 0.75, constraints: DataFrame | None = None, **options) -> DataFrame:
    """GAs of all sources of attributes. A catalogue of up to MAX_TASK_EDGES edges is one task's work; beyond, and where prune is given, rounds of shuffles. Edges are computed once."""
    edges = edges if hasattr(edges, "scratch") else written(edges, "edges")
    one = attributes.select(F.lit(0).cast("long").alias("cand_id"), "source_id").distinct()
    if "prune" not in options and edges.limit(MAX_TASK_EDGES + 1).count() <= MAX_TASK_EDGES:
        return match_blocks(one, attributes, edges, theta, constraints, **options).drop("cand")
    return match_many(one, attributes, edges, theta, constraints, **options).drop("cand")


MAX_TASK_ATTRIBUTES = 1_000_000


def match_by_name(attributes: DataFrame, pairs: DataFrame, theta: float = 0.75) -> DataFrame:
    """match() with its defaults, from pairs of names (x, y, sim) instead of edges, whose number grows with the square of the attributes that bear a name.

    Up to MAX_TASK_ATTRIBUTES attributes are one task's work, which grows with their number; beyond, rounds of shuffles over edges."""
    if attributes.limit(MAX_TASK_ATTRIBUTES + 1).count() > MAX_TASK_ATTRIBUTES:
        return match(attributes, fan_out(pairs, attributes), theta, prune=True)

    def run(own, near):
        import pandas as pd

        sources = dict(zip(own["attr_id"], own["source_id"], strict=True))
        found = match_local_names(sources, dict(zip(own["attr_id"], own["name"], strict=True)), list(zip(near["x"], near["y"], near["sim"], strict=True)), theta)
        return pd.DataFrame([(m[0], a, sources[a], False) for m in found for a in m], columns=["ga_id", "attr_id", "source_id", "from_constraint"])

    one, two = attributes.select(F.lit(0).alias("k"), "attr_id", "source_id", "name"), pairs.select(F.lit(0).alias("k"), "x", "y", "sim")
    return one.groupBy("k").cogroup(two.groupBy("k")).applyInPandas(run, "ga_id long, attr_id long, source_id string, from_constraint boolean")


def components(attributes: DataFrame, edges: DataFrame, theta: float = 0.75) -> DataFrame:
    """Baseline without validity: connected components of the similarity graph, by least labels."""
    label = attributes.select("attr_id", "source_id", F.col("attr_id").alias("ga_id"))
    near = edges.filter(F.col("sim") >= theta)
    near = near.select("a", "b").unionAll(near.select(F.col("b").alias("a"), F.col("a").alias("b")))
    while True:
        low = near.join(label.select(F.col("attr_id").alias("b"), "ga_id"), "b").groupBy("a").agg(F.min("ga_id").alias("low"))
        new = written(label.join(low, F.col("attr_id") == F.col("a"), "left").select("attr_id", "source_id", F.least("ga_id", F.coalesce("low", "ga_id")).alias("ga_id"), F.col("ga_id").alias("was")), "labels")
        label = new.drop("was")
        if new.filter("ga_id < was").first() is None:
            break
    sizes = label.groupBy("ga_id").agg(F.count(F.lit(1)).alias("n"))
    return label.join(sizes, "ga_id").filter("n > 1").select("ga_id", "attr_id", "source_id", F.lit(False).alias("from_constraint"))


def ga_quality(mediated: DataFrame, edges: DataFrame, by: tuple = ()) -> DataFrame:
    """Largest similarity of two attributes of a GA; 0 where there is none among edges (give unthresholded ones for constraint GAs)."""
    keys = [*by, "ga_id"]
    one, two = mediated.select(*keys, F.col("attr_id").alias("a")), mediated.select(*keys, F.col("attr_id").alias("b"))
    best = edges.join(one, "a").join(two, [*keys, "b"]).groupBy(*keys).agg(F.max("sim").alias("quality"))
    n = mediated.groupBy(*keys).agg(F.count(F.lit(1)).alias("n_attributes"), F.max("from_constraint").alias("from_constraint"))
    return n.join(best, keys, "left").withColumn("quality", F.coalesce("quality", F.lit(0.0)))


def apply_beta(mediated: DataFrame, beta: int) -> DataFrame:
    """Free GAs of fewer than beta attributes go; those from constraints stay."""
    sizes = mediated.groupBy("ga_id").agg(F.count(F.lit(1)).alias("n"))
    return mediated.join(sizes, "ga_id").filter((F.col("n") >= beta) | F.col("from_constraint")).drop("n")


def finish(mediated: DataFrame, pinned: DataFrame) -> DataFrame:
    """The null schema (no rows) if some pinned source (source_id) has no attribute in a GA."""
    missing = pinned.join(mediated, "source_id", "left_anti").agg(F.count(F.lit(1)).alias("n_missing"))
    return mediated.join(F.broadcast(missing)).filter("n_missing = 0").drop("n_missing")


def f1(quality: DataFrame) -> DataFrame:
    """Mean GA quality, 0 for the null schema."""
    return quality.agg(F.coalesce(F.avg("quality"), F.lit(0.0)).alias("f1"))


def render(mediated: DataFrame, attributes: DataFrame) -> DataFrame:
    """GA as a sorted list of source.attribute."""
    named = mediated.join(attributes.select("attr_id", "name"), "attr_id")
    return named.groupBy("ga_id").agg(F.array_join(F.sort_array(F.collect_list(F.concat_ws(".", "source_id", "name"))), ",").alias("members"))


def match_local(attrs: dict, pairs: list[tuple], theta: float, constraints=(), stop: str = "fixpoint", linkage: str = "max", retire: str = "freeze") -> list[tuple]:
    """The same on a driver or in a task, for candidates of a search: attrs attr_id -> source, pairs (a, b, sim). Gives (members, seeded)."""
    cluster = {a: a for a in attrs}
    seeded: set = set()
    for ga in constraints:
        for a in ga:
            cluster[a] = min(ga)
        seeded.add(min(ga))
    members: dict = {}
    for a, c in cluster.items():
        members.setdefault(c, set()).add(a)
    sources = {c: {attrs[a] for a in m} for c, m in members.items()}
    near = [(a, b, s) for a, b, s in pairs if s >= theta and a in cluster and b in cluster]
    while True:
        merged, waiting = set(), set()
        for s, x, y in sorted((-s, x, y) for (x, y), s in _linked(near, cluster, members, linkage).items() if s >= theta):
            if x not in merged and y not in merged:
                if not sources[x] & sources[y]:
                    for a in members[y]:
                        cluster[a] = x
                    members[x] |= members.pop(y)
                    sources[x] |= sources.pop(y)
                    if y in seeded:
                        seeded.add(x)
                    merged |= {x, y}
            elif (x in merged) != (y in merged):
                waiting.add(y if x in merged else x)
        waiting -= merged
        if not merged and (retire == "freeze" or stop == "flag"):
            break
        if retire == "drop":
            members = {c: m for c, m in members.items() if c in merged or c in waiting or c in seeded}
        if stop == "flag" and not waiting or not merged:
            break
        near = [e for e in near if cluster[e[0]] != cluster[e[1]] and cluster[e[0]] in members and cluster[e[1]] in members]
    return [(tuple(sorted(m)), c in seeded) for c, m in sorted(members.items()) if len(m) > 1 or c in seeded]


def match_local_names(attrs: dict, names: dict, pairs: list[tuple], theta: float) -> list[tuple]:
    """match_local() without constraints by single linkage: attrs attr_id -> source, names attr_id -> name, pairs of names (x, y, sim), x = y included.

    A round takes similarities from the highest down, and at each the clusters by their ids: each is merged with the next one that bears a
    name so similar and shares no source. That is the order of a queue of all pairs. Pairs within a source count as similar too, but
    their clusters share that source and never merge."""
    near: dict[float, dict] = {}
    for x, y, s in pairs:
        if s >= theta:
            near.setdefault(s, {}).setdefault(x, set()).add(y)
            near[s].setdefault(y, set()).add(x)
    similar = set().union(*near.values())
    members = {a: [a] for a in sorted(attrs) if names[a] in similar}
    sources, borne = {a: {attrs[a]} for a in members}, {a: {names[a]} for a in members}
    while True:
        merged: set = set()
        for s in sorted(near, reverse=True):
            free = [c for c in sorted(members) if c not in merged]
            by_name: dict[str, list] = {n: [] for n in near[s]}
            for c in free:
                for n in borne[c] & near[s].keys():
                    by_name[n].append(c)
            at = dict.fromkeys(by_name, 0)
            for x in free:
                if x in merged:
                    continue
                partner = None
                for n in set().union(*[near[s][n] for n in borne[x] & near[s].keys()]):
                    row, i = by_name[n], at[n]
                    while i < len(row) and (row[i] <= x or row[i] in merged):
                        i += 1
                    at[n] = i  # what lies before is of no use to later clusters either
                    while i < len(row) and (partner is None or row[i] < partner):
                        if row[i] not in merged and sources[x].isdisjoint(sources[row[i]]):
                            partner = row[i]
                        i += 1
                if partner is not None:
                    merged |= {x, partner}
                    for held in (members, sources, borne):
                        held[x] = _joined(held[x], held.pop(partner))
        if not merged:
            return [tuple(sorted(m)) for _, m in sorted(members.items()) if len(m) > 1]


def _joined(one, two):
    """The union of two lists or sets, in the larger one."""
    if len(one) < len(two):
        one, two = two, one
    one.extend(two) if isinstance(one, list) else one.update(two)
    return one


def _linked(near: list[tuple], cluster: dict, members: dict, linkage: str) -> dict:
    """Similarity of each two clusters that an edge joins; min and mean linkage count pairs without an edge as 0."""
    met: dict = {}
    for a, b, s in near:
        x, y = cluster[a], cluster[b]
        if x != y:
            met.setdefault((x, y) if x < y else (y, x), []).append(s)
    if linkage == "max":
        return {k: max(v) for k, v in met.items()}
    full = {(x, y): len(members[x]) * len(members[y]) for x, y in met}
    if linkage == "min":
        return {k: min(v) for k, v in met.items() if len(v) == full[k]}
    return {k: math.fsum(v) / full[k] for k, v in met.items()}
