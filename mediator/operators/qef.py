"""Quality functions of sets of sources: candidates (cand_id, source_id) to (cand_id, value) in [0, 1]. register() adds others."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

QEFS: dict[str, Callable[..., DataFrame]] = {}


def register(name: str, fn: Callable[..., DataFrame]) -> None:
    QEFS[name] = fn


def _clamped(c: Column) -> Column:
    return F.greatest(F.lit(0.0), F.least(F.lit(1.0), c))


def card(candidates: DataFrame, sources: DataFrame) -> DataFrame:
    total = sources.agg(F.sum("cardinality").alias("total"))
    own = candidates.join(sources.select("source_id", "cardinality"), "source_id").groupBy("cand_id").agg(F.sum("cardinality").alias("s"))
    return own.join(F.broadcast(total)).select("cand_id", (F.col("s") / F.col("total")).alias("value"))


def data_scores(candidates: DataFrame, sources: DataFrame, unions: DataFrame, universe_size: DataFrame) -> DataFrame:
    """(cand_id, card, coverage, redundancy). unions: (cand_id, n) over cooperating sources, exact or estimated; universe_size: one row (u).

    Sources that do not cooperate take no part in coverage and redundancy; a set of only such sources has 0 in both.
    """
    joined = candidates.join(sources.select("source_id", "cardinality", "cooperative"), "source_id")
    total = sources.agg(F.sum("cardinality").alias("total"))
    shared = F.when(F.col("cooperative"), F.col("cardinality"))
    own = joined.groupBy("cand_id").agg(F.sum("cardinality").alias("s"), F.coalesce(F.sum(shared), F.lit(0)).alias("sc"), F.count(shared).alias("k"))
    rows = own.join(unions, "cand_id", "left").join(F.broadcast(total)).join(F.broadcast(universe_size))
    coverage = F.when((F.col("k") > 0) & (F.col("u") > 0), _clamped(F.col("n") / F.col("u"))).otherwise(0.0)
    redundancy = F.when(F.col("k") == 0, 0.0).when(F.col("k") == 1, 1.0).otherwise(_clamped((F.col("k") - F.col("sc") / F.col("n")) / (F.col("k") - 1)))
    return rows.select("cand_id", (F.col("s") / F.col("total")).alias("card"), F.coalesce(coverage, F.lit(0.0)).alias("coverage"), F.coalesce(redundancy, F.lit(0.0)).alias("redundancy"))


def wsum(candidates: DataFrame, sources: DataFrame, name: str, direction: str = "higher") -> DataFrame:
    """Cardinality-weighted mean of a characteristic, scaled by its range over all sources; 1 if it is constant. A missing value counts as the worst."""
    rows = sources.select("source_id", "cardinality", F.col("characteristics")[name].alias("q"))
    ends = rows.agg(F.min("q").alias("low"), F.max("q").alias("high"))
    x = (F.col("q") - F.col("low")) if direction == "higher" else (F.col("high") - F.col("q"))
    joined = candidates.join(rows, "source_id").join(F.broadcast(ends))
    sums = joined.groupBy("cand_id").agg(F.coalesce(F.sum(x * F.col("cardinality")), F.lit(0.0)).alias("a"), F.sum("cardinality").alias("c"), F.max(F.col("high") - F.col("low")).alias("range"))
    return sums.select("cand_id", F.when(F.col("range") == 0, 1.0).otherwise(F.col("a") / (F.col("c") * F.col("range"))).alias("value"))


def aggregate(candidates: DataFrame, sources: DataFrame, name: str, how: str, threshold: float = 0.0) -> DataFrame:
    """Other aggregates of a characteristic scaled to [0, 1]: mean, min, max; total (share of the universe's sum); share above a threshold."""
    rows = sources.select("source_id", F.col("characteristics")[name].alias("q"))
    ends = rows.agg(F.min("q").alias("low"), F.max("q").alias("high"), F.sum(F.col("q")).alias("all"))
    x = F.when(F.col("high") == F.col("low"), 1.0).otherwise((F.col("q") - F.col("low")) / (F.col("high") - F.col("low")))
    fn = {"mean": F.avg(x), "min": F.min(x), "max": F.max(x), "total": F.sum("q") / F.max("all"), "share": F.avg(F.when(F.col("q") > threshold, 1.0).otherwise(0.0))}[how]
    return candidates.join(rows, "source_id").join(F.broadcast(ends)).groupBy("cand_id").agg(fn.alias("value"))


def overall(scores: DataFrame, weights: dict[str, float]) -> DataFrame:
    """Weighted sum of score columns."""
    return scores.select("cand_id", sum((F.col(c) * w for c, w in weights.items()), F.lit(0.0)).alias("q"))


def score(candidates: DataFrame, sources: DataFrame, wanted: dict[str, tuple]) -> DataFrame:
    """(cand_id, a column for each name of wanted): name -> (registered function, its further arguments)."""
    out = candidates.select("cand_id").distinct()
    for name, (fn, *args) in wanted.items():
        out = out.join(QEFS[fn](candidates, sources, *args).select("cand_id", F.col("value").alias(name)), "cand_id", "left")
    return out


for _name, _fn in (("cardinality", card), ("wsum", wsum), ("aggregate", aggregate)):
    register(_name, _fn)
