"""Validity of GAs and mediated schemas, subsumption, and the check of a whole solution."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def invalid_gas(mediated: DataFrame) -> DataFrame:
    """GAs with two attributes of one source."""
    return mediated.groupBy("ga_id", "source_id").agg(F.count_distinct("attr_id").alias("n")).filter("n > 1").select("ga_id", "source_id", "n")


def shared_attributes(mediated: DataFrame) -> DataFrame:
    return mediated.groupBy("attr_id").agg(F.count_distinct("ga_id").alias("n")).filter("n > 1")


def unspanned(mediated: DataFrame, sources: DataFrame) -> DataFrame:
    return sources.select("source_id").join(mediated, "source_id", "left_anti")


def schema_violations(mediated: DataFrame, sources: DataFrame) -> DataFrame:
    rows = invalid_gas(mediated).select(F.lit("one attribute a source").alias("rule"), F.col("ga_id").cast("string").alias("detail"))
    rows = rows.unionAll(shared_attributes(mediated).select(F.lit("disjoint").alias("rule"), F.col("attr_id").cast("string").alias("detail")))
    return rows.unionAll(unspanned(mediated, sources).select(F.lit("spans").alias("rule"), F.col("source_id").alias("detail")))


def uncovered(small: DataFrame, large: DataFrame) -> DataFrame:
    """GAs of small that no GA of large contains; none: large subsumes small."""
    sizes = small.groupBy("ga_id").agg(F.count_distinct("attr_id").alias("n"))
    met = small.select("ga_id", "attr_id").join(large.select(F.col("ga_id").alias("other"), "attr_id"), "attr_id").groupBy("ga_id", "other").agg(F.count_distinct("attr_id").alias("k"))
    inside = met.join(sizes, "ga_id").filter("k = n").select("ga_id").distinct()
    return sizes.join(inside, "ga_id", "left_anti").select("ga_id")


def theta_violations(quality: DataFrame, theta: float) -> DataFrame:
    return quality.filter((F.col("quality") < theta) & ~F.col("from_constraint")).select("ga_id")


def check(mediated: DataFrame, quality: DataFrame, chosen: DataFrame, pinned: DataFrame, pin_gas: DataFrame, m: int, theta: float, beta: int) -> DataFrame:
    """(rule, detail) for every constraint of the problem that a solution breaks."""
    text = lambda c: F.col(c).cast("string").alias("detail")
    out = chosen.agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > m).select(F.lit("at most m sources").alias("rule"), text("n"))
    out = out.unionAll(pinned.join(chosen, "source_id", "left_anti").select(F.lit("pinned source").alias("rule"), text("source_id")))
    out = out.unionAll(uncovered(pin_gas, mediated).select(F.lit("pinned GA").alias("rule"), text("ga_id")))
    out = out.unionAll(theta_violations(quality, theta).select(F.lit("theta").alias("rule"), text("ga_id")))
    out = out.unionAll(quality.filter((F.col("n_attributes") < beta) & ~F.col("from_constraint")).select(F.lit("beta").alias("rule"), text("ga_id")))
    return out.unionAll(schema_violations(mediated, pinned))
