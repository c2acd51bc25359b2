"""Table functions."""

from __future__ import annotations

from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="dropped string, added string")
class Neighbours:
    """neighbours(members, universe, m): the add, drop and swap moves from a set of sources, as rows."""

    def eval(self, members: list, universe: list, m: int):
        out = [s for s in universe if s not in members]
        if len(members) < m:
            for a in out:
                yield None, a
        for d in members:
            if len(members) > 1:
                yield d, None
            for a in out:
                yield d, a


@udtf(returnType="source_id string, cardinality long")
class SolveSources:
    """solve_sources(TABLE(...) WITH SINGLE PARTITION ORDER BY (...), m): the baseline that takes the first m sources of a described catalogue, in the order given."""

    def __init__(self):
        self.kept: list[tuple] = []

    def eval(self, row: Row, m: int):
        if len(self.kept) < m:
            self.kept.append((row["source_id"], row["cardinality"]))

    def terminate(self):
        yield from self.kept


def register(spark: SparkSession) -> None:
    spark.udtf.register("neighbours", Neighbours)
    spark.udtf.register("solve_sources", SolveSources)
