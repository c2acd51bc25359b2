"""Sources behind any of the engine's readers (JDBC, files, tables, own data sources), described by format and options."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Remote:
    """key: the columns that make a tuple; none: all of them. Filters on them reach a reader that can push them down."""

    source_id: str
    format: str
    options: dict = field(default_factory=dict)
    key: list[str] = field(default_factory=list)
    schema: str | None = None

    def rows(self, spark: SparkSession) -> DataFrame:
        reader = spark.read.format(self.format).options(**self.options)
        return (reader.schema(self.schema) if self.schema else reader).load()

    def tuples(self, spark: SparkSession) -> DataFrame:
        df = self.rows(spark)
        columns = [F.coalesce(F.col(f"`{c}`").cast("string"), F.lit("")) for c in self.key or df.columns]
        return df.select(F.lit(self.source_id).alias("source_id"), F.concat_ws("|", *columns).alias("tuple_key")).distinct()


def tuples(spark: SparkSession, sources: list[Remote]) -> DataFrame:
    return reduce(DataFrame.unionAll, [s.tuples(spark) for s in sources])
