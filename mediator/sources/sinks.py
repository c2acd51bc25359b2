"""Tables of signatures and GAs laid out for the joins that read them."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write_bucketed(df: DataFrame, keys: list[str], name: str, buckets: int) -> str:
    """A table in buckets of keys, one file each, so that joins and aggregates by them need no shuffle."""
    df.repartition(buckets, *keys).write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)
    return name


def write_partitioned(df: DataFrame, keys: list[str], path: str) -> None:
    """Folders by keys of few values (kind of source, day); a filter on them skips the others."""
    df.repartition(*keys).write.mode("overwrite").partitionBy(*keys).parquet(path)
