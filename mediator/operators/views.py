"""Reading many sources through one mediated schema."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def union_view(tables: dict[str, DataFrame], gas: dict[str, dict[str, str]]) -> DataFrame:
    """One row for each row of the sources in tables (source_id -> rows): source_id and a column for each GA (name -> source_id -> column), null where a source has no part in it.

    Columns of different types under one GA become text. Each source is scanned for its own columns only.
    """
    views = []
    for source, df in tables.items():
        columns = []
        for name, parts in gas.items():
            kinds = {dict(tables[s].dtypes)[c] for s, c in parts.items() if s in tables}
            kind = kinds.pop() if len(kinds) == 1 else "string"
            own = F.col(f"`{parts[source]}`") if source in parts else F.lit(None)
            columns.append(own.cast(kind).alias(name))
        views.append(df.select(F.lit(source).alias("source_id"), *columns))
    return reduce(DataFrame.unionByName, views)


def named_gas(mediated: DataFrame, attributes: DataFrame) -> dict[str, dict[str, str]]:
    """GA name (its least source.attribute) -> source_id -> attribute, of a mediated schema: catalogue size."""
    rows = mediated.select("ga_id", "attr_id").join(attributes.select("attr_id", "source_id", "name"), "attr_id").collect()
    parts: dict = {}
    for r in rows:
        parts.setdefault(r["ga_id"], {})[r["source_id"]] = r["name"]
    return {min(f"{s}.{a}" for s, a in p.items()): p for p in sorted(parts.values(), key=lambda p: min(p.items()))}
