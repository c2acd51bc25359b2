"""Similarity of attribute names. Every measure is a column expression in [0, 1]; register() adds others."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

Measure = Callable[[Column, Column], Column]


def grams(name: Column, q: int = 3, pad: bool = False) -> Column:
    """Set of q-grams of the lower-cased name; a shorter name is its own gram, an empty one has none."""
    s = F.lower(F.coalesce(name, F.lit("")))
    if pad:
        s = F.concat(F.lit("#" * (q - 1)), s, F.lit("#" * (q - 1)))
    parts = F.transform(F.sequence(F.lit(1), F.greatest(F.length(s) - (q - 1), F.lit(1))), lambda i: F.substring(s, i, F.lit(q)))
    return F.when(F.length(s) > 0, F.array_distinct(parts)).otherwise(F.array().cast("array<string>"))


def jaccard(a: Column, b: Column) -> Column:
    union = F.size(F.array_union(a, b))
    return F.when(union > 0, F.size(F.array_intersect(a, b)) / union).otherwise(F.lit(0.0))


def gram_jaccard(a: Column, b: Column) -> Column:
    return jaccard(grams(a), grams(b))


def local_gram_jaccard(a: str, b: str, q: int = 3) -> float:
    """gram_jaccard of two strings, outside of plans."""
    one, two = ({n[i : i + q] for i in range(max(len(n) - q + 1, 1))} if n else set() for n in (a.lower(), b.lower()))
    return len(one & two) / len(one | two) if one | two else 0.0


def edit_ratio(a: Column, b: Column) -> Column:
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(longest > 0, 1 - F.levenshtein(a, b) / longest).otherwise(F.lit(0.0))


def equality(a: Column, b: Column) -> Column:
    return F.when((F.lower(a) == F.lower(b)) & (F.length(a) > 0), F.lit(1.0)).otherwise(F.lit(0.0))


def token_jaccard(a: Column, b: Column) -> Column:
    cut = lambda c: F.array_distinct(F.filter(F.split(F.lower(c), "[^\\p{L}\\p{N}]+"), lambda t: t != ""))
    return jaccard(cut(a), cut(b))


MEASURES: dict[str, Measure] = {"grams": gram_jaccard, "edit": edit_ratio, "equal": equality, "tokens": token_jaccard}


def register(name: str, measure: Measure) -> None:
    MEASURES[name] = measure


def combine(weights: dict[str, float], how: str = "mean") -> Measure:
    """One measure of several: their largest value, or their weighted mean."""

    def measure(a: Column, b: Column) -> Column:
        if how == "max":
            return F.greatest(*[MEASURES[m](a, b) for m in weights], F.lit(0.0))
        return sum((MEASURES[m](a, b) * w for m, w in weights.items()), F.lit(0.0)) / sum(weights.values())

    return measure


def compound(a: Column, b: Column) -> Column:
    """Gram similarity of compound elements, as arrays of member names."""
    pool = lambda c: F.array_distinct(F.flatten(F.transform(c, lambda n: grams(n))))
    return jaccard(pool(a), pool(b))


def register_sql(spark: SparkSession) -> None:
    """name_grams, name_similarity, lowest_zero and redundancy as SQL functions, inlined by the optimizer."""
    for text in (
        "name_grams(s STRING) RETURNS ARRAY<STRING> RETURN CASE WHEN length(s) > 0 THEN array_distinct(transform(sequence(1, greatest(length(s) - 2, 1)), i -> substr(lower(s), i, 3))) ELSE CAST(array() AS ARRAY<STRING>) END",
        "name_similarity(a STRING, b STRING) RETURNS DOUBLE RETURN coalesce(try_divide(size(array_intersect(name_grams(a), name_grams(b))), size(array_union(name_grams(a), name_grams(b)))), 0D)",
        "lowest_zero(v BIGINT) RETURNS INT RETURN bit_count((~v & (v + 1)) - 1)",
        "redundancy(n INT, total DOUBLE, uni DOUBLE) RETURNS DOUBLE RETURN CASE WHEN n = 1 THEN 1D WHEN uni > 0 THEN greatest(0D, least(1D, (n - total / uni) / (n - 1))) ELSE 0D END",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
