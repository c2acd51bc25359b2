"""Steps for DataFrame.transform: tuples.transform(signed(256)).transform(estimated(256, "source_id"))."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import synopsis

Step = Callable[[DataFrame], DataFrame]


def signed(b: int = 4096, **options) -> Step:
    return lambda tuples: synopsis.build(tuples, b, **options)


def united(candidates: DataFrame) -> Step:
    return lambda signatures: synopsis.union(candidates, signatures)


def folded(b: int, smaller: int) -> Step:
    return lambda signatures: synopsis.fold(signatures, b, smaller)


def estimated(b: int = 4096, key: str = "cand_id", correction: str = "hybrid") -> Step:
    return lambda signatures: synopsis.estimate(signatures, b, correction, key)


def top(column: str, n: int, *ties: str) -> Step:
    """The n rows of the largest values; equal ones by the columns ties."""
    return lambda df: df.orderBy(F.desc(column), *ties).limit(n)
