"""Attribute pairs of different sources with similarity theta or more: edges (a, b, sim) with a < b."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.names import gram_jaccard, grams


def fan_out(pairs: DataFrame, attributes: DataFrame) -> DataFrame:
    """Pairs of distinct names (x, y, sim), x = y included, to the attributes that bear them."""
    a = attributes.select(F.col("attr_id").alias("a"), F.col("source_id").alias("sa"), F.col("name").alias("x"))
    b = attributes.select(F.col("attr_id").alias("b"), F.col("source_id").alias("sb"), F.col("name").alias("y"))
    both = pairs.unionAll(pairs.filter("x <> y").select(F.col("y").alias("x"), F.col("x").alias("y"), "sim"))
    return both.join(a, "x").join(b, "y").filter((F.col("a") < F.col("b")) & (F.col("sa") != F.col("sb"))).select("a", "b", "sim")


def brute_pairs(names: DataFrame, theta: float, measure: Callable[[Column, Column], Column] = gram_jaccard) -> DataFrame:
    """Nested-loop join of distinct names (catalogue size), for any measure; x <= y."""
    x, y = names.select(F.col("name").alias("x")), names.select(F.col("name").alias("y"))
    return x.join(y, F.col("x") <= F.col("y")).withColumn("sim", measure(F.col("x"), F.col("y"))).filter(F.col("sim") >= theta)


def prefix_pairs(names: DataFrame, theta: float) -> DataFrame:
    """The same for gram Jaccard through an inverted index: only a name's rarest grams, so many that any partner shares one, are joined."""
    sets = names.select("name", grams(F.col("name")).alias("g")).filter(F.size("g") > 0)
    posting = sets.select("name", F.size("g").alias("n"), F.explode("g").alias("gram"))
    frequency = posting.groupBy("gram").agg(F.count(F.lit(1)).alias("df"))
    ranked = posting.join(frequency, "gram").withColumn("r", F.row_number().over(W.partitionBy("name").orderBy("df", "gram")))
    index = ranked.filter(F.col("r") <= F.col("n") - F.ceil(F.col("n") * theta) + 1).select("gram", "name", "n")
    x, y = index.select("gram", F.col("name").alias("x"), F.col("n").alias("nx")), index.select("gram", F.col("name").alias("y"), F.col("n").alias("ny"))
    fits = (F.least("nx", "ny") >= F.greatest("nx", "ny") * theta) & (F.col("x") <= F.col("y"))
    met = x.join(y, "gram").filter(fits).select("x", "y").distinct()
    return met.withColumn("sim", gram_jaccard(F.col("x"), F.col("y"))).filter(F.col("sim") >= theta)


def minhash_pairs(names: DataFrame, theta: float, tables: int = 32, seed: int = 7) -> DataFrame:
    """Approximate: MinHash tables of single hashes; what they bring together is checked, so only recall is below one."""
    sets = names.select("name", grams(F.col("name")).alias("g")).filter(F.size("g") > 0)
    hashed = lambda s: F.transform("g", lambda w: F.xxhash64(F.lit(seed * 1000 + s), w))
    mins = F.array(*[F.array_min(hashed(s)) for s in range(tables)])
    keys = sets.select("name", F.posexplode(mins).alias("t", "h"))
    met = keys.withColumnRenamed("name", "x").join(keys.withColumnRenamed("name", "y"), ["t", "h"]).filter("x <= y").select("x", "y").distinct()
    return met.withColumn("sim", gram_jaccard(F.col("x"), F.col("y"))).filter(F.col("sim") >= theta)


METHODS = {"brute": brute_pairs, "prefix": prefix_pairs, "minhash": minhash_pairs}


def name_pairs(attributes: DataFrame, theta: float = 0.75, method: str = "prefix", **options) -> DataFrame:
    """(x, y, sim) of the distinct names of attributes, x = y included; an empty name has no partner."""
    names = attributes.select("name").distinct().filter("name <> ''")
    return METHODS[method](names, theta, **options)


def edges(attributes: DataFrame, theta: float = 0.75, method: str = "prefix", **options) -> DataFrame:
    """Names are compared once however many attributes bear them."""
    return fan_out(name_pairs(attributes, theta, method, **options), attributes)


def value_overlap(columns: dict[str, DataFrame]) -> DataFrame:
    """Data-based measure: Jaccard of the value sets of columns (single-column frames by name)."""
    every = None
    for name, df in columns.items():
        own = df.select(F.lit(name).alias("col"), F.col(df.columns[0]).cast("string").alias("v")).filter("v IS NOT NULL").distinct()
        every = own if every is None else every.unionAll(own)
    sizes = every.groupBy("col").agg(F.count(F.lit(1)).alias("n"))
    common = every.alias("l").join(every.alias("r"), "v").filter(F.col("l.col") < F.col("r.col")).groupBy(F.col("l.col").alias("x"), F.col("r.col").alias("y")).agg(F.count(F.lit(1)).alias("both"))
    one, two = sizes.select(F.col("col").alias("x"), F.col("n").alias("nx")), sizes.select(F.col("col").alias("y"), F.col("n").alias("ny"))
    return common.join(one, "x").join(two, "y").select("x", "y", "both", (F.col("both") / (F.col("nx") + F.col("ny") - F.col("both"))).alias("sim"))
