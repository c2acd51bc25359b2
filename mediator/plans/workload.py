"""Synthetic universes after the published setting: base schemas and perturbed copies, Zipf cardinalities, General and Specialty pools, normal MTTF.

Schemas are metadata and are drawn on the driver from a seed; cardinalities, tuples and MTTF come from md5 of a source's name, on
executors, so any run and any other engine repeats them.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..model import ProblemSpec
from ..operators import synopsis
from ..scratch import written
from ..sources.catalog import Universe, attributes_frame

#: Own names: fourteen concepts of a book shop's search form, each with the ways to write it, the last ones unlike the first.
CONCEPTS = {
    "title": ("title", "titles", "book title", "name of work"),
    "author": ("author", "authors", "author name", "written by"),
    "isbn": ("isbn", "isbn 13", "isbn13", "book number"),
    "publisher": ("publisher", "publishers", "publisher name", "press"),
    "keyword": ("keyword", "keywords", "search keyword", "words to find"),
    "subject": ("subject", "subjects", "subject area", "topic"),
    "price": ("price range", "price ranges", "maximum price", "cost up to"),
    "format": ("binding", "bindings", "book format", "hardback or paperback"),
    "language": ("language", "languages", "text language", "tongue"),
    "year": ("publication year", "publication years", "year", "date printed"),
    "condition": ("condition", "conditions", "book condition", "new or used"),
    "seller": ("bookseller", "booksellers", "seller", "dealer"),
    "edition": ("edition", "editions", "edition number", "printing"),
    "category": ("category", "categorys", "shop category", "department"),
}
FORMS = (0.55, 0.2, 0.1, 0.15)
#: Words of gardens, kitchens, vehicles and weather: a noise name is one of each list.
NOISE_FIRST = "amber brisk copper diesel eastern frozen gravel humid iron juniper kettle lunar maple nickel oval pine quartz rusty silver tidal urban velvet walnut yellow zinc alpine boiled clay dusty elastic".split()
NOISE_SECOND = "axle barn cactus ditch engine ferry garlic hinge igloo jar kiln ladle mower noodle onion pump quilt radish shovel tractor valve wagon yarn zipper acorn bucket clutch drizzle fern gutter".split()
SIGNATURE_BITMAPS = 4096
SOURCES = 700
#: Tasks that draw tuples.
DRAWERS = 64


def _noise(rng):
    """Names of other domains in random order, each once before any comes again."""
    names = [f"{a} {b}" for a in NOISE_FIRST for b in NOISE_SECOND]
    while True:
        yield from (names[int(i)] for i in rng.permutation(len(names)))


def schemas(seed: int = 1, n: int = 700, base: int = 50, p_add: float = 0.25, p_drop: float = 0.2, p_swap: float = 0.15) -> tuple[list[tuple], list[str | None], list[bool]]:
    """(attribute rows, concept of each or None for noise, whether each source is an unperturbed base schema)."""
    rng = np.random.default_rng(seed)
    noise = _noise(np.random.default_rng(seed + 1))
    names = list(CONCEPTS)
    weight = 1 / np.arange(1, len(names) + 1) ** 0.7
    bases = []
    for _ in range(base):
        picked = rng.choice(len(names), int(rng.integers(3, 8)), replace=False, p=weight / weight.sum())
        bases.append([(CONCEPTS[names[c]][int(rng.choice(4, p=FORMS))], names[c]) for c in sorted(picked.tolist())])
    rows, gold, clean = [], [], []
    for s in range(n):
        schema = list(bases[s % base])
        if s >= base:
            schema = [x for x in schema if rng.random() >= p_drop] or schema[:1]
            schema = [(next(noise), None) if rng.random() < p_swap else x for x in schema]
            while rng.random() < p_add:
                schema.append((next(noise), None))
        seen: set = set()
        schema = [x for x in schema if not (x[0] in seen or seen.add(x[0]))]
        rows += [(f"s{s:04d}", i, name, [name], "string") for i, (name, _) in enumerate(schema)]
        gold += [c for _, c in schema]
        clean.append(s < base)
    return rows, gold, clean


def drawn_sources(spark: SparkSession, n: int, scale: float, low: int = 10_000, high: int = 1_000_000) -> DataFrame:
    """(source_id, number, drawn, mttf): the first n of SOURCES. drawn falls from high to low by a power law over the sources in the order of
    their md5; mttf is normal with mean 100 and deviation 40, from two halves of an md5, at least 1."""
    exponent = math.log(high / low) / math.log(SOURCES)
    ids = spark.range(SOURCES).select(F.format_string("s%04d", "id").alias("source_id"), F.col("id").cast("int").alias("number"))
    rank = F.row_number().over(W.partitionBy(F.lit(0)).orderBy(F.md5(F.col("source_id").cast("binary"))))  # 700 rows
    drawn = F.greatest(F.lit(1), F.floor(F.lit(scale * high) / F.pow(rank.cast("double"), F.lit(exponent)))).cast("int")
    h = synopsis.hash60(F.concat(F.lit("mttf:"), F.col("source_id")))
    half = float(1 << 30)
    one, two = (F.shiftright(h, 30) + 1) / (half + 1), h.bitwiseAND(F.lit((1 << 30) - 1)) / half
    normal = F.sqrt(-2 * F.log(one)) * F.cos(F.lit(2 * math.pi) * two)
    return ids.withColumn("drawn", drawn).withColumn("mttf", F.greatest(F.lit(1.0), 100 + 40 * normal)).filter(F.col("number") < n)


def drawn_tuples(sources: DataFrame, pool: int, special: float = 0.1) -> DataFrame:
    """Distinct (source_id, tuple_key): sources with an even number draw from the General half of the pool, odd ones a share from the Specialty half.

    All draws of a source are in one task, so neither the distinct ones nor what is counted of them for each source needs a shuffle."""
    half = pool // 2
    draws = sources.repartition(DRAWERS, "source_id").select("source_id", "number", F.explode(F.sequence(F.lit(1), F.col("drawn"))).alias("i"))
    h = synopsis.hash60(F.concat_ws(":", "source_id", "i"))
    rare = (F.col("number") % 2 == 1) & (F.shiftright(h, 40) % 1000 < int(special * 1000))
    key = (h.bitwiseAND(F.lit((1 << 40) - 1)) % half) + F.when(rare, F.lit(half)).otherwise(0)
    return draws.select("source_id", key.alias("tuple_key")).distinct().withColumn("tuple_key", F.col("tuple_key").cast("string"))


def _described(frame: DataFrame, counts: DataFrame) -> DataFrame:
    return frame.join(counts, "source_id").select("source_id", F.lit("synthetic").alias("kind"), "cardinality", F.lit(True).alias("cooperative"), F.create_map(F.lit("mttf"), F.col("mttf")).alias("characteristics"))


def universe(spark: SparkSession, n: int = 200, scale: float = 0.01, seed: int = 1) -> Universe:
    rows, gold, clean = schemas(seed, SOURCES)
    ids = sorted({r[0] for r in rows})[:n]
    keep = set(ids)
    paired = [(r, g) for r, g in zip(rows, gold, strict=True) if r[0] in keep]
    frame = drawn_sources(spark, n, scale)
    tuples = drawn_tuples(frame, int(4_000_000 * scale))
    sources = _described(frame, tuples.groupBy("source_id").agg(F.count(F.lit(1)).alias("cardinality")))
    attributes = attributes_frame(spark, [r for r, _ in paired])
    return Universe(sources, attributes, tuples, {"frame": frame, "gold": {i: g for i, (_, g) in enumerate(paired)}, "clean": [s for s, c in zip(ids, clean, strict=False) if c]})


def stored(u: Universe, b: int = SIGNATURE_BITMAPS) -> Universe:
    """The universe with its numbers and signatures in the shared folder: tuples are drawn once, for both, whatever is solved afterwards."""
    built = written(synopsis.build(u.tuples, b, portable=False, counted=True), "signatures")
    sources = _described(u.extra["frame"], built.groupBy("source_id").agg(F.sum("n").alias("cardinality")))
    return Universe(written(sources, "sources"), u.attributes, u.tuples, u.extra | {"signatures": built.drop("n")})


def first(u: Universe, n: int) -> Universe:
    """Its first n sources."""
    keep = F.col("source_id") < f"s{n:04d}"
    extra = u.extra | {"clean": [s for s in u.extra["clean"] if s < f"s{n:04d}"], "signatures": u.extra["signatures"].filter(keep)}
    return Universe(u.sources.filter(keep), u.attributes.filter(keep), u.tuples.filter(keep), extra)


def constrained(spec: ProblemSpec, u: Universe, sources: int, gas: int, attributes: list[tuple], seed: int = 3) -> ProblemSpec:
    """Pin random unperturbed sources and GAs of up to five accurate attributes of different ones. attributes: (attr_id, source_id)."""
    rng = np.random.default_rng(seed)
    pins = rng.choice(u.extra["clean"], min(sources, len(u.extra["clean"])), replace=False).tolist() if sources else []
    by_concept: dict = {}
    for a, s in attributes:
        c = u.extra["gold"].get(a)
        if c and s in pins:
            by_concept.setdefault(c, {}).setdefault(s, a)
    groups = [tuple(sorted(x.values()))[:5] for _, x in sorted(by_concept.items()) if len(x) >= 2][:gas]
    return spec.edit(pin_sources=frozenset(map(str, pins)), pin_gas=tuple(groups))


SETTINGS = {"none": (0, 0), "1 source": (1, 0), "3 sources": (3, 0), "5 sources": (5, 0), "5 sources, 2 GAs": (5, 2)}
