"""Universes of sources on the given tables: sources, attributes and tuples as DataFrames.

sources     source_id, kind, cardinality, cooperative, characteristics map<string,double>
attributes  attr_id, source_id, pos, name, members, data_type
tuples      source_id, tuple_key   (distinct)
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
ATTRIBUTES = "attr_id long, source_id string, pos int, name string, members array<string>, data_type string"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@dataclass
class Universe:
    sources: DataFrame
    attributes: DataFrame
    tuples: DataFrame
    extra: dict = field(default_factory=dict)


def elements(schema: T.StructType, source_id: str, compound: list[list[str]] | None = None) -> list[tuple]:
    """Schema elements in order: nested fields as dotted paths, and compound elements of several fields."""
    out: list[tuple[str, list[str], str]] = []

    def walk(struct: T.StructType, prefix: str) -> None:
        for f in struct.fields:
            if isinstance(f.dataType, T.StructType):
                walk(f.dataType, f"{prefix}{f.name}.")
            else:
                out.append((prefix + f.name, [prefix + f.name], f.dataType.simpleString()))

    walk(schema, "")
    inside = {m for group in compound or () for m in group}
    out = [x for x in out if x[0] not in inside] + [("+".join(g), list(g), "compound") for g in compound or ()]
    return [(source_id, i, *x) for i, x in enumerate(out)]


def attributes_frame(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], ATTRIBUTES)


def table_attributes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The attributes of all tables, with n_values: how many values each has, counted in one pass over its table."""
    out, before = None, 0
    for t in TABLES:
        df = table(spark, sf_dir, t)
        rows = elements(df.schema, t)
        counts = df.agg(*[F.count(F.col(".".join(f"`{x}`" for x in r[2].split(".")))).alias(f"n{r[1]}") for r in rows])
        one = [F.struct(F.lit(before + i).cast("long").alias("attr_id"), F.lit(s).alias("source_id"), F.lit(i).alias("pos"), F.lit(n).alias("name"), F.array(*map(F.lit, m)).alias("members"), F.lit(d).alias("data_type"), F.col(f"n{i}").alias("n_values")) for s, i, n, m, d in rows]
        own = counts.select(F.inline(F.array(*one)))
        out, before = own if out is None else out.unionAll(own), before + len(rows)
    return out


def hashed_id(*columns: str) -> Column:
    """An id without an order over all rows, for sources whose number grows with the data: 62 bits, so ten million attributes meet with a chance of one in 90,000."""
    return F.xxhash64(*columns).bitwiseAND(F.lit((1 << 62) - 1))


def cardinalities(tuples: DataFrame) -> DataFrame:
    return tuples.groupBy("source_id").agg(F.count_distinct("tuple_key").alias("cardinality"))


def describe(tuples: DataFrame, kind: str, characteristics: DataFrame | None = None, cooperative: Column | None = None) -> DataFrame:
    """sources from tuples; characteristics has source_id and one column for each."""
    out = cardinalities(tuples).withColumn("kind", F.lit(kind)).withColumn("cooperative", F.lit(True) if cooperative is None else cooperative)
    if characteristics is None:
        return out.withColumn("characteristics", F.create_map().cast("map<string,double>")).select("source_id", "kind", "cardinality", "cooperative", "characteristics")
    names = [c for c in characteristics.columns if c != "source_id"]
    packed = characteristics.select("source_id", F.map_from_arrays(F.array(*map(F.lit, names)), F.array(*[F.col(c).cast("double") for c in names])).alias("characteristics"))
    return out.join(packed, "source_id", "left").select("source_id", "kind", "cardinality", "cooperative", "characteristics")


def schema_universe(spark: SparkSession, sf_dir: str) -> Universe:
    """The fourteen tables as sources; a tuple is a whole row."""
    rows, parts = [], []
    for name in TABLES:
        df = table(spark, sf_dir, name)
        rows += elements(df.schema, name)
        parts.append(df.select(F.lit(name).alias("source_id"), F.xxhash64(*df.columns).cast("string").alias("tuple_key")))
    tuples = parts[0]
    for p in parts[1:]:
        tuples = tuples.unionAll(p)
    return Universe(describe(tuples, "table"), attributes_frame(spark, rows), tuples.distinct())


def top_attributes(spark: SparkSession, sf_dir: str, top: int = 5) -> DataFrame:
    """The top part names of each supplier by revenue in cents, then name."""
    items = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey", F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"))
    sums = items.groupBy("l_suppkey", "l_partkey").agg(F.sum("cents").alias("cents"))  # before the join: fewer rows to shuffle
    named = sums.join(table(spark, sf_dir, "part").select("p_partkey", "p_name"), F.col("l_partkey") == F.col("p_partkey"))
    revenue = named.groupBy("l_suppkey", "p_name").agg(F.sum("cents").alias("cents"))
    place = F.row_number().over(W.partitionBy("l_suppkey").orderBy(F.desc("cents"), "p_name"))
    return revenue.withColumn("pos", place).filter(F.col("pos") <= top)


def supplier_universe(spark: SparkSession, sf_dir: str, top: int = 5, first: int | None = None) -> Universe:
    """Suppliers as sources: part names as attributes, part keys as tuples, account balance and mean delay as characteristics."""
    keep = F.lit(True) if first is None else F.col("source_id").cast("long") < first
    lines = table(spark, sf_dir, "lineitem")
    tuples = lines.select(F.col("l_suppkey").cast("string").alias("source_id"), F.col("l_partkey").cast("string").alias("tuple_key")).filter(keep).distinct()
    names = top_attributes(spark, sf_dir, top).select(F.col("l_suppkey").cast("string").alias("source_id"), (F.col("pos") - 1).cast("int").alias("pos"), F.col("p_name").alias("name")).filter(keep)
    order = F.row_number().over(W.partitionBy(F.lit(0)).orderBy(F.col("source_id").cast("long"), "pos"))  # catalogue size: top names of each source
    attributes = names.select((order - 1).cast("long").alias("attr_id"), "source_id", "pos", "name", F.array("name").alias("members"), F.lit("string").alias("data_type"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate")
    delay = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("l_suppkey").cast("string").alias("source_id")).agg((F.sum(F.datediff("l_shipdate", "o_orderdate")) / F.count("l_shipdate")).alias("delay"))
    balance = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("string").alias("source_id"), F.col("s_acctbal").alias("acctbal"))
    return Universe(describe(tuples, "supplier", balance.join(delay, "source_id", "left")), attributes, tuples)


def user_universe(spark: SparkSession, sf_dir: str) -> Universe:
    events = table(spark, sf_dir, "events").select(F.col("user_id").cast("string").alias("source_id"), "event_type", "props", "value")
    tuples = events.select("source_id", F.concat_ws("|", "event_type", "props").alias("tuple_key")).distinct()
    kinds = events.select("source_id", F.col("event_type").alias("name")).unionAll(events.select("source_id", F.explode(F.json_object_keys("props")).alias("name"))).distinct()
    attributes = kinds.select(hashed_id("source_id", "name").alias("attr_id"), "source_id", F.lit(0).alias("pos"), "name", F.array("name").alias("members"), F.lit("string").alias("data_type"))
    return Universe(describe(tuples, "user", events.groupBy("source_id").agg(F.avg("value").alias("value"))), attributes, tuples)


def document_universe(spark: SparkSession, sf_dir: str) -> Universe:
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", F.col("source").alias("source_id"), F.md5("text").alias("tuple_key"))
    quality = docs.join(table(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id").groupBy("source_id").agg(F.avg("quality").alias("quality"))
    langs = docs.select("source_id", F.col("lang").alias("name")).distinct()
    attributes = langs.select(hashed_id("source_id", "name").alias("attr_id"), "source_id", F.lit(0).alias("pos"), "name", F.array("name").alias("members"), F.lit("string").alias("data_type"))
    tuples = docs.select("source_id", "tuple_key").distinct()
    return Universe(describe(tuples, "corpus", quality), attributes, tuples)


def host_universe(spark: SparkSession, sf_dir: str) -> Universe:
    """Hosts as sources: page paths as tuples, field names of forms and tags as attributes."""
    pages = table(spark, sf_dir, "pages").select(F.regexp_extract("url", r"^https?://([^/?#]+)", 1).alias("source_id"), F.regexp_extract("url", r"^https?://[^/?#]+([^?#]*)", 1).alias("tuple_key"), "html")
    fields = pages.select("source_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(r"(?:name=\"([\w-]+)\"|<([a-z][a-z0-9]*))"), 2))).alias("name")).filter("name <> ''").distinct()
    attributes = fields.select(hashed_id("source_id", "name").alias("attr_id"), "source_id", F.lit(0).alias("pos"), "name", F.array("name").alias("members"), F.lit("string").alias("data_type"))
    tuples = pages.select("source_id", "tuple_key").distinct()
    return Universe(describe(tuples, "host", pages.groupBy("source_id").agg(F.count(F.lit(1)).alias("pages"))), attributes, tuples)


BUILDERS = {"schema": schema_universe, "supplier": supplier_universe, "user": user_universe, "document": document_universe, "host": host_universe}


def build_universe(spark: SparkSession, sf_dir: str, kind: str, **options) -> Universe:
    return BUILDERS[kind](spark, sf_dir, **options)
