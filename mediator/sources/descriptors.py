"""Source descriptions handed in by a user or a discovery step, and a data source over a folder of them.

A description names a source, its attributes, its characteristics and, if the source cooperates, its cardinality; its
signature is a table of its own. Descriptions are metadata: one row for each source.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

DESCRIPTION = "source_id string, kind string, cardinality long, attributes array<string>, characteristics map<string,double>"


def read_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(DESCRIPTION).json(path)


def read_csv(spark: SparkSession, path: str) -> DataFrame:
    """Columns source_id, kind, cardinality, attributes joined by |, characteristics as JSON."""
    raw = spark.read.schema("source_id string, kind string, cardinality long, attributes string, characteristics string").csv(path, header=True, escape='"')
    return raw.withColumn("attributes", F.split("attributes", "\\|")).withColumn("characteristics", F.from_json("characteristics", "map<string,double>"))


def to_frames(described: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(sources, attributes). A source without a cardinality does not cooperate."""
    sources = described.select("source_id", "kind", F.coalesce("cardinality", F.lit(0)).alias("cardinality"), F.col("cardinality").isNotNull().alias("cooperative"), "characteristics")
    each = described.select("source_id", F.posexplode("attributes").alias("pos", "name"))
    order = W.partitionBy(F.lit(0)).orderBy("source_id", "pos")  # one row for each attribute of the catalogue
    attributes = each.select((F.row_number().over(order) - 1).cast("long").alias("attr_id"), "source_id", "pos", "name", F.array("name").alias("members"), F.lit("string").alias("data_type"))
    return sources, attributes


class CatalogueSource(DataSource):
    """spark.read.format("catalogue").load(folder): one JSON description a file; each file is a partition."""

    @classmethod
    def name(cls) -> str:
        return "catalogue"

    def schema(self) -> str:
        return DESCRIPTION

    def reader(self, schema):
        return CatalogueReader(self.options["path"])


class CatalogueReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def _files(self):
        """(file system, folder) of a local path or a URI that Arrow knows (file, hdfs, s3, gs, abfs)."""
        from pyarrow import fs

        return fs.FileSystem.from_uri(self.path) if "://" in self.path or self.path.startswith("file:") else (fs.LocalFileSystem(), self.path)

    def partitions(self):
        from pyarrow import fs

        system, folder = self._files()
        return [InputPartition(f.path) for f in sorted(system.get_file_info(fs.FileSelector(folder)), key=lambda f: f.path) if f.path.endswith(".json")]

    def read(self, partition):
        system, _ = self._files()
        with system.open_input_stream(partition.value) as f:
            d = json.loads(f.read())
        yield d["source_id"], d.get("kind"), d.get("cardinality"), list(d.get("attributes", [])), {k: float(v) for k, v in d.get("characteristics", {}).items()}


def write_solution(spark: SparkSession, solution, path: str) -> None:
    """A solution as JSON: its GAs have the form of constraints, so it feeds the next iteration."""
    row = (list(map(str, solution.sources)), float(solution.q), [(list(map(int, m)), float(q), bool(c)) for m, q, c in solution.gas])
    spark.createDataFrame([row], "sources array<string>, q double, gas array<struct<attributes:array<long>,quality:double,pinned:boolean>>").coalesce(1).write.mode("overwrite").json(path)
