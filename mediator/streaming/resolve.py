"""A standing problem over a stream: solved again when the data have moved enough."""

from __future__ import annotations

import json
import math
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import ProblemSpec
from ..operators import synopsis
from ..plans.problem import Problem
from ..plans.search import solve
from ..scratch import shared_folder
from ..sources.catalog import Universe
from .signatures import as_tuples

SCHEMA = "batch long, n_sources long, union_size double, solved boolean, sources string"


class Trigger:
    """foreachBatch target: merges each batch's signatures into a store and solves when the union has grown by least_change since the last solve.

    The store is merged by OR, so a batch that is replayed after a failure changes nothing.
    """

    def __init__(self, spark: SparkSession, folder: str, m: int, least_change: float, b: int = 64):
        self.store = synopsis.Store(spark, f"{folder}/signatures", b)
        self.spark, self.folder, self.m, self.least_change, self.b = spark, folder, m, least_change, b
        self.solved_at, self.sources = 0.0, "[]"

    def __call__(self, batch: DataFrame, epoch: int) -> None:
        self.store.refresh(as_tuples(batch).select("source_id", "tuple_key"))
        signatures = self.store.stored()
        sizes = synopsis.estimate(signatures, self.b, key="source_id")
        whole = signatures.groupBy("bucket").agg(F.bit_or("bits").alias("bits")).withColumn("cand_id", F.lit(0))
        size = synopsis.estimate(whole, self.b).first()
        size = size["n_hat"] if size else 0.0
        due = size > self.solved_at * (1 + self.least_change)
        if due:
            none = self.spark.createDataFrame([], "attr_id long, source_id string, pos int, name string, members array<string>, data_type string")
            sources = sizes.select("source_id", F.lit("stream").alias("kind"), F.round("n_hat").cast("long").alias("cardinality"), F.lit(True).alias("cooperative"), F.create_map().cast("map<string,double>").alias("characteristics"))
            universe = Universe(sources, none, none.select("source_id"), {"signatures": signatures})
            spec = ProblemSpec(self.m, {"cardinality": 0.3, "coverage": 0.5, "redundancy": 0.2})
            found = solve(Problem.of(universe, b=self.b, fold=self.b, matching=False), spec, budget=math.inf)  # steps end the walk, not how many sources there are
            self.solved_at, self.sources = size, json.dumps(sorted(found.sources))
        row = (epoch, sizes.count(), float(size), due, self.sources)
        self.spark.createDataFrame([row], SCHEMA).write.mode("overwrite").parquet(f"{self.folder}/solutions/epoch={epoch}")


def run(spark: SparkSession, events: DataFrame, m: int, least_change: float = 0.1) -> DataFrame:
    """One row for each micro-batch of a finite stream: sources known, whether it was solved, and the sources that hold since."""
    folder = f"{shared_folder(spark)}/resolve-{uuid.uuid4().hex}"
    query = events.writeStream.foreachBatch(Trigger(spark, folder, m, least_change)).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(SCHEMA).parquet(f"{folder}/solutions")
