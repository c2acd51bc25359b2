r"""Line dedup over levelled sorted runs of line hashes.

A text is split at \n (null and empty: one empty line). A line's key is the line without white space
[\x20\x09-\x0D] at both ends, A-Z lower-cased; 128 bits of two differently seeded hashes stand for it.

Documents come in batches. Of each batch, counted by key, a merge anti-join with every run leaves the keys that no
run holds: these become a run of their own, so each key lives in one run only. The counts of all other keys of
the batch are kept beside the runs. Where a level has fanout runs, they are compacted into one of the next level and the
counts are added up. Runs are bucketed and sorted by key: anti-joins read them without shuffle or sort.
A key's number of documents is the count in its run plus those beside.

A document counts once for a key however often it repeats it; repeated rows are documents of their own, with equal
verdicts if id and text are equal. Rows are told apart by 128 bits; within one row 64 bits tell its keys apart.
Null ids are as good as others. An empty table gives no rows. Extra columns are ignored by op7 and kept by drop_common_lines().
"""

from __future__ import annotations

import uuid
from contextlib import contextmanager
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ASCII_SPACE, ascii_lower, discard, hot_join, packed, remove, scratch_path, table, written


def lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def line_key(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(ASCII_SPACE)))


def key_hash(key: Column) -> Column:
    return F.struct(F.xxhash64(key).alias("a"), F.xxhash64(F.lit(7), key).alias("b"))


@contextmanager
def _sorted_buckets(spark: SparkSession):
    """In here, scans keep to buckets, and plans rely on the order within a bucket that has one file."""
    wanted = {"spark.sql.legacy.bucketedTableScan.outputOrdering": "true", "spark.sql.sources.bucketing.autoBucketedScan.enabled": "false"}
    before = {name: spark.conf.get(name) for name in wanted}
    for name, value in wanted.items():
        spark.conf.set(name, value)
    try:
        yield
    finally:
        for name, value in before.items():
            spark.conf.set(name, value)


def _buckets(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


class Run:
    """A bucketed table (a, b, n), each bucket sorted by key, in the shared folder."""

    def __init__(self, rows: DataFrame, level: int):
        self.spark = rows.sparkSession
        self.path, self.name = scratch_path(self.spark, f"run-{level}"), f"mediator_run_{uuid.uuid4().hex}"
        rows.write.bucketBy(_buckets(self.spark), "a", "b").sortBy("a", "b").option("path", self.path).saveAsTable(self.name)

    def rows(self) -> DataFrame:
        return self.spark.table(self.name)

    def loose(self) -> DataFrame:
        """The rows without their buckets: Spark 4.1 takes a union of bucketed tables for partitioned by key and then groups it wrongly."""
        return self.spark.read.schema("a long, b long, n long").parquet(self.path)

    def discard(self) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.name}")
        remove(self.spark, self.path)


class RunStore:
    """Runs on levels 0, 1, 2 and so on; each key is in one of them, with the count of the batch that brought it. Later counts are in again."""

    def __init__(self, spark: SparkSession, fanout: int = 4):
        self.spark, self.fanout = spark, fanout
        self.levels: list[list[Run]] = []
        self.again: list[DataFrame] = []
        self.compactions = 0

    def runs(self) -> list[Run]:
        return [run for level in self.levels for run in level]

    def fresh(self, keys: DataFrame) -> DataFrame:
        """Keys of a batch that no run holds: one merge anti-join a run."""
        return reduce(lambda left, run: left.join(run.rows().hint("merge"), ["a", "b"], "left_anti"), self.runs(), keys)

    def add(self, batch: DataFrame) -> None:
        """Take in a batch of (a, b), one row for each document and key."""
        new = own = Run(batch.groupBy("a", "b").agg(F.count(F.lit(1)).alias("n")), 0)
        if self.runs():
            with _sorted_buckets(self.spark):
                new = Run(self.fresh(own.rows()), 0)
                known = own.rows().join(new.rows().hint("merge"), ["a", "b"], "left_anti")
                self.again.append(written(known, "again", few=True))
            own.discard()
        self._put(new, 0)

    def _put(self, run: Run, level: int) -> None:
        while len(self.levels) <= level:
            self.levels.append([])
        self.levels[level].append(run)
        if len(self.levels[level]) >= self.fanout:
            self._compact(level)

    def _compact(self, level: int) -> None:
        full, self.levels[level] = self.levels[level], []
        self.compactions += 1
        merged = Run(reduce(DataFrame.unionAll, [run.loose() for run in full]).repartition(_buckets(self.spark), "a", "b"), level + 1)
        for run in full:
            run.discard()
        if len(self.again) > 1:
            old, self.again = self.again, [written(_summed(self.again), "again", few=True)]
            discard(*old)
        self._put(merged, level + 1)

    def counts(self) -> DataFrame:
        """(a, b, n): the number of documents of each key."""
        whole = reduce(DataFrame.unionAll, [run.loose() for run in self.runs()])  # no key is in two
        return _summed([whole, *self.again]) if self.again else whole

    def discard(self) -> None:
        for run in self.runs():
            run.discard()
        discard(*self.again)


def _summed(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionAll, parts).groupBy("a", "b").agg(F.sum("n").alias("n"))


ROW = ["row_a", "row_b"]


def _row_key() -> list[Column]:
    """Rows with the same id and text get the same key, and the same verdicts."""
    return [F.xxhash64("doc_id", "text").alias("row_a"), F.xxhash64(F.lit(7), "doc_id", "text").alias("row_b")]


def _keys(docs: DataFrame, batches: int, min_length: int) -> DataFrame:
    """One row for each row of docs and key; those of a batch are next to each other in the files, so a scan of one skips the others' pages."""
    own = F.array_distinct(F.filter(F.transform(lines_of(F.col("text")), line_key), lambda k: F.length(k) >= min_length))
    found = docs.select(*_row_key(), F.pmod(F.xxhash64("doc_id", "text"), F.lit(batches)).cast("int").alias("batch"), F.explode(F.transform(own, key_hash)).alias("k"))
    return found.select(*ROW, "batch", "k.a", "k.b").sortWithinPartitions("batch")


def common_keys(keys: DataFrame, min_docs: int, batches: int, fanout: int) -> DataFrame:
    """(a, b, n) of the keys (a, b, with the number of their batch) of min_docs rows or more."""
    store = RunStore(keys.sparkSession, fanout)
    for k in range(batches):
        store.add(keys.filter(F.col("batch") == k).select("a", "b"))
    common = written(store.counts().filter(F.col("n") >= min_docs), "common", few=True)
    store.discard()
    return common


def verdicts(docs: DataFrame, min_docs: int = 10, min_length: int = 1, batches: int = 5, fanout: int = 2) -> tuple[DataFrame, Column]:
    """docs with the array of its common keys in dedup_hot, and the lines to keep as an expression."""
    keys = written(_keys(docs, batches, min_length), "line-keys")
    common = common_keys(keys, min_docs, batches, fanout)
    found = hot_join(keys.select(*ROW, "a", "b"), common, ["a", "b"], keys.count(), weight="n")
    hot = found.groupBy(*ROW).agg(F.collect_set("a").alias("dedup_hot"))
    marked = docs.select("*", *_row_key()).join(hot, ROW, "left").drop(*ROW)
    dropped = lambda line: F.coalesce(F.array_contains("dedup_hot", key_hash(line_key(line))["a"]), F.lit(False))
    return marked, F.filter(lines_of(F.col("text")), lambda line: ~dropped(line))


def drop_common_lines(docs: DataFrame, **options) -> DataFrame:
    """docs with every line whose key min_docs documents or more hold taken out; a null text stays null."""
    marked, kept = verdicts(packed(docs, "doc_id", "text"), **options)
    text = F.when(F.col("dedup_hot").isNull(), F.col("text")).otherwise(F.array_join(kept, "\n"))
    return marked.select(F.col("own").withField("text", text).alias("own")).select("own.*")


def op7_line_dedup(spark, sf_dir: str) -> DataFrame:
    marked, kept = verdicts(table(spark, sf_dir, "documents").select("doc_id", "text"))
    n_lines = F.size(lines_of(F.col("text"))).cast("long")
    out = marked.withColumn("kept", kept)
    return out.select("doc_id", n_lines.alias("n_lines"), (n_lines - F.size("kept")).cast("long").alias("n_dropped"), F.sha2(F.array_join("kept", "\n").cast("binary"), 256).alias("kept_sha256"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    out = drop_common_lines(docs)
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out


SQL = {
    "op7_line_dedup": r"""
WITH split AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
lines AS (SELECT doc_id, i, ls[i] AS line, translate(trim(ls[i], ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM split, unnest(range(1, len(ls) + 1)) AS u(i)),
hot AS (SELECT k FROM lines WHERE length(k) >= 1 GROUP BY k HAVING count(DISTINCT doc_id) >= 10)
SELECT doc_id, count(*) AS n_lines, CAST(sum(CASE WHEN hot.k IS NULL THEN 0 ELSE 1 END) AS BIGINT) AS n_dropped,
  sha256(coalesce(string_agg(CASE WHEN hot.k IS NULL THEN line END, chr(10) ORDER BY i), '')) AS kept_sha256
FROM lines LEFT JOIN hot ON lines.k = hot.k GROUP BY doc_id
"""
}
