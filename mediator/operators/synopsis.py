"""Probabilistic counting: signatures of tuple sets, their unions and size estimates.

A signature is a table (source_id, bucket, bits); a bucket without rows has bits 0. In the stochastic mode a tuple's hash
picks one of b bitmaps and, by its lowest set bit, a bit; in the multi-hash mode each of b hashes fills a bitmap of its own.
Building reads each tuple once and aggregates before it shuffles; after that only signatures are read.
"""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Fixed values of the published estimator: the correction factor, and the exponent of the small-range bias term.
PHI = 0.77351
BIAS = 1.75
HASH_BITS = 60


def hash60(key: Column, portable: bool = True, salt: str = "") -> Column:
    """60 bits of md5, which other engines can repeat, or 63 of the engine's own hash."""
    salted = F.concat(F.lit(salt), key) if salt else key
    if portable:
        return F.conv(F.substring(F.md5(salted.cast("binary")), 1, 15), 16, 10).cast("long")
    return F.xxhash64(salted).bitwiseAND(F.lit((1 << 63) - 1))


def _lowest(w: Column, top: int) -> Column:
    return F.when(w == 0, F.lit(1 << top)).otherwise(w.bitwiseAND(-w))


def build(tuples: DataFrame, b: int = 4096, mode: str = "stochastic", portable: bool = True, counted: bool = False) -> DataFrame:
    """counted adds n, the tuples of each bucket."""
    top = HASH_BITS - (b - 1).bit_length()
    if mode == "multihash":
        hashes = F.array(*[F.struct(F.lit(i).alias("bucket"), hash60(F.col("tuple_key"), portable, f"{i}:").alias("w")) for i in range(b)])
        rows = tuples.select("source_id", F.explode(hashes).alias("x")).select("source_id", "x.bucket", F.col("x.w").alias("w"))
        top = HASH_BITS
    else:
        h = hash60(F.col("tuple_key"), portable)
        rows = tuples.select("source_id", F.pmod(h, F.lit(b)).cast("int").alias("bucket"), F.shiftright(h, (b - 1).bit_length()).alias("w"))
    return rows.select("source_id", "bucket", _lowest(F.col("w"), top).alias("bit")).groupBy("source_id", "bucket").agg(F.bit_or("bit").alias("bits"), *([F.count(F.lit(1)).alias("n")] if counted else []))


def union(candidates: DataFrame, signatures: DataFrame) -> DataFrame:
    """(cand_id, bucket, bits) of the union of each candidate's sources."""
    return candidates.join(signatures, "source_id").groupBy("cand_id", "bucket").agg(F.bit_or("bits").alias("bits"))


def merge(old: DataFrame, new: DataFrame) -> DataFrame:
    return old.unionByName(new).groupBy("source_id", "bucket").agg(F.bit_or("bits").alias("bits"))


def fold(signatures: DataFrame, b: int, smaller: int) -> DataFrame:
    """The signature with fewer bitmaps (both powers of two), without the tuples."""
    k = (b // smaller).bit_length() - 1
    j = F.col("bucket")
    high = F.floor(j / smaller).cast("long")
    moved = F.when(high == 0, F.shiftleft("bits", k)).otherwise(high.bitwiseAND(-high))
    return signatures.select("source_id", F.pmod(j, F.lit(smaller)).alias("bucket"), moved.alias("bits")).groupBy("source_id", "bucket").agg(F.bit_or("bits").alias("bits"))


def lowest_zero(bits: Column) -> Column:
    return F.bit_count(F.bitwise_not(bits).bitwiseAND(bits + 1) - 1)


def estimate(signatures: DataFrame, b: int = 4096, correction: str = "hybrid", key: str = "cand_id", mode: str = "stochastic") -> DataFrame:
    """(key, n_hat). correction: none, bias (small-range term), or hybrid (linear counting while bitmaps are mostly empty)."""
    sums = signatures.groupBy(key).agg(F.sum(lowest_zero(F.col("bits"))).alias("r"), F.count(F.lit(1)).alias("used"))
    mean = F.col("r") / b
    share = 1 if mode == "multihash" else b
    raw = F.lit(share / PHI) * F.pow(F.lit(2.0), mean)
    bias = F.lit(share / PHI) * (F.pow(F.lit(2.0), mean) - F.pow(F.lit(2.0), -BIAS * mean))
    linear = F.lit(float(b)) * F.log(F.lit(float(b)) / (F.lit(b) - F.col("used")))
    value = {"none": raw, "bias": bias, "hybrid": F.when((F.col("used") < b) & (linear < 2.5 * b), linear).otherwise(bias)}[correction]
    return sums.select(key, value.alias("n_hat"))


def exact_union(candidates: DataFrame, tuples: DataFrame) -> DataFrame:
    """Exact counting, the baseline: reads and shuffles the tuples."""
    return candidates.join(tuples, "source_id").groupBy("cand_id").agg(F.count_distinct("tuple_key").alias("n"))


def bitmap_union(candidates: DataFrame, tuples: DataFrame) -> DataFrame:
    """Exact for non-negative integer keys, with mergeable bitmaps of 32,768 positions."""
    k = F.col("tuple_key").cast("long")
    own = tuples.groupBy("source_id", F.bitmap_bucket_number(k).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(k)).alias("bits"))
    both = candidates.join(own, "source_id").groupBy("cand_id", "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))
    return both.groupBy("cand_id").agg(F.sum(F.bitmap_count("bits")).alias("n"))


def native(tuples: DataFrame, kind: str = "hll") -> DataFrame:
    """The engine's own sketches, for comparison: (source_id, sketch)."""
    agg = F.hll_sketch_agg("tuple_key", 12) if kind == "hll" else F.theta_sketch_agg("tuple_key")
    return tuples.groupBy("source_id").agg(agg.alias("sketch"))


def native_union(candidates: DataFrame, sketches: DataFrame, kind: str = "hll") -> DataFrame:
    agg = F.hll_sketch_estimate(F.hll_union_agg("sketch")) if kind == "hll" else F.theta_sketch_estimate(F.theta_union_agg("sketch"))
    return candidates.join(sketches, "source_id").groupBy("cand_id").agg(agg.alias("n_hat"))


def leave_one_out(candidates: DataFrame, signatures: DataFrame) -> DataFrame:
    """(cand_id, source_id, bucket, bits): the union of all sources of a candidate but this one. OR has no inverse, so it is prefix OR suffix."""
    buckets = candidates.join(signatures, "source_id").select("cand_id", "bucket").distinct()
    rows = candidates.join(buckets, "cand_id").join(signatures, ["source_id", "bucket"], "left").withColumn("bits", F.coalesce("bits", F.lit(0)))
    w = W.partitionBy("cand_id", "bucket").orderBy("source_id")
    before, after = F.bit_or("bits").over(w.rowsBetween(W.unboundedPreceding, -1)), F.bit_or("bits").over(w.rowsBetween(1, W.unboundedFollowing))
    return rows.select("cand_id", "source_id", "bucket", F.coalesce(before, F.lit(0)).bitwiseOR(F.coalesce(after, F.lit(0))).alias("bits"))


def overlap(pairs: DataFrame, signatures: DataFrame, b: int = 4096) -> DataFrame:
    """(s1, s2, n_common) of pairs (s1, s2), from signatures alone: what the two sizes exceed that of the union by, 0 at least."""
    sizes = estimate(signatures, b, key="source_id")
    sets = pairs.select(F.struct("s1", "s2").alias("cand_id"), F.explode(F.array("s1", "s2")).alias("source_id"))
    both = estimate(union(sets, signatures), b).select("cand_id.s1", "cand_id.s2", F.col("n_hat").alias("n_union"))
    one, two = sizes.select(F.col("source_id").alias("s1"), F.col("n_hat").alias("n1")), sizes.select(F.col("source_id").alias("s2"), F.col("n_hat").alias("n2"))
    return both.join(one, "s1").join(two, "s2").select("s1", "s2", F.greatest(F.lit(0.0), F.col("n1") + F.col("n2") - F.col("n_union")).alias("n_common"))


def sampled(tuples: DataFrame, one_in: int) -> DataFrame:
    """One in so many tuples by their hash: a tuple is in the sample of every source that holds it, or of none."""
    return tuples.filter(hash60(F.concat(F.lit("sample:"), F.col("tuple_key"))) % one_in == 0)


class Store:
    """Signatures kept in a folder: each source's is built once. refresh() merges what sources have added since."""

    SCHEMA = "source_id string, bucket int, bits long"

    def __init__(self, spark: SparkSession, path: str, b: int = 4096):
        self.spark, self.path, self.b = spark, path, b

    def stored(self) -> DataFrame:
        try:
            return self.spark.read.schema(self.SCHEMA).parquet(self.path).groupBy("source_id", "bucket").agg(F.bit_or("bits").alias("bits"))
        except AnalysisException:  # nothing is stored yet
            return self.spark.createDataFrame([], self.SCHEMA)

    def get(self, tuples: DataFrame) -> DataFrame:
        """Signatures of all sources of tuples; only those that are not stored are built."""
        known = self.stored().select("source_id").distinct()
        self.refresh(tuples.join(known, "source_id", "left_anti"))
        return self.stored().join(tuples.select("source_id").distinct(), "source_id", "left_semi")

    def refresh(self, tuples: DataFrame) -> None:
        build(tuples, self.b).write.mode("append").parquet(self.path)


def pairwise_overlap(tuples: DataFrame) -> DataFrame:
    """Common tuples of each two sources that have any, exact."""
    return tuples.alias("l").join(tuples.alias("r"), "tuple_key").filter(F.col("l.source_id") < F.col("r.source_id")).groupBy(F.col("l.source_id").alias("s1"), F.col("r.source_id").alias("s2")).agg(F.count(F.lit(1)).alias("n_common"))
