"""Shared helpers: scratch tables in the cluster's shared folder, Arrow chunks, vectorised words."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ASCII_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
ASCII_LOWER = ASCII_UPPER.lower()
ASCII_SPACE = " \t\n\x0b\x0c\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir. A temporary one only where it is unset and all runs on this machine."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not re.fullmatch(r"local(\[[^]]*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="mediator-")
        spark.sparkContext.setCheckpointDir(found)
        found = spark.sparkContext.getCheckpointDir()
    return found


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str, few: bool = False) -> DataFrame:
    """Cut the lineage: write df to the shared folder and read it back. few: see save()."""
    path = scratch_path(df.sparkSession, name)
    save(df, path, few)
    return read_back(df, path)


def read_back(df: DataFrame, path: str) -> DataFrame:
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.scratch = path
    return out


def save(df: DataFrame, path: str, few: bool = False) -> None:
    """Write a scratch table without the marker of success, which nothing reads. few, for rows that come out of a
    shuffle: at most four files a core, as many small ones cost more to open, and to create, than they help."""
    rows = df.coalesce(4 * df.sparkSession.sparkContext.defaultParallelism) if few else df
    rows.write.option("mapreduce.fileoutputcommitter.marksuccessfuljobs", "false").parquet(path)


def discard(*tables: DataFrame | None) -> None:
    """Delete scratch tables that no plan still to run reads."""
    for df in tables:
        if df is not None:
            remove(df.sparkSession, df.scratch)


def remove(spark: SparkSession, path: str) -> None:
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(folder, True)


#: Keys held by more than a 10,000th of all rows are at most so many.
HOT = 10_000


def hot_join(big: DataFrame, small: DataFrame, on: list[str], rows: int, weight: str = "weight", how: str = "inner") -> DataFrame:
    """big joined with small, whose rows say in weight how many rows of big have their key; rows is their total.

    The keys of more than a 10,000th of the rows, so 10,000 at most, are broadcast; the others meet by a shuffle,
    in which none is large. weight is dropped. With how="left", rows of big without a partner are kept.
    """
    limit = rows // HOT
    hot = F.broadcast(small.filter(F.col(weight) > limit).drop(weight))
    rest = big.join(hot.select(*on).distinct(), on, "left_anti").join(small.filter(F.col(weight) <= limit).drop(weight), on, how)
    return big.join(hot, on).unionByName(rest)


def packed(docs: DataFrame, *columns: str | Column) -> DataFrame:
    """The whole row as own, next to the columns that an operator reads: no other column can clash with what it adds. own.* unpacks."""
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("own"), *columns)


def ascii_lower(c: Column) -> Column:
    return F.translate(c, ASCII_UPPER, ASCII_LOWER)


def chunks(batches, text: int, limit: int = 2_000_000) -> Iterator[pa.RecordBatch]:
    """Slices of the batches with about limit bytes of text each; one longer text is a slice of its own."""
    for batch in batches:
        if batch.num_rows == 0:
            continue
        sizes = np.asarray(pc.fill_null(pc.binary_length(batch.column(text)), 0), dtype=np.int64)
        block = np.cumsum(sizes) // limit
        cuts = np.flatnonzero(np.diff(block)) + 1
        for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), batch.num_rows], strict=True):
            yield batch.slice(a, b - a)


def as_bytes(column: pa.Array) -> list[bytes]:
    """Texts as UTF-8; null as empty."""
    return [x or b"" for x in column.cast(pa.binary()).to_pylist()]


def mixed(h: np.ndarray) -> np.ndarray:
    """Finaliser: spreads every input bit over all 64."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def powers(base: int, n: int) -> np.ndarray:
    out = np.ones(n, dtype=np.uint64)
    if n > 1:
        out[1:] = np.uint64(base)
        np.multiply.accumulate(out, out=out)
    return out


class Words:
    """Words of many texts at once, as offsets into one buffer, with 64-bit hashes computed by prefix sums.

    is_word: 256 booleans, which bytes belong to words.
    """

    def __init__(self, texts: list[bytes], is_word: np.ndarray):
        self.data = b"\n".join(texts) + b"\n"
        self.bytes = np.frombuffer(self.data, dtype=np.uint8)
        sizes = np.fromiter((len(t) + 1 for t in texts), dtype=np.int64, count=len(texts))
        self.doc_end = np.cumsum(sizes)
        inside = is_word[self.bytes]
        edge = np.flatnonzero(np.diff(inside.view(np.int8), prepend=np.int8(0)))
        self.start, self.end = edge[0::2], edge[1::2]
        self.first = np.searchsorted(self.start, np.concatenate([[0], self.doc_end]))  # doc i has words first[i] to first[i+1]

    def hashes(self, seed: int) -> np.ndarray:
        rng = np.random.default_rng(seed)
        letters = rng.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        base = int(rng.integers(2**62, 2**63)) * 2 + 1
        n = len(self.bytes)
        forward = _powers(base, n)
        prefix = np.zeros(n + 1, dtype=np.uint64)
        np.cumsum(letters[self.bytes] * forward[:n], out=prefix[1:])
        back = _powers(pow(base, -1, 2**64), n)
        return mixed((prefix[self.end] - prefix[self.start]) * back[self.start])


_KEPT: dict[int, np.ndarray] = {}


def _powers(base: int, n: int) -> np.ndarray:
    if base not in _KEPT or len(_KEPT[base]) < n:
        _KEPT[base] = powers(base, max(n, 1 << 18))
    return _KEPT[base]


NOT_SPACE = np.array([chr(b) not in ASCII_SPACE for b in range(256)])


def rolling(word_hashes: np.ndarray, n: int, seed: int) -> np.ndarray:
    """Hash of every n consecutive words."""
    if len(word_hashes) < n:
        return np.empty(0, dtype=np.uint64)
    base = int(np.random.default_rng(seed).integers(2**62, 2**63)) * 2 + 1
    count = len(word_hashes)
    prefix = np.zeros(count + 1, dtype=np.uint64)
    np.cumsum(word_hashes * _powers(base, count)[:count], out=prefix[1:])
    return mixed((prefix[n:] - prefix[:-n]) * _powers(pow(base, -1, 2**64), count)[: count - n + 1])
