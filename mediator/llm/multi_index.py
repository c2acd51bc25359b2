"""Approximate nearest neighbours by an inverted multi-index.

Both halves of the vectors have a codebook of their own, learned on a bounded sample; a pair of centroids is a cell. A
query visits cells by the sum of its two half distances (negative inner products, as nearness is the inner
product), taken from a heap over the rows of the grid, until the cells visited hold a share of all vectors. The sum of the last
cell is the query's cutoff: that one number tells every task which of its cells the query visits. Only the vectors of these are
scored, by inner products in double precision.

The default share, 0.3 with 512 centroids a half, suits vectors with little structure, as the given ones: 0.3 of the rows hold
about 0.95 of the true neighbours. Structured vectors do with far less.

Equal vectors are one entry, with its k + 1 smallest ids: no list of k needs more, so a vector that a third
of the rows share costs one. Queries are equal vectors too, then fan out. They come in waves of at most wave vectors, one
after another, each broadcast over all entries; a task keeps the best k + 1 of all its entries, so no pairs are written out.

Vectors that are null, empty, zero, of another length than the first's, or hold null or non-finite components take no part.
Null ids take no part. A repeated id counts once for each different vector. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import discard, hot_join, table, written


def codebook(x: np.ndarray, size: int, rounds: int = 10, seed: int = 5) -> np.ndarray:
    rng = np.random.default_rng(seed)
    centres = x[rng.choice(len(x), min(size, len(x)), replace=False)].copy()
    for _ in range(rounds):
        of = nearest(x, centres)
        order = np.argsort(of, kind="stable")
        used, first, n = np.unique(of[order], return_index=True, return_counts=True)
        centres[used] = np.add.reduceat(x[order], first, axis=0) / n[:, None]
    return centres


def nearest(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    return np.argmin((centres**2).sum(axis=1)[None, :] - 2 * (x @ centres.T), axis=1)


class Grid:
    """The cells that hold entries, row by row: a row has the cells of one centroid of the first half."""

    def __init__(self, cells: np.ndarray, counts: np.ndarray, width: int):
        order = np.argsort(cells)
        self.row, self.column = np.divmod(cells[order], width)
        self.count, self.total = counts[order], int(counts.sum())

    def cutoff(self, one: np.ndarray, two: np.ndarray, wanted: float) -> float:
        """The sum one[i] + two[j] of the last cell taken, in order of that sum, until the cells hold wanted entries. The heap has the next cell of each row."""
        order = np.lexsort((two[self.column], self.row))
        sums, count = (one[self.row] + two[self.column])[order].tolist(), self.count[order].tolist()
        first = np.flatnonzero(np.diff(self.row, prepend=-1)).tolist()
        last = dict(zip(first, [*first[1:], len(sums)], strict=True))
        heap = [(sums[at], at, last[at]) for at in first]
        heapq.heapify(heap)
        got, value = 0, -np.inf
        while heap and got < wanted:
            value, at, end = heap[0]
            got += count[at]
            if at + 1 < end:
                heapq.heapreplace(heap, (sums[at + 1], at + 1, end))
            else:
                heapq.heappop(heap)
        return value


def entries(vectors: DataFrame, k: int) -> DataFrame:
    """(a, b, embedding, ids): distinct vectors, keyed by 128 bits of hash, with their k + 1 smallest ids."""
    whole = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    ok = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding"))
    ok = ok.filter(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull()).filter(whole & F.exists("embedding", lambda x: x != 0))
    ok = ok.withColumn("a", F.xxhash64("embedding")).withColumn("b", F.xxhash64(F.lit(7), "embedding"))
    size = ok.agg(F.min_by(F.size("embedding"), F.struct("vec_id", "a"))).first()[0]
    ok = ok.filter(F.size("embedding") == (size or 0))
    low = ok.withColumn("n", F.row_number().over(W.partitionBy("a", "b").orderBy("vec_id"))).filter(F.col("n") <= k + 1)
    return low.groupBy("a", "b").agg(F.max_by("embedding", -F.col("n")).alias("embedding"), F.sort_array(F.collect_set("vec_id")).alias("ids"))


def _matrix(column: pa.Array) -> np.ndarray:
    values = column.flatten().to_numpy(zero_copy_only=False)
    return values.reshape(len(column), -1)


class MultiIndex:
    """Every entry of vectors by cell. sample bounds the vectors that the codebooks are learned on."""

    def __init__(self, vectors: DataFrame, k: int = 20, cells: int = 512, sample: int = 20_000):
        spark = self.spark = vectors.sparkSession
        self.k = k
        found = written(entries(vectors, k), "entries")
        learn = np.array([r[0] for r in found.orderBy("a", "b").limit(sample).select("embedding").collect()])
        self.empty = not len(learn)
        if self.empty:
            return
        half = self.half = max(1, learn.shape[1] // 2)
        one, two = codebook(learn[:, :half], cells), codebook(learn[:, half:], cells) if learn.shape[1] > 1 else np.zeros((1, 0))
        books = self.books = spark.sparkContext.broadcast((one, two))

        def place(batches):
            c1, c2 = books.value
            for batch in batches:
                x = _matrix(batch.column(2))
                cell = nearest(x[:, :half], c1) * len(c2) + nearest(x[:, half:], c2)
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(cell, pa.int32())], names=["a", "b", "embedding", "ids", "cell"])

        placed = found.mapInArrow(place, "a long, b long, embedding array<double>, ids array<long>, cell int")
        self.placed = written(placed.repartitionByRange("cell", "a").sortWithinPartitions("cell"), "cells")
        discard(found)
        held = self.placed.groupBy("cell").count().collect()  # at most cells x cells
        self.grid = Grid(np.array([r["cell"] for r in held]), np.array([r["count"] for r in held]), len(two))

    def asked(self, queries: DataFrame, share: float) -> DataFrame:
        """(a, b, embedding, cutoff, visited) of the distinct vectors of queries (a, b); visited is the number of entries that they will be scored with."""
        books, grid, half, k = self.books, self.grid, self.half, self.k

        def plan(batches):
            c1, c2 = books.value
            wanted = max(share * grid.total, k + 1)
            for batch in batches:
                cutoffs, visited = [], []
                for v in _matrix(batch.column(2)):
                    one, two = -(c1 @ v[:half]), -(c2 @ v[half:])
                    cutoffs.append(_reach(grid.cutoff(one, two, wanted)))
                    visited.append(int(grid.count[one[grid.row] + two[grid.column] <= cutoffs[-1]].sum()))
                yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(cutoffs, pa.float64()), pa.array(visited, pa.int64())], names=["a", "b", "embedding", "cutoff", "visited"])

        own = self.placed.join(queries.select("a", "b").distinct(), ["a", "b"], "left_semi").select("a", "b", "embedding")
        n = self.spark.sparkContext.defaultParallelism
        return own.repartition(4 * n).mapInArrow(plan, "a long, b long, embedding array<double>, cutoff double, visited long")

    def nearest(self, asked: DataFrame, wave: int) -> DataFrame | None:
        """(a, b, vec_id, score): the best k + 1 for each row of the table asked, wave after wave, each a broadcast of at most wave vectors."""
        waves = max(1, -(-asked.count() // (wave * 3 // 4)))
        parts = []
        for w in range(waves):
            rows = asked.filter(F.pmod("b", F.lit(waves)) == w).collect()
            if not rows:
                continue
            shared = self.spark.sparkContext.broadcast(([(r["a"], r["b"]) for r in rows], np.array([r["embedding"] for r in rows]), np.array([r["cutoff"] for r in rows])))
            found = self.placed.mapInArrow(_rerank(shared, self.books, self.half, self.k), "a long, b long, vec_id long, score double")
            parts.append(written(found, "wave"))
            shared.destroy()
        best = None
        for part in parts:
            best = part if best is None else best.unionAll(part)
        return best


def _reach(cutoff: float) -> float:
    """A little beyond the cutoff, as sums of many queries at once may round otherwise than those of one."""
    return cutoff + 1e-9 * max(1.0, abs(cutoff))


def search(vectors: DataFrame, is_query, k: int = 20, cells: int = 512, share: float = 0.3, sample: int = 20_000, wave: int = 8_000) -> DataFrame:
    """query_id, rank, vec_id, score for the rows of vectors that the expression is_query (of vec_id) picks."""
    spark = vectors.sparkSession
    queries = vectors.filter(is_query).select(F.col("vec_id").cast("long").alias("query_id"), F.col("embedding").cast("array<double>").alias("q"))
    queries = queries.select("query_id", F.xxhash64("q").alias("a"), F.xxhash64(F.lit(7), "q").alias("b")).filter("query_id IS NOT NULL").distinct()
    index = MultiIndex(vectors, k, cells, sample)
    if index.empty:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    queries = written(queries, "queries", few=True)
    asked = written(index.asked(queries, share), "asked", few=True)
    best = index.nearest(asked, wave)
    if best is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    top = F.row_number().over(W.partitionBy("a", "b").orderBy(F.desc("score"), "vec_id"))
    best = best.withColumn("n", top).filter(F.col("n") <= k + 1).drop("n")
    asking = queries.groupBy("a", "b").agg(F.count(F.lit(1)).alias("weight"))  # a vector may be that of very many queries
    each = hot_join(queries, best.join(asking, ["a", "b"]), ["a", "b"], queries.count()).filter("query_id <> vec_id")
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return each.withColumn("rank", rank).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


#: Scored pairs that a task holds before it drops those that cannot be among the best.
HELD = 1_000_000


def _rerank(shared, books, half: int, k: int):
    """The k + 1 best (score, id) of this task's entries for each query of the wave. Entries come sorted by cell; each cell is scored with the queries that visit it."""

    def run(batches):
        keys, q, cutoff = shared.value
        c1, c2 = books.value
        one, two = -(q[:, :half] @ c1.T), -(q[:, half:] @ c2.T)
        floor = np.full(len(keys), -np.inf)  # the score of the k + 1st best so far
        held: list[tuple] = []  # (query, entry, its least id, score)
        size, base, ids_of = 0, 0, {}

        def best():
            who, entry, least, score = (np.concatenate(x) for x in zip(*held, strict=True))
            order = np.lexsort((least, -score, who))
            who = who[order]
            place = np.arange(len(who)) - np.searchsorted(who, who)
            keep = order[place <= k]
            full = place == k
            floor[who[full]] = score[order[full]]
            return who[place <= k], entry[keep], least[keep], score[keep]

        for batch in batches:
            x, cell, ids = _matrix(batch.column(2)), batch.column(4).to_numpy(), batch.column(3).to_pylist()
            least = np.array([i[0] for i in ids], dtype=np.int64)
            cuts = [0, *(np.flatnonzero(np.diff(cell)) + 1).tolist(), len(cell)]
            for a, b in zip(cuts, cuts[1:], strict=False):
                if a == b:
                    continue
                i, j = divmod(int(cell[a]), len(c2))
                who = np.flatnonzero(one[:, i] + two[:, j] <= cutoff)
                for at in range(a, b, 4096):
                    some = x[at : min(at + 4096, b)]
                    for first in range(0, len(who), 1024):
                        mine = who[first : first + 1024]
                        near = q[mine] @ some.T
                        r, c = np.nonzero(near >= floor[mine][:, None] - 1e-9)
                        if not len(r):
                            continue
                        held.append((mine[r], base + at + c, least[at + c], np.einsum("pd,pd->p", q[mine[r]], some[c])))
                        ids_of.update((base + n, ids[n]) for n in np.unique(at + c).tolist())
                        size += len(r)
                        if size > HELD:
                            held = [best()]
                            size = len(held[0][0])
                            ids_of = {n: ids_of[n] for n in np.unique(held[0][1]).tolist()}
            base += batch.num_rows
        if not held:
            return
        who, entry, _, score = best()
        flat = [(w, v, i) for w, e, v in zip(who.tolist(), entry.tolist(), score.tolist(), strict=True) for i in ids_of[e]]
        for at in range(0, len(flat), 50_000):
            some = flat[at : at + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array([keys[x[0]][0] for x in some], pa.int64()), pa.array([keys[x[0]][1] for x in some], pa.int64()), pa.array([x[2] for x in some], pa.int64()), pa.array([x[1] for x in some], pa.float64())], names=["a", "b", "vec_id", "score"])

    return run


def op5_multi_index(spark, sf_dir: str) -> DataFrame:
    return search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)
