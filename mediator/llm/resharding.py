"""Minimum-cost-flow resharding.

From the bytes in old shards and the capacities of new ones, a flow problem of that size is solved for the transfers
that move the fewest bytes, over all rows. Its flows are then filled with units, large ones first; what rounding to whole
large units leaves is solved as a flow problem once more, for the small ones. Equal texts in one old shard form a group that moves as one; a group above a thousandth of
a shard, in bytes or rows, is dealt into several. Units of more than a thousandth of a shard are put into flows one by one
(at most a thousand for each shard, so the driver holds a bounded list), the others by cuts of their running
total of bytes. Rows without an id are placed like others, repeated rows each get a slot of their own; an empty table gives
no rows. Null text: size 1, checksum of the empty text. Extra columns are ignored by assign() and kept by rewrite(), which sets shard and slot anew.
"""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import table, written


def min_cost_flow(supply: list[int], room: list[int], cost) -> dict[tuple[int, int], int]:
    """Flows (i, j) -> amount with sum over j = supply[i], sum over i <= room[j], of least total cost(i, j).

    Successive shortest paths with potentials; the number of nodes is that of the shards.
    """
    n, m = len(supply), len(room)
    source, sink = n + m, n + m + 1
    edges: list[list[int]] = []  # to, capacity left, cost
    out: list[list[int]] = [[] for _ in range(n + m + 2)]

    def edge(a: int, b: int, capacity: int, price: int) -> None:
        out[a].append(len(edges))
        edges.append([b, capacity, price])
        out[b].append(len(edges))
        edges.append([a, 0, -price])

    for i, s in enumerate(supply):
        edge(source, i, s, 0)
        for j in range(m):
            edge(i, n + j, s, cost(i, j))
    for j, r in enumerate(room):
        edge(n + j, sink, r, 0)
    potential = [0] * (n + m + 2)
    while True:
        far: dict[int, int] = {source: 0}
        via: dict[int, int] = {}
        done: set[int] = set()
        heap = [(0, source)]
        while heap:
            d, a = heapq.heappop(heap)
            if a in done:
                continue
            done.add(a)
            for k in out[a]:
                b, left, price = edges[k]
                new = d + price + potential[a] - potential[b]
                if left > 0 and new < far.get(b, new + 1):
                    far[b], via[b] = new, k
                    heapq.heappush(heap, (new, b))
        if sink not in far:
            break
        for a, d in far.items():
            potential[a] += d
        path, at = [], sink
        while at != source:
            path.append(via[at])
            at = edges[via[at] ^ 1][0]
        amount = min(edges[k][1] for k in path)
        for k in path:
            edges[k][1] -= amount
            edges[k ^ 1][1] += amount
    flows = {}
    for i in range(n):
        for k in out[i]:
            b, _, _ = edges[k]
            if k % 2 == 0 and n <= b < n + m and edges[k ^ 1][1]:
                flows[i, b - n] = edges[k ^ 1][1]
    return flows


def place_large(large: list[tuple[int, int]], flows: dict[tuple[int, int], int], room: list[int]) -> tuple[list[int], list[int]]:
    """Each large (old, bytes), largest first, into the flow that takes it, its own shard's or else the widest; where none takes it
    whole, to its own shard if it fits there, else to the emptiest, and its bytes leave the widest flows. Then the room left.

    Rooms add up to what is still to come, levelled if a single unit overfills its shard.
    """
    total, shards = sum(room), len(room)
    used, chosen = [0] * shards, [0] * len(large)
    left: dict[int, dict[int, int]] = {}
    for (i, j), amount in flows.items():
        left.setdefault(i, {})[j] = amount
    for k in sorted(range(len(large)), key=lambda k: (-large[k][1], k)):
        old, size = large[k]
        own = left.setdefault(old, {})
        widest = sorted(own, key=lambda j: (j != old, -own[j], j))
        j = next((j for j in widest if own[j] >= size and used[j] + size <= room[j]), None)
        if j is None:
            j = old if old < shards and used[old] + size <= room[old] else min(range(shards), key=lambda j: (used[j], j))
        chosen[k] = j
        used[j] += size
        for x in [j, *sorted(own, key=lambda x: (-own[x], x))]:
            part = min(size, own.get(x, 0))
            own[x], size = own.get(x, 0) - part, size - part
    rest = total - sum(used)
    low, high = 0, max(used, default=0) + total + 1
    while low < high:
        mid = (low + high) // 2
        low, high = (mid + 1, high) if sum(max(0, mid - u) for u in used) < rest else (low, mid)
    return chosen, [max(0, low - u) for u in used]


def _literal(values: list, kind: str) -> Column:
    return F.array(*[F.lit(v) for v in values]).cast(f"array<{kind}>")


def assign(rows: DataFrame, old_shards: int, shards: int, fine: int = 1000) -> DataFrame:
    """rows: doc_id, size, text_crc32, grp (equal for equal texts), old. Adds shard and slot."""
    rows = rows.withColumn("pick", F.xxhash64("doc_id", "grp", "size"))
    total, count = rows.agg(F.coalesce(F.sum("size"), F.lit(0)), F.count(F.lit(1))).first()
    limit, most = max(1, total // (shards * fine)), max(1, count // (shards * fine))
    groups = rows.groupBy("old", "grp").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n"))
    parts = F.greatest(F.ceil(F.col("bytes") / limit), F.ceil(F.col("n") / most)).cast("long")
    over = groups.filter((F.col("bytes") > limit) | (F.col("n") > most)).filter("n > 1").select("old", "grp", F.least(parts, F.col("n")).alias("parts"))
    # at most shards * fine groups can be over either limit, twice that in all
    units_of = rows.join(F.broadcast(over), ["old", "grp"], "left").withColumn("part", F.pmod("pick", F.coalesce("parts", F.lit(1)))).drop("parts")
    units_of = written(units_of, "units", few=True)
    per_bucket = 50_000
    buckets = max(64, -(-count // (old_shards * per_bucket)))
    units = units_of.groupBy("old", "grp", "part").agg(F.sum("size").alias("bytes")).withColumn("bucket", F.pmod(F.xxhash64("grp", "part"), F.lit(buckets)))
    units = written(units, "unit-sizes", few=True)
    large = units.filter(F.col("bytes") > limit).select("old", "grp", "part", "bytes").orderBy("old", "grp", "part").collect()
    sizes = {r["old"]: r["s"] for r in units.groupBy("old").agg(F.sum("bytes").alias("s")).collect()}
    supply = [sizes.get(i, 0) for i in range(old_shards)]
    price = lambda i, j: 0 if i == j else 1
    room = [total // shards + (j < total % shards) for j in range(shards)]
    chosen, room = place_large([(r["old"], r["bytes"]) for r in large], min_cost_flow(supply, room, price), room)
    small = units.filter(F.col("bytes") <= limit)
    for r in large:
        supply[r["old"]] -= r["bytes"]
    flows = min_cost_flow(supply, room, price)
    cuts: list[list[int]] = []
    targets: list[list[int]] = []
    for i in range(old_shards):
        mine = [(j, f) for (a, j), f in sorted(flows.items(), key=lambda x: (x[0][0] != x[0][1], x[0])) if a == i]
        at, edges = 0, []
        for _, f in mine[:-1]:
            at += f
            edges.append(at)
        cuts.append(edges)
        targets.append([j for j, _ in mine] or [min(i, shards - 1)])
    begin = small.groupBy("old", "bucket").agg(F.sum("bytes").alias("s")).withColumn("begin", F.sum("s").over(W.partitionBy("old").orderBy("bucket")) - F.col("s")).drop("s")
    run = F.sum("bytes").over(W.partitionBy("old", "bucket").orderBy("grp", "part").rowsBetween(W.unboundedPreceding, 0))
    middle = F.col("begin") + F.col("run") - F.col("bytes") / 2
    cut_map = F.element_at(F.array(*[_literal(c, "bigint") for c in cuts]), F.col("old") + 1)
    target_map = F.element_at(F.array(*[_literal(t, "int") for t in targets]), F.col("old") + 1)
    passed = F.size(F.filter(cut_map, lambda c: c <= F.col("middle")))
    placed = small.withColumn("run", run).join(begin, ["old", "bucket"]).withColumn("middle", middle).select("old", "grp", "part", F.element_at(target_map, passed + 1).alias("shard"))
    spark = rows.sparkSession
    if large:
        placed = placed.unionByName(spark.createDataFrame([(r["old"], r["grp"], r["part"], chosen[k]) for k, r in enumerate(large)], "old int, grp long, part long, shard int"))
    out = units_of.join(placed, ["old", "grp", "part"])
    slots = max(16, -(-count // (shards * per_bucket)))
    out = written(out.withColumn("piece", F.pmod(F.xxhash64(F.lit(3), "pick"), F.lit(slots))), "placed")
    ahead = out.groupBy("shard", "piece").agg(F.count(F.lit(1)).alias("n")).withColumn("ahead", F.sum("n").over(W.partitionBy("shard").orderBy("piece")) - F.col("n")).drop("n")
    order = W.partitionBy("shard", "piece").orderBy("doc_id", "grp", "size")
    return out.withColumn("place", F.row_number().over(order)).join(ahead, ["shard", "piece"]).withColumn("slot", (F.col("ahead") + F.col("place") - 1).cast("long")).drop("part", "pick", "piece", "ahead", "place")


def reshard(docs: DataFrame, old: Column, old_shards: int, shards: int, **options) -> DataFrame:
    """Plan for docs (doc_id, text) whose old shard the expression old gives, 0 to old_shards - 1."""
    rows = docs.select(
        "doc_id", (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"), F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary")).alias("text_crc32"),
        F.xxhash64(F.coalesce(F.col("text"), F.lit(""))).alias("grp"), old.cast("int").alias("old"),
    )
    return assign(written(rows, "rows"), old_shards, shards, **options)


def moved(plan: DataFrame) -> DataFrame:
    """Transfers: bytes and rows from each old to each new shard."""
    return plan.groupBy("old", "shard").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n_rows"), (F.first("old") != F.first("shard")).alias("moves"))


def rewrite(docs: DataFrame, plan: DataFrame, path: str) -> list[int]:
    """Write the new files of those shards that gain or lose rows, one folder a shard; returns these shards."""
    ways = [(r["old"], r["shard"]) for r in moved(plan).filter("moves").collect()]
    affected = sorted({s for way in ways for s in way})
    number = lambda *c: F.row_number().over(W.partitionBy(*c).orderBy(F.lit(0)))  # noqa: E731  rows equal in id and text each take a slot of their own
    slots = plan.select(F.col("doc_id").alias("plan_id"), "grp", "shard", "slot").withColumn("plan_copy", F.row_number().over(W.partitionBy("plan_id", "grp").orderBy("shard", "slot"))).filter(F.col("shard").isin(affected))
    group = F.xxhash64(F.coalesce(F.col("text"), F.lit("")))
    rows = docs.select(F.struct(*[c for c in docs.columns if c not in ("shard", "slot")]).alias("own"), "doc_id", group.alias("own_grp")).withColumn("own_copy", number("doc_id", "own_grp"))
    new = rows.join(slots, F.col("plan_id").eqNullSafe(F.col("doc_id")) & (F.col("grp") == F.col("own_grp")) & (F.col("plan_copy") == F.col("own_copy"))).select("own.*", "shard", "slot")
    new.write.mode("overwrite").partitionBy("shard").parquet(path)
    return affected


OLD_SHARDS, SHARDS = 12, 16


def op10_resharding(spark, sf_dir: str) -> DataFrame:
    """The old layout is twelve shards by the text's checksum; the new one sixteen of equal bytes."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    plan = reshard(docs, F.pmod(F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary")), F.lit(OLD_SHARDS)), OLD_SHARDS, SHARDS)
    return plan.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), F.col("old").alias("old_shard"))
