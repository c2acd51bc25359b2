"""SimHash near-duplicates with covering-code anchors.

A fingerprint is cut into three segments of 21, 21 and 22 bits. Each is padded to 23 bits, where the binary Golay code
covers: every word lies within 3 bits of exactly one of its 4,096 code words. If two fingerprints differ in at most 4
bits, they differ in at most 1 in some segment, and in at most 2 in some two segments. With the code as
anchors, a fingerprint at home (distance 3 or less) in an anchor therefore meets every fingerprint it links to if these
are replicated to all anchors within 3 + 1 of their segment, or, for two segments, within 3 + i and 3 + j for i + j <= 2.
One segment costs about 16 copies of a fingerprint for 12 thousand anchors, two about 190 for 50 million; both lose no
link, so the number of distinct fingerprints only decides which is cheaper.

Words are runs of anything but ASCII white space, A-Z lower-cased; null and empty texts have fingerprint zero. Equal
fingerprints are joined before the search, so copies cost nothing. Extra columns are ignored by op6 and kept by drop_near_copies().
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import as_bytes, chunks, discard, hot_join, packed, table, written

SEGMENTS = ((0, 21), (21, 21), (42, 22))
#: Fixed value: the generator polynomial of the binary Golay code, x^11 + x^10 + x^6 + x^5 + x^4 + x^2 + 1.
GOLAY = 0b110001110101


def _remainders() -> np.ndarray:
    """Syndrome of each 23-bit unit vector: x^i modulo the generator."""
    out, r = [], 1
    for _ in range(23):
        out.append(r)
        r <<= 1
        if r >> 11:
            r ^= GOLAY
    return np.array(out, dtype=np.int64)


class Cover:
    """For a 23-bit word, the code words at distance 3 or less (one), 4 and 5."""

    def __init__(self):
        units = _remainders()
        table_low, table_high = np.zeros(1 << 12, dtype=np.int64), np.zeros(1 << 11, dtype=np.int64)
        for i in range(23):
            half, bit = (table_low, i) if i < 12 else (table_high, i - 12)
            index = np.arange(len(half))
            half[(index >> bit) & 1 == 1] ^= units[i]
        self.low, self.high = table_low, table_high
        found: list[list[tuple[int, int]]] = [[] for _ in range(2048)]
        for weight in range(6):
            for bits in itertools.combinations(range(23), weight):
                s = e = 0
                for b in bits:
                    s ^= int(units[b])
                    e |= 1 << b
                found[s].append((max(0, weight - 3), e))
        self.patterns = [np.array([e for x, e in f], dtype=np.int64) for f in found]
        self.excess = [np.array([x for x, e in f], dtype=np.int8) for f in found]

    def anchors(self, words: np.ndarray, most: int):
        """(row, anchor, excess over 3) of all code words with excess <= most."""
        syndrome = self.low[words & 0xFFF] ^ self.high[words >> 12]
        order = np.argsort(syndrome, kind="stable")
        at = np.flatnonzero(np.diff(syndrome[order], prepend=-1))
        rows, anchors, excess = [], [], []
        for a, b in zip(at.tolist(), [*at[1:].tolist(), len(order)], strict=True):
            s = int(syndrome[order[a]])
            keep = self.excess[s] <= most
            e, x = self.patterns[s][keep], self.excess[s][keep]
            mine = order[a:b]
            rows.append(np.repeat(mine, len(e)))
            anchors.append((words[mine][:, None] ^ e[None, :]).ravel())
            excess.append(np.tile(x, len(mine)))
        return np.concatenate(rows), np.concatenate(anchors), np.concatenate(excess)


_COVER: list[Cover] = []


def cover() -> Cover:
    if not _COVER:
        _COVER.append(Cover())
    return _COVER[0]


def fingerprint(text: bytes, shingle: int = 4, seed: int = 42) -> int:
    words = text.lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    sizes = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
    end = np.cumsum(sizes + 1) - 1
    start = end - sizes
    n = min(shingle, len(words))
    digest = xxhash.xxh64_intdigest
    h = np.array([digest(joined[a:b], seed) for a, b in zip(start[: len(words) - n + 1].tolist(), end[n - 1 :].tolist(), strict=True)], dtype="<u8")
    counts = np.zeros(64, dtype=np.int64)
    for a in range(0, len(h), 1 << 16):
        counts += np.unpackbits(h[a : a + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(((counts * 2 > len(h)).astype(np.uint64) << np.arange(64, dtype=np.uint64)).sum(dtype=np.uint64))


def _fingerprints(batches):
    for batch in chunks(batches, 1):
        fps = np.array([fingerprint(t) for t in as_bytes(batch.column(1))], dtype=np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps), *batch.columns[2:]], names=["doc_id", "fp", *batch.schema.names[2:]])


def fingerprints(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "text").mapInArrow(_fingerprints, "doc_id long, fp long")


def _text_key():
    """Tells the texts under one id, or under none, apart; null from empty too."""
    return F.coalesce(F.md5(F.col("text").cast("binary")), F.lit("")).alias("text_key")


def _replicate(pairs: bool):
    def run(batches):
        for batch in batches:
            for cut in range(0, batch.num_rows, 20_000):
                fps = batch.column(0).slice(cut, 20_000).to_numpy(zero_copy_only=False)
                words = [((fps.view(np.uint64) >> np.uint64(at)) & np.uint64((1 << size) - 1)).astype(np.int64) for at, size in SEGMENTS]
                if not pairs:
                    for s, w in enumerate(words):
                        rows, anchor, excess = cover().anchors(w, 1)
                        yield _copies(fps[rows], anchor | (s << 46), excess == 0)
                    continue
                for k in range(0, len(fps), 1000):
                    near = [cover().anchors(w[k : k + 1000], 2) for w in words]
                    for s, (x, y) in enumerate(((0, 1), (0, 2), (1, 2))):
                        yield _products(fps[k : k + 1000], near[x], near[y], s)

    return run


def _copies(fps, anchor, home) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(anchor, pa.int64()), pa.array(fps, pa.int64()), pa.array(home)], names=["anchor", "fp", "home"])


def _products(fps, one, two, s: int) -> pa.RecordBatch:
    fp, anchor, home = [], [], []
    for i in range(3):
        for j in range(3 - i):
            (ra, aa), (rb, ab) = ((r[x == e], a[x == e]) for (r, a, x), e in ((one, i), (two, j)))
            order = np.argsort(rb, kind="stable")
            rb, ab = rb[order], ab[order]
            lo, hi = np.searchsorted(rb, ra), np.searchsorted(rb, ra, side="right")
            n = hi - lo
            left = np.repeat(np.arange(len(ra)), n)
            right = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo, n)
            fp.append(fps[ra[left]])
            anchor.append(aa[left] | (ab[right] << 23) | (s << 46))
            home.append(np.full(len(left), i + j == 0))
    return _copies(np.concatenate(fp), np.concatenate(anchor), np.concatenate(home))


def link(home: np.ndarray, every: np.ndarray, threshold: int) -> np.ndarray:
    """Label of each of every, equal where links between home and every connect them. A pass over blocks finds the few with links at all."""
    label = np.arange(len(every))
    step = max(1, 4_000_000 // max(1, len(every)))
    for a in range(0, len(home), step):
        close = np.bitwise_count(home[a : a + step, None] ^ every[None, :]) <= threshold
        for row in np.flatnonzero(close.sum(axis=1) > 1).tolist():
            labels = np.unique(label[close[row]])
            if len(labels) > 1:
                label[np.isin(label, labels)] = labels[0]
    return label


def _compare(threshold: int):
    """Rows (anchor, part, fp, home) come sorted by anchor and part. Gives a star of edges for each set that one anchor connects."""

    def edges(fps, homes):
        every = np.unique(fps)
        label = link(np.unique(fps[homes]), every, threshold)
        root = every[label]
        keep = root != every
        return every[keep].view(np.int64), root[keep].view(np.int64)

    def run(batches):
        held: list[tuple] = []
        key = None

        def done():
            a, b = edges(np.concatenate([x for x, _ in held]), np.concatenate([x for _, x in held]))
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

        for batch in batches:
            anchor, part, fp, home = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(4))
            cut = np.flatnonzero((np.diff(anchor) != 0) | (np.diff(part) != 0)) + 1
            for x, y in zip([0, *cut.tolist()], [*cut.tolist(), len(anchor)], strict=True):
                if y == x:
                    continue
                if held and key != (anchor[x], part[x]):
                    yield done()
                    held = []
                key = (anchor[x], part[x])
                held.append((fp[x:y].view(np.uint64), home[x:y]))
        if held:
            yield done()

    return run


def links(distinct: DataFrame, threshold: int = 4, pairs: bool = False, most: int = 20_000) -> DataFrame:
    """Edges (a, b) that connect just the fingerprints (column fp) that chains of links of threshold bits connect.

    An anchor with more than most copies is dealt into a grid of parts, each with a block of its home fingerprints and a
    block of its copies, so that none holds much more than twice most.
    """
    if threshold > 4:
        raise ValueError("the anchors cover thresholds up to 4")
    copies = distinct.select("fp").mapInArrow(_replicate(pairs), "anchor long, fp long, home boolean")
    over = copies.groupBy("anchor").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > most).select("anchor", F.ceil(F.col("n") / most).cast("int").alias("blocks"))
    if over.first() is None:
        dealt = copies.select("anchor", F.lit(0).alias("part"), "fp", "home")
    else:
        over = written(over, "over", few=True)
        small = copies.join(over, "anchor", "left_anti").select("anchor", F.lit(0).alias("part"), "fp", "home")
        large = copies.join(over, "anchor").withColumn("block", F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int"))
        other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
        met = large.withColumn("other", other).select("anchor", (F.col("other") * F.col("blocks") + F.col("block")).alias("part"), "fp", F.lit(False).alias("home"))
        homes = large.filter("home").withColumn("other", other).select("anchor", (F.col("block") * F.col("blocks") + F.col("other")).alias("part"), "fp", "home")
        dealt = small.unionAll(met).unionAll(homes)
    n = int(distinct.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return dealt.repartition(n, "anchor", "part").sortWithinPartitions("anchor", "part").mapInArrow(_compare(threshold), "a long, b long")


def components(edges: DataFrame) -> DataFrame:
    """(node, root), root the smallest of its component, for the nodes of edges: alternating large and small stars, each step a written table, as plans of several grow out of the driver."""
    edges = written(edges.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges", few=True)
    state = None
    while True:
        before, edges = edges, written(_stars(edges), "stars", few=True)
        discard(before)
        new = tuple(edges.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.xxhash64("a", "b").cast("decimal(20,0)")), F.lit(0))).first())
        if new == state:
            return edges.select(F.col("a").alias("node"), F.col("b").alias("root"))
        state = new


def _stars(edges: DataFrame) -> DataFrame:
    """A large-star and a small-star step."""
    both = edges.unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    low = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
    large = both.filter("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()
    large = large.unionAll(low.filter("a <> m").select("a", F.col("m").alias("b"))).distinct()
    low = large.groupBy("a").agg(F.min("b").alias("m"))
    small = large.join(low, "a").filter("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return small.unionAll(low.select("a", F.col("m").alias("b"))).distinct()


MANY = 20_000_000


def _lowest(marks: DataFrame, low, threshold: int = 4, pairs: bool | None = None) -> tuple[DataFrame, DataFrame]:
    """(fp, low, docs, root) of the distinct fingerprints, and (root, low, weight) of the components: the least low and the number of fingerprints of each."""
    distinct = written(marks.groupBy("fp").agg(F.min(low).alias("low"), F.count(F.lit(1)).alias("docs")), "distinct", few=True)
    if pairs is None:
        pairs = distinct.count() > MANY
    roots = components(links(distinct, threshold, pairs))
    rooted = written(distinct.join(roots, distinct["fp"] == roots["node"], "left").select("fp", "low", "docs", F.coalesce("root", "fp").alias("root")), "rooted", few=True)
    return rooted, rooted.groupBy("root").agg(F.min("low").alias("low"), F.count(F.lit(1)).alias("weight"))


def groups(docs: DataFrame, threshold: int = 4, pairs: bool | None = None) -> DataFrame:
    """doc_id, fp, component_id (smallest doc_id that links reach; null ids only if there is no other)."""
    marks = written(fingerprints(docs), "fingerprints")
    rooted, lowest = _lowest(marks, F.col("doc_id"), threshold, pairs)
    lowest = lowest.select("root", F.col("low").alias("component_id"), "weight")
    own = hot_join(rooted.select("fp", "root", "docs"), lowest, ["root"], rooted.count()).select("fp", "component_id", "docs")
    return hot_join(marks, own, ["fp"], marks.count(), weight="docs").select("doc_id", "fp", "component_id")


def drop_near_copies(docs: DataFrame, **options) -> DataFrame:
    """One row of each component: that with the smallest id, null ids last, then the smallest text key.

    Rows are told apart by id and text, as ids may be null or repeated; rows equal in both fall to one.
    """
    keyed = docs.select("doc_id", "text", _text_key())
    marks = written(keyed.mapInArrow(_fingerprints, "doc_id long, fp long, text_key string"), "fingerprints")
    _, lowest = _lowest(marks, F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "text_key"), **options)
    kept = lowest.select(F.col("low.doc_id").alias("kept_id"), F.col("low.text_key").alias("kept_key"))
    own = packed(docs, "doc_id", _text_key()).join(kept, F.col("doc_id").eqNullSafe(F.col("kept_id")) & (F.col("text_key") == F.col("kept_key")), "left_semi")
    return own.dropDuplicates(["doc_id", "text_key"]).select("own.*")


def op6_simhash(spark, sf_dir: str) -> DataFrame:
    return groups(table(spark, sf_dir, "documents")).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_near_copies(docs)
