r"""Substring dedup by fixed-block anchors.

Words are runs of anything but ASCII white space, unchanged. A window is n (20) consecutive words of one document.
Every block of b = n/2 words at a multiple of b goes into the reference index; every rolling window of b words probes it.
A window of n words always holds a whole block, so if it occurs elsewhere, the other occurrence's rolling windows hit each
of its own blocks. Runs of words whose blocks were all hit, extended by up to b - 1 words to both sides, give the candidates; only these are
compared as whole windows, by 128 bits of hash, and each occurrence but the first (smallest doc_id, then start) is a repeat.
Adjacent repeats together are the maximal repeats.

The index is never broadcast: block and window hashes meet in buckets, packed by the chunk of documents they come from,
so a passage that a third of all documents hold costs four bytes an occurrence and no pairs are formed.
Rows that repeat both id and text are one document and get the same result; null ids count as smallest, and other rows of one id
as documents of that id in an order of their own. Null and empty texts have no words. Extra columns are ignored by op9 and kept by remove_repeats().
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NOT_SPACE, Words, as_bytes, chunks, mixed, packed, rolling, table, written

LOWEST = -(2**63)


def _packed(bucket_of: np.ndarray, buckets: int):
    """Positions in order of their bucket, and where each bucket starts."""
    order = np.argsort(bucket_of, kind="stable")
    return order, np.searchsorted(bucket_of[order], np.arange(buckets + 1))


def _in_docs(first: np.ndarray, n: int, total: int) -> np.ndarray:
    """Which of the total starts have n words of one document after them."""
    ok = np.ones(total, dtype=bool)
    ends = first[1:]
    for e, s in zip(ends.tolist(), first[:-1].tolist(), strict=True):
        ok[max(s, e - n + 1) : e] = False
    return ok[: max(0, total - n + 1)]


def _keys(batch: pa.RecordBatch) -> np.ndarray:
    """The two halves of each row's key, from the first two columns."""
    return np.stack([batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1)], axis=1).astype("<i8")


def _chunk_key(keys: np.ndarray) -> int:
    """Of the documents in a chunk; a task that runs again gives the same."""
    return int.from_bytes(hashlib.blake2b(keys.tobytes(), digest_size=8).digest(), "little", signed=True)


def _block_probe(n: int, block: int, buckets: int):
    """For each chunk and bucket the hashes and places of reference blocks, then of all other rolling windows; for each chunk a row with its documents."""

    def run(batches):
        for batch in chunks(batches, 2, CHUNK):
            keys = _keys(batch)
            words = Words(as_bytes(batch.column(2)), NOT_SPACE)
            total = len(words.start)
            if total < n:
                continue
            rolled = rolling(words.hashes(1), block, 2)
            at = np.flatnonzero(_in_docs(words.first, block, total))
            size = np.diff(words.first)
            of = np.searchsorted(words.first, at, side="right") - 1
            keep = size[of] >= n
            at, of = at[keep], of[keep]
            if not len(at):
                continue
            h = rolled[at]
            reference = (at - words.first[of]) % block == 0
            order, starts = _packed((h >> np.uint64(32)).astype(np.int64) % buckets * 2 + ~reference, 2 * buckets)
            low = h.astype("<u4")
            some = [(b, int(starts[2 * b]), int(starts[2 * b + 1]), int(starts[2 * b + 2])) for b in range(buckets) if starts[2 * b + 2] > starts[2 * b]]
            yield _rows(_chunk_key(keys), keys, keys[:0, 0], words.first, [(b, m - x, low[order[x:z]].tobytes(), b"", _gaps(at[order[x:m]]) + _gaps(at[order[m:z]])) for b, x, m, z in some], buckets, False)

    return run


#: Bytes of text in a chunk. Rows of a chunk: bucket >= 0 has hashes; the one of a negative bucket lists the documents.
CHUNK = 750_000
PROBES = "bucket int, chunk long, docs binary, ids binary, first binary, n_reference int, hashes binary, more binary, places binary"


def _rows(chunk: int, docs, ids, first, some: list[tuple], buckets: int, in_all: bool) -> pa.RecordBatch:
    size = len(some)
    lists = [x.tobytes() for x in (docs.astype("<i8"), ids.astype("<i8"), first.astype("<u4"))]
    short = [docs[:, 0].astype("<u8").tobytes(), *lists[1:]] if in_all else [b""] * 3  # half a key is enough to tell texts of one id apart
    columns = [
        pa.array([x[0] for x in some] + [-1 - chunk % buckets], pa.int32()), pa.array([chunk] * (size + 1), pa.int64()), *(pa.array([y] * size + [x], pa.binary()) for x, y in zip(lists, short, strict=True)), pa.array([x[1] for x in some] + [0], pa.int32()), pa.array([x[2] for x in some] + [b""], pa.binary()), pa.array([x[3] for x in some] + [b""], pa.binary()), pa.array([x[4] for x in some] + [b""], pa.binary()),
    ]
    return pa.RecordBatch.from_arrays(columns, names=[c.split()[0] for c in PROBES.split(", ")])


def _gaps(places: np.ndarray) -> bytes:
    """Ascending places as 8-bit steps; a step of 255 or more is written as 255s and the rest."""
    steps = np.diff(places, prepend=0)
    long = steps // 255
    out = np.full(int(len(steps) + long.sum()), 255, dtype=np.uint8)
    out[np.cumsum(long + 1) - 1] = steps % 255
    return out.tobytes()


def _places(data: bytes, n_reference: int) -> np.ndarray:
    steps = np.frombuffer(data, dtype=np.uint8).astype(np.int64)
    ends = np.cumsum(steps)[steps != 255]
    if 0 < n_reference < len(ends):
        ends[n_reference:] -= ends[n_reference - 1]
    return ends


def _by_bucket(batches, work):
    """work(rows of one bucket) for input sorted by bucket."""
    held: list[dict] = []
    for batch in batches:
        for row in batch.to_pylist():
            if held and held[0]["bucket"] != row["bucket"]:
                yield from work(held)
                held = []
            held.append(row)
    if held:
        yield from work(held)


def _hits(batches):
    """Per chunk the places of rolling windows that some other occurrence of a reference block, or of them, has hit."""

    def work(rows):
        if rows[0]["bucket"] < 0:
            yield from map(_listed, rows)
            return
        hashes = [np.frombuffer(r["hashes"], dtype="<u4") for r in rows]
        index = np.unique(np.concatenate([h[: r["n_reference"]] for h, r in zip(hashes, rows, strict=True)]))
        if not len(index):
            return
        counts = np.zeros(len(index), dtype=np.int64)
        found = []
        for h in hashes:
            near = np.minimum(np.searchsorted(index, h), len(index) - 1)
            near[index[near] != h] = -1
            found.append(near.astype(np.int32))
            counts += np.bincount(near[near >= 0], minlength=len(index))
        for r, near in zip(rows, found, strict=True):
            repeated = (near >= 0) & (counts[near] >= 2)
            if repeated.any():
                yield _found(r["chunk"], _places(r["places"], r["n_reference"])[repeated])

    yield from _by_bucket(batches, work)


MARKS = "chunk long, docs binary, first binary, places binary"


def _listed(row: dict) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([row["chunk"]], pa.int64()), pa.array([row["docs"]], pa.binary()), pa.array([row["first"]], pa.binary()), pa.array([None], pa.binary())], names=["chunk", "docs", "first", "places"])


def _found(chunk: int, places: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([chunk], pa.int64()), pa.array([None], pa.binary()), pa.array([None], pa.binary()), pa.array([_gaps(np.sort(places))], pa.binary())], names=["chunk", "docs", "first", "places"])


def _to_documents(batches):
    """The marked places of a chunk, document by document."""
    for batch in batches:
        for row in batch.to_pylist():
            if not row["places"]:
                continue
            first = np.frombuffer(row["first"], dtype="<u4").astype(np.int64)
            docs = np.frombuffer(row["docs"], dtype="<i8").reshape(-1, 2)
            places = np.sort(np.concatenate([_places(p, 0) for p in row["places"]]))
            of = np.searchsorted(first, places, side="right") - 1
            cut = np.concatenate([[0], np.flatnonzero(np.diff(of)) + 1, [len(of)]])
            ids = of[cut[:-1]]
            yield pa.RecordBatch.from_arrays([pa.array(docs[ids, 0], pa.int64()), pa.array(docs[ids, 1], pa.int64()), pa.array([(places[a:b] - first[d]).astype("<u4").tobytes() for a, b, d in zip(cut[:-1].tolist(), cut[1:].tolist(), ids.tolist(), strict=True)], pa.binary())], names=["hit_row_a", "hit_row_b", "hit_at"])


def _by_document(marks: DataFrame) -> DataFrame:
    """(hit_row_a, hit_row_b, hit_at): a chunk's rows are few and bounded by its size; rows with one key have the same text and marks."""
    by_chunk = marks.groupBy("chunk").agg(F.first("docs", True).alias("docs"), F.first("first", True).alias("first"), F.collect_list("places").alias("places"))
    found = by_chunk.mapInArrow(_to_documents, "hit_row_a long, hit_row_b long, hit_at binary")
    return found.groupBy("hit_row_a", "hit_row_b").agg(F.collect_set("hit_at").alias("hit_at"))


def _flags(parts: list[bytes] | None, size: int) -> np.ndarray:
    flags = np.zeros(size, dtype=bool)
    for p in parts or ():
        flags[np.frombuffer(p, dtype="<u4")] = True
    return flags


def _whole(flags: np.ndarray, n: int, block: int) -> np.ndarray:
    """Starts of windows in which every reference block was hit: a repeated window's own blocks are hit by its other occurrence."""
    count = len(flags) - n + 1
    missed = np.zeros(len(flags) + 1, dtype=np.int64)
    own = ~flags
    own[np.arange(len(flags)) % block != 0] = False
    np.cumsum(own, out=missed[1:])
    return missed[n - block + 1 : n - block + 1 + count] == missed[:count]


def _candidates(n: int, block: int, buckets: int):
    """For each chunk and bucket the 128-bit hashes and places of whole windows around hits; the documents with such windows in each row and in one of their own."""

    def run(batches):
        for batch in chunks(batches, 3, CHUNK):
            keys, ids = _keys(batch), batch.column(2).to_numpy(zero_copy_only=False)
            words = Words(as_bytes(batch.column(3)), NOT_SPACE)
            hits = batch.column(4).to_pylist()
            size = np.diff(words.first)
            total = len(words.start)
            if total < n:
                continue
            near = np.zeros(total, dtype=bool)
            for d, parts in enumerate(hits):
                if size[d] >= n:
                    s = words.first[d]
                    near[s : s + size[d] - n + 1] = _whole(_flags(parts, size[d]), n, block)
            at = np.flatnonzero(near)
            if not len(at):
                continue
            a, b = rolling(words.hashes(1), n, 2)[at], rolling(words.hashes(3), n, 5)[at]
            order, starts = _packed((mixed(a) >> np.uint64(20)).astype(np.int64) % buckets, buckets)
            some = [(k, int(starts[k]), int(starts[k + 1])) for k in range(buckets) if starts[k + 1] > starts[k]]
            own = np.unique(np.searchsorted(words.first, at, side="right") - 1)
            yield _rows(_chunk_key(keys), keys[own], ids[own], words.first[own], [(k, 0, a[order[x:y]].tobytes(), b[order[x:y]].tobytes(), _gaps(at[order[x:y]])) for k, x, y in some], buckets, True)

    return run


def _repeats(batches):
    """Per chunk the starts of windows that also start earlier. A window's order is (id, document, start)."""

    def work(rows):
        if rows[0]["bucket"] < 0:
            yield from map(_listed, rows)
            return
        a = np.concatenate([np.frombuffer(r["hashes"], dtype="<u8") for r in rows])
        order = np.argsort(a, kind="stable")
        same = np.diff(a[order]) == 0
        twice = np.concatenate([same, [False]]) | np.concatenate([[False], same])
        order = order[twice]
        if not len(order):
            return
        b = np.concatenate([np.frombuffer(r["more"], dtype="<u8") for r in rows])
        sizes = [len(r["hashes"]) // 8 for r in rows]
        some = np.zeros(len(a), dtype=bool)
        some[order] = True
        ids, docs, starts = np.zeros(len(a), dtype=np.int64), np.zeros(len(a), dtype=np.uint64), np.zeros(len(a), dtype=np.int64)
        at = 0
        for r, size in zip(rows, sizes, strict=True):
            own = slice(at, at + size)
            at += size
            if some[own].any():
                first, place = np.frombuffer(r["first"], dtype="<u4").astype(np.int64), _places(r["places"], 0)
                of = np.searchsorted(first, place, side="right") - 1
                ids[own], docs[own], starts[own] = np.frombuffer(r["ids"], dtype="<i8")[of], np.frombuffer(r["docs"], dtype="<u8")[of], place - first[of]
        order = order[np.lexsort((starts[order], docs[order], ids[order], b[order], a[order]))]
        new = np.concatenate([[True], (np.diff(a[order]) != 0) | (np.diff(b[order]) != 0)])
        lead = np.maximum.accumulate(np.where(new, np.arange(len(order)), 0))
        later = (docs[order] != docs[order][lead]) | (starts[order] != starts[order][lead])
        repeated = np.zeros(len(a), dtype=bool)
        repeated[order[later]] = True
        at = 0
        for r, size in zip(rows, sizes, strict=True):
            mine = repeated[at : at + size]
            at += size
            if mine.any():
                yield _found(r["chunk"], _places(r["places"], 0)[mine])

    yield from _by_bucket(batches, work)


def _dealt(df: DataFrame, buckets: int) -> DataFrame:
    return df.repartition(buckets, "bucket").sortWithinPartitions("bucket")


def repeats(rows: DataFrame, n: int = 20, bucket_bytes: int = 16_000_000) -> DataFrame:
    """(hit_row_a, hit_row_b, hit_at): for rows (row_a long, row_b long, id long, text), the starts of windows that also start earlier, as arrays of packed pieces."""
    block = n // 2
    total = rows.agg(F.coalesce(F.sum(F.octet_length("text").cast("long")), F.lit(0))).first()[0]
    buckets = max(64, -(-total // bucket_bytes))
    probes = rows.select("row_a", "row_b", "text").mapInArrow(_block_probe(n, block, buckets), PROBES)
    marks = written(_dealt(probes, buckets).mapInArrow(_hits, MARKS), "hits")
    around = rows.join(_by_document(marks), (F.col("row_a") == F.col("hit_row_a")) & (F.col("row_b") == F.col("hit_row_b"))).select("row_a", "row_b", "id", "text", "hit_at")
    windows = around.mapInArrow(_candidates(n, block, buckets), PROBES)
    marks = written(_dealt(windows, buckets).mapInArrow(_repeats, MARKS), "repeats")
    return _by_document(marks)


def covered(starts: list[bytes] | None, n_words: int, n: int) -> np.ndarray:
    """Which words a window at one of the starts covers."""
    flags = _flags(starts, n_words)
    edge = np.zeros(n_words + 1, dtype=np.int64)
    at = np.flatnonzero(flags)
    edge[at] += 1
    edge[at + n] -= 1
    return np.cumsum(edge[:-1]) > 0


def _marked(docs: DataFrame, n: int) -> DataFrame:
    keyed = docs.select("*", F.xxhash64("doc_id", "text").alias("row_a"), F.xxhash64(F.lit(7), "doc_id", "text").alias("row_b"))
    found = repeats(keyed.select("row_a", "row_b", F.coalesce(F.col("doc_id").cast("long"), F.lit(LOWEST)).alias("id"), "text"), n)
    return keyed.join(found, (F.col("row_a") == F.col("hit_row_a")) & (F.col("row_b") == F.col("hit_row_b")), "left")


def remove_repeats(docs: DataFrame, n: int = 20) -> DataFrame:
    """docs with repeated words taken out; texts that lose none stay as they are, others are their kept words joined by spaces."""

    def run(batches):
        for batch in batches:
            texts, starts = (batch.column(i).to_pylist() for i in (1, 2))
            new = []
            for text, parts in zip(texts, starts, strict=True):
                if parts:
                    words = text.encode().split()
                    gone = covered(parts, len(words), n)
                    text = b" ".join(w for w, g in zip(words, gone.tolist(), strict=True) if not g).decode()
                new.append(text)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(new, pa.string())], names=["own", "text"])

    rows = _marked(packed(docs, "doc_id", "text"), n).select("own", "text", "hit_at")
    kept = rows.mapInArrow(run, rows.select("own", "text").schema)
    return kept.select(F.col("own").withField("text", F.col("text")).alias("own")).select("own.*")


def op9_substring_dedup(spark, sf_dir: str, n: int = 20) -> DataFrame:
    def run(batches):
        for batch in chunks(batches, 1):
            ids, n_words, n_removed, digests = batch.column(0), [], [], []
            for text, parts in zip(as_bytes(batch.column(1)), batch.column(2).to_pylist(), strict=True):
                words = text.split()
                gone = covered(parts, len(words), n) if parts else None
                kept = words if gone is None else [w for w, g in zip(words, gone.tolist(), strict=True) if not g]
                n_words.append(len(words))
                n_removed.append(len(words) - len(kept))
                digests.append(hashlib.sha256(b" ".join(kept)).hexdigest())
            yield pa.RecordBatch.from_arrays([ids, pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(digests)], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return _marked(docs, n).select("doc_id", "text", "hit_at").mapInArrow(run, "doc_id long, n_words long, n_removed long, kept_sha256 string")


SQL = {
    "op9_substring_dedup": r"""
WITH words AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
windows AS (SELECT doc_id, i, array_to_string(w[i : i + 19], ' ') AS g FROM words, unnest(range(1, len(w) - 18)) AS u(i) WHERE len(w) >= 20),
later AS (SELECT doc_id, i FROM (SELECT doc_id, i, row_number() OVER (PARTITION BY g ORDER BY doc_id, i) AS k FROM windows) WHERE k > 1),
gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + 20)) AS p FROM later),
each AS (SELECT doc_id, p, w[p] AS word FROM words, unnest(range(1, len(w) + 1)) AS u(p)),
kept AS (SELECT each.doc_id, count(*) AS n_kept, string_agg(word, ' ' ORDER BY each.p) AS t FROM each LEFT JOIN gone ON each.doc_id = gone.doc_id AND each.p = gone.p WHERE gone.p IS NULL GROUP BY each.doc_id)
SELECT words.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(n_kept, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM words LEFT JOIN kept ON words.doc_id = kept.doc_id
"""
}
