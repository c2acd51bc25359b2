"""Benchmark decontamination by a broadcast set of normalised test n-grams.

Words are runs of ASCII letters or digits and of any character beyond ASCII, after A-Z are lower-cased.
A test item gives every window of n consecutive words; an item of fewer words, but not none, is one window.
Null and empty texts have no words. Repeated rows are judged one by one; a null item id is written as "null".
Extra columns of either table are ignored by contamination() and kept by decontaminate().
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import as_bytes, chunks, packed, table, written

WORD = re.compile(rb"[0-9a-z\x80-\xff]+")


class GramIndex:
    """Windows of the test items: per length, sorted hashes for the scan and exact word ids for the check."""

    def __init__(self, items: list[tuple], n: int):
        self.words: dict[bytes, int] = {}
        exact: dict[int, dict[tuple, set]] = {}
        for item, text in items:
            ids = [self.words.setdefault(w, len(self.words)) for w in WORD.findall((text or "").encode().lower())]
            size = min(n, len(ids))
            for i in range(len(ids) - size + 1 if ids else 0):
                exact.setdefault(size, {}).setdefault(tuple(ids[i : i + size]), set()).add("null" if item is None else str(item))
        self.weights = np.random.default_rng(13).integers(1, 2**63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.exact = exact
        self.sorted = {size: np.unique(self.hash(np.array(list(grams), dtype=np.int64), size)) for size, grams in exact.items()}

    def hash(self, windows: np.ndarray, size: int) -> np.ndarray:
        return ((windows.astype(np.uint64) + np.uint64(1)) * self.weights[:size]).sum(axis=1, dtype=np.uint64)

    def scan(self, ids: np.ndarray):
        """(start, size, items) of each occurrence in ids, where -1 is a word of no item or a border of texts."""
        known = np.concatenate([[0], np.cumsum(ids >= 0)])
        for size, hashes in self.sorted.items():
            if len(ids) < size:
                continue
            at = np.flatnonzero(known[size:] - known[:-size] == size)
            if not len(at):
                continue
            h = self.hash(ids[at[:, None] + np.arange(size)], size)
            near = np.minimum(np.searchsorted(hashes, h), len(hashes) - 1)
            for i in at[hashes[near] == h].tolist():
                if found := self.exact[size].get(tuple(ids[i : i + size].tolist())):
                    yield i, size, found


def _scanner(index, n_text: int):
    """State per document: bits of hit words and how many, items found, number of words."""

    def run(batches):
        grams = index.value
        get = grams.words.get
        for batch in chunks(batches, n_text):
            texts = as_bytes(batch.column(n_text))
            lists = [WORD.findall(t.lower()) for t in texts]
            sizes = np.fromiter(map(len, lists), dtype=np.int64, count=len(lists))
            start = np.concatenate([[0], np.cumsum(sizes + 1)])
            ids = np.full(int(start[-1]), -1, dtype=np.int64)
            for s, words in zip(start.tolist(), lists, strict=False):
                ids[s : s + len(words)] = [get(w, -1) for w in words]
            hit = np.zeros(len(ids), dtype=bool)
            items: dict[int, set] = {}
            for at, size, found in grams.scan(ids):
                hit[at : at + size] = True
                items.setdefault(int(np.searchsorted(start, at, side="right")) - 1, set()).update(found)
            names = batch.schema.names
            old_bits = batch.column(names.index("hit_bits")).to_pylist()
            old_items = batch.column(names.index("hit_items")).to_pylist()
            bits, n_hit, lists_out = [], [], []
            for d in range(len(texts)):
                own = hit[start[d] : start[d] + sizes[d]]
                if d not in items and not old_items[d]:
                    bits.append(b"")
                    n_hit.append(0)
                    lists_out.append([])
                    continue
                if old_bits[d]:
                    own = own | np.unpackbits(np.frombuffer(old_bits[d], dtype=np.uint8), count=len(own)).astype(bool)
                bits.append(np.packbits(own).tobytes())
                n_hit.append(int(own.sum()))
                lists_out.append(sorted(items.get(d, set()) | set(old_items[d])))
            new = {"hit_bits": pa.array(bits, pa.binary()), "hit_items": pa.array(lists_out, pa.list_(pa.string())), "n_words": pa.array(sizes, pa.int64()), "n_hit": pa.array(n_hit, pa.int64())}
            yield pa.RecordBatch.from_arrays([new.get(c, batch.column(i)) for i, c in enumerate(names)], names=names)

    return run


def scan(docs: DataFrame, items: DataFrame, keep: list[str], n: int = 13, max_index_bytes: int = 32_000_000) -> DataFrame:
    """Columns keep and text of docs, with n_words, n_hit, hit_bits (one bit a word) and hit_items.

    The index is broadcast only up to max_index_bytes of test text. Larger tests are dealt into that many blocks by
    item and each block passes over the documents in turn, adding to the state in hit_bits and hit_items.
    """
    spark = docs.sparkSession
    items = items.select("item_id", "text")
    total = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    blocks = max(1, -(-total // max_index_bytes))
    out = docs.select(*[F.col(c) for c in keep], F.col("text").alias("scan_text"), F.lit(0).cast("long").alias("n_words"), F.lit(0).cast("long").alias("n_hit"), F.lit(b"").alias("hit_bits"), F.array().cast("array<string>").alias("hit_items"))
    for k in range(blocks):
        part = items if blocks == 1 else items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k)
        index = spark.sparkContext.broadcast(GramIndex([tuple(r) for r in part.collect()], n))
        out = out.mapInArrow(_scanner(index, len(keep)), out.schema)
        if k + 1 < blocks:
            out = written(out, "decontaminate")
    return out


def _measures(out: DataFrame) -> DataFrame:
    return out.withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))


def contamination(docs: DataFrame, items: DataFrame, n: int = 13, **bounds) -> DataFrame:
    """Per document: n_words, n_hit, n_items, items_sha256, contaminated."""
    return _measures(scan(docs, items, ["doc_id"], n, **bounds)).select(
        "doc_id", "n_words", "n_hit", F.size("hit_items").cast("long").alias("n_items"),
        F.sha2(F.array_join(F.sort_array("hit_items"), ",").cast("binary"), 256).alias("items_sha256"), "contaminated",
    )


def decontaminate(docs: DataFrame, items: DataFrame, n: int = 13, mode: str = "documents", **bounds) -> DataFrame:
    """mode "documents": drop contaminated documents. mode "spans": cut the hit words, with what separates them, out of them."""
    marked = _measures(scan(packed(docs, "text"), items, ["own"], n, **bounds))
    if mode == "documents":
        return marked.filter(~F.col("contaminated")).select("own.*")

    def cut(batches):
        for batch in batches:
            texts, bits, bad = (batch.column(i).to_pylist() for i in (1, 2, 3))
            new = [_without(t, b) if x else t for t, b, x in zip(texts, bits, bad, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(new, pa.string())], names=["own", "scan_text"])

    rows = marked.select("own", "scan_text", "hit_bits", "contaminated")
    clean = rows.mapInArrow(cut, rows.select("own", "scan_text").schema)
    return clean.select(F.col("own").withField("text", F.col("scan_text")).alias("own")).select("own.*")


def _without(text: str, bits: bytes) -> str:
    data = text.encode()
    spans = [m.span() for m in WORD.finditer(data.lower())]
    hit = np.unpackbits(np.frombuffer(bits, dtype=np.uint8), count=len(spans))
    out, at, i = [], 0, 0
    while i < len(spans):
        if hit[i]:
            j = i
            while j + 1 < len(spans) and hit[j + 1]:
                j += 1
            out.append(data[at : spans[i][0]])
            at, i = spans[j][1], j
        i += 1
    return b"".join([*out, data[at:]]).decode()


def op3_decontamination(spark, sf_dir: str) -> DataFrame:
    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate(docs, table(spark, sf_dir, "benchmark"))


_GRAMS = r"""
words AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
tests AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
grams AS (SELECT DISTINCT item_id, least(13, len(w)) AS n, array_to_string(w[i : i + least(13, len(w)) - 1], ' ') AS g
  FROM tests, unnest(range(1, greatest(len(w) - 12, 1) + 1)) AS u(i) WHERE len(w) > 0),
sizes AS (SELECT DISTINCT n FROM grams),
windows AS (SELECT doc_id, n, i, array_to_string(w[i : i + n - 1], ' ') AS g FROM words, sizes, unnest(range(1, len(w) - n + 2)) AS u(i) WHERE len(w) >= n),
hits AS (SELECT doc_id, item_id, i, windows.n AS n FROM windows JOIN grams USING (n, g)),
covered AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM (SELECT DISTINCT doc_id, i, n FROM hits)) GROUP BY doc_id),
named AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM hits) GROUP BY doc_id)
"""

SQL = {
    "op3_decontamination": "WITH " + _GRAMS + """
SELECT words.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
  sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM words LEFT JOIN covered ON words.doc_id = covered.doc_id LEFT JOIN named ON words.doc_id = named.doc_id
"""
}
