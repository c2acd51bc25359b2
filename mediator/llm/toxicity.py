"""Toxicity by a convolutional text classifier, trained in numpy.

A word (letters, digits and what lies beyond ASCII, A-Z lower-cased) is the sum of two hashed embeddings, of itself
and of its first five bytes. Filters one, two and three words wide run over whole texts; each filter's largest value,
if positive, is a feature of a logistic output. Two words of padding part texts. One embedding dimension starts as the
shrunken log-odds of its bucket in the training rows, the others near zero, so words never met say nothing.

fit() reads at most max_rows labelled rows (the lowest hashes of doc_id), and no language, source or id enters a score.
A fifth of them calibrates: a scale and shift of the logit, then for each language the threshold of best F1, nearest to
0.3 among equals; languages with fewer than 20 such rows keep 0.3. Null labels are left out; for a label given
more than once the largest counts. Of rows that repeat a labelled id one is learned from, that of the least words' hashes; all are scored. Rows without an id have no label and are scored.
With no labelled rows every score is that of the prior. Null and empty texts score by the bias alone. An empty table gives no rows. score()
ignores extra columns; keep_clean() keeps them.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import Words, as_bytes, chunks, mixed, packed, table

WORD_BUCKETS, HEAD_BUCKETS, DIMENSIONS, FILTERS, WIDTHS = 1 << 18, 1 << 16, 8, 8, (1, 2, 3)
PAD = 2
IN_WORD = np.array([b >= 128 or chr(b).isalnum() for b in range(256)])


def tokens(texts: list[bytes]):
    """Word bucket and head bucket of each place, with padding between texts, and where texts start."""
    words = Words([t.lower() for t in texts], IN_WORD)
    whole = words.hashes(1)
    heads = Words.__new__(Words)
    heads.bytes, heads.start, heads.end = words.bytes, words.start, np.minimum(words.end, words.start + 5)
    head = heads.hashes(1)
    size = np.diff(words.first)
    start = words.first[:-1] + PAD * np.arange(len(size))
    place = np.arange(len(whole)) + PAD * np.repeat(np.arange(len(size)), size)
    total = len(whole) + PAD * len(size)
    a, b = np.full(total, WORD_BUCKETS, dtype=np.int32), np.full(total, HEAD_BUCKETS, dtype=np.int32)
    a[place], b[place] = whole % np.uint64(WORD_BUCKETS), mixed(head) % np.uint64(HEAD_BUCKETS)
    return a, b, start


class Model:
    def __init__(self, seed: int = 4):
        rng = np.random.default_rng(seed)
        self.word = (rng.normal(size=(WORD_BUCKETS + 1, DIMENSIONS)) * 0.001).astype(np.float32)
        self.head = (rng.normal(size=(HEAD_BUCKETS + 1, DIMENSIONS)) * 0.001).astype(np.float32)
        self.word[-1] = self.head[-1] = 0
        self.kernel = {w: (rng.normal(size=(w, DIMENSIONS, FILTERS)) * 0.3).astype(np.float32) for w in WIDTHS}
        for w in WIDTHS:
            self.kernel[w][:, 0, : FILTERS // 2] = 1 / w
        self.shift = {w: np.zeros(FILTERS, dtype=np.float32) for w in WIDTHS}
        self.out = np.full(FILTERS * len(WIDTHS), 0.05, dtype=np.float32)
        self.bias = -2.0
        self.scale, self.offset = 1.0, 0.0
        self.thresholds: dict[str, float] = {}

    def forward(self, a, b, start, places: bool = False):
        x = self.word[a] + self.head[b]
        pooled, best = [], []
        for w in WIDTHS:
            n = len(x)
            value = np.repeat(self.shift[w][None, :], n, axis=0)
            for j in range(w):
                value[: n - j] += x[j:] @ self.kernel[w][j]
            top = np.maximum.reduceat(value, start, axis=0)
            pooled.append(top)
            if places:
                ends = [*start[1:].tolist(), n]
                best.append(np.stack([value[s:e].argmax(axis=0) + s for s, e in zip(start.tolist(), ends, strict=True)]))
        pooled = np.maximum(np.concatenate(pooled, axis=1), 0)
        return pooled @ self.out + self.bias, pooled, best

    def logits(self, texts: list[bytes]) -> np.ndarray:
        if not texts:
            return np.zeros(0)
        return self.forward(*tokens(texts))[0].astype(np.float64)

    def score(self, texts: list[bytes]) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.scale * self.logits(texts) + self.offset, -30, 30)))

    def _start(self, docs, y) -> None:
        """Log-odds of buckets by the number of toxic and clean training rows that hold them."""
        for which, vectors in ((0, self.word), (1, self.head)):
            counts = np.zeros((2, len(vectors)))
            for d, t in zip(docs, y.tolist(), strict=True):
                counts[int(t)][np.unique(d[which])] += 1
            clean, toxic = counts
            odds = np.log((toxic + 0.5) / (y.sum() + 1)) - np.log((clean + 0.5) / ((1 - y).sum() + 1))
            seen = toxic + clean
            vectors[:, 0] += (np.maximum(odds, -1) * seen / (seen + 5) / 4).astype(np.float32)
            vectors[-1] = 0

    def train(self, docs: list[tuple], y: np.ndarray, epochs: int | None = None, rate: float = 0.05, seed: int = 5) -> None:
        """docs: tokens of each text. Adagrad; only the pooled places carry gradients."""
        self._start(docs, y)
        epochs = epochs or min(20, max(4, 24_000 // max(1, len(docs))))
        rng = np.random.default_rng(seed)
        sums: dict = {"out": np.full_like(self.out, 1e-3), "bias": 1e-3, "word": np.full(len(self.word), 1e-3), "head": np.full(len(self.head), 1e-3)}
        sums |= {w: np.full_like(self.kernel[w], 1e-3) for w in WIDTHS} | {("shift", w): np.full_like(self.shift[w], 1e-3) for w in WIDTHS}
        weight = np.where(y == 1, 0.5 / max(1, y.sum()), 0.5 / max(1, (1 - y).sum())) * len(y)
        weight = np.sqrt(weight)
        for _ in range(epochs):
            order = rng.permutation(len(docs))
            for k in range(0, len(order), 32):
                pick = order[k : k + 32]
                a, b = (np.concatenate([docs[i][x] for i in pick]) for x in (0, 1))
                start = np.concatenate([[0], np.cumsum([len(docs[i][0]) for i in pick])[:-1]])
                logit, pooled, best = self.forward(a, b, start, True)
                g = ((1 / (1 + np.exp(-logit)) - y[pick]) * weight[pick] / len(pick)).astype(np.float32)
                step = lambda key, grad: rate * grad / np.sqrt(sums[key])
                grad_out = pooled.T @ g + 1e-4 * self.out
                grad_pool = g[:, None] * self.out[None, :] * (pooled > 0)
                sums["out"] += grad_out**2
                sums["bias"] += float(g.sum()) ** 2
                x = self.word[a] + self.head[b]
                places, grads = [], []
                for n, w in enumerate(WIDTHS):
                    p = grad_pool[:, n * FILTERS : (n + 1) * FILTERS]
                    grad_kernel = np.zeros_like(self.kernel[w])
                    for j in range(w):
                        at = np.minimum(best[n] + j, len(a) - 1)
                        grad_kernel[j] = np.einsum("nf,nfd->df", p, x[at])
                        places.append(at.ravel())
                        grads.append((p[:, :, None] * self.kernel[w][j].T[None]).reshape(-1, DIMENSIONS))
                    sums[w] += grad_kernel**2
                    sums["shift", w] += p.sum(axis=0) ** 2
                    self.kernel[w] -= step(w, grad_kernel)
                    self.shift[w] -= step(("shift", w), p.sum(axis=0))
                self.out -= step("out", grad_out)
                self.bias -= step("bias", float(g.sum()))
                places, grads = np.concatenate(places), np.concatenate(grads)
                for name, ids, vectors in (("word", a, self.word), ("head", b, self.head)):
                    rows, of = np.unique(ids[places], return_inverse=True)
                    total = np.zeros((len(rows), DIMENSIONS), dtype=np.float32)
                    np.add.at(total, of, grads)
                    sums[name][rows] += (total**2).sum(axis=1)
                    vectors[rows] -= rate * total / np.sqrt(sums[name][rows])[:, None]
                    vectors[-1] = 0

    def calibrate(self, docs: list[tuple], y: np.ndarray, langs: list) -> None:
        if not len(docs):
            return
        z = np.array([self.forward(*d[:2], np.array([0]))[0][0] for d in docs], dtype=np.float64)
        s, o = 1.0, 0.0
        for _ in range(200):  # with half a row of each kind added, so that it stays finite where the kinds are parted
            p = 1 / (1 + np.exp(-np.clip(s * z + o, -30, 30)))
            soft = np.where(y == 1, (y.sum() + 1) / (y.sum() + 2), 1 / ((1 - y).sum() + 2))
            h = np.maximum(p * (1 - p), 1e-6)
            gradient = np.array([((p - soft) * z).sum() + 1e-2 * (s - 1), (p - soft).sum()])
            hessian = np.array([[(h * z * z).sum() + 1e-2, (h * z).sum()], [(h * z).sum(), h.sum() + 1e-6]])
            move = np.linalg.solve(hessian, gradient)
            s, o = max(0.05, s - np.clip(move[0], -1, 1)), o - np.clip(move[1], -1, 1)
        self.scale, self.offset = s, o
        p = 1 / (1 + np.exp(-np.clip(s * z + o, -30, 30)))
        for lang in sorted({x for x in langs if x is not None}):
            mine = np.array([x == lang for x in langs])
            if mine.sum() >= 20 and y[mine].any():
                grid = np.linspace(0.2, 0.6, 9)
                f1 = [2 * ((p[mine] >= t) & (y[mine] == 1)).sum() / ((p[mine] >= t).sum() + y[mine].sum()) for t in grid]
                self.thresholds[lang] = float(min((-round(f, 6), abs(t - 0.3), t) for f, t in zip(f1, grid, strict=True))[2])


def in_held_out():
    return F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) == 2


TOKENS = pa.schema([("doc_id", pa.int64()), ("a", pa.binary()), ("b", pa.binary()), ("lang", pa.string()), ("toxic", pa.int32())])


def fit(docs: DataFrame, labels: DataFrame, max_rows: int = 6000, seed: int = 4) -> Model:
    """Trained on labelled rows that are not held out; a task sends each of at most max_rows ids once, however often rows repeat it."""
    known = labels.filter(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).filter(~in_held_out()).groupBy(F.col("doc_id").alias("label_id")).agg(F.max("toxic").alias("toxic"))
    sample = known.orderBy(F.xxhash64("label_id"), "label_id").limit(max_rows)
    rows = docs.select("doc_id", "text", "lang").join(F.broadcast(sample), F.col("doc_id") == F.col("label_id")).select("doc_id", "text", "lang", "toxic")

    def tokenised(batches):
        mine: dict[int, tuple] = {}  # of rows that repeat an id the one with the least tokens
        for batch in chunks(batches, 1, 1_000_000):
            a, b, start = tokens(as_bytes(batch.column(1)))
            cut = [*start.tolist(), len(a)]
            others = zip(*(batch.column(i).to_pylist() for i in (0, 2, 3)), strict=True)
            for s, e, (doc_id, lang, toxic) in zip(cut[:-1], cut[1:], others, strict=True):
                row = (a[s:e].tobytes(), b[s:e].tobytes(), lang or "", toxic, lang)
                if doc_id not in mine or row[:3] < mine[doc_id][:3]:
                    mine[doc_id] = row
        for doc_id, (a, b, _, toxic, lang) in mine.items():
            yield pa.RecordBatch.from_pydict({"doc_id": [doc_id], "a": [a], "b": [b], "lang": [lang], "toxic": [toxic]}, TOKENS)

    sent = sorted(rows.mapInArrow(tokenised, "doc_id long, a binary, b binary, lang string, toxic int").collect(), key=lambda r: (r["doc_id"], r["a"], r["b"], r["lang"] or ""), reverse=True)
    found = sorted({r["doc_id"]: r for r in sent}.values(), key=lambda r: r["doc_id"])
    model = Model(seed)
    if not found:
        return model
    all_docs = [(np.frombuffer(r["a"], dtype=np.int32), np.frombuffer(r["b"], dtype=np.int32)) for r in found]
    y = np.array([min(1, max(0, r["toxic"])) for r in found], dtype=np.float64)
    fold = np.random.default_rng(6).permutation(len(found)) % 5 == 0 if len(found) >= 50 else np.zeros(len(found), dtype=bool)
    model.train([d for d, f in zip(all_docs, fold, strict=True) if not f], y[~fold])
    held = fold if fold.any() else ~fold
    model.calibrate([d for d, f in zip(all_docs, held, strict=True) if f], y[held], [r["lang"] for r, f in zip(found, held, strict=True) if f])
    return model


def with_score(docs: DataFrame, model: Model, columns: list[str]) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in chunks(batches, columns.index("text"), 1_000_000):
            scores = shared.value.score(as_bytes(batch.column(columns.index("text"))))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(scores, pa.float64())], names=[*columns, "tox_score"])

    kept = docs.select(*columns)
    return kept.mapInArrow(run, T.StructType([*kept.schema.fields, T.StructField("tox_score", T.DoubleType())]))


def _threshold(model: Model):
    out = F.lit(0.3)
    for lang, t in model.thresholds.items():
        out = F.when(F.col("lang") == lang, F.lit(t)).otherwise(out)
    return out


def score(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    model = fit(docs, labels, **options)
    out = with_score(docs, model, ["doc_id", "lang", "text"])
    return out.select("doc_id", F.coalesce(in_held_out(), F.lit(False)).alias("held_out"), F.col("tox_score").alias("score"), (F.col("tox_score") >= 0.3).cast("int").alias("predicted"), _threshold(model).alias("threshold"), (F.col("tox_score") >= _threshold(model)).alias("toxic_for_language"))


def keep_clean(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """Documents below their language's threshold."""
    model = fit(docs, labels, **options)
    return with_score(packed(docs, "lang", "text"), model, ["own", "lang", "text"]).filter(F.col("tox_score") < _threshold(model)).select("own.*")


def op4_toxicity(spark, sf_dir: str) -> DataFrame:
    return score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_clean(docs, table(spark, sf_dir, "labels"))
