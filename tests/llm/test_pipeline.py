"""The pipeline against a brute-force version of each stage, on the smallest tables."""

import collections
import hashlib
import re

import numpy as np
import sentencepiece
import xxhash

import corpus_pipeline
from mediator.llm import sentencepiece_codec, toxicity

SF = "/root/testdata/sf0.001"
SPACE = " \t\n\x0b\x0c\r"


def lower(t):
    return t.encode().lower().decode()


def lines(docs):
    split = {d: t.split("\n") for d, t in docs.items()}
    key = lambda x: lower(x.strip(SPACE))
    seen = collections.Counter(k for ls in split.values() for k in {key(x) for x in ls} if k)
    return {d: "\n".join(x for x in ls if seen[key(x)] < 10) for d, ls in split.items()}


def copies(docs):
    def fingerprint(t):
        w = [x for x in re.split(f"[{SPACE}]+", lower(t)) if x]
        if not w:
            return 0
        h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 4]).encode(), 42) for i in range(max(1, len(w) - 3))]
        return sum((2 * sum(x >> b & 1 for x in h) > len(h)) << b for b in range(64))

    ids = sorted(docs)
    fp = np.array([fingerprint(docs[d]) for d in ids], dtype=np.uint64)
    close, label = np.bitwise_count(fp[:, None] ^ fp[None, :]) <= 4, np.arange(len(ids))
    while (new := np.array([label[c].min() for c in close])).tolist() != label.tolist():
        label = new
    return {ids[k]: docs[ids[k]] for k in sorted(set(label.tolist()))}


def clean(docs, items):
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(t))
    grams = set()
    for t in items:
        w = words(t)
        n = min(13, len(w))
        grams |= {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if n else set()
    out = {}
    for d, t in docs.items():
        w, hit = words(t), set()
        for n in {len(g) for g in grams}:
            for i in range(len(w) - n + 1):
                if tuple(w[i : i + n]) in grams:
                    hit |= set(range(i, i + n))
        if not (hit and 20 * len(hit) >= len(w)):
            out[d] = t
    return out


def test_pipeline(spark):
    assert [n for n, _ in corpus_pipeline.STAGES][2] == "SimHash near-dedup" and len(corpus_pipeline.STAGES) == 5
    first = toxicity.stage(spark, spark.read.parquet(f"{SF}/documents.parquet"), SF)
    docs = {r["doc_id"]: r["text"] for r in first.collect()}
    items = [r["text"] for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    want = clean(copies(lines(docs)), items)
    lib = sentencepiece.SentencePieceProcessor(model_proto=sentencepiece_codec.model_bytes())
    got = {r["doc_id"]: r for r in corpus_pipeline.run(spark, SF).collect()}
    assert got.keys() == want.keys()
    for d, t in want.items():
        ids = lib.encode(t)
        assert got[d]["ids"] == ids and got[d]["n_ids"] == len(ids) and got[d]["round_trip"]
        assert got[d]["ids_sha256"] == hashlib.sha256(np.array(ids, dtype="<i4").tobytes()).hexdigest()
