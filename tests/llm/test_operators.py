"""Operators against brute force, exact round trips and planted cases."""

import array
import collections
import itertools
import random
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from mediator.llm import decontamination, license_scan, line_dedup, multi_index, queries, resharding, sentencepiece_codec, simhash, substring_dedup, surrogates, toxicity

SF = "/root/testdata/sf0.001"


def frame(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")


@pytest.mark.parametrize("name", sorted(queries.SQL))
def test_sql(spark, name):
    import duckdb

    df = queries.QUERIES[name](spark, SF)
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    res = con.execute(queries.SQL[name])
    names = [d[0] for d in res.description]
    assert sorted(names) == sorted(df.columns)
    assert sorted(tuple(r[c] for c in names) for r in df.collect()) == sorted(map(tuple, res.fetchall()))


def test_substring_dedup_against_brute_force(spark):
    rng = random.Random(4)
    passages = [[f"p{k}w{i}" for i in range(rng.randrange(4, 40))] for k in range(6)]
    texts = []
    for _ in range(30):
        words = []
        for _ in range(rng.randrange(1, 5)):
            words += [f"r{rng.randrange(10**6)}" for _ in range(rng.randrange(0, 15))] + rng.choice(passages)[rng.randrange(3) :]
        texts.append(" ".join(words))
    texts += ["a " * 100, texts[0]]
    for n in (6, 20):
        first, gone = {}, collections.defaultdict(set)
        for d, t in enumerate(texts):
            w = t.split()
            for i in range(len(w) - n + 1):
                if tuple(w[i : i + n]) in first:
                    gone[d] |= set(range(i, i + n))
                else:
                    first[tuple(w[i : i + n])] = d
        got = {r["doc_id"]: r["text"] for r in substring_dedup.remove_repeats(frame(spark, texts), n).collect()}
        for d, t in enumerate(texts):
            assert got[d].split() == [w for i, w in enumerate(t.split()) if i not in gone[d]]


@pytest.mark.parametrize("pairs", [False, True])
def test_anchors_lose_no_link(spark, pairs):
    rng = np.random.default_rng(1)
    f = rng.integers(0, 2**63, 400, dtype=np.uint64)
    for i in range(200):
        m = np.uint64(sum(1 << int(b) for b in rng.choice(64, int(rng.integers(1, 6)), replace=False)))
        f[200 + i] = f[i] ^ m
    f = np.unique(f)
    df = spark.createDataFrame([(int(x),) for x in f.view(np.int64)], "fp long")
    root = {r["node"]: r["root"] for r in simhash.components(simhash.links(df, pairs=pairs, most=100)).collect()}
    close = np.bitwise_count(f[:, None] ^ f[None, :]) <= 4
    s = f.view(np.int64).tolist()
    for i, j in zip(*np.nonzero(close), strict=True):
        assert root.get(s[i], s[i]) == root.get(s[j], s[j])
    label = np.arange(len(f))
    while (new := np.array([label[c].min() for c in close])).tolist() != label.tolist():
        label = new
    assert len(set(label.tolist())) == len({root.get(x, x) for x in s})


def test_code_covers():
    c = simhash.cover()
    words = np.random.default_rng(2).integers(0, 1 << 23, 500)
    rows, anchor, excess = c.anchors(words, 0)
    assert sorted(rows.tolist()) == list(range(500)) and (np.bitwise_count(words[rows] ^ anchor) <= 3).all()
    assert {len(p[x == 0]) for p, x in zip(c.patterns, c.excess, strict=True)} == {1}


def test_fingerprint_is_the_engines_hash(spark):
    text = "A b c D e f"
    sh = ["a b c d", "b c d e", "c d e f"]
    h = [r[0] & (2**64 - 1) for r in spark.createDataFrame([(s,) for s in sh], "s string").select(F.xxhash64("s")).collect()]
    assert simhash.fingerprint(text.encode()) == sum((sum(x >> b & 1 for x in h) * 2 > 3) << b for b in range(64))


def test_codec_equals_the_library():
    import sentencepiece

    model = sentencepiece_codec.model_bytes()
    own, lib = sentencepiece_codec.Codec(model), sentencepiece.SentencePieceProcessor(model_proto=model)
    rng = random.Random(3)
    texts = ["".join(rng.choice("ab  thein\n日ñ.") for _ in range(rng.randrange(60))) for _ in range(500)] + ["the" * 200, "a" * 300, " " * 40 + "x" * 300, "internationalization " * 20]
    for t in texts:
        ids = np.frombuffer(own.encode(t), dtype="<i4").tolist()
        assert ids == lib.encode(t) and own.decode(ids) == t


def test_the_search_commits_as_it_goes():
    """A whole text as one stream: the library's ids, committed word by word; runs of one character take time in proportion."""
    import sentencepiece

    model = sentencepiece_codec.model_bytes()
    own, lib, mark = sentencepiece_codec.Codec(model), sentencepiece.SentencePieceProcessor(model_proto=model), sentencepiece_codec.SPACE
    rng = random.Random(6)
    for _ in range(300):
        text = "".join(rng.choice("  ab  thein\n日ñ.😀") * rng.choice((1, 1, 1, 3, 17, 40)) for _ in range(rng.randrange(1, 60)))
        ids, before = array.array("i"), own.commits
        own.search((mark + text).replace(" ", mark), ids)
        assert ids.tolist() == lib.encode(text)
        assert own.commits - before >= len(text.split()) - 1
    for text in (" " * 1_000_000, "a" * 300_000, " " * 300_000 + "word", "ab" * 100_000):
        start, before = time.perf_counter(), own.commits
        assert np.frombuffer(own.encode(text), dtype="<i4").tolist() == lib.encode(text)
        assert time.perf_counter() - start < 30 and own.commits - before > len(text) / 1000


def test_streaming_search_is_the_whole_search():
    """Unigram scores: the windowed search finds the best sum, checked by a search over whole words."""
    own = sentencepiece_codec.Codec(sentencepiece_codec.model_bytes())
    own.bpe = False
    own.pieces.score = [-1 - (i * 7919 % 1009) / 100 for i in range(len(own.pieces.text))]
    rng = random.Random(5)
    for size in (5, 40, 300):
        text = "".join(rng.choice("thequickan") for _ in range(size))
        ids = array.array("i")
        own.search(text, ids)
        got = [own.pieces.score[t] for t in ids]
        assert own.decode(ids) == text
        best = [0.0] + [-1e18] * size
        for i in range(1, size + 1):
            for j in range(max(0, i - own.pieces.longest), i):
                t = own.pieces.ids.get(text[j:i])
                if t is not None:
                    best[i] = max(best[i], best[j] + own.pieces.score[t])
        assert abs(sum(got) - best[size]) < 1e-6


def test_flows_are_cheapest():
    rng = random.Random(6)
    for _ in range(20):
        supply = [rng.randrange(6) for _ in range(3)]
        room = [rng.randrange(6) for _ in range(3)] + [20]
        flows = resharding.min_cost_flow(supply, room, lambda i, j: 0 if i == j else 1)
        assert [sum(f for (a, _), f in flows.items() if a == i) for i in range(3)] == supply
        assert all(sum(f for (_, b), f in flows.items() if b == j) <= r for j, r in enumerate(room))
        assert sum(f for (a, b), f in flows.items() if a != b) == sum(max(0, s - r) for s, r in zip(supply, room, strict=False))


def test_resharding(spark, tmp_path):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    old = F.pmod(F.crc32(F.coalesce("text", F.lit("")).cast("binary")), F.lit(5))
    plan = resharding.reshard(docs, old, 5, 8)
    rows = plan.collect()
    assert sorted(r["doc_id"] for r in rows) == list(range(1000))
    by = collections.defaultdict(list)
    for r in rows:
        by[r["shard"]].append(r)
    sizes = {s: sum(r["size"] for r in x) for s, x in by.items()}
    assert len(sizes) == 8 and max(sizes.values()) - min(sizes.values()) < 0.02 * sum(sizes.values()) / 8
    assert all(sorted(r["slot"] for r in x) == list(range(len(x))) for x in by.values())
    affected = resharding.rewrite(docs, plan, str(tmp_path / "new"))
    assert spark.read.parquet(str(tmp_path / "new")).count() == sum(len(by[s]) for s in affected)


def test_resharding_moves_the_fewest_bytes(spark):
    """Shards of equal size, each way of more or fewer shards: no plan can move less than what old shards hold beyond their share."""
    rng = random.Random(9)
    docs = frame(spark, ["x" * rng.randrange(50, 150) for _ in range(6000)])
    for old_shards, shards in ((4, 6), (6, 4), (5, 5)):
        old = F.pmod(F.xxhash64("doc_id"), F.lit(old_shards * 3)).cast("int")
        old = F.when(old >= old_shards, 0).otherwise(old) if old_shards == shards else F.pmod(old, F.lit(old_shards))
        plan = resharding.reshard(docs, old, old_shards, shards).collect()
        held = collections.Counter()
        for r in plan:
            held[r["old"]] += r["size"]
        share = sum(held.values()) / shards
        least = sum(max(0, held[i] - share) if i < shards else held[i] for i in range(old_shards))
        assert least * 0.999 <= sum(r["size"] for r in plan if r["old"] != r["shard"]) <= least * 1.01 + 20 * 150


def _auc(scores, y):
    order = np.argsort(np.argsort(scores, kind="stable"), kind="stable") + 1
    n = y.sum()
    return (order[y == 1].sum() - n * (n + 1) / 2) / (n * (len(y) - n))


def test_toxicity_of_rows_held_out(spark, monkeypatch):
    """Quality on rows that training never saw, and what training adds to the start from log-odds."""
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))

    def held_out():
        rows = toxicity.score(docs, labels).filter("held_out").join(labels.select("doc_id", "toxic"), "doc_id").filter("toxic IS NOT NULL").collect()
        return np.array([r["score"] for r in rows]), np.array([r["toxic"] for r in rows]), np.array([r["predicted"] for r in rows])

    score, toxic, predicted = held_out()
    hit = ((predicted == 1) & (toxic == 1)).sum()
    trained = _auc(score, toxic)
    assert len(toxic) > 900 and trained >= 0.95 and 2 * hit / (predicted.sum() + toxic.sum()) >= 0.88
    monkeypatch.setattr(toxicity.Model, "train", toxicity.Model._start)
    score, toxic, _ = held_out()
    assert _auc(score, toxic) < trained - 0.01


def test_repeated_labelled_rows_are_learned_once(spark):
    rows = [(i, "vile awful words" if i % 2 else "kind words here", "en") for i in range(80)]
    labels = spark.createDataFrame([(i, 1, i % 2) for i in range(80)], "doc_id long, quality int, toxic int")
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    more = docs.unionAll(spark.createDataFrame([(1, "vile awful words", "en")] * 50, docs.schema))
    assert toxicity.fit(docs, labels).score([b"vile awful words"])[0] == toxicity.fit(more, labels).score([b"vile awful words"])[0]


def test_multi_index_recall(spark):
    got = collections.defaultdict(list)
    for r in multi_index.op5_multi_index(spark, "/root/testdata/sf0.1").orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    rows = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet").collect()
    x, ids = np.array([r["embedding"] for r in rows], dtype=np.float64), [r["vec_id"] for r in rows]
    hits = total = 0
    for i, q in enumerate(ids):
        if q % 20 == 0:
            s = x @ x[i]
            want = [ids[k] for k in np.argsort(-s) if k != i][:20]
            hits, total = hits + len(set(want) & {v for v, _ in got[q]}), total + 20
            assert all(abs(score - s[ids.index(v)]) < 1e-12 for v, score in got[q])
    assert hits / total >= 0.9


def _recall(spark, x, **options):
    """(recall of 20 neighbours against all products, share of the pairs that were scored) over every 20th of the rows x."""
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = collections.defaultdict(set)
    for r in multi_index.search(df, F.col("vec_id") % 20 == 0, **options).collect():
        got[r["query_id"]].add(r["vec_id"])
    hits = 0
    for i in range(0, len(x), 20):
        s = x @ x[i]
        s[i] = -np.inf
        hits += len(got[i] & set(np.argsort(-s, kind="stable")[:20].tolist()))
    queries = df.filter("vec_id % 20 = 0").selectExpr("xxhash64(embedding) AS a", "xxhash64(7, embedding) AS b")
    index = multi_index.MultiIndex(df, cells=options.get("cells", 512))
    scored = index.asked(queries, options.get("share", 0.3)).agg(F.sum("visited")).first()[0]
    return hits / len(got) / 20, scored / len(x) / len(got)


def test_recall_where_the_search_is_not_exhaustive(spark):
    """20,000 vectors without structure: the default share; with structure: a tenth and less."""
    rng = np.random.default_rng(12)
    loose = rng.normal(size=(20_000, 64))
    recall, scored = _recall(spark, loose / np.linalg.norm(loose, axis=1)[:, None])
    assert recall >= 0.9 and scored <= 0.32
    tight = rng.normal(size=(400, 16))[rng.integers(0, 400, 8_000)] + rng.normal(size=(8_000, 16)) * 0.1
    recall, scored = _recall(spark, tight / np.linalg.norm(tight, axis=1)[:, None], cells=64, share=0.05)
    assert recall >= 0.9 and scored <= 0.1


def test_all_cells_are_brute_force(spark):
    x = np.random.default_rng(2).normal(size=(600, 8))
    assert _recall(spark, x, share=1.0) == (1.0, 1.0)


def test_heap_visits_in_order():
    rng = np.random.default_rng(7)
    a, b = rng.normal(size=9), rng.normal(size=7)
    counts = rng.integers(0, 4, (9, 7)).ravel()
    held = np.flatnonzero(counts)
    grid = multi_index.Grid(held, counts[held], 7)
    cutoff = grid.cutoff(a, b, 30)
    sums = (a[:, None] + b[None, :]).ravel()
    assert counts[sums <= cutoff].sum() >= 30 > counts[sums < cutoff].sum()


def test_decontamination_in_blocks(spark):
    docs, items = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "benchmark"))
    one, many = decontamination.contamination(docs, items), decontamination.contamination(docs, items, max_index_bytes=2000)
    assert sorted(map(tuple, one.collect())) == sorted(map(tuple, many.collect()))
    cut = decontamination.decontaminate(docs, items, mode="spans")
    assert decontamination.contamination(cut, items).filter("contaminated").count() == 0


def test_runs(spark):
    store = line_dedup.RunStore(spark, fanout=2)
    keys = [spark.createDataFrame([(k, 0) for k in ks], "a long, b long") for ks in ([1, 2], [2, 3], [2, 4])]
    assert store.fresh(keys[0]).count() == 2
    for k in keys:
        store.add(k)
    assert [len(x) for x in store.levels] == [1, 1]
    assert [r["a"] for r in store.fresh(spark.createDataFrame([(3, 0), (9, 0)], "a long, b long")).collect()] == [9]
    assert {r["a"]: r["n"] for r in store.counts().collect()} == {1: 1, 2: 3, 3: 1, 4: 1}
    store.discard()


def test_many_batches_of_keys(spark):
    """More batches than fanout squared: counts are those of a plain count, and anti-joins read the runs as they lie."""
    rng, store, fanout = random.Random(4), line_dedup.RunStore(spark, fanout=2), 2
    want: dict = {}
    for _ in range(fanout**2 + 3):
        batch = [(rng.randrange(40), 0) for _ in range(30)]
        for a, _ in batch:
            want[a] = want.get(a, 0) + 1
        store.add(spark.createDataFrame(batch, "a long, b long"))
    assert store.compactions >= 3 and max(len(x) for x in store.levels) < fanout
    held = [r["a"] for run in store.runs() for r in run.rows().collect()]
    assert sorted(held) == sorted(want)  # each key in one run
    assert {r["a"]: r["n"] for r in store.counts().collect()} == want
    with line_dedup._sorted_buckets(spark):
        one, *rest = store.runs()
        plan = one.rows().join(rest[0].rows().hint("merge"), ["a", "b"], "left_anti")._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Exchange" not in plan and "Sort [" not in plan
    store.discard()


def test_licenses(spark):
    texts = ["foo bar. Licensed under CC BY-NC 4.0. baz", "Licensed under the\nApache  License, Version 2.0", "released it under no license", "All rights reserved. " * 3, " ".join(["word"] * 500) + " Released under the MIT License. tail", "Relaxed under the MIT License"]
    got = [r["licenses"] for r in license_scan.licenses(frame(spark, texts)).orderBy("doc_id").collect()]
    assert got == ["CC-BY-NC-4.0", "Apache-2.0", "", "proprietary", "MIT", "MIT"]
    rng = random.Random(8)
    for _ in range(200):
        a, b = ([rng.choice("abcdefgh") for _ in range(rng.randrange(10))] for _ in range(2))
        pairs = license_scan.align(a, b)
        assert all(a[i] == b[j] for i, j in pairs) and all(p < q and x < y for (p, x), (q, y) in itertools.pairwise(pairs))
    assert [license_scan.increasing([3, 1, 2, 5, 4])[k] for k in range(3)] == [1, 2, 4]


@pytest.mark.parametrize("coverage", [0.5, 0.65, 0.8, 0.95])
def test_licenses_against_every_stretch(coverage):
    """Edited templates among other words: what seeds and rough starts find is what alignments at every pair of equal words find."""
    rng, scanner = random.Random(11), license_scan.Scanner(min_coverage=coverage)
    common = sorted({w for t in scanner.templates.values() for w in t if len(w) < 5})

    def everywhere(text, template):
        slack, best = max(1, len(template) // 2), 0.0
        for start in {i - k for i, w in enumerate(text) for k, x in enumerate(template) if w == x}:
            pairs = license_scan.align(text[max(0, start - slack) : start + len(template) + slack], template)
            best = max(best, len(pairs) / len(template))
        return best

    n_found = 0
    for name in [n for n, t in scanner.templates.items() if len(t) < 60] * 4:
        template = scanner.templates[name]
        lost = set(rng.sample(range(len(template)), int(rng.uniform(0, 1.2 - coverage) * len(template))))
        if rng.random() < 0.5:  # the seeds go first
            seeds = {i for w, x in scanner.seeds.items() for n, at in x if n == name for i in at}
            lost = set(sorted(seeds)[: len(lost)])
        copy = [rng.choice(common) if i in lost and rng.random() < 0.5 else w for i, w in enumerate(template) if i not in lost or rng.random() < 0.5]
        text = [rng.choice(common) for _ in range(30)] + copy + [rng.choice(common) for _ in range(30)]
        hits: dict = {}
        for i, w in enumerate(text):
            for n, at in scanner.seeds.get(w, ()):
                if n == name:
                    hits.setdefault(n, []).append((i, at))
        found: dict = {}
        if len(hits.get(name, ())) >= scanner.left[name]:
            scanner._align(name, text, hits[name], found)
        best = everywhere(text, template)
        n_found += name in found
        assert (name in found) <= (best >= coverage - 1e-9) and (best < coverage + 2 / len(template) or name in found), (name, best, coverage)
    assert n_found > 10


def test_whole_licenses(spark, tmp_path):
    templates = license_scan.TEMPLATES
    cut = " ".join(templates["MIT-text"].split()[:60])
    texts = ["Copyright 2020\n" + templates["BSD-3-Clause-text"], "x " * 50 + templates["MIT-text"].replace("Software", "Program", 3), cut]
    got = license_scan.licenses(frame(spark, texts)).orderBy("doc_id").collect()
    assert got[0]["best"] == "BSD-3-Clause-text" and "MIT-text" in got[1]["licenses"] and "MIT-text" not in got[2]["licenses"].split(",")
    (tmp_path / "own").write_text("you may not eat this file")
    more = license_scan.read_templates(spark, str(tmp_path))
    assert license_scan.licenses(frame(spark, ["please: you may not eat this file"]), templates=more).first()["best"] == "own"


def test_surrogates(spark):
    text = "Mr John Smith, call +1 (385) 555-1563 or a.b@x.example.com from 1.2.3.4; card 4111 1111 1111 1111. Mrs Smith too. Господин Иван Петров."
    out = {r["doc_id"]: r["text"] for r in surrogates.pseudonymise(frame(spark, [text, "again a.b@x.example.com", "a.c@x.example.com"]), "k").collect()}
    found = list(surrogates.entities(out[0]))
    assert [k for *_, k, _ in found] == [k for *_, k, _ in surrogates.entities(text)]
    new = {(k, e): s for (_, _, k, e), (_, _, _, s) in zip(surrogates.entities(text), found, strict=True)}
    assert all(s != e for (_, e), s in new.items()) and out[0].count(new["family", "Smith"]) == 2
    assert new["mail", "a.b@x.example.com"] in out[1] and out[2].split("@")[1] == out[1].split("@")[1]
    assert surrogates._luhn(new["card", "4111 1111 1111 1111"].replace(" ", "")) == 0 and surrogates.script(new["family", "Петров"]) == "cyrillic"
    names = spark.createDataFrame([("given m", f"N{i}") for i in range(60)] + [("family", f"F{i}") for i in range(900)], "kind string, entity string")
    got = surrogates.assign(names, "k").collect()
    assert len(got) == 960 and len({(r["kind"], r["surrogate"]) for r in got}) == 960
