"""Every operator on nulls, empty and long texts, ties, repeated rows, empty tables and clashing extra columns."""

import hashlib

import pytest
from pyspark.sql import functions as F

from mediator.llm import decontamination, license_scan, line_dedup, multi_index, resharding, sentencepiece_codec, simhash, substring_dedup, surrogates, toxicity

LONG = " ".join(f"w{i * 7919 % 100003}" for i in range(30_000))
TEXTS = [(1, "one two three four five\nshared line here"), (2, None), (3, ""), (4, LONG), (5, "one two three four five\nshared line here"), (1, "one two three four five\nshared line here"), (None, "text without an id"), (7, "\n\n \n"), (8, "x" * 5000), (9, "Ünïcode ñ 日本 \x00 end")]
EXTRA = ("own", "fp", "component_id", "kept_id", "hit_at", "hit_row", "dedup_row", "dedup_hot", "tox_score", "n_words", "scan_text", "pii_again", "shard", "slot", "batch", "label_id")


@pytest.fixture(scope="module")
def docs(spark):
    df = spark.createDataFrame([(i, t, None if i == 9 else "en", "s", None) for i, t in TEXTS], "doc_id long, text string, lang string, source string, n_chars long")
    for c in EXTRA:
        df = df.withColumn(c, F.lit(c))
    return df


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(1, 1, 0), (3, 0, 1), (5, None, None), (None, 1, 1), (1, 1, 1)], "doc_id long, quality int, toxic int")


@pytest.fixture(scope="module")
def items(spark):
    return spark.createDataFrame([(1, "one two three four"), (2, None), (3, ""), (None, "unicode"), (1, "one two three four")], "item_id long, text string")


def none(df):
    return df.filter("false")


STAGES = {
    "toxicity": lambda d, lb, it: toxicity.keep_clean(d, lb), "lines": lambda d, lb, it: line_dedup.drop_common_lines(d, min_docs=3), "copies": lambda d, lb, it: simhash.drop_near_copies(d),
    "documents": lambda d, lb, it: decontamination.decontaminate(d, it), "spans": lambda d, lb, it: decontamination.decontaminate(d, it, mode="spans"), "repeats": lambda d, lb, it: substring_dedup.remove_repeats(d, 4),
}
TABLES = {
    "scores": lambda d, lb, it: toxicity.score(d, lb), "contamination": lambda d, lb, it: decontamination.contamination(d, it), "groups": lambda d, lb, it: simhash.groups(d), "licenses": lambda d, lb, it: license_scan.licenses(d),
    "ids": lambda d, lb, it: sentencepiece_codec.encode(d), "surrogates": lambda d, lb, it: surrogates.pseudonymise(d, "k"), "reshard": lambda d, lb, it: resharding.reshard(d, F.pmod(F.crc32(F.coalesce("text", F.lit("")).cast("binary")), F.lit(3)), 3, 4),
}


@pytest.mark.parametrize("name", STAGES)
def test_stages(docs, labels, items, name):
    out = STAGES[name](docs, labels, items)
    assert out.columns == docs.columns
    assert out.count() <= len(TEXTS)
    assert STAGES[name](none(docs), none(labels), none(items)).count() == 0


@pytest.mark.parametrize("name", TABLES)
def test_tables(docs, labels, items, name):
    assert TABLES[name](docs, labels, items).count() == len(TEXTS)
    assert TABLES[name](none(docs), none(labels), none(items)).count() == 0


def test_decided_results(docs, labels, items):
    by = lambda df, c: {r["doc_id"]: r[c] for r in df.collect()}
    marks = {r["doc_id"]: r for r in decontamination.contamination(docs, items).collect()}
    assert (marks[1]["n_hit"], marks[1]["n_items"], marks[1]["contaminated"]) == (4, 1, True) and marks[2]["n_words"] == marks[3]["n_words"] == 0
    assert marks[1]["items_sha256"] == hashlib.sha256(b"1").hexdigest() and marks[2]["items_sha256"] == hashlib.sha256(b"").hexdigest()
    groups = {r["doc_id"]: (r["fp"], r["component_id"]) for r in simhash.groups(docs).collect()}
    assert groups[2] == groups[3] == groups[7] == (0, 2) and groups[5] == groups[1] and groups[5][1] == 1
    kept = line_dedup.drop_common_lines(docs, min_docs=3)
    assert by(kept, "text")[1] == "" and by(kept, "text")[2] is None and by(kept, "text")[7] == "\n\n \n"
    texts = by(substring_dedup.remove_repeats(docs, 4), "text")
    assert texts[5] == "" and texts[1].startswith("one two") and texts[2] is None and texts[4] == LONG
    ids = {r["doc_id"]: r for r in sentencepiece_codec.encode(docs).collect()}
    assert ids[2]["n_ids"] == ids[3]["n_ids"] == 0 and all(r["round_trip"] for r in ids.values())
    back = {r["doc_id"]: r["text"] for r in sentencepiece_codec.decode(sentencepiece_codec.encode(docs)).collect()}
    assert back[9] == TEXTS[-1][1] and back[4] == LONG
    assert by(simhash.drop_near_copies(docs), "text").keys() == {1, 2, 4, None, 8, 9}
    assert all(0 <= r["score"] <= 1 for r in toxicity.score(docs, labels).collect())


def test_vectors(spark):
    v = [(0, [1.0, 0.0]), (20, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [0.5, 0.5]), (3, None), (4, [0.0, 0.0]), (5, [float("nan"), 1.0]), (6, [1.0]), (7, [None, 1.0]), (8, []), (None, [1.0, 1.0]), (2, [0.5, 0.5])]
    df = spark.createDataFrame(v, "vec_id long, embedding array<float>").withColumn("a", F.lit(1)).withColumn("rank", F.lit(1))
    got = multi_index.search(df, F.col("vec_id") % 20 == 0).orderBy("query_id", "rank").collect()
    assert [(r["query_id"], r["vec_id"]) for r in got] == [(0, 1), (0, 20), (0, 2), (20, 0), (20, 1), (20, 2)]
    assert multi_index.search(none(df), F.col("vec_id") % 20 == 0).count() == 0
