"""Surrogates over a whole corpus against a plain loop: one surrogate an entity, no two entities with one, none an original."""

import itertools

import pytest

from mediator.llm import surrogates

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("most", [100_000, 0])
def test_corpus(spark, most):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    extra = [(f"write to {a}{b}@{a}{b}.io or {a}{b}@x.example.com, token={i % 10000:04d}") for i, (a, b) in enumerate(itertools.product("abcdefghijklmnopqrstuvwxyz", repeat=2))]
    docs = docs.unionAll(spark.createDataFrame([(10**6 + i, t) for i, t in enumerate(extra)], docs.schema))
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    out = {r["doc_id"]: r["text"] for r in surrogates.pseudonymise(docs, "k", max_broadcast=most).collect()}
    given = {(r["kind"], r["entity"]): r["surrogate"] for r in surrogates.assign(surrogates.distinct_entities(docs), "k").collect()}
    assert len({(k, s) for (k, _), s in given.items()}) == len(given) > 2 * 676
    assert not {(k, s) for (k, _), s in given.items() if k != "mail"} & set(given) and not [e for (_, e), s in given.items() if e == s]
    assert len({s for (k, _), s in given.items() if k == "domain" and s.endswith(".io")}) == 676
    for d, text in texts.items():
        parts, at = [], 0
        for a, b, kind, entity in surrogates.entities(text or ""):
            new = given[kind, entity]
            parts += [text[at:a], surrogates._cased(new.partition("@")[0], text[a:b]) if kind in ("mail", "domain") else new]
            at = b
        assert out[d] == (text if text is None else "".join(parts) + text[at:])


def test_names_recur_and_scripts():
    found = lambda t: [(k, e) for *_, k, e in surrogates.entities(t)]
    assert found("Mr John Smith met Ann. John Smith left, Smith came back. Smithson not.") == [("given m", "John"), ("family", "Smith")] * 2 + [("family", "Smith")]
    for name in ("王小明", "علي", "כהן", "김철수"):
        assert found(f"Dr {name}, please") == [("family", name)]
        new = surrogates.surrogate("k", "family", name)
        assert new != name and len(new) == len(name) and all(ord(a) >> 6 == ord(b) >> 6 for a, b in zip(name, new, strict=True))


def test_case_of_mails(spark):
    docs = spark.createDataFrame([(0, "A.B@X.example.com a.b@x.example.com JOE@X.EXAMPLE.COM")], "doc_id long, text string")
    one, two, three = surrogates.pseudonymise(docs, "k").first()["text"].split()
    assert one.lower() == two and one[0].isupper() and three.isupper() and three.lower().split("@")[1] == two.split("@")[1]


def test_checked_formats():
    new = surrogates.surrogate("k", "account", "DE89 3704 0044 0532 0130 00")
    assert new[:2] == "DE" and surrogates._account(new) and [len(x) for x in new.split()] == [4, 4, 4, 4, 4, 2]
    assert [k for *_, k, _ in surrogates.entities("GB82 WEST 1234 5698 7654 33 and 12:30:45 and a::b")] == []
    new = surrogates.surrogate("k", "address6", "2001:db8::ff00:42:8329")
    assert [k for *_, k, _ in surrogates.entities(f"at {new}.")] == ["address6"] and new.count(":") == 5
    assert [(k, e) for *_, k, e in surrogates.entities("id 078-05-1120.")] == [("national", "078-05-1120")]
