"""Surrogates in formats with few values, and more names than a script's lists have."""

import itertools

import pytest

from mediator.llm import surrogates

LETTERS = "abcdefghijklmnopqrstuvwxyz"


@pytest.mark.parametrize(
    "rows",
    [
        [("mail", f"{a}{b}@x.example.com") for a, b in itertools.product(LETTERS, repeat=2)],
        [("secret", f"!{i:03d}") for i in range(700)] + [("secret", "!!!!"), ("secret", "????")],
        [("family", f"Имя{i}") for i in range(9000)] + [("given f", f"Ελένη{i}") for i in range(3000)],
    ],
    ids=["mail", "secret", "names"],
)
def test_all_get_their_own(spark, rows):
    got = surrogates.assign(spark.createDataFrame(rows, "kind string, entity string").repartition(4), "k").collect()
    assert {(r["kind"], r["entity"]) for r in got} == set(rows) and len({(r["kind"], r["surrogate"]) for r in got}) == len(rows)
    assert not {(r["kind"], r["surrogate"]) for r in got if r["kind"] != "mail"} & set(rows) and all(r["surrogate"] != r["entity"] for r in got)
    assert all(r["surrogate"] == surrogates.surrogate("k", r["kind"], r["entity"], r["attempt"]) for r in got)
    for r in got:
        assert surrogates.script(r["surrogate"]) == surrogates.script(r["entity"]) or r["kind"] == "secret"


def test_formats_are_kept_while_they_last(spark):
    rows = [("mail", f"{a}{b}@x.example.com") for a, b in itertools.product("ghijklmnopqrstuvwxyz", repeat=2)]
    got = surrogates.assign(spark.createDataFrame(rows, "kind string, entity string"), "k").collect()
    assert len({r["surrogate"] for r in got}) == 400 and all(len(r["surrogate"]) == len(r["entity"]) for r in got)
