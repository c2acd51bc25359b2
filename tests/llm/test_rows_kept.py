"""Near-copy removal where ids are null or stand for several texts."""

import pytest

from mediator.llm import simhash

WORDS = [" ".join(f"{w}{i}" for i in range(40)) for w in "abcdef"]


@pytest.mark.parametrize(
    "rows, want",
    [
        ([(None, WORDS[0]), (None, WORDS[1]), (None, WORDS[2]), (None, WORDS[2])], [(None, WORDS[0]), (None, WORDS[1]), (None, WORDS[2])]),
        ([(1, WORDS[0]), (1, WORDS[1]), (1, WORDS[1])], [(1, WORDS[0]), (1, WORDS[1])]),
        ([(1, WORDS[0]), (2, WORDS[1]), (2, WORDS[0])], [(1, WORDS[0]), (2, WORDS[1])]),
        ([(None, WORDS[3]), (7, WORDS[3]), (None, None), (None, "")], [(7, WORDS[3]), (None, None)]),
    ],
)
def test_one_row_of_each_component(spark, rows, want):
    got = simhash.drop_near_copies(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(map(tuple, got.collect()), key=str) == sorted(want, key=str)
