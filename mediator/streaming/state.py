"""A signature per source as keyed state, with time to live."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..operators.synopsis import hash60


class SignatureState(StatefulProcessor):
    """Holds b words a source; a source that is silent for the time to live starts anew."""

    def __init__(self, b: int = 64, ttl_ms: int | None = None):
        self.b, self.ttl_ms = b, ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        options = {"ttlDurationMs": self.ttl_ms} if self.ttl_ms else {}
        self.words = handle.getValueState("words", "words array<bigint>", **options)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        words = list(self.words.get()[0]) if self.words.exists() else [0] * self.b
        shift = (self.b - 1).bit_length()
        for batch in rows:
            for h in batch["h"].tolist():
                w = h >> shift
                words[h % self.b] |= w & -w if w else 1 << (60 - shift)
        self.words.update((words,))
        yield pd.DataFrame([(key[0], words)], columns=["source_id", "words"])

    def close(self) -> None:
        pass


def stateful_signature(tuples: DataFrame, b: int = 64, ttl_ms: int | None = None) -> DataFrame:
    """tuples: a stream of (source_id, tuple_key)."""
    hashed = tuples.select("source_id", hash60(F.col("tuple_key")).alias("h"))
    return hashed.groupBy("source_id").transformWithStateInPandas(SignatureState(b, ttl_ms), "source_id string, words array<bigint>", "update", "none")
