"""A corpus pipeline of five operators: documents in, token ids out."""

from __future__ import annotations

from mediator.llm import decontamination, line_dedup, sentencepiece_codec, simhash, toxicity
from mediator.llm.common import table, written

STAGES = [
    ("toxicity", toxicity.stage),
    ("line dedup", line_dedup.stage),
    ("SimHash near-dedup", simhash.stage),
    ("benchmark decontamination", decontamination.stage),
    ("SentencePiece encoding", sentencepiece_codec.stage),
]

ORACLE_SQL = None  # SQL cannot express the classifier, the fingerprints or the search over pieces


def run(spark, sf_dir: str):
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
