"""Accuracy, stability and cost measures."""

from __future__ import annotations

import time
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def ga_scores(gas: list[tuple], gold: dict, chosen_attributes: dict, present_in: int = 2) -> dict:
    """True GAs (concepts found by a pure GA), attributes in them, concepts missed, false GAs, and strict pair precision and recall.

    chosen_attributes: attr_id -> source of the chosen sources; a concept counts as present if present_in of them have it.
    """
    found, attributes, false, true_pairs, pairs = set(), 0, 0, 0, 0
    for members in gas:
        concepts = Counter(gold.get(a) for a in members)
        n = len(members)
        pairs += n * (n - 1) // 2
        true_pairs += sum(k * (k - 1) // 2 for c, k in concepts.items() if c is not None)
        if len(concepts) == 1 and None not in concepts:
            found |= set(concepts)
            attributes += n
        else:
            false += 1
    sources: dict = {}
    for a, s in chosen_attributes.items():
        if gold.get(a) is not None:
            sources.setdefault(gold[a], set()).add(s)
    present = {c for c, s in sources.items() if len(s) >= present_in}
    possible = sum(len(s) * (len(s) - 1) // 2 for s in sources.values())
    return {"true_gas": len(found), "attributes_in_true_gas": attributes, "missed": len(present - found), "false_gas": false, "precision": true_pairs / pairs if pairs else 1.0, "recall": true_pairs / possible if possible else 1.0}


def true_gas(mediated: DataFrame, gold: DataFrame) -> DataFrame:
    """(ga_id, n, n_concepts, pure): the same as a plan; gold is (attr_id, concept)."""
    marked = mediated.join(gold, "attr_id", "left")
    return marked.groupBy("ga_id").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("concept").alias("n_concepts"), (F.count("concept") == F.count(F.lit(1))).alias("known")).withColumn("pure", (F.col("n_concepts") == 1) & F.col("known"))


def missed(mediated: DataFrame, gold: DataFrame, attributes: DataFrame, present_in: int = 2) -> DataFrame:
    """Concepts of at least present_in of the sources that no pure GA identifies."""
    present = attributes.join(gold, "attr_id").groupBy("concept").agg(F.count_distinct("source_id").alias("n")).filter(F.col("n") >= present_in)
    pure = true_gas(mediated, gold).filter("pure").select("ga_id")
    identified = mediated.join(pure, "ga_id", "left_semi").join(gold, "attr_id").select("concept").distinct()
    return present.join(identified, "concept", "left_anti").select("concept")


def union_error(estimates: DataFrame, exact: DataFrame) -> DataFrame:
    """Relative error of each candidate's union size."""
    return estimates.join(exact, "cand_id").select("cand_id", "n", "n_hat", (F.abs(F.col("n_hat") - F.col("n")) / F.col("n")).alias("error"))


def changed(a, b) -> tuple[int, int]:
    """(sources, GAs) of one solution only; a GA that gained or lost attributes counts once."""
    gas_a, gas_b = ({m for m, _, _ in s.gas} for s in (a, b))
    return len(set(a.sources) ^ set(b.sources)) // 2, max(len(gas_a - gas_b), len(gas_b - gas_a))


def timed(call):
    start = time.perf_counter()
    out = call()
    return out, time.perf_counter() - start
