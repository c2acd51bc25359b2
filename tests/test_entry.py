"""The driver contract on the smallest tables: each query runs, and equals its SQL where it has one."""

import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry
from mediator import registry

SF = "/root/testdata/sf0.001"
SLOW = {"match_linkage", "cluster_elimination", "pruning_effect", "optimality_gap"}  # tested elsewhere, or by their parts
ON_TWELVE = {n for n in registry.QUERIES if "subset" in n or n in ("weight_sweep_card", "running_best_trace")}  # the smallest tables have ten suppliers


def test_entry(spark):
    assert entry.entry(spark).count() == 20
    assert set(registry.SQL) <= set(registry.QUERIES) <= set(entry.queries())


def _norm(v):
    return round(v, 5) if isinstance(v, float) else v


@pytest.mark.parametrize("name", sorted(set(registry.QUERIES) - SLOW - ON_TWELVE - {n for n in registry.QUERIES if n.startswith("experiment")}))
def test_query(spark, name):
    df = registry.QUERIES[name](spark, SF)
    got = sorted((tuple(_norm(r[c]) for c in sorted(df.columns)) for r in df.collect()), key=repr)
    if name in registry.SQL:
        con = duckdb.connect()
        for f in glob.glob(f"{SF}/*.parquet"):
            con.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
        res = con.execute(registry.SQL[name])
        names = [d[0] for d in res.description]
        assert sorted(names) == sorted(df.columns)
        want = sorted((tuple(_norm(r[names.index(c)]) for c in sorted(names)) for r in res.fetchall()), key=repr)
        assert got == want
    else:
        assert got

