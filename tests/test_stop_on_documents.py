"""match_flag_stop takes its attributes from the documents: results follow the rows, on odd ones too."""

import duckdb
import pytest

from mediator import registry

ODD = [("s0", None, "x"), ("s1", "", "x"), (None, "en", "x"), ("s2", "pt", ""), ("s3", "pt", None), ("s4", "it", "x")]


def _docs(n):
    """n sources of English text, one of them in two spellings, twice that of German text, and rows that give no attribute."""
    rows = [(f"s{i}", "en", "x") for i in range(n)] + [("s0", "EN", "x")] + [(f"s{i}", "De", "x") for i in range(2 * n)]
    return rows + ODD


@pytest.mark.parametrize("rows,fixpoint,flag", [(_docs(2), 2, 3), (_docs(4), 2, 6), (_docs(3), 2, 2), (_docs(6), 2, 9), (ODD, 0, 0)])
def test_stop_rules(spark, tmp_path, rows, fixpoint, flag):
    spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "doc_id long, source string, lang string, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = sorted(map(tuple, registry.QUERIES["match_flag_stop"](spark, str(tmp_path)).collect()))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    assert got == sorted(con.execute(registry.SQL["match_flag_stop"]).fetchall())
    assert [r[1] for r in got] == [fixpoint, flag]
