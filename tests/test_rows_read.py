"""Spark's tasks read the rows of the given tables in queries that once took names from schemas or made rows up."""

import pytest

import __spark_entry__ as entry
from mediator.sources import catalog

SF = "/root/testdata/sf0.001"
OF_ALL = ("false_gas", "ga_listing", "gold_native_pairs", "match_beta", "match_bridged", "match_bridged_quality", "match_dissimilar_constraint", "match_example")
TABLES = dict.fromkeys(OF_ALL, catalog.TABLES) | {"ga_validity": ("lineitem", "part"), "match_flag_stop": ("documents",)}


def _stages(spark):
    jsc = spark.sparkContext._jsc.sc()
    jsc.listenerBus().waitUntilEmpty()
    stages = jsc.statusStore().stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
    return {stages.apply(i).stageId(): stages.apply(i).inputRecords() for i in range(stages.size())}


@pytest.mark.parametrize("name", sorted(TABLES))
def test_tasks_read_every_row(spark, name):
    there = sum(catalog.table(spark, SF, t).count() for t in TABLES[name])
    last = max(_stages(spark))
    entry.queries()[name](spark, SF).collect()
    assert sum(n for i, n in _stages(spark).items() if i > last) >= there
