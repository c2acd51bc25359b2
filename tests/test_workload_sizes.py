"""The universe sizes and settings of the published workload, and the trends it reports."""

from mediator import queries
from mediator.plans import workload

SF = "/root/testdata/sf0.001"


def test_overall_quality_covers_the_workload(spark):
    rows = queries.experiment_overall_quality(spark, SF).collect()
    q = {(r["m"], r["constraints"]): r["q"] for r in rows}
    assert sorted({m for m, _ in q}) == [10, 20, 30, 40, 50] and len(rows) == 25
    for setting in workload.SETTINGS:
        by_m = [q[m, setting] for m in (10, 20, 30, 40, 50)]
        assert by_m == sorted(by_m)  # quality grows with the number of sources to choose
    for m in (10, 20, 30, 40, 50):
        assert q[m, "none"] >= q[m, "3 sources"] - 0.002 and q[m, "none"] >= q[m, "5 sources"] - 0.002  # and falls with constraints
    evaluations = {(r["m"], r["constraints"]): r["evaluations"] for r in rows}
    assert evaluations[50, "none"] > evaluations[10, "none"]
    assert sum(evaluations[m, "none"] for m in (10, 20, 30, 40, 50)) > sum(evaluations[m, "5 sources"] for m in (10, 20, 30, 40, 50))


def test_gas_of_the_solutions(spark):
    quality = {r["m"]: r for r in queries.experiment_ga_quality(spark, SF).collect()}
    true, covered = ([quality[m][c] for m in (10, 20, 30, 40, 50)] for c in ("true_gas", "attributes_in_true_gas"))
    assert covered == sorted(covered) and true[0] < true[-1] == 14
    assert quality[10]["missed"] > quality[50]["missed"] == 0 and all(r["false_gas"] == 0 for r in quality.values())


def test_tabu_search_is_best_for_the_same_match_calls(spark):
    rows = {r["method"]: r for r in queries.experiment_search_methods(spark, SF).collect()}
    for other in ("local", "anneal", "swarm", "random", "top_cardinality"):
        assert rows["tabu"]["best_q"] > rows[other]["best_q"]
        assert rows["tabu"]["worst_q"] >= rows[other]["worst_q"]
    assert all(rows[m]["match_calls"] <= queries.CALLS + 30 for m in ("tabu", "local", "anneal", "swarm"))


def test_weights(spark):
    steer = [r["cardinality"] for r in sorted(queries.experiment_weight_steering(spark, SF).collect(), key=lambda r: r["weight"])]
    assert steer[0] < steer[-1] and max(steer[6:]) - min(steer[6:]) <= 0.02  # rises, then is flat
    moved = queries.experiment_weight_perturbation(spark, SF).collect()
    assert len(moved) == 10 and all(r["sources_changed"] <= 6 and r["concepts_changed"] <= 2 for r in moved)


def test_universe_sizes(spark):
    rows = queries.experiment_time(spark, SF).collect()
    assert len(rows) == 35 and {r["n_sources"] for r in rows} == set(range(100, 800, 100))
    evaluations = {(r["n_sources"], r["constraints"]): r["evaluations"] for r in rows}
    assert evaluations[700, "none"] > evaluations[100, "none"]
    less = sum(evaluations[n, "5 sources"] < evaluations[n, "none"] for n in range(100, 800, 100))
    assert less >= 6
    assert max(r["seconds"] for r in rows) < 120


def test_pruning_keeps_the_answer(spark):
    rows = {r["pruned"]: r for r in queries.pruning_effect(spark, SF).collect()}
    assert rows[True]["sources"] == rows[False]["sources"] and rows[True]["match_calls"] < rows[False]["match_calls"]
