import pytest

from hopindex.operators import labels, measure, search
from hopindex.plans import workloads
from hopindex.plans.inputs import loaded

SF = "/root/testdata/sf0.001"


def values(df):
    return {(r["method"], r["metric"]): r["value"] for r in df.collect()}


def test_serial_and_batched_give_one_index(spark):
    v = values(workloads.exp1(spark, SF, ["turns"]))
    assert v["both", "entries_that_differ"] == 0 and v["serial", "entries"] == v["batched", "entries"] == 318


def test_ablation_and_growth(spark):
    v = values(workloads.exp4(spark, SF, ["links"]))
    assert v["batched", "candidates"] <= v["inverse", "candidates"] == v["blocked", "candidates"]
    v = values(workloads.exp8(spark, SF, ["links"], factors=(1, 4)))
    assert v["k=1", "batches"] > 2 * v["k=4", "batches"]


def test_speedups(spark):
    assert values(workloads.exp5({("links", "batched"): {1: 8.0, 2: 5.0, 4: 3.2}}, spark))["batched", "speedup_4"] == 2.5


def test_baselines_and_ratios(spark):
    v = values(workloads.exp2(spark, SF, ["links"]))
    assert v["assisted_depth_first", "index_s"] > v["assisted_local", "index_s"] and v["assisted_depth_first", "bytes"] == 48 * 25
    assert v["assisted_distributed/batched", "index_s_graphs"] == 1


def test_a_cut_off_stops_a_run(spark):
    v = values(workloads.exp7(spark, SF, ["links"], sizes=(2,), cutoff_s=0.05))
    assert v["b=2", "index_s"] == float("inf")
    g = loaded(spark, SF, "links")
    assert measure.timed(lambda: labels.serial_order(g, limit=1), 60, spark)[2] == "-"
    with pytest.raises(ValueError):
        measure.timed(lambda: int("x"), 60, spark)


def test_sketches_of_reach(spark):
    g = loaded(spark, SF, "copies")
    exact = {r["id"]: len(r["members"]) for r in search.descendants(g, g.vertices).collect()}
    about = {r["id"]: r["about"] for r in measure.approximate_reach(g).collect()}
    assert about.keys() == exact.keys() and all(abs(about[k] - n) <= max(1, 0.05 * n) for k, n in exact.items())


def test_batches_spare_messages(spark):
    """Counts of work at sf0.01, as simulated apart from Spark."""
    m = measure.reduction(loaded(spark, "/root/testdata/sf0.01", "links"))
    assert (m["batches"], m["skipped"], m["supersteps"], m["messages"], m["candidates"]) == (7, 57, 17, 3871, 796)
    assert (m["unbatched_messages"], m["unbatched_candidates"]) == (17612, 4675)
