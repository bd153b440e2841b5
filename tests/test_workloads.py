"""Every kind of sweep runs on the smallest tables and shows what it should."""

import pytest

from fuzzyplace.plans import workloads

SF = "/root/testdata/sf0.001"


def results(frame):
    return {(r["plan"], r["value"], r["metric"]): r["result"] for r in frame.collect()}


def test_reads_and_recall(spark):
    got = results(workloads.box_number(spark, SF, shares=(1.0,), fanout=11))
    n = max(v for _, v, _ in got)
    assert got["sketch_keep", n, "node_reads"] < got["spatial_first", n, "node_reads"]
    assert got["spatial_first", n, "recall"] == 1.0 and 0.4 < got["sketch_prune", n, "recall"] <= got["sketch_keep", n, "recall"] <= 1.0
    assert got["sketch_over_plain", n, "page_ratio"] > 5


def test_estimators(spark):
    got = results(workloads.estimator_buckets(spark, SF, values=(5,)))
    assert {p for p, _, _ in got} == {"nodes_plain", "nodes_sketch", "grid"} and all(v >= 0 for v in got.values())
    got = results(workloads.estimator_settings(spark, SF, k=10, thetas=(0.1,), taus=(2,), shares=(1.0,), dims=(3,)))
    assert len(got) == 4


def test_bucketers(spark):
    got = results(workloads.bucketers(spark, SF, k=5, grown=100))
    assert got["nodes", 5.0, "objective"] > 0 and got["points", 5.0, "objective"] > 0


def test_roads(spark):
    got = results(workloads.road_radius(spark, SF, values=(500,)))
    assert got["five_stages", 500.0, "answers"] == got["spatial_first", 500.0, "answers"]
    got = results(workloads.road_strategies(spark, SF, names=("planar",)))
    assert 0 <= got["planar", 0.0, "decided"] <= 1


def test_all_sweeps_are_named():
    assert len(workloads.WORKLOADS) >= 30
    with pytest.raises(KeyError):
        workloads.write_all(None, SF, "nowhere", ["no_such_sweep"])
