import numpy as np
import pytest

from nested_boxes.operators.boxes import nearest
from nested_boxes.operators.knn import METHODS, search_in_buckets
from nested_boxes.plans import measures, workloads
from nested_boxes.sources import generators


@pytest.mark.parametrize("k", [1, 5])
def test_collected_reports_are_the_engines(spark, k):
    v = generators.planted_hierarchy(spark, n=300, d=8).select("vec_id", "vec")
    q = generators.sample_queries(v, 12)
    truth, found = (search_in_buckets(v, q, build, k, bucket_rows=120).persist() for build in (METHODS["scan"], lambda x, ids: METHODS["rect_tree"](x[::2], ids[::2])))
    want = measures.cost_report(found, 300).crossJoin(measures.recall_at_k(nearest(found, k), nearest(truth, k))).first()
    got = measures.collected_report(found.toPandas(), truth.toPandas(), 300, k)
    assert 0 < got["recall"] < 1
    for name, value in got.items():
        np.testing.assert_allclose(value, want[name], rtol=1e-12, err_msg=name)
    none = measures.collected_report(found.toPandas()[:0], truth.toPandas()[:0], 300, k)
    empty = measures.cost_report(found.limit(0), 300).first()
    assert all(value == (None if name == "recall" else empty[name]) for name, value in none.items())


def test_a_method_is_one_search(spark, monkeypatch):
    """Reports joined what was found with the truth in jobs of their own, more work than searches of small sets."""
    monkeypatch.setattr(measures, "cost_report", lambda *a: pytest.fail("a job for the report"))
    monkeypatch.setattr(workloads, "recall_at_k", lambda *a: pytest.fail("a join for the recall"), raising=False)
    v = generators.planted_hierarchy(spark, n=200, d=8)
    rows = workloads.measure("t", "planted", "none", 0, v, {"scan": None, "pivot": None}, 10, (1, 5)).collect()
    assert [(r.method, r.x_value, r.recall) for r in rows] == [("scan", 1.0, 1.0), ("scan", 5.0, 1.0), ("pivot", 1.0, 1.0), ("pivot", 5.0, 1.0)]


def test_values_beyond_the_dimensions_are_one_index(spark, monkeypatch):
    """Indexes of grid values from d on were built each, all the same."""
    for name, (grid, build) in workloads.TUNED.items():
        for d in (1, 9, 18, 64):
            own = [value for value, _ in workloads.versions(name, None, d)]
            assert own == [value for value in grid if value < d] + [min(value for value in grid if value >= d)] if grid[-1] >= d else list(grid)
        x = generators.planted_points(np.arange(150), d=9)[0]
        costs = [[c.n_calc for *_, c in build(value)(x, np.arange(150)).search_counted(x[:20], 5)] for value in grid if value >= 9]
        assert all(c == costs[0] for c in costs)
    v, both = generators.planted_hierarchy(spark, n=200, d=9), dict.fromkeys(workloads.TUNED)
    got = workloads.measure("t", "planted", "none", 0, v, both, 10).drop("seconds").collect()
    few = workloads.versions
    monkeypatch.setattr(workloads, "versions", lambda name, build, d: few(name, build))
    assert got == workloads.measure("t", "planted", "none", 0, v, both, 10).drop("seconds").collect()


@pytest.mark.parametrize("run", [workloads.w12_cost_shift1, workloads.w14_cost_shiftd])
def test_lines_are_added_up_once(spark, monkeypatch, run):
    """Each shifted set read all lines anew."""
    plans = []
    monkeypatch.setattr(workloads, "later", lambda w, dataset, x_name, x, vectors, *a: plans.append(vectors._jdf.queryExecution().withCachedData().toString()))
    monkeypatch.setattr(workloads, "sweep", lambda parts: parts)
    run(spark, "/root/testdata/sf0.001")
    assert len(plans) > 2 and all("InMemoryRelation" in p and "parquet" not in p.split("InMemoryRelation")[0] for p in plans)
