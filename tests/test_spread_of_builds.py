import os

import pytest
from pyspark.sql import functions as F

from nested_boxes.operators.knn import METHODS, search_in_buckets
from nested_boxes.plans import measures, workloads
from nested_boxes.sources import generators


def test_builds_share_the_queries(spark, monkeypatch, tmp_path):
    """Each build counted the objects and drew the queries, by a sort of all objects, anew."""
    def noted(i):
        def build(x, ids):
            with open(os.path.join(tmp_path, str(i)), "a") as out:
                out.write("x")
            return METHODS["rect_tree"](x[i:], ids[i:])

        return build

    v, known = generators.planted_hierarchy(spark, n=300, d=8).select("vec_id", "vec"), []
    monkeypatch.setattr(workloads, "search_in_buckets", lambda vectors, queries, *a, **more: known.append((vectors.is_cached, queries.is_cached, more)) or search_in_buckets(vectors, queries, *a, **more))
    got = workloads.spread_of_builds(v, [noted(i) for i in range(3)], 12).first().asDict()
    assert known == [(True, True, {"n": 300, "n_queries": 12})] * 3
    assert [len((tmp_path / str(i)).read_text()) for i in range(3)] == [1, 1, 1]
    costs = [r for i in range(3) for r in measures.query_costs(search_in_buckets(v, generators.sample_queries(v, 12), noted(i))).select(F.lit(i).alias("build"), "q_id", "n_calc").collect()]
    assert got == pytest.approx(measures.cost_spread(spark.createDataFrame(costs)).first().asDict(), rel=1e-12)
