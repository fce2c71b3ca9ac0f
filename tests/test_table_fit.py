import numpy as np
import pytest

from nested_boxes.operators import table_fit
from nested_boxes.operators.clusterers import MedoidClusterer
from nested_boxes.plans import catalog, more

SF = "/root/testdata/sf0.001"


def table(spark, x, ids, parts):
    return spark.createDataFrame([(int(i), v.tolist()) for i, v in zip(ids, x, strict=True)], "vec_id long, vec array<double>").repartition(parts)


@pytest.mark.parametrize(("n", "parts", "more_of"), [(3500, 5, {}), (400, 3, {"allow_outliers": False}), (7, 2, {}), (1, 1, {})])
def test_a_table_is_clustered_as_one_set(spark, monkeypatch, n, parts, more_of):
    monkeypatch.setattr(table_fit, "OFFERED", 7)  # several passes over the blocks
    rng = np.random.default_rng(n)
    x = rng.random((8, 6))[rng.integers(0, 8, n)] + rng.normal(0, 0.05, (n, 6))
    ids = np.sort(rng.choice(10 * n, n, replace=False))
    found = MedoidClusterer(k=8, avg_dims=3, sample=n, **more_of).fit(x, 1)
    want = sorted(sorted(ids[c.rows].tolist()) for c in found.clusters)
    rows = table_fit.fit_table(table(spark, x, ids, parts), MedoidClusterer(k=8, avg_dims=3, **more_of), 1).collect()
    got = {}
    for r in rows:
        got.setdefault(r.cluster_no, []).append(r.vec_id)
    assert sorted(sorted(g) for g in got.values()) == want


def test_an_empty_table_has_no_clusters(spark):
    assert table_fit.fit_table(table(spark, [], [], 1), MedoidClusterer(), 1).collect() == []


def test_the_root_clustering_is_one_whatever_a_bucket_holds(spark, monkeypatch):
    monkeypatch.setattr(more.K, "BUCKET_ROWS", 60)
    got = catalog.QUERIES["clustering_quality"](spark, SF).collect()
    assert len(got) <= MedoidClusterer().k and max(r.cluster_no for r in got) <= MedoidClusterer().k
