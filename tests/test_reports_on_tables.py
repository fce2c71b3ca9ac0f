import glob
import os

import duckdb
import pytest

from nested_boxes.plans import catalog, extra, more  # noqa: F401

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return con


def test_variance_is_that_of_the_documents(spark, duck):
    got = catalog.QUERIES["explained_variance_planted"](spark, SF).orderBy("n_used").collect()
    trace = duck.execute(f"SELECT sum(s) FROM (SELECT var_samp(v) AS s FROM (SELECT unnest(vec) AS v, unnest(range(53)) AS dim FROM ({catalog.HIST_SQL})) GROUP BY dim)").fetchall()[0][0]
    assert len(got) == 53
    assert sum(r.eigenvalue for r in got) == pytest.approx(trace, abs=1e-12)
    assert got[-1].share == pytest.approx(1)


def test_clusters_are_of_documents_and_meet_languages(spark, duck, monkeypatch):
    sizes = dict(duck.execute("SELECT lang, count(*) FROM documents WHERE lang IS NOT NULL GROUP BY lang").fetchall())
    got = catalog.QUERIES["clustering_quality"](spark, SF).collect()
    assert {r.path for r in got} <= set(sizes)
    assert all(0 < r.overlap <= sizes[r.path] and 0 < r.f1 <= 1 for r in got)
    numbers = [r.cluster_no for r in got]
    assert len(numbers) == len(set(numbers))
    monkeypatch.setattr(more.K, "BUCKET_ROWS", 100)  # of two buckets no clusters are mixed
    assert max(r.cluster_no for r in catalog.QUERIES["clustering_quality"](spark, SF).collect()) >= 20
