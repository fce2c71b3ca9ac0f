import glob
import os

import duckdb
import pytest

from nested_boxes.operators import boxes, inputs
from nested_boxes.operators.knn import BoxForest, knn
from nested_boxes.plans import catalog, extra, measures, more, workloads  # noqa: F401
from nested_boxes.sources import features, generators

SF = "/root/testdata/sf0.001"


def rows(frame):
    return sorted(tuple("" if v is None or v != v else str(round(v, 5)) if isinstance(v, float) else str(v) for v in r) for r in frame)


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return con


@pytest.mark.parametrize("name", sorted(catalog.ORACLES))
def test_query_equals_sql(spark, duck, name):
    got = catalog.QUERIES[name](spark, SF)
    want = duck.execute(catalog.ORACLES[name])
    names = [c[0] for c in want.description]
    assert sorted(names) == sorted(got.columns)
    assert rows(got.select(*names).collect()) == rows(want.fetchall())


def test_registered_workloads_are_whole(spark, monkeypatch):
    """Every workload asks for whole tables, published sizes and the published number of queries."""
    asked = []
    monkeypatch.setattr(workloads, "later", lambda *args, **more: asked.append(args))
    monkeypatch.setattr(workloads, "measure", lambda *args, **more: asked.append(args))
    monkeypatch.setattr(workloads, "spread_of_builds", lambda v, builds, n_queries: asked.append(("w01", "star", "off", len(builds), v, None, n_queries)) or spark.createDataFrame([(1, 1.0, 1, 1, 0.0, 1.0, 0.0)], "builds int, avg_calc double, min_calc long, max_calc long, std_calc double, least_build double, std_build double"))
    monkeypatch.setattr(workloads, "sweep", lambda parts: spark.createDataFrame([], workloads.SCHEMA))
    whole = {"star": features.star_features(spark, SF).count(), "charhist": features.char_vectors(spark, SF).count(), "planted": 10_000, "emb": 500}
    for name, sets, measured in [("w00_default", {"emb", "charhist", "planted"}, 3), ("w01_trial_effect", {"star"}, 8), ("w02a_clusterers_by_size", {"star"}, 4), ("w05_size_histograms", {"charhist"}, 1), ("w06_size_planted", {"planted"}, 4), ("w07_dims", {"planted"}, 4), ("w08_noise", {"planted"}, 4), ("w10_cost_depth", {"planted"}, 3), ("w15_planted_clusters", {"planted"}, 3), ("w16_k_sweep", {"planted", "charhist"}, 2), ("w18_ablations", {"planted", "charhist"}, 2)]:
        asked.clear()
        catalog.QUERIES[name](spark, SF)
        assert len(asked) == measured, name
        assert {x[1] for x in asked} == sets
        assert all(x[6] == 100 for x in asked), name
        for dataset in sets:
            assert max(x[4].count() for x in asked if x[1] == dataset) == whole[dataset]


def test_workload_recall_and_scan_cost(spark):
    got = workloads.measure("t", "emb", "none", 0, features.embeddings(spark, SF), workloads._some(workloads.ALL), 10).collect()
    assert {r.method for r in got} == set(workloads.ALL)
    assert all(r.recall == 1.0 for r in got)
    assert next(r for r in got if r.method == "scan").avg_calc == 500


def test_forest_saved_and_reused(spark, tmp_path):
    v = generators.planted_hierarchy(spark, n=600, d=16)
    q = generators.sample_queries(v, 10)
    BoxForest.build(v, bucket_rows=100, sample_rows=300).save(str(tmp_path / "f"))
    assert rows(BoxForest.load(spark, str(tmp_path / "f")).knn(q).collect()) == rows(knn(v, q, "scan").collect())


@pytest.mark.parametrize("bad", [[(1, [1.0, float("nan")])], [(1, None)], [(1, [1.0])], [(0, [1.0, 2.0])], [(None, [1.0, 2.0])], [(1, [1.0, None])], [(1, [float("inf"), 1.0])]])
def test_unsound_vectors_are_refused_before_a_search(spark, bad):
    schema = "vec_id long, vec array<double>"
    sound = spark.createDataFrame([(0, [0.0, 1.0]), (5, [1.0, 1.0])], schema)
    v = sound.unionByName(spark.createDataFrame(bad, schema))
    q = sound.selectExpr("vec_id AS q_id", "vec AS q_vec")
    forest = BoxForest.build(sound)
    for ask in (lambda: knn(v, q, "box_tree"), lambda: knn(v, q, "scan"), lambda: boxes.full_scan(v, q), lambda: BoxForest.build(v), lambda: forest.insert(v), lambda: knn(sound, v.selectExpr("vec_id AS q_id", "vec AS q_vec"), "scan"), lambda: forest.knn(v.selectExpr("vec_id AS q_id", "vec AS q_vec"))):
        with pytest.raises(ValueError):
            ask()


def test_each_bucket_is_built_once_for_all_blocks(spark):
    from nested_boxes.operators.knn import METHODS, search_in_buckets

    v = features.embeddings(spark, SF)
    q = generators.sample_queries(v, 30)
    one = search_in_buckets(v, q, METHODS["pivot"], 3, bucket_rows=200)
    many = search_in_buckets(v, q, METHODS["pivot"], 3, bucket_rows=200, block=7)
    assert rows(one.collect()) == rows(many.collect())
    both = search_in_buckets(v, q, METHODS["pivot"], (1, 3), bucket_rows=200)
    assert rows(both.where("k = 3").drop("k").collect()) == rows(one.collect())


def test_spread_over_builds(spark):
    got = measures.cost_spread(spark.createDataFrame([(0, 1, 10), (0, 2, 20), (1, 1, 30), (1, 2, 40)], "build int, q_id long, n_calc long")).first()
    assert (got.builds, got.queries, got.avg_calc, got.min_calc, got.max_calc, got.least_build, got.greatest_build, got.std_build) == (2, 4, 25.0, 10, 40, 15.0, 35.0, 10.0)


def test_tuning_keeps_the_cheapest_value(spark):
    v = features.char_vectors(spark, SF)
    got = workloads.measure("t", "charhist", "none", 0, v, {"box_tree": None}, 20).first()
    grid, build = workloads.TUNED["box_tree"]
    each = {a: workloads.measure("t", "charhist", "none", 0, v, {"box_tree": build(a)}, 20).first().avg_calc for a in grid}
    assert got.avg_calc == min(each.values()) == each[got.parameter]
    assert got.speed_up == pytest.approx(got.n / got.avg_calc)


def test_checks_and_information(spark):
    v = features.embeddings(spark, SF)
    assert inputs.sizes(v, d=64) == (500, 64)
    with pytest.raises(ValueError):
        inputs.sizes(v, d=63)
    with pytest.raises(ValueError):
        knn(v, catalog._asks(v), "scan", 0)
    curve = measures.explained_variance(v)
    shares = [r.share for r in curve.orderBy("n_used").collect()]
    assert shares == sorted(shares)
    assert shares[-1] == pytest.approx(1)
    assert measures.factors_for(curve, 1.0) <= 64


def test_streams(spark, tmp_path):
    from nested_boxes.streaming import streams

    got = streams.run_to_table(streams.windowed(streams.event_stream(spark, SF)), "tumbling_out", str(tmp_path / "c"))
    assert got.agg({"n": "sum"}).first()[0] == spark.read.parquet(f"{SF}/events.parquet").count()


def test_hash_is_the_same_in_numpy_and_for_packed_ids(spark):
    import numpy as np
    from pyspark.sql import functions as F

    keys = [0, 1, 12345, 2**31, 2**56 + 17]
    frame = spark.createDataFrame([(k,) for k in keys], "k long").select(generators.unit_hash(F.col("k"), 3).alias("u"))
    assert [r.u for r in frame.collect()] == generators.unit_hash_np(np.array(keys), 3).tolist()


def test_epsilon_join_with_copies(spark):
    import numpy as np

    from nested_boxes.operators.joins import epsilon_join

    rng = np.random.default_rng(3)
    x = np.round(rng.random((120, 4)), 3)
    x[100:] = x[5]
    frame = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, vec array<double>")
    want = {(i, j) for j in range(120) for i in range(j) if round(float(np.linalg.norm(x[i] - x[j])), 9) <= 0.15}
    assert {(r.a_id, r.b_id) for r in epsilon_join(frame, 0.15).collect()} == want
    assert epsilon_join(frame.limit(0), 0.1).count() == 0


def test_forest_store_splits_replays_and_deletes(spark, tmp_path):
    from pyspark.sql import functions as F

    from nested_boxes.operators.store import ForestStore

    v = generators.planted_hierarchy(spark, n=400, d=8).select("vec_id", "vec").persist()
    store = ForestStore(spark, str(tmp_path / "s"))
    with pytest.raises(ValueError):
        store.load()
    assert store.insert(v.where("vec_id < 100"), batch=0, bucket_rows=60) == 1
    assert store.insert(v.where("vec_id >= 100"), batch=1, bucket_rows=60) == 2
    assert store.insert(v, batch=1) == 2
    assert store.delete(v.where("vec_id < 50").select("vec_id").unionByName(spark.range(900, 910).withColumnRenamed("id", "vec_id")), batch=2) == 3
    q = generators.sample_queries(v, 8)
    assert store.load(2).members().count() == 400
    assert store.load().boxes.agg(F.max("n")).first()[0] <= 120
    assert rows(store.load().knn(q).collect()) == rows(knn(v.where("vec_id >= 50"), q, "scan").collect())


def test_histograms_by_one_pass(spark):
    from pyspark.sql import functions as F

    texts = ["", "a", "aA é ö 字 😀", "x" * 10, "zz..::-"]
    frame = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "i long, text string")
    want = [r.v for r in frame.orderBy("i").select(features.char_histogram(F.col("text")).alias("v")).collect()]
    assert features.histograms([t.lower() for t in texts]).tolist() == want
