from pyspark.sql import functions as F

from nested_boxes.operators.boxes import full_scan
from nested_boxes.operators.knn import BoxForest, knn
from nested_boxes.operators.store import ForestStore
from nested_boxes.sources import features, generators, readers
from nested_boxes.streaming import streams


def rows(frame):
    return sorted(tuple(round(v, 5) if isinstance(v, float) else v for v in r) for r in frame.collect())


def vectors(spark, n=120, d=6):
    return generators.planted_hierarchy(spark, n=n, d=d).select("vec_id", "vec").persist()


def test_blocks_of_queries_give_the_same(spark):
    v = vectors(spark)
    asks = generators.sample_queries(v, 40)
    whole = rows(full_scan(v, asks))
    assert rows(full_scan(v, asks, block=7)) == whole
    blocked = knn(v, asks, "scan", bucket_rows=50)
    assert rows(blocked) == whole
    assert full_scan(v, asks.limit(0)).count() == 0


def test_polylines_keep_unfinished_runs_between_batches(spark, tmp_path):
    events = [(1, i, 1000 * i, float(i)) for i in range(21)] + [(2, 100 + i, 5, None) for i in range(3)]
    frame = spark.createDataFrame(events, "user_id long, event_id long, us long, value double").select("user_id", "event_id", F.timestamp_micros("us").alias("ts"), "value")
    for i, (low, high) in enumerate(((0, 5), (5, 20), (20, 200))):
        frame.where(f"event_id >= {low} AND event_id < {high}").coalesce(1).write.parquet(str(tmp_path / f"in/{i}"))
    source = spark.readStream.schema(frame.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in/*")).withColumn("at", F.col("ts"))
    got = streams.run_to_files(streams.polylines(source, points=8), str(tmp_path / "out"), "append")
    assert {r.vec_id for r in got.collect()} == {0, 8}
    frame.write.parquet(str(tmp_path / "all/events.parquet"))
    assert rows(got) == rows(features.polyline_features(spark, str(tmp_path / "all"), points=8))


def test_vectors_inserted_deleted_and_asked_by_streams(spark, tmp_path):
    v = vectors(spark)
    v.where("vec_id < 60").coalesce(1).write.parquet(str(tmp_path / "in/a"))
    v.where("vec_id >= 60").coalesce(1).write.parquet(str(tmp_path / "in/b"))
    v.where("vec_id < 10").select("vec_id").coalesce(1).write.parquet(str(tmp_path / "gone"))
    store = ForestStore(spark, str(tmp_path / "s"))
    store.commit(BoxForest.build(v.where("vec_id = 3"), bucket_rows=50))
    arriving = spark.readStream.schema(v.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in/*"))
    streams.stream_insert(arriving.where("vec_id <> 3"), store, str(tmp_path / "c1"))
    assert store.load().members().count() == v.count()
    streams.stream_delete(spark.readStream.schema("vec_id long").parquet(str(tmp_path / "gone")), store, str(tmp_path / "c2"))
    asks = generators.sample_queries(v, 6)
    want = rows(knn(v.where("vec_id >= 10"), asks, "scan"))
    assert rows(store.load().knn(asks)) == want
    asks.coalesce(1).write.parquet(str(tmp_path / "asks"))
    streams.stream_knn(spark.readStream.schema(asks.schema).parquet(str(tmp_path / "asks")), v.where("vec_id >= 10"), str(tmp_path / "found"), str(tmp_path / "c3"))
    assert rows(spark.read.option("basePath", str(tmp_path / "found")).parquet(str(tmp_path / "found")).select("q_id", "rank", "vec_id", "dist")) == want


def test_files_keep_nulls_and_every_digit(spark, tmp_path):
    v = spark.createDataFrame([(1, [0.1, 1 / 3, -1e-300]), (2, []), (3, None)], "vec_id long, vec array<double>")
    for kind in readers.FORMATS:
        readers.write_vectors(v, str(tmp_path / kind), kind)
        assert sorted((r.vec_id, r.vec) for r in readers.read_vectors(spark, str(tmp_path / kind), kind).collect()) == [(1, [0.1, 1 / 3, -1e-300]), (2, []), (3, None)]
