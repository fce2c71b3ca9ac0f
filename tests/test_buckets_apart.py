import numpy as np
import pytest
from pyspark.sql import functions as F

from nested_boxes.operators import knn as K


@pytest.mark.parametrize("count", [1, 2, 4, 6, 18, 200])
def test_no_two_buckets_are_one_tasks(spark, count):
    numbers = K.numbers_apart(count, 4 * count)
    assert len(set(numbers)) == count
    frame = spark.createDataFrame([(n,) for n in numbers], "bucket int").repartition(4 * count, "bucket")
    assert frame.select(F.spark_partition_id().alias("task")).distinct().count() == count


def test_each_bucket_is_built_by_a_task_of_its_own(spark, tmp_path):
    def build(x, ids):
        from pyspark import TaskContext

        (tmp_path / f"{TaskContext.get().partitionId()}-{ids[0]}").touch()
        return K.METHODS["scan"](x, ids)

    x = np.random.default_rng(1).random((400, 3))
    v = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(x)], "vec_id long, vec array<double>")
    asks = v.where("vec_id % 100 = 0").selectExpr("vec_id AS q_id", "vec AS q_vec")
    got = K.search_in_buckets(v, asks, build, 1, bucket_rows=100)  # four buckets, of which a hash of 0 to 3 puts two into one task
    assert {(r.q_id, r.n_object) for r in got.where("q_id = vec_id").collect()} and got.select("vec_id").distinct().count() >= 4
    tasks = [p.name.split("-")[0] for p in tmp_path.iterdir()]
    assert len(set(tasks)) == len(set(p.name for p in tmp_path.iterdir())) == 4
