"""The SQL surface: vector functions with SQL bodies, and a table function that searches a tree."""

from __future__ import annotations

import pickle

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

_BOUNDS = "ARRAY<STRUCT<dim: INT, low: DOUBLE, up: DOUBLE>>"

#: name -> (parameters, result type, body); the optimizer inlines the bodies.
FUNCTIONS = {
    "vec_l2": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, v) -> s + v))"),
    "vec_l1": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "aggregate(zip_with(a, b, (x, y) -> abs(x - y)), 0D, (s, v) -> s + v)"),
    "vec_gap": (f"q ARRAY<DOUBLE>, bounds {_BOUNDS}", "DOUBLE", "sqrt(aggregate(bounds, 0D, (s, b) -> s + pow(greatest(b.low - q[b.dim], q[b.dim] - b.up, 0D), 2)))"),
    "vec_inside": (f"v ARRAY<DOUBLE>, bounds {_BOUNDS}", "BOOLEAN", "forall(bounds, b -> v[b.dim] BETWEEN b.low AND b.up)"),
}

#: A probe's tree is sent to every executor: larger sets belong in a forest.
PROBE_ROWS = 200_000


def register(spark: SparkSession) -> None:
    for name, (parameters, result, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({parameters}) RETURNS {result} RETURN {body}")


def register_probe(spark: SparkSession, vectors: DataFrame, name: str = "knn_probe") -> None:
    """knn_probe(q_vec, k) -> (rank, vec_id, dist) over a set of at most PROBE_ROWS vectors."""
    from ..operators.knn import METHODS, matrix

    rows = vectors.select("vec_id", "vec").limit(PROBE_ROWS + 1).toPandas()
    if len(rows) > PROBE_ROWS:
        raise ValueError(f"a probe holds at most {PROBE_ROWS} vectors; build a forest instead")
    rows = rows.sort_values("vec_id")
    tree = spark.sparkContext.broadcast(pickle.dumps(METHODS["box_tree_single_run"](matrix(rows["vec"]), rows["vec_id"].to_numpy(np.int64))))

    class Probe:
        def __init__(self) -> None:
            self.tree = pickle.loads(tree.value)

        def eval(self, q, k):  # noqa: ANN001, ANN202
            ids, dist, _ = self.tree.search(np.array(q, dtype=np.float64), k)
            for rank, (vec_id, d) in enumerate(zip(ids, dist, strict=True), start=1):
                yield rank, int(vec_id), round(float(d), 6)

    spark.udtf.register(name, udtf(Probe, returnType="rank int, vec_id long, dist double"))
