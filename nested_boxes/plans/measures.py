"""Cost and information measures."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def query_costs(found: DataFrame) -> DataFrame:
    """(q_id, n_region, n_reduced, n_object, n_calc) from the rows of `search_in_buckets`."""
    by_bucket = found.groupBy("q_id", "n_region", "n_reduced", "n_object").agg(F.count("*").alias("rows"))
    return by_bucket.groupBy("q_id").agg(*(F.sum(c).alias(c) for c in ("n_region", "n_reduced", "n_object"))).withColumn("n_calc", F.col("n_region") + F.col("n_reduced") + F.col("n_object"))


def cost_report(found: DataFrame, n: int) -> DataFrame:
    """One row from the rows of `search_in_buckets`: mean, least, greatest calculations by query, their share of a scan and the speed-up over it."""
    q = query_costs(found)
    return q.agg(F.count("*").alias("n_queries"), F.avg("n_calc").alias("avg_calc"), F.min("n_calc").alias("min_calc"), F.max("n_calc").alias("max_calc"), F.coalesce(F.stddev_pop("n_calc"), F.lit(0.0)).alias("std_calc"), F.avg("n_region").alias("avg_region"), F.avg("n_reduced").alias("avg_reduced"), F.avg("n_object").alias("avg_object"), (F.avg("n_calc") / max(1, n)).alias("relative_cost"), (max(1, n) / F.greatest(F.avg("n_calc"), F.lit(1e-9))).alias("speed_up"))


def collected_report(found: pd.DataFrame, truth: pd.DataFrame, n: int, k: int) -> dict[str, float | None]:
    """`cost_report` and `recall_at_k` of the collected rows of `search_in_buckets`, k for each query and bucket."""
    def pairs(rows: pd.DataFrame) -> pd.MultiIndex:
        order = np.lexsort((rows["vec_id"], np.round(rows["raw"], 9), rows["q_id"]))
        rows = rows.iloc[order][["q_id", "vec_id"]]
        return pd.MultiIndex.from_frame(rows[rows.groupby("q_id").cumcount().to_numpy() < k])

    counters = ["n_region", "n_reduced", "n_object"]
    calc = found.drop_duplicates(["q_id", *counters]).groupby("q_id")[counters].sum().sum(axis=1).to_numpy()
    hit, avg = pairs(truth).isin(pairs(found)), float(calc.mean()) if len(calc) else None
    ends = {"min_calc": int(calc.min()), "max_calc": int(calc.max()), "std_calc": float(calc.std())} if len(calc) else {"min_calc": None, "max_calc": None, "std_calc": 0.0}
    return {"avg_calc": avg, **ends, "relative_cost": None if avg is None else avg / max(1, n), "recall": float(hit.mean()) if len(hit) else None, "speed_up": max(1, n) / max(avg or 0.0, 1e-9)}


def cost_spread(costs: DataFrame) -> DataFrame:
    """(builds, queries, avg_calc, min_calc, max_calc, std_calc, least_build, greatest_build, std_build) from (build, q_id, n_calc): the spread over builds and queries."""
    builds = costs.groupBy("build").agg(F.avg("n_calc").alias("mean"))
    ends = builds.agg(F.count("*").alias("builds"), F.min("mean").alias("least_build"), F.max("mean").alias("greatest_build"), F.coalesce(F.stddev_pop("mean"), F.lit(0.0)).alias("std_build"))
    whole = costs.agg(F.count("*").alias("queries"), F.avg("n_calc").alias("avg_calc"), F.min("n_calc").alias("min_calc"), F.max("n_calc").alias("max_calc"), F.coalesce(F.stddev_pop("n_calc"), F.lit(0.0)).alias("std_calc"))
    return whole.crossJoin(ends).select("builds", "queries", "avg_calc", "min_calc", "max_calc", "std_calc", "least_build", "greatest_build", "std_build")  # one row each


def moments(vectors: DataFrame) -> tuple[int, np.ndarray, np.ndarray]:
    """(n, sums, sums of products): one small matrix from each task, added up by the engine."""
    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        n, s, g = 0, None, None
        for pdf in parts:
            if len(pdf):
                x = np.stack(pdf["vec"].to_numpy()).astype(np.float64)
                n, s, g = n + len(x), x.sum(axis=0) + (0 if s is None else s), x.T @ x + (0 if g is None else g)
        if n:
            d = len(s)
            yield pd.DataFrame({"i": np.repeat(np.arange(d), d), "j": np.tile(np.arange(d), d), "g": g.reshape(-1), "s": np.repeat(s, d), "n": n})

    rows = vectors.select("vec").mapInPandas(run, "i int, j int, g double, s double, n long").groupBy("i", "j").agg(F.sum("g").alias("g"), F.sum("s").alias("s"), F.sum("n").alias("n")).toPandas()  # d*d rows
    if not len(rows):
        return 0, np.zeros(0), np.zeros((0, 0))
    d = int(rows["i"].max()) + 1
    g = np.zeros((d, d))
    g[rows["i"], rows["j"]] = rows["g"]
    s = np.zeros(d)
    s[rows["i"]] = rows["s"]
    return int(rows["n"].iloc[0]), s, g


def covariance(vectors: DataFrame, standardize: bool = False) -> np.ndarray:
    n, s, g = moments(vectors)
    c = (g - np.outer(s, s) / max(1, n)) / max(1, n - 1)
    if standardize and len(c):
        w = np.sqrt(np.maximum(np.diag(c), 1e-300))
        c = c / np.outer(w, w)
    return c


def explained_variance(vectors: DataFrame, standardize: bool = False) -> DataFrame:
    """(n_used, eigenvalue, share): share of the variance kept by the n_used strongest factors."""
    values = np.maximum(np.linalg.eigvalsh(covariance(vectors, standardize))[::-1], 0.0)
    total = values.sum() or 1.0
    share = np.cumsum(values) / total
    return vectors.sparkSession.createDataFrame([(i + 1, float(v), float(s)) for i, (v, s) in enumerate(zip(values, share, strict=True))], "n_used int, eigenvalue double, share double")


def factors_for(curve: DataFrame, share: float = 0.9) -> int:
    return int(curve.where(F.col("share") >= share - 1e-12).agg(F.min("n_used")).first()[0] or 0)


def recall_at_k(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of the true neighbours found."""
    hits = truth.select("q_id", "vec_id").join(found.select("q_id", "vec_id").withColumn("hit", F.lit(1)), ["q_id", "vec_id"], "left")
    return hits.agg(F.avg(F.coalesce("hit", F.lit(0)).cast("double")).alias("recall"))


def cluster_agreement(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(cluster_no, path, overlap, f1): each found cluster with the planted path that it fits best; both (vec_id, ...)."""
    b = truth.groupBy("path").agg(F.count("*").alias("nb"))
    both = found.join(truth, "vec_id", "left").groupBy("cluster_no", "path").agg(F.count("*").alias("overlap"))  # one pass over what was found
    both = both.withColumn("na", F.sum("overlap").over(Window.partitionBy("cluster_no")))
    scored = both.join(b, "path").withColumn("f1", 2 * F.col("overlap") / (F.col("na") + F.col("nb")))
    order = Window.partitionBy("cluster_no").orderBy(F.desc("f1"), "path")
    return scored.withColumn("r", F.row_number().over(order)).where("r = 1").select("cluster_no", "path", "overlap", "f1")
