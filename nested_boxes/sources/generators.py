"""Planted nested subspace clusters, shifted replicas, subsets and query samples, all by integer hashes that other engines can replay."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

P = 2147483647
#: Share of the dimensions that are narrow somewhere on an object's path, shared out among the levels.
RELEVANT = 0.9


def unit_hash(key: Column, j: Column | int, seed: int = 42) -> Column:
    """A number in [0, 1) from two integers: squaring rounds modulo a prime."""
    j = F.lit(j) if isinstance(j, int) else j
    key = F.pmod(key.cast("long"), F.lit(P))  # packed ids would overflow
    x = key * 69621 + j.cast("long") * 16807 + seed
    for extra in (None, key + j.cast("long") * 7, None):
        x = x % P
        x = (x * x) % P + 12345
        if extra is not None:
            x = x + extra
    return (x % P) / float(P)


def unit_hash_np(key: np.ndarray, j: int, seed: int = 42) -> np.ndarray:
    """The same in numpy."""
    key = key % P
    x = key * 69621 + j * 16807 + seed
    for extra in (0, key + j * 7, 0):
        x = x % P
        x = (x * x) % P + 12345 + extra
    return (x % P) / float(P)


def planted_points(key: np.ndarray, d: int = 64, clusters: int = 16, depth: int = 4, noise: float = 0.05, dims: float | None = None, width: float = 0.06, seed: int = 42) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(vectors, path, level from which on the object is noise) of objects."""
    dims = RELEVANT * d / depth if dims is None else dims
    paths = [np.floor(unit_hash_np(key, 1000, seed) * clusters).astype(np.int64)]
    for level in range(2, depth + 1):
        paths.append(paths[-1] * 2 + (unit_hash_np(key, 1000 + level, seed) >= 0.5) + clusters * 64)
    free = np.full(len(key), depth + 1)
    for level in range(depth, 0, -1):
        free[unit_hash_np(key, 2000 + level, seed) < noise] = level
    x = np.stack([unit_hash_np(key, j, seed) for j in range(d)], axis=1)
    for level, path in enumerate(paths, start=1):
        for j in range(d):
            tight = (unit_hash_np(path, 3000 + level * 200 + j, seed) < dims / d) & (level < free)
            low = unit_hash_np(path, 6000 + j, seed) * (1 - width)
            x[:, j] = np.where(tight, low + width * unit_hash_np(key, 9000 + j, seed), x[:, j])
    return x, paths[-1], free


def planted_hierarchy(spark: SparkSession, n: int = 10_000, d: int = 64, clusters: int = 16, depth: int = 4, noise: float = 0.05, dims: float | None = None, width: float = 0.06, seed: int = 42) -> DataFrame:
    """(vec_id, vec, path, noise_level): clusters split in two at each level and get narrow intervals in `dims` dimensions (on average) more.

    A level's dimensions and interval belong to the cluster's path; a share of the objects is released from each level on
    and uniform from there. Everything is a hash of (object, dimension) or (path, dimension).
    """
    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in parts:
            key = pdf["id"].to_numpy(np.int64)
            x, path, free = planted_points(key, d, clusters, depth, noise, dims, width, seed)
            yield pd.DataFrame({"vec_id": key, "vec": list(x), "path": path, "noise_level": free})

    return spark.range(n).mapInPandas(run, "vec_id long, vec array<double>, path long, noise_level int")


def shift_replicas(vectors: DataFrame, x: int, step: int, d: int, low: list[float], high: list[float], seed: int = 42) -> DataFrame:
    """x+1 copies of every vector, the i-th moved i*step dimensions to the right in d + x*step; other cells are uniform over the source's range."""
    total = d + x * step

    def fill(j: Column) -> Column:
        """A hashed value in the range of source column (place modulo d)."""
        place = F.pmod(j, F.lit(d))
        lows, highs = F.array(*map(F.lit, low)), F.array(*map(F.lit, high))
        return F.get(lows, place) + (F.get(highs, place) - F.get(lows, place)) * unit_hash(F.col("vec_id") * (x + 1) + F.col("copy"), j, seed)

    copies = vectors.select("vec_id", "vec", F.explode(F.sequence(F.lit(0), F.lit(x))).alias("copy"))
    at = F.col("copy") * step
    return copies.select((F.col("vec_id") * (x + 1) + F.col("copy")).alias("vec_id"), F.transform(F.sequence(F.lit(0), F.lit(total - 1)), lambda j: F.when((j >= at) & (j < at + d), F.get(F.col("vec"), j - at)).otherwise(fill(j))).alias("vec"))


def take_dims(vectors: DataFrame, n: int) -> DataFrame:
    return vectors.withColumn("vec", F.slice("vec", 1, n))


def by_hash(vectors: DataFrame, n: int, seed: int = 42, key: str = "vec_id") -> DataFrame:
    """n rows in hash order: a replayable uniform subset (a sampling operator)."""
    return vectors.orderBy(unit_hash(F.col(key), 1, seed), key).limit(n)


def sample_queries(vectors: DataFrame, n: int = 100, seed: int = 7) -> DataFrame:
    """Queries drawn like the data: (q_id, q_vec)."""
    return by_hash(vectors, n, seed).select(F.col("vec_id").alias("q_id"), F.col("vec").alias("q_vec"))
