"""Joins by distance that never compare all pairs."""

from __future__ import annotations

import functools
import itertools
import operator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import SLACK, distances_between


def spread_dims(vectors: DataFrame, m: int) -> list[int]:
    """The m dimensions of greatest variance: a grid over them separates most."""
    var = vectors.select(F.posexplode("vec").alias("dim", "v")).groupBy("dim").agg(F.round(F.var_pop("v"), 12).alias("var"))
    return [r.dim for r in var.orderBy(F.desc("var"), "dim").limit(m).collect()]


#: Width of a grid cell in radii; rows of a block, two of which meet in one task's group; products that are held at once.
WIDTH, BLOCK, PRODUCTS = 4, 4096, 1 << 19


def close_pairs(left: pd.DataFrame, right: pd.DataFrame, eps: float) -> pd.DataFrame:
    """(a_id, b_id, dist) of the rows of two blocks, each pair once; a block meets itself in pairs of ascending id."""
    columns, found = ["a_id", "b_id", "dist"], []
    if len(left) and len(right):
        x, y = (np.stack(side["vec"].to_numpy()).astype(np.float64) for side in (left, right))
        ids, others = left["vec_id"].to_numpy(np.int64), right["vec_id"].to_numpy(np.int64)
        square, turned = np.einsum("ij,ij->i", y, y), np.ascontiguousarray(-2 * y.T)
        own = np.einsum("ij,ij->i", x, x)
        # a square is off by no more than a few roundings of its parts
        most = (eps + 2 * SLACK) ** 2 + 1e-13 * (x.shape[1] + 1) * (own + square.max())
        itself, step = left["j"].iloc[0] == left["i"].iloc[0], max(1, PRODUCTS // len(y))
        for i in range(0, len(x), step):
            near = x[i : i + step] @ turned
            near += square
            at, row = np.divmod(np.flatnonzero(near <= (most - own)[i : i + step, None]), len(y))
            at += i
            if itself:
                at, row = at[ids[at] < others[row]], row[ids[at] < others[row]]
            d = distances_between(x[at], y[row])
            inside = np.round(d, 9) <= eps
            a, b = ids[at[inside]], others[row[inside]]
            found.append((np.minimum(a, b), np.maximum(a, b), np.round(d[inside], 6)))
    return pd.DataFrame(dict(zip(columns, (np.concatenate(c) for c in zip(*found, strict=True)), strict=True)) if found else {c: [] for c in columns})


def epsilon_join(vectors: DataFrame, eps: float, m: int = 3) -> DataFrame:
    """(a_id, b_id, dist) with a_id < b_id and a Euclidean distance of at most eps.

    A grid over the m dimensions of greatest variance: a vector is at home in one cell and a guest of those of its neighbours, one of each two,
    that it is within eps of. A cell's vectors are dealt by a hash over blocks of about BLOCK rows; each two blocks (home with home, home with guests) are one group, which one matrix product compares.
    """
    vectors = vectors.select("vec_id", "vec").localCheckpoint()  # read several times; freed with the frame
    dims = spread_dims(vectors, m)
    names, width = [f"c{i}" for i in range(len(dims))], WIDTH * eps if eps > 0 else 1.0
    places = [F.get("vec", F.lit(d)) / width for d in dims]
    home = vectors.select("vec_id", "vec", *(F.floor(p).alias(c) for p, c in zip(places, names, strict=True)), *(p.alias(f"p{i}") for i, p in enumerate(places)))
    reach = 1.0 / WIDTH + 1e-6  # in cells; roundings only add guests
    steps = [s for s in itertools.product((-1, 0, 1), repeat=len(dims)) if s > (0,) * len(dims)]
    close = {-1: lambda i: F.col(f"p{i}") - F.col(f"c{i}") <= reach, 0: lambda i: F.lit(True), 1: lambda i: F.col(f"c{i}") + 1 - F.col(f"p{i}") <= reach}
    cells = [F.when(functools.reduce(operator.and_, (close[v](i) for i, v in enumerate(s))), F.struct(*((F.col(f"c{i}") + v).alias(f"c{i}") for i, v in enumerate(s)))) for s in steps]
    guests = home.select("vec_id", "vec", F.explode(F.array_compact(F.array(*cells))).alias("cell")).select("vec_id", "vec", "cell.*") if dims else home.limit(0)

    def blocks(rows: DataFrame, name: str) -> DataFrame:
        """Cells of more than one block, of which there are few."""
        return rows.groupBy(*names).agg(F.ceil(F.count("*") / BLOCK).alias(name)).where(f"{name} > 1")

    def with_blocks(rows: DataFrame) -> DataFrame:
        for name, of in (("nh", home), ("ng", guests)):
            large = blocks(of, name)
            rows = rows.join(F.broadcast(large), names, "left") if names else rows.crossJoin(F.broadcast(of.agg(F.ceil((F.count("*") + 1) / BLOCK).alias(name))))  # one row
            rows = rows.withColumn(name, F.coalesce(name, F.lit(1)))
        return rows

    def block(n: str) -> Column:
        return F.pmod(F.xxhash64("vec_id"), F.col(n))

    own, other = with_blocks(home.select("vec_id", "vec", *names)).withColumn("b", block("nh")), with_blocks(guests).withColumn("b", block("ng"))
    left = own.select("vec_id", "vec", *names, F.col("b").alias("i"), F.explode(F.sequence(F.col("b"), F.col("nh") + F.col("ng") - 1)).alias("j"))
    right = own.select("vec_id", "vec", *names, F.explode(F.sequence(F.lit(0).cast("long"), F.col("b"))).alias("i"), F.col("b").alias("j"))
    right = right.unionByName(other.select("vec_id", "vec", *names, F.explode(F.sequence(F.lit(0).cast("long"), F.col("nh") - 1)).alias("i"), (F.col("nh") + F.col("b")).alias("j")))
    keys = [*names, "i", "j"]
    right = right.select(*(F.col(c).alias(f"r_{c}") for c in ("vec_id", "vec", *keys)))  # both come from the same rows
    return left.groupBy(*keys).cogroup(right.groupBy(*(f"r_{c}" for c in keys))).applyInPandas(lambda a, b: close_pairs(a, b.rename(columns=lambda c: c.removeprefix("r_")), eps), "a_id long, b_id long, dist double")
