"""The medoid clustering of a whole table: every round goes over all rows, which stay with their workers."""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import distances
from .clusterers import MedoidClusterer, offset_to, pick_dims, picked_dims

#: Rows that a block offers in each pass as the next ones of the rows spread out.
OFFERED = 64


def blocks_of(vectors: DataFrame) -> DataFrame:
    """(n, ids, x): batches of vectors as bytes."""
    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in parts:
            if len(pdf):
                yield pd.DataFrame({"n": [len(pdf)], "ids": [pdf["vec_id"].to_numpy(np.int64).tobytes()], "x": [np.stack(pdf["vec"].to_numpy()).astype(np.float64).tobytes()]})

    return vectors.select("vec_id", "vec").mapInPandas(run, "n long, ids binary, x binary")


def each(blocks: DataFrame, look: Callable[[np.ndarray, np.ndarray], object]) -> list:
    """look(ids, x) of every block: one small result each."""
    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in parts:
            for n, ids, x in zip(pdf["n"], pdf["ids"], pdf["x"], strict=True):
                yield pd.DataFrame({"found": [pickle.dumps(look(np.frombuffer(ids, np.int64), np.frombuffer(x).reshape(int(n), -1)))]})

    return [pickle.loads(r.found) for r in blocks.mapInPandas(run, "found binary").collect()]


def summed(blocks: DataFrame, look: Callable[[np.ndarray, np.ndarray], tuple]) -> list:
    """The sums over all blocks of what look(ids, x) gives."""
    return [np.sum(own, axis=0) for own in zip(*each(blocks, look), strict=True)]


def offsets_to(x: np.ndarray, medoids: np.ndarray, dims: list[np.ndarray]) -> np.ndarray:
    """Mean absolute offset to each medoid over its dimensions, medoids x rows."""
    turned = np.ascontiguousarray(x.T)
    return np.stack([offset_to(turned, m, s) for m, s in zip(medoids, dims, strict=True)])


def spread_out(blocks: DataFrame, first: int, count: int) -> np.ndarray:
    """The vectors of `count` rows spread out greedily from the one of id `first`, ties to the smaller id.

    In a pass each block offers its farthest rows. What a row is away from those chosen only shrinks, so the next rows are
    among the offered as long as these are farther than every row that was held back.
    """
    chosen = [next(v for v in each(blocks, lambda ids, x: x[ids == first]) if len(v))[0]]
    while len(chosen) < count:
        so_far = list(chosen)

        def offer(ids: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
            near = np.min([distances(c, x) for c in so_far], axis=0)  # noqa: B023
            order = np.lexsort((ids, -near))
            own = order[:OFFERED]
            return ids[own], near[own], x[own], float(near[order[OFFERED]]) if len(order) > OFFERED else -np.inf

        offers = each(blocks, offer)
        ids, near, x = (np.concatenate([o[i] for o in offers]) for i in range(3))
        order, held_back = np.argsort(ids), max(o[3] for o in offers)
        near, x, new = near[order], x[order], True
        while len(chosen) < count and (new or near.max() > held_back):
            i, new = int(near.argmax()), False
            chosen.append(x[i])
            near = np.minimum(near, distances(x[i], x))
            near[i] = -np.inf
    return np.stack(chosen)


def fit_table(vectors: DataFrame, by: MedoidClusterer, seed: int) -> DataFrame:
    """(vec_id, cluster_no): the clustering of all rows as `by.fit` makes it of a set that it holds as a whole, without its sample of rows; outliers are left out.

    The clusters are numbered from 1 by their medoids. The driver holds the medoids and those that may replace them.
    """
    blocks = blocks_of(vectors).persist()
    try:
        n = int(blocks.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0])
        if not n:
            return vectors.select("vec_id", F.lit(0).alias("cluster_no")).limit(0)
        return assigned(vectors, by, *_medoids(blocks, n, by, np.random.default_rng(seed)))
    finally:
        blocks.unpersist()


def _medoids(blocks: DataFrame, n: int, by: MedoidClusterer, rng: np.random.Generator) -> tuple[np.ndarray, list[np.ndarray]]:
    """The medoids after the last round and their dimensions."""
    k = by.count_for(n)
    rows = blocks.mapInPandas(lambda parts: (pd.DataFrame({"vec_id": np.frombuffer(ids, np.int64)}) for pdf in parts for ids in pdf["ids"]), "vec_id long")
    pool = spread_out(blocks, rows.orderBy("vec_id").offset(int(rng.integers(n))).first().vec_id, min(n, 5 * k))
    d = pool.shape[1]
    total = max(2 * k, k * min(by.avg_dims, d))
    between = np.stack([distances(p, pool) for p in pool])
    mean = summed(blocks, lambda ids, x: (x.sum(axis=0),))[0] / n
    wide = summed(blocks, lambda ids, x: (np.abs(x - mean).sum(axis=0),))[0] / n

    now = rng.permutation(len(pool))[:k]
    best: tuple | None = None
    idle, radii, near = 0, np.full(len(pool), np.nan), np.zeros(pool.shape)
    for _ in range(by.max_rounds):
        apart = between[now[:, None], now]
        apart[np.arange(k), np.arange(k)] = np.inf
        radius = apart.min(axis=1)
        if len(new := np.flatnonzero(radii[now] != radius)):  # a round replaces few medoids
            near[now[new]] = _near_offsets(blocks, pool[now[new]], radius[new])
            radii[now[new]] = radius[new]
        chosen = [np.flatnonzero(c) for c in picked_dims(by._compaction(near[now], wide), total)]
        sizes, cost = _cost(blocks, pool[now], chosen)
        if best is None or cost / n < best[0]:
            best, idle = (cost / n, now.copy(), chosen, sizes), 0
        else:
            idle += 1
        if idle >= by.patience or len(pool) <= k:
            break
        poor, unused = best[3] < 0.1 * n / k, np.ones(len(pool), bool)
        poor[best[3].argmin()], unused[best[1]] = True, False
        bad, free = np.flatnonzero(poor), np.flatnonzero(unused)
        now = best[1].copy()
        put = rng.permutation(free)[: len(bad)]
        now[bad[: len(put)]] = put

    medoids, chosen, sizes = pool[best[1]], best[2], best[3]

    def around(ids: np.ndarray, x: np.ndarray) -> tuple[np.ndarray]:
        owner = offsets_to(x, medoids, chosen).argmin(axis=0)
        return (np.stack([np.abs((x[owner == i] if sizes[i] else x) - m).sum(axis=0) for i, m in enumerate(medoids)]),)

    offsets = summed(blocks, around)[0] / np.where(sizes > 0, sizes, n)[:, None]
    return medoids, pick_dims(by._compaction(offsets, wide), total)


def _near_offsets(blocks: DataFrame, medoids: np.ndarray, radius: np.ndarray) -> np.ndarray:
    """Mean absolute offsets, by dimension, of the rows within each medoid's radius."""
    def look(ids: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        own = [x[distances(m, x) <= r] - m for m, r in zip(medoids, radius, strict=True)]
        return np.array([len(o) for o in own]), np.stack([np.abs(o).sum(axis=0) for o in own])

    count, total = summed(blocks, look)
    return total / count[:, None]


def _cost(blocks: DataFrame, medoids: np.ndarray, dims: list[np.ndarray]) -> tuple[np.ndarray, float]:
    """(rows of each medoid, sum over all rows of the mean offset to their medoid's centroid)."""
    k = len(medoids)

    def centre(ids: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        member = (offsets_to(x, medoids, dims).argmin(axis=0)[None] == np.arange(k)[:, None]).astype(np.float64)
        return member.sum(axis=1), member @ x

    count, total = summed(blocks, centre)
    centres = total / np.maximum(1, count)[:, None]

    def apart(ids: np.ndarray, x: np.ndarray) -> tuple[float]:
        owner = offsets_to(x, medoids, dims).argmin(axis=0)
        return (sum(float(np.abs(x[owner == i][:, s] - centres[i][s]).sum()) / len(s) for i, s in enumerate(dims)),)

    return count, float(summed(blocks, apart)[0])


def assigned(vectors: DataFrame, by: MedoidClusterer, medoids: np.ndarray, dims: list[np.ndarray]) -> DataFrame:
    """Every row's medoid, counted from 1, without the rows beyond all medoids' spheres of influence."""
    k = len(medoids)
    sphere = np.where(np.eye(k, dtype=bool), np.inf, offsets_to(medoids, medoids, dims).T).min(axis=0)

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in parts:
            if len(pdf):
                off = offsets_to(np.stack(pdf["vec"].to_numpy()).astype(np.float64), medoids, dims)
                inside = (off <= sphere[:, None]).any(axis=0) if by.allow_outliers and k > 1 else np.ones(len(pdf), bool)
                yield pd.DataFrame({"vec_id": pdf["vec_id"][inside], "cluster_no": off.argmin(axis=0)[inside] + 1})

    return vectors.select("vec_id", "vec").mapInPandas(run, "vec_id long, cluster_no int")
