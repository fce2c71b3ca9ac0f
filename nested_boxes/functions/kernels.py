"""numpy forms of distances, gaps and bounds. Objects are rows of a float64 matrix."""

from __future__ import annotations

from itertools import compress

import numpy as np

#: Slack for pruning: results are ranked by distances rounded to nine places.
SLACK = 1e-9


#: Cells (queries x dimensions of boxes) that are worked on at once.
CELLS = 1 << 15


def distances(q: np.ndarray, x: np.ndarray, p: float = 2.0) -> np.ndarray:
    """L_p distances of one query to all rows; p may be infinity."""
    d = np.abs(x - q)
    if p == 2.0:
        return np.sqrt(np.einsum("ij,ij->i", d, d))
    if np.isinf(p):
        return d.max(axis=1) if x.shape[1] else np.zeros(len(x))
    return (d**p).sum(axis=1) ** (1.0 / p)


class Boxes:
    """The boxes of one inner node: each with its own dimensions and bounds."""

    def __init__(self, dims: list[np.ndarray], low: list[np.ndarray], up: list[np.ndarray]):
        self.dims, self.low, self.up = list(dims), list(low), list(up)
        self._flat()

    def _flat(self) -> None:
        self.sizes = np.array([len(d) for d in self.dims], np.int64)
        some = [d for d in self.dims if len(d)]
        self.flat_dims = np.concatenate(some) if some else np.zeros(0, np.int64)
        self.flat_low = np.concatenate([x for x in self.low if len(x)]) if some else np.zeros(0)
        self.flat_up = np.concatenate([x for x in self.up if len(x)]) if some else np.zeros(0)
        self._start()

    def _start(self) -> None:
        self.full = np.flatnonzero(self.sizes)
        self.starts = np.concatenate([[0], np.cumsum(self.sizes[self.full])])[:-1].astype(np.int64)

    def __len__(self) -> int:
        return len(self.dims)

    def replace(self, keep: np.ndarray, new: Boxes) -> None:
        """Only the boxes to keep, with new ones behind them."""
        cells = np.repeat(keep, self.sizes)
        for name in ("dims", "low", "up"):
            setattr(self, name, [*compress(getattr(self, name), keep), *getattr(new, name)])
        for name in ("flat_dims", "flat_low", "flat_up"):
            setattr(self, name, np.concatenate([getattr(self, name)[cells], getattr(new, name)]))
        self.sizes = np.concatenate([self.sizes[keep], new.sizes])
        self._start()

    def gaps(self, q: np.ndarray, p: float = 2.0) -> np.ndarray:
        """Least possible distance from q to any object in each box; a box without dimensions bounds nothing."""
        out = np.zeros(len(self.dims))
        if len(self.full):
            v = q[self.flat_dims]
            miss = np.maximum(np.maximum(self.flat_low - v, v - self.flat_up), 0.0)
            if np.isinf(p):
                out[self.full] = np.maximum.reduceat(miss, self.starts)
            else:
                out[self.full] = np.sqrt(np.add.reduceat(miss * miss, self.starts)) if p == 2.0 else np.add.reduceat(miss**p, self.starts) ** (1.0 / p)
        return out

    def gaps_of_many(self, queries: np.ndarray, p: float = 2.0) -> np.ndarray:
        """`gaps` of every query, as rows."""
        out, step = np.zeros((len(queries), len(self.dims))), max(1, CELLS // max(1, len(self.flat_dims)))
        if len(queries) > step:  # parts that stay in the cache
            for i in range(0, len(queries), step):
                out[i : i + step] = self.gaps_of_many(queries[i : i + step], p)
        elif len(self.full) and len(queries):
            v = queries[:, self.flat_dims]
            miss = np.maximum(np.maximum(self.flat_low - v, v - self.flat_up), 0.0)
            if np.isinf(p):
                out[:, self.full] = np.maximum.reduceat(miss, self.starts, axis=1)
            else:
                out[:, self.full] = np.add.reduceat(miss * miss if p == 2.0 else miss**p, self.starts, axis=1) ** (1.0 / p)
        return out

    @property
    def effort(self) -> int:
        """Dimensions touched when all gaps are taken."""
        return int(self.sizes.sum())

    def fit(self, i: int, x: np.ndarray) -> None:
        """Tight bounds around the given objects, in the box's own dimensions."""
        self.low[i], self.up[i] = bounds_of(x, self.dims[i])
        self._flat()

    def stretch(self, i: int, x: np.ndarray) -> None:
        own = x[self.dims[i]]
        if len(own):
            self.low[i], self.up[i] = np.minimum(self.low[i], own), np.maximum(self.up[i], own)
            at = self.starts[np.searchsorted(self.full, i)]
            self.flat_low[at : at + len(own)], self.flat_up[at : at + len(own)] = self.low[i], self.up[i]

    def growth(self, i: int, x: np.ndarray, domain: np.ndarray) -> float:
        """Volume ratio of the box with and without x; zero widths count as a billionth of the domain."""
        eps = 1e-9 * np.maximum(domain[self.dims[i]], 1e-300)
        before = self.up[i] - self.low[i] + eps
        after = np.maximum(self.up[i], x[self.dims[i]]) - np.minimum(self.low[i], x[self.dims[i]]) + eps
        return float(np.exp(np.sum(np.log(after) - np.log(before))))


class RotatedBoxes(Boxes):
    """Boxes in axes of their own: the directions of least variance of each cluster, as many as it has dimensions.

    Axes are orthonormal, so a gap in them never exceeds the Euclidean distance; each box needs a transform of the query.
    """

    @classmethod
    def around(cls, groups: list[np.ndarray], dims: list[np.ndarray]) -> RotatedBoxes:
        axes = []
        for x, s in zip(groups, dims, strict=True):
            centred = x - x.mean(axis=0)
            axes.append(np.linalg.eigh(centred.T @ centred)[1][:, : len(s)])
        ends = [bounds_of(x @ a, np.arange(a.shape[1])) for x, a in zip(groups, axes, strict=True)]
        out = cls(dims, [e[0] for e in ends], [e[1] for e in ends])
        out.axes = axes
        return out

    @property
    def effort(self) -> int:
        return int(sum(a.size for a in self.axes))

    def gaps_of_many(self, queries: np.ndarray, p: float = 2.0) -> np.ndarray:
        if p != 2.0:
            raise ValueError("rotated boxes bound Euclidean distances only")
        out = np.zeros((len(queries), len(self.dims)))
        for i, (a, lo, up) in enumerate(zip(self.axes, self.low, self.up, strict=True)):
            if len(lo) and len(queries):
                y = queries @ a
                miss = np.maximum(np.maximum(lo - y, y - up), 0.0)
                out[:, i] = np.sqrt(np.einsum("ij,ij->i", miss, miss))
        return out

    def gaps(self, q: np.ndarray, p: float = 2.0) -> np.ndarray:
        if p != 2.0:
            raise ValueError("rotated boxes bound Euclidean distances only")
        return np.array([np.sqrt((np.maximum(np.maximum(lo - y, y - up), 0.0) ** 2).sum()) if len(lo) else 0.0 for lo, up, y in zip(self.low, self.up, (q @ a for a in self.axes), strict=True)])

    def fit(self, i: int, x: np.ndarray) -> None:
        self.low[i], self.up[i] = bounds_of(x @ self.axes[i], np.arange(self.axes[i].shape[1]))

    def stretch(self, i: int, x: np.ndarray) -> None:
        y = x @ self.axes[i]
        self.low[i], self.up[i] = np.minimum(self.low[i], y), np.maximum(self.up[i], y)

    def growth(self, i: int, x: np.ndarray, domain: np.ndarray) -> float:
        y, eps = x @ self.axes[i], 1e-9 * max(float(domain.max(initial=0.0)), 1e-300)
        return float(np.exp(np.sum(np.log(np.maximum(self.up[i], y) - np.minimum(self.low[i], y) + eps) - np.log(self.up[i] - self.low[i] + eps))))


def bounds_of(x: np.ndarray, dims: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return x[:, dims].min(axis=0), x[:, dims].max(axis=0)


class Best:
    """The k best (distance, id), ties by id."""

    def __init__(self, k: int, limit: float = np.inf):
        self.k, self.ids, self.dist, self.start = k, np.zeros(0, np.int64), np.zeros(0), limit

    @property
    def limit(self) -> float:
        return min(self.start, float(self.dist[-1]) if len(self.dist) >= self.k else np.inf)

    def add(self, ids: np.ndarray, dist: np.ndarray) -> None:
        ids, dist = np.concatenate([self.ids, ids]), np.concatenate([self.dist, dist])
        own = np.lexsort((ids, np.round(dist, 9)))[: self.k]
        self.ids, self.dist = ids[own], dist[own]


#: Products (queries x objects) that are held at once.
PRODUCTS = 1 << 19


class ManyBest:
    """`Best` of many queries that meet objects in groups; one matrix product rules out what cannot be among a query's k."""

    def __init__(self, queries: np.ndarray, k: int, p: float = 2.0):
        self.q, self.k, self.p = np.asarray(queries, np.float64), k, p
        self.square = np.einsum("ij,ij->i", self.q, self.q)
        self.dist, self.ids = np.full((len(self.q), k), np.inf), np.full((len(self.q), k), np.iinfo(np.int64).max)

    @property
    def limit(self) -> np.ndarray:
        return self.dist[:, -1]

    def add(self, own: np.ndarray, ids: np.ndarray, x: np.ndarray) -> None:
        """Objects for the queries in the places `own`."""
        step = max(1, PRODUCTS // max(1, len(x)))
        square = np.einsum("ij,ij->i", x, x)
        for i in range(0, len(own), step):
            some = own[i : i + step]
            if self.p == 2.0:
                # a square is off by no more than a few roundings of its parts
                slack = 1e-13 * x.shape[1] * (self.square[some] + square.max(initial=0.0))
                most = np.where(np.isfinite(self.limit[some]), (self.limit[some] + 2 * SLACK) ** 2 + slack, np.inf)
                near = square[None] - 2 * (self.q[some] @ x.T)
                new = np.flatnonzero(np.isinf(most))
                if len(new) and len(x) > 4 * self.k:  # what is beyond the k-th of a part of the group is none of the k
                    kth = np.partition(near[new, : max(4 * self.k, 256)], self.k - 1, axis=1)[:, self.k - 1] + self.square[some[new]]
                    most[new] = (np.sqrt(np.maximum(kth + slack[new], 0.0)) + 2 * SLACK) ** 2 + slack[new]
                at, row = np.nonzero(near <= (most - self.square[some])[:, None])
                d = np.concatenate([distances_between(self.q[some[at[j : j + step * 8]]], x[row[j : j + step * 8]]) for j in range(0, len(at), step * 8)]) if len(at) else np.zeros(0)
            else:
                at, row = np.divmod(np.arange(len(some) * len(x)), len(x))
                d = np.concatenate([distances(self.q[j], x, self.p) for j in some])
            self._merge(some[at], ids[row], d)

    def _merge(self, q: np.ndarray, ids: np.ndarray, d: np.ndarray) -> None:
        own = np.unique(q)
        if not len(own):
            return
        q = np.concatenate([q, np.repeat(own, self.k)])
        ids, d = np.concatenate([ids, self.ids[own].reshape(-1)]), np.concatenate([d, self.dist[own].reshape(-1)])
        order = np.lexsort((ids, np.round(d, 9), q))
        place = np.arange(len(q)) - np.searchsorted(q[order], q[order])
        kept, place = order[place < self.k], place[place < self.k]
        self.ids[q[kept], place], self.dist[q[kept], place] = ids[kept], d[kept]

    def found(self) -> list[tuple[np.ndarray, np.ndarray]]:
        """(ids, distances) of every query."""
        size = np.isfinite(self.dist).sum(axis=1)
        return [(i[:n], d[:n]) for i, d, n in zip(self.ids, self.dist, size, strict=True)]


def distances_between(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """L2 distance of each row to the other's."""
    d = np.abs(b - a)
    return np.sqrt(np.einsum("ij,ij->i", d, d))


def pair_scalars(a: np.ndarray, b: np.ndarray) -> dict[str, np.ndarray]:
    """l1, l2, l3, linf, dot and cosine of the rows of b (rows) with those of a (columns), each a left fold over the dimensions as the column forms are."""
    at, out = np.ascontiguousarray(a.T), {n: np.empty((len(b), len(a))) for n in ("l1", "l2", "l3", "linf", "dot", "cosine")}
    with np.errstate(all="ignore"):
        own = np.sqrt((at * at).sum(axis=0))
        for i, v in enumerate(b):
            off = np.abs(at - v[:, None])
            square = off * off
            out["l1"][i], out["linf"][i] = off.sum(axis=0), off.max(axis=0, initial=0.0)
            out["l2"][i], out["l3"][i] = np.sqrt(square.sum(axis=0)), (square * off).sum(axis=0) ** (1.0 / 3)
            out["dot"][i] = (at * v[:, None]).sum(axis=0)
            out["cosine"][i] = out["dot"][i] / (own * np.sqrt((v * v)[:, None].sum(axis=0)))
    return out


def beyond(bound: np.ndarray | float, limit: float) -> np.ndarray | bool:
    """Whether a lower bound is surely above the limit."""
    return bound > limit + SLACK * (1.0 + limit) if np.isfinite(limit) else bound > limit
