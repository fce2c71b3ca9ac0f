"""Subspace clusterers: each gives disjoint (objects, dimensions) pairs and leaves the rest as outliers."""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import Protocol

import numpy as np


@dataclass
class SubspaceCluster:
    rows: np.ndarray
    dims: np.ndarray


@dataclass
class Clustering:
    clusters: list[SubspaceCluster]
    outliers: np.ndarray
    n: int = 0
    detail: dict = field(default_factory=dict)

    def validate_partition(self) -> None:
        rows = np.concatenate([*(c.rows for c in self.clusters), self.outliers]) if self.clusters or len(self.outliers) else np.zeros(0)
        if len(rows) != self.n or len(np.unique(rows)) != self.n:
            raise ValueError("clusters and outliers must partition the objects")


class Clusterer(Protocol):
    deterministic: bool

    def fit(self, x: np.ndarray, seed: int) -> Clustering: ...


#: Objects of a node up to which all their distances are taken at once.
NEAR = 512


def spread_out(x: np.ndarray, count: int, rng: np.random.Generator) -> tuple[np.ndarray, np.ndarray]:
    """(rows, away): rows spread out greedily from a random first one, and the distance of every row to each of them."""
    square = np.einsum("ij,ij->i", x, x)
    whole = x @ (-2 * x.T) if len(x) <= NEAR else None
    chosen, away = [int(rng.integers(len(x)))], []
    while True:
        i = chosen[-1]
        own = x @ (-2 * x[i]) if whole is None else whole[i].copy()
        own += square
        own += square[i]
        np.maximum(own, 0.0, out=own)
        np.sqrt(own, out=own)
        own[i] = 0.0
        away.append(own)
        nearest = own if len(away) == 1 else np.minimum(nearest, own)
        if len(chosen) == min(count, len(x)):
            return np.array(chosen), np.stack(away)
        chosen.append(int(nearest.argmax()))


def farthest_first(x: np.ndarray, count: int, rng: np.random.Generator) -> np.ndarray:
    return spread_out(x, count, rng)[0]


def picked_dims(offsets: np.ndarray, total: int) -> np.ndarray:
    """Which dimensions each medoid gets: two of least standardised offset for each, then the least over all until `total` are used."""
    k, d = offsets.shape
    apart = offsets - np.add.reduce(offsets, axis=1, keepdims=True) / d
    spread = np.sqrt(np.add.reduce(apart * apart, axis=1, keepdims=True) / d)
    z = np.where(spread > 0, apart / np.where(spread > 0, spread, 1.0), 0.0)
    z = np.round(z, 9)
    order = np.argsort(z, axis=1, kind="stable")
    chosen = np.zeros((k, d), bool)
    chosen[np.arange(k)[:, None], order[:, : min(2, d)]] = True
    extra = min(total, k * d) - int(np.count_nonzero(chosen))
    if extra > 0:
        rest = np.where(chosen, np.inf, z).reshape(-1)
        last = np.partition(rest, extra - 1)[extra - 1]
        flat = chosen.reshape(-1)
        ties = np.flatnonzero(rest == last)
        below = rest < last
        flat[ties[: extra - int(np.count_nonzero(below))]] = True
        flat[below] = True
    return chosen


def picked_dims_of_many(offsets: np.ndarray, total: int) -> np.ndarray:
    """`picked_dims` of several sets of medoids, fits x medoids x dimensions."""
    m, k, d = offsets.shape
    apart = offsets - np.add.reduce(offsets, axis=2, keepdims=True) / d
    spread = np.sqrt(np.add.reduce(apart * apart, axis=2, keepdims=True) / d)
    z = np.where(spread > 0, apart / np.where(spread > 0, spread, 1.0), 0.0)
    z = np.round(z, 9)
    fit, slot = np.arange(m)[:, None], np.arange(k)[None]
    for _ in range(min(2, d)):
        z[fit, slot, z.argmin(axis=2)] = np.inf
    chosen = np.isinf(z)
    extra = min(total, k * d) - min(2, d) * k
    if extra > 0:
        rest, flat = z.reshape(m, -1), chosen.reshape(m, -1)
        last = np.partition(rest, extra - 1, axis=1)[:, extra - 1 : extra]
        below, ties = rest < last, rest == last
        flat |= below | (ties & (np.cumsum(ties, axis=1) <= extra - np.count_nonzero(below, axis=1)[:, None]))
    return chosen


def pick_dims(offsets: np.ndarray, total: int) -> list[np.ndarray]:
    return [np.flatnonzero(c) for c in picked_dims(offsets, total)]


#: Cells up to which objects are set against their centroids as a whole, not cluster by cluster.
WHOLE = 1 << 15
#: Rows that are turned, dimension by dimension, at once.
TURNED = 4096


def mean_offsets(x: np.ndarray, medoids: np.ndarray, dims: list[np.ndarray]) -> np.ndarray:
    """Mean absolute offset of every row to every medoid over the medoid's own dimensions."""
    out = np.empty((len(x), len(medoids)))
    for i in range(0, len(x), TURNED):
        turned = np.ascontiguousarray(x[i : i + TURNED].T)
        for j, (m, s) in enumerate(zip(medoids, dims, strict=True)):
            out[i : i + TURNED, j] = offset_to(turned, m, s)
    return out


def offset_to(turned: np.ndarray, medoid: np.ndarray, dims: np.ndarray) -> np.ndarray:
    """Mean absolute offset to one medoid over its dimensions, of objects that are columns."""
    off = turned[dims]
    off -= medoid[dims][:, None]
    np.abs(off, out=off)
    return np.add.reduce(off, axis=0) / len(dims)


class Rounds:
    """What the rounds of one fit share: a round replaces few medoids, the others' offsets stay as they are."""

    def __init__(self, x: np.ndarray, pool: np.ndarray):
        self.x, self.pool, self.turned = x, pool, np.ascontiguousarray(x.T)
        self.radius, self.offsets = np.full(len(pool), np.nan), np.zeros(pool.shape)
        self.dims, self.off = np.zeros(pool.shape, bool), np.zeros((len(pool), len(x)))

    def near_offsets(self, now: np.ndarray, radius: np.ndarray, away: np.ndarray) -> np.ndarray:
        """Mean absolute offsets, by dimension, of the objects within each medoid's radius."""
        for i in np.flatnonzero(self.radius[now] != radius):
            p = now[i]
            own = self.x[away[p] <= radius[i]]
            own -= self.pool[p]
            self.radius[p], self.offsets[p] = radius[i], np.add.reduce(np.abs(own, out=own), axis=0) / len(own)
        return self.offsets[now]

    def owners(self, now: np.ndarray, chosen: np.ndarray) -> np.ndarray:
        """The medoid of least mean offset over its dimensions, of every object."""
        for i in np.flatnonzero((self.dims[now] != chosen).any(axis=1)):
            p = now[i]
            self.dims[p], self.off[p] = chosen[i], offset_to(self.turned, self.pool[p], np.flatnonzero(chosen[i]))
        return self.off[now].argmin(axis=0)


#: Cells (objects x dimensions) of the fits that go through their rounds together.
TOGETHER = 1 << 16


class ManyFits:
    """Fits of `MedoidClusterer` that go through their rounds side by side, with the results of `fit`.

    A node may have several fits; all of them have as many medoids and spread out rows. Nodes are padded to the largest.
    """

    def __init__(self, by: MedoidClusterer, tasks: list[tuple[np.ndarray, list[int]]], k: int, pool: int):
        self.by, self.k, self.p, self.d = by, k, pool, tasks[0][0].shape[1]
        self.of = np.repeat(np.arange(len(tasks)), [len(seeds) for _, seeds in tasks])
        self.rngs = [np.random.default_rng(s) for _, seeds in tasks for s in seeds]
        sizes = np.array([len(x) for x, _ in tasks])
        self.n, self.m, self.size = int(sizes.max()), len(self.of), sizes[self.of]
        self.x = np.zeros((len(tasks), self.n, self.d))
        for i, (x, _) in enumerate(tasks):
            self.x[i, : len(x)] = x
        self.turned = np.ascontiguousarray(self.x.transpose(0, 2, 1)).reshape(-1, self.n)
        self.inside = np.arange(self.n)[None] < sizes[:, None]
        self.wide = np.stack([np.abs(x - x.mean(axis=0)).mean(axis=0) for x, _ in tasks])[self.of]
        self.total = max(2 * k, k * min(by.avg_dims, self.d))
        self._spread_out()

    def _spread_out(self) -> None:
        """Rows spread out greedily from a random first one, and the distance of every row of the node to each of them."""
        n, fits = self.n, np.arange(self.m)
        square = np.where(self.inside, np.einsum("nij,nij->ni", self.x, self.x), np.inf)
        own_square, whole = square[self.of], None
        if n <= NEAR:
            whole = self.x @ (-2 * self.x.transpose(0, 2, 1))
            whole += square[:, None]
            whole += np.where(self.inside, square, 0.0)[:, :, None]
            np.sqrt(np.maximum(whole, 0.0, out=whole), out=whole)
            whole[:, np.arange(n), np.arange(n)] = 0.0
        ends = np.searchsorted(self.of, np.arange(len(self.x) + 1))
        self.rows, self.away = np.empty((self.m, self.p), np.int64), np.empty((self.m, self.p, n))
        last = np.array([int(r.integers(int(s))) for r, s in zip(self.rngs, self.size, strict=True)])
        nearest = np.where(self.inside, np.inf, -1.0)[self.of]
        for i in range(self.p):
            self.rows[:, i] = last
            if whole is not None:
                own = whole[self.of, last]
            else:
                own = np.concatenate([(self.x[j] @ (-2 * self.x[j, last[a:b]].T)).T for j, (a, b) in enumerate(zip(ends[:-1], ends[1:], strict=True))])
                own += own_square
                own += own_square[fits, last][:, None]
                np.sqrt(np.maximum(own, 0.0, out=own), out=own)
                own[fits, last] = 0.0
            self.away[:, i] = own
            np.minimum(nearest, own, out=nearest)
            last = nearest.argmax(axis=1)
        self.pool = self.x[self.of[:, None], self.rows]

    def _near_offsets(self, fit: np.ndarray, medoid: np.ndarray, radius: np.ndarray) -> np.ndarray:
        """Mean absolute offsets, by dimension, of the objects within a medoid's radius."""
        out, step = np.empty((len(fit), self.d)), max(1, (1 << 21) // (self.n * self.d))
        for i in range(0, len(fit), step):
            f, p = fit[i : i + step], medoid[i : i + step]
            at, row = np.nonzero((self.away[f, p] <= radius[i : i + step, None]) & self.inside[self.of[f]])
            off = self.x[self.of[f[at]], row]
            off -= self.pool[f, p][at]
            count = np.bincount(at, minlength=len(f))
            out[i : i + step] = np.add.reduceat(np.abs(off, out=off), np.cumsum(count) - count, axis=0) / count[:, None]
        return out

    def _offsets_to(self, fit: np.ndarray, medoids: np.ndarray, chosen: np.ndarray) -> np.ndarray:
        """Mean absolute offset of the node's objects to each medoid over its dimensions."""
        size = np.count_nonzero(chosen, axis=1)
        order = np.argsort(-size, kind="stable")
        out, step = np.empty((len(fit), self.n)), max(1, (1 << 15) // self.n)
        for i in range(0, len(fit), step):
            own = order[i : i + step]
            at, dims = np.nonzero(chosen[own])
            cell, value = (self.of[fit[own]] * self.d)[at] + dims, medoids[own][at, dims]
            count, total = size[own], np.zeros((len(own), self.n))
            first = np.cumsum(count) - count
            for t in range(int(count[0])):
                some = first[: np.searchsorted(-count, -t)] + t
                off = self.turned[cell[some]]
                off -= value[some, None]
                total[: len(some)] += np.abs(off, out=off)
            out[own] = total / count[:, None]
        return out

    def _rounds(self) -> None:
        k, m, by = self.k, self.m, self.by
        self.cost, self.best, self.owner, self.count = np.full(m, np.inf), np.zeros((m, k), np.int64), np.zeros((m, self.n), np.int64), np.zeros((m, k), np.int64)
        now, idle, left = np.stack([r.permutation(self.p)[:k] for r in self.rngs]), np.zeros(m, np.int64), np.arange(m)
        # a round replaces few medoids, what is known of the others stays
        was, radii, near, dims, off = np.full((m, k), -1), np.full((m, k), np.nan), np.zeros((m, k, self.d)), np.zeros((m, k, self.d), bool), np.zeros((m, k, self.n))
        for _ in range(by.max_rounds):
            p, of = now[left], self.of[left]
            between = self.away[left[:, None, None], p[:, :, None], self.rows[left[:, None], p][:, None]]
            between[:, np.arange(k), np.arange(k)] = np.inf
            radius = between.min(axis=2)
            moved = was[left] != p
            i, j = np.nonzero(moved | (radii[left] != radius))
            if len(i):
                near[left[i], j] = self._near_offsets(left[i], p[i, j], radius[i, j])
            was[left], radii[left] = p, radius
            chosen = picked_dims_of_many(by._compaction(near[left], self.wide[left][:, None]), self.total)
            i, j = np.nonzero(moved | (dims[left] != chosen).any(axis=2))
            if len(i):
                off[left[i], j] = self._offsets_to(left[i], self.pool[left[i], p[i, j]], chosen[i, j])
            dims[left] = chosen
            owner = off[left].argmin(axis=1)
            inside = self.inside[of]
            member = ((owner[:, None] == np.arange(k)[None, :, None]) & inside[:, None]).astype(np.float64)
            count = member.sum(axis=2)
            x, fit = self.x[of], np.arange(len(left))[:, None]
            apart = (member @ x / np.maximum(1, count)[:, :, None])[fit, owner]
            apart -= x
            apart = np.einsum("mnd,mnd->mn", np.abs(apart, out=apart), chosen[fit, owner].astype(np.float64))
            cost = (np.where(inside, apart, 0.0) / np.count_nonzero(chosen, axis=2)[fit, owner]).sum(axis=1) / self.size[left]
            better = cost < self.cost[left]
            new = left[better]
            self.cost[new], self.best[new], self.owner[new], self.count[new] = cost[better], p[better], owner[better], count[better]
            idle[left] = np.where(better, 0, idle[left] + 1)
            left = left[(idle[left] < by.patience) & (self.p > k)]
            if not len(left):
                break
            poor, unused = self.count[left] < 0.1 * self.size[left, None] / k, np.ones((len(left), self.p), bool)
            poor[np.arange(len(left)), self.count[left].argmin(axis=1)] = True
            unused[np.arange(len(left))[:, None], self.best[left]] = False
            now[left] = self.best[left]
            for i, f in enumerate(left):
                bad = np.flatnonzero(poor[i])
                put = self.rngs[f].permutation(np.flatnonzero(unused[i]))[: len(bad)]
                now[f, bad[: len(put)]] = put

    def run(self) -> list[Clustering]:
        self._rounds()
        k, every = self.k, np.arange(self.m)
        medoids, x = self.pool[every[:, None], self.best], self.x[self.of]
        member = ((self.owner[:, None] == np.arange(k)[None, :, None]) & self.inside[self.of][:, None]).astype(np.float64)
        offsets = member @ np.abs(medoids[every[:, None], self.owner] - x) / np.maximum(1, self.count)[:, :, None]
        for i, j in zip(*np.nonzero(self.count == 0), strict=True):
            offsets[i, j] = np.abs(x[i, : self.size[i]] - medoids[i, j]).mean(axis=0)
        chosen = picked_dims_of_many(self.by._compaction(offsets, self.wide[:, None]), self.total)
        off = self._offsets_to(np.repeat(every, k), medoids.reshape(-1, self.d), chosen.reshape(-1, self.d)).reshape(self.m, k, self.n)
        owner, outlier = off.argmin(axis=1), np.zeros((self.m, self.n), bool)
        if self.by.allow_outliers:
            apart = off[every[:, None, None], np.arange(k)[:, None], self.rows[every[:, None], self.best][:, None]]
            apart[:, np.arange(k), np.arange(k)] = np.inf
            outlier = (off > apart.min(axis=2)[:, :, None]).all(axis=1)
        found = []
        for i, n in enumerate(self.size.tolist()):
            own, out = owner[i, :n], outlier[i, :n]
            own = np.where(out, k, own)
            order, ends = np.argsort(own, kind="stable"), np.cumsum(np.bincount(own, minlength=k + 1))
            at, dims = np.nonzero(chosen[i])
            starts = np.searchsorted(at, np.arange(k + 1))
            parts = np.split(order, ends[:-1])
            clusters = [SubspaceCluster(parts[j], dims[starts[j] : starts[j + 1]]) for j in range(k) if len(parts[j])]
            found.append(Clustering(clusters, parts[k], n, {"objective": float(self.cost[i])}))
        return found


class MedoidClusterer:
    """Projected clustering around medoids, improved by replacing the medoids of poor clusters.

    At most k clusters, under the policy "scaled" no more than one for each `min_size` objects.
    """

    deterministic = False

    def __init__(self, k: int = 20, avg_dims: int = 8, sample: int = 3000, patience: int = 4, max_rounds: int = 20, allow_outliers: bool = True, k_policy: str = "scaled", min_size: int = 5, relative: str = "gain"):
        self.relative = relative
        self.k, self.avg_dims, self.sample, self.patience, self.max_rounds = k, avg_dims, sample, patience, max_rounds
        self.allow_outliers, self.k_policy, self.min_size = allow_outliers, k_policy, min_size

    def _compaction(self, offsets: np.ndarray, spread: np.ndarray) -> np.ndarray:
        """What dimensions are ranked by: a medoid's mean offsets as they are, per unit of the node's spread, or less the node's spread."""
        if self.relative == "none":
            return offsets
        if self.relative == "ratio":
            return np.where(spread > 0, offsets / np.where(spread > 0, spread, 1.0), offsets.max(axis=(-2, -1), keepdims=True, initial=0.0) + 1e6)
        return np.where(spread > 0, offsets - spread, spread.max(axis=-1, keepdims=True, initial=0.0))

    def _round(self, rounds: Rounds, now: np.ndarray, away: np.ndarray, between: np.ndarray, total: int, wide: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
        """(chosen dimensions, owner of every row, mean offset to the owners' centroids) for a set of medoids of the pool."""
        x, k = rounds.x, len(now)
        radius = between[now[:, None], now]
        radius[np.arange(k), np.arange(k)] = np.inf
        offsets = rounds.near_offsets(now, radius.min(axis=1), away)
        chosen = picked_dims(self._compaction(offsets, wide), total)
        size = np.add.reduce(chosen, axis=1)
        owner = rounds.owners(now, chosen)
        member = (owner[None] == np.arange(k)[:, None]).astype(np.float64)
        centre = member @ x / np.maximum(1, np.add.reduce(member, axis=1))[:, None]
        if x.size <= WHOLE:
            off = centre[owner]
            off -= x
            spread = float((np.einsum("nd,nd->n", np.abs(off, out=off), chosen[owner].astype(np.float64)) / size[owner]).mean())
        else:
            spread = sum(float(np.abs(rounds.turned[s][:, own] - c[s][:, None]).sum()) / len(s) for s, own, c in ((np.flatnonzero(chosen[i]), np.flatnonzero(owner == i), centre[i]) for i in range(k))) / len(x)
        return chosen, owner, spread

    def count_for(self, n: int) -> int:
        """Medoids for so many objects."""
        return min(self.k if self.k_policy == "fixed" else min(self.k, max(2, n // max(1, self.min_size))), n)

    def fit_together(self, tasks: list[tuple[np.ndarray, list[int]]]) -> list[list[Clustering]]:
        """`fit` for each seed of every (objects, seeds), those of a like size side by side."""
        out, alike = [[] for _ in tasks], {}
        for t, (x, seeds) in enumerate(tasks):
            n, k = len(x), self.count_for(len(x))
            if k < 2 or n > self.sample or x.shape[1] < 2:
                out[t] = [self.fit(x, s) for s in seeds]
            elif seeds:
                alike.setdefault((k, min(n, 5 * k), int(np.log2(n) * 4)), []).append(t)
        for (k, pool, _), own in alike.items():
            while own:
                cells, take = 0, 0
                while take < len(own) and (not take or cells < TOGETHER):
                    x, seeds = tasks[own[take]]
                    cells, take = cells + x.size * len(seeds), take + 1
                some, own = own[:take], own[take:]
                found = iter(ManyFits(self, [tasks[t] for t in some], k, pool).run())
                for t in some:
                    out[t] = [next(found) for _ in tasks[t][1]]
        return out

    def fit(self, x: np.ndarray, seed: int) -> Clustering:
        n, d = x.shape
        rng = np.random.default_rng(seed)
        k = self.count_for(n)
        total = max(2 * k, k * min(self.avg_dims, d))
        work = x if n <= self.sample else x[rng.choice(n, self.sample, replace=False)]
        rows, away = spread_out(work, min(len(work), 5 * k), rng)
        pool, between, wide = work[rows], away[:, rows], np.abs(work - work.mean(axis=0)).mean(axis=0)
        now = rng.permutation(len(pool))[:k]
        best: tuple | None = None
        idle, rounds = 0, Rounds(work, pool)
        for _ in range(self.max_rounds):
            chosen, owner, cost = self._round(rounds, now, away, between, total, wide)
            if best is None or cost < best[0]:
                best, idle = (cost, now.copy(), owner), 0
            else:
                idle += 1
            if idle >= self.patience or len(pool) <= k:
                break
            sizes = np.bincount(best[2], minlength=k)
            poor, unused = sizes < 0.1 * len(work) / k, np.ones(len(pool), bool)
            poor[sizes.argmin()], unused[best[1]] = True, False
            bad, free = np.flatnonzero(poor), np.flatnonzero(unused)
            now = best[1].copy()
            put = rng.permutation(free)[: len(bad)]
            now[bad[: len(put)]] = put
        medoids, owner = pool[best[1]], best[2]
        member = owner[None] == np.arange(k)[:, None]
        offsets = np.stack([np.abs((work[own] if own.any() else work) - m).mean(axis=0) for own, m in zip(member, medoids, strict=True)])
        dims = pick_dims(self._compaction(offsets, wide), total)
        off = mean_offsets(x, medoids, dims)
        owner = off.argmin(axis=1)
        outlier = np.zeros(n, bool)
        if self.allow_outliers and k > 1:
            apart = mean_offsets(medoids, medoids, dims)
            sphere = np.where(np.eye(k, dtype=bool), np.inf, apart).min(axis=0)
            outlier = (off > sphere[None]).all(axis=1)
        clusters = [SubspaceCluster(rows, dims[i]) for i in range(k) if len(rows := np.flatnonzero((owner == i) & ~outlier))]
        return Clustering(clusters, np.flatnonzero(outlier), n, {"objective": best[0]})


def estimate_width(x: np.ndarray, sample: int = 2500, bins: int = 10, seed: int = 12345) -> float:
    """A histogram bin, on average over the dimensions of a random sample: a box reaches so far on either side of its medoid."""
    own = x if len(x) <= sample else x[np.random.default_rng(seed).choice(len(x), sample, replace=False)]
    return float((own.max(axis=0) - own.min(axis=0)).mean() / bins) or 1e-9


class DenseBoxClusterer:
    """Dense boxes around trial medoids: the best (objects, dimensions) is peeled off until none is dense enough."""

    deterministic = True

    def __init__(self, alpha: float = 0.001, beta: float = 0.25, bins: int = 10, max_outer: int = 100, width_sample: int = 2500, max_clusters: int = 200, max_visits: int | None = None, trials: int = 10, sample: int = 3000):
        self.alpha, self.beta, self.bins, self.max_outer, self.width_sample = alpha, beta, bins, max_outer, width_sample
        self.max_clusters, self.max_visits, self.trials, self.sample = max_clusters, max_visits, trials, sample
        self.logs: tuple[list[float], list[float]] = [], []

    def best_box(self, close: np.ndarray, least: int, floor: float = -np.inf) -> tuple[float, np.ndarray]:
        """The dimension set with the highest log quality, support times (1/beta)**size, of those above `floor`: by branch and bound to its end.

        With `max_visits` the search stops after so many sets, and what it has found by then need not be the best.
        """
        if self.max_visits is not None:
            return self._best_of_visits(close, least)
        gain, best, best_dims = float(-np.log(self.beta)), floor, []
        # (rows x open dimensions, dimensions taken, open dimensions), deepest last; rows that no better set can hold are gone
        stack: list[tuple[np.ndarray, list[int], np.ndarray]] = [(close.astype(np.float32), [], np.arange(close.shape[1]))]
        while stack:
            near, dims, free = stack.pop()
            while True:
                n = len(near)
                support = np.ones(n, np.float32) @ near
                if (all_in := support == n).any():  # a dimension that costs no row belongs to every best set
                    near, dims, free, support = near[:, ~all_in], [*dims, *free[all_in].tolist()], free[~all_in], support[~all_in]
                value = float(np.log(max(1, n))) + gain * len(dims)
                if dims and n >= least and value > best:
                    best, best_dims = value, dims
                if n < least or not len(free):
                    break
                # a set with j more dimensions has no more rows than are near in j of them, and no more than the j-th best of them has alone
                degree = (near @ np.ones(len(free), np.float32)).astype(np.int64)
                most = np.minimum(np.cumsum(np.bincount(degree, minlength=len(free) + 1)[::-1])[::-1][1:], np.sort(support)[::-1])
                more = np.flatnonzero((most >= least) & (np.log(np.maximum(most, 1)) + gain * (len(dims) + 1 + np.arange(len(free))) > best + 1e-12)) + 1
                if not len(more):
                    break
                fewest = max(least, float(np.exp(best - gain * (len(dims) + int(more[-1])))) * (1 - 1e-9))  # rows of a better set
                rows, kept = degree >= more[0], support >= fewest
                # a better set that lacks a dimension of so few missing rows would be better with it
                sure = kept & (n - support < (1 - self.beta) * fewest * (1 - 1e-9)) & (fewest - (n - support) >= least)
                if sure.any():
                    i = int(np.where(sure, support, -1).argmax())
                    rows &= near[:, i] > 0
                    kept[i], dims = False, [*dims, int(free[i])]
                elif rows.all() and kept.all():
                    i = int(support.argmax())
                    rest, left = np.delete(near, i, axis=1), np.delete(free, i)
                    stack += [(rest, dims, left), (rest[near[:, i] > 0], [*dims, int(free[i])], left)]  # that with the dimension is searched first
                    break
                near, free = near[rows][:, kept], free[kept]
        return best, np.array(sorted(best_dims), np.int64)

    def _best_of_visits(self, close: np.ndarray, least: int) -> tuple[float, np.ndarray]:
        """The best of the first `max_visits` dimension sets."""
        gain, n = float(-np.log(self.beta)), len(close)
        packed = np.packbits(close, axis=0, bitorder="little").T
        near = [int.from_bytes(own.tobytes(), "little") for own in packed]  # a dimension's rows as the bits of one number
        bound, value_of = self._logs(n)
        best, best_dims, visits = -np.inf, [], 0
        # (rows, dimensions, open dimensions by ascending support, how many of them are yet to be added), deepest last
        stack: list[list] = []
        rows, dims, free = (1 << n) - 1, [], list(range(close.shape[1]))
        while visits < self.max_visits:
            visits += 1
            support = [(c, i) for i in free if (c := (rows & near[i]).bit_count()) >= least]
            value = value_of[max(1, rows.bit_count())] + gain * len(dims)
            if dims and value > best:
                best, best_dims = value, dims
            support.sort(key=lambda s: s[0])
            # no set with j more dimensions has more support than the j-th best of them alone
            j, most = len(dims) + len(support), best + 1e-12
            for at, (c, _) in enumerate(support):
                if bound[c] + gain * (j - at) > most:
                    stack.append([rows, dims, [i for _, i in support], len(support)])  # that with most support is searched first
                    break
            while stack and not stack[-1][3]:
                stack.pop()
            if not stack:
                break
            above = stack[-1]
            above[3] -= 1
            added = above[2][above[3]]
            rows, dims, free = above[0] & near[added], [*above[1], added], above[2][: above[3]]
        return best, np.array(sorted(best_dims), np.int64)

    def _logs(self, n: int) -> tuple[list[float], list[float]]:
        """Logarithms of the counts up to n: single ones for bounds and double ones for values."""
        if len(self.logs[0]) <= n:
            with np.errstate(divide="ignore"):
                self.logs = np.log(np.arange(n + 1, dtype=np.float32)).tolist(), np.log(np.arange(n + 1)).tolist()
        return self.logs

    @staticmethod
    def close(x: np.ndarray, medoid: np.ndarray, width: float) -> np.ndarray:
        """Which rows are within `width` of the medoid, by dimension."""
        return np.abs(x - medoid) <= width

    def fit(self, x: np.ndarray, seed: int = 0) -> Clustering:
        rng = np.random.default_rng(12345)
        width = estimate_width(x, self.width_sample, self.bins)
        left, clusters = np.arange(len(x)), []
        while len(clusters) < min(self.max_outer, self.max_clusters):
            least = max(2, int(np.ceil(self.alpha * len(x))))
            if len(left) < least:
                break
            best, found = -np.inf, None
            work = left if len(left) <= self.sample else rng.choice(left, self.sample, replace=False)  # the dimensions are found on a sample
            some = x[work]
            for m in rng.choice(work, min(self.trials, len(work)), replace=False):
                value, dims = self.best_box(self.close(some, x[m], width), max(2, int(np.ceil(least * len(work) / len(left)))), best)
                if len(dims) and value > best:
                    best, found = value, (m, dims)
            if found is None:
                break
            m, dims = found
            own = self.close(x[left[:, None], dims], x[m, dims], width).all(axis=1)
            clusters.append(SubspaceCluster(left[own], dims))
            left = left[~own]
        return Clustering(clusters, left, len(x))


class LabelClusterer:
    """Clusters given by a label, each with its m dimensions of least variance."""

    deterministic = True

    def __init__(self, labels: np.ndarray, m: int = 8):
        self.labels, self.m = labels, m

    def fit(self, x: np.ndarray, seed: int = 0) -> Clustering:
        clusters = []
        for v in np.unique(self.labels[: len(x)]):
            rows = np.flatnonzero(self.labels[: len(x)] == v)
            clusters.append(SubspaceCluster(rows, np.sort(np.argsort(np.round(x[rows].var(axis=0), 9), kind="stable")[: self.m])))
        return Clustering(clusters, np.zeros(0, np.int64), len(x))


def compactness(x: np.ndarray, c: Clustering) -> float:
    """Mean spread inside the clusters' own dimensions (for comparison with scoring by search cost)."""
    total = sum(x[k.rows][:, k.dims].std(axis=0).mean() * len(k.rows) for k in c.clusters)
    return total / max(1, sum(len(k.rows) for k in c.clusters))
