"""The box tree held by one worker: construction with trial and score, exact search with counters, insertion, deletion."""

from __future__ import annotations

import heapq
from collections.abc import Callable
from dataclasses import dataclass, field
from itertools import compress

import numpy as np

from ..functions.kernels import SLACK, Best, Boxes, ManyBest, RotatedBoxes, beyond, bounds_of, distances
from .clusterers import Clusterer, Clustering, MedoidClusterer, compactness


@dataclass
class TreeConfig:
    clusterer: Clusterer | None = None
    min_size: int = 20
    test_size: int = 50
    stable_steps: int = 5
    max_trials: int = 50
    trial_and_score: bool = True
    criterion: str = "search"  # or "compactness"
    test_scope: str = "database"  # or "subtree"
    redraw: str = "level"  # or "node" or "never": when the test set is drawn anew
    schedule: str = "one_by_one"  # or "level": a level's nodes are chosen on the tree as it was before the level
    score_mode: str = "delta"  # or "full": also count test objects that cannot open the node
    hull: str = "axis"  # or "rotated"
    k_score: int = 5
    max_depth: int = 30
    metric: float = 2.0
    max_growth: float = 2.0
    recluster_factor: float = 1.5
    seed: int = 42


@dataclass
class Node:
    parent: int
    slot: int  # the place of its box in the parent
    depth: int
    own: list[int]  # rows kept here: all of a leaf, the parked ones of an inner node
    boxes: Boxes | None = None
    children: list[int] = field(default_factory=list)
    n_total: int = 0
    n_at_build: int = 0
    gone: bool = False


@dataclass
class Cost:
    n_region: int = 0
    n_object: int = 0
    n_reduced: int = 0
    n_dim_ops: int = 0

    @property
    def n_calc(self) -> int:
        return self.n_region + self.n_object + self.n_reduced


#: Objects of the nodes whose clusterings are chosen together.
WAVE = 1 << 15


class Trials:
    """The trials of one node and what they are judged by."""

    def __init__(self, tree: BoxTree, at: int):
        self.at, self.rows, self.trial, self.found, self.log = at, tree.rows_of(at), 0, [], []
        self.best, self.best_score, self.idle, self.open, self.tests = None, -np.inf, 0, True, None

    def seed(self, tree: BoxTree, trial: int) -> int:
        return int(np.random.SeedSequence([tree.config.seed, self.at, trial]).generate_state(1)[0])

    def usable(self, found: Clustering) -> bool:
        return bool(found.clusters) and not (len(found.clusters) == 1 and len(found.clusters[0].rows) == len(self.rows))

    def start(self, tree: BoxTree) -> None:
        c, tests = tree.config, tree._tests(self.at)
        reach = tree._reaches(tests)
        opens = tree._opening(self.at, tests, reach)
        self.base, self.spread = (tree._cost(0, tests, reach) - int(opens.sum()) * len(self.rows) if c.score_mode == "full" else 0), len(tests)
        self.tests, self.reach = tests[opens], reach[opens]
        self.open = c.max_trials > 0
        if not self.open:
            self.found = []

    def sure(self, tree: BoxTree) -> int:
        """Trials that are made whatever they bring."""
        return max(1, min(tree.config.stable_steps - self.idle, tree.config.max_trials - self.trial))

    def judge(self, tree: BoxTree) -> None:
        """Goes through the fits that were made, as if one by one."""
        c = tree.config
        while self.found and self.open:
            found, trial = self.found.pop(0), self.trial
            self.trial += 1
            better = False
            if self.usable(found):
                score, calc = tree._score(tree.x[self.rows] if c.criterion == "compactness" else tree.x, self.rows, found, self.tests, self.reach, self.base, self.spread)
                better = score > self.best_score
                self.log.append({"node": self.at, "trial": trial, "score": score, "chosen": better, "calc": calc})
            if better:
                self.best, self.best_score, self.idle = found, score, 0
                self.open = bool(len(self.tests)) or c.criterion != "search"  # no test can tell clusterings apart, so no other is better
            else:
                self.idle += 1
                self.open = self.idle < c.stable_steps
            self.open = self.open and self.trial < c.max_trials
        if not self.open:
            self.found = []


def _beyond_each(gap: np.ndarray, limit: np.ndarray) -> np.ndarray:
    """`beyond` with a limit for each."""
    return gap > np.where(np.isfinite(limit), limit + SLACK * (1.0 + limit), np.inf)


class LeafTable:
    """The boxes of all leaves side by side, so that one pass gives the gaps of an object to all of them."""

    def __init__(self, tree: BoxTree):
        self.leaves = [i for i in tree.live() if i and tree.nodes[i].boxes is None]
        self.place = {i: n for n, i in enumerate(self.leaves)}
        above = self._above(tree, self.leaves)
        self.rotated = above if any(isinstance(b, RotatedBoxes) for b, _ in above) else None
        self.boxes = self._of(above)

    @staticmethod
    def _above(tree: BoxTree, leaves: list[int]) -> list[tuple[Boxes, int]]:
        return [(tree.nodes[tree.nodes[i].parent].boxes, tree.nodes[i].slot) for i in leaves]

    @staticmethod
    def _of(above: list[tuple[Boxes, int]]) -> Boxes:
        return Boxes([b.dims[s] for b, s in above], [b.low[s] for b, s in above], [b.up[s] for b, s in above])

    def replace(self, tree: BoxTree, gone: list[int], new: list[int]) -> None:
        """Other leaves in place of those that are gone."""
        keep = np.ones(len(self.leaves), bool)
        keep[[self.place[i] for i in gone]] = False
        self.boxes.replace(keep, self._of(self._above(tree, new)))
        self.leaves = [*compress(self.leaves, keep), *new]
        self.place = dict(zip(self.leaves, range(len(self.leaves)), strict=True))

    def gaps(self, v: np.ndarray) -> np.ndarray:
        if self.rotated is not None:
            return np.array([boxes.gaps(v)[slot] for boxes, slot in self.rotated])
        return self.boxes.gaps(v)

    def follow(self, leaf: int, boxes: Boxes, slot: int) -> None:
        i = self.place[leaf]
        if self.rotated is None and len(boxes.dims[slot]):
            self.boxes.low[i], self.boxes.up[i] = boxes.low[slot], boxes.up[slot]
            at, n = self.boxes.starts[np.searchsorted(self.boxes.full, i)], len(boxes.dims[slot])
            self.boxes.flat_low[at : at + n], self.boxes.flat_up[at : at + n] = boxes.low[slot], boxes.up[slot]


class BoxTree:
    def __init__(self, x: np.ndarray, ids: np.ndarray, config: TreeConfig | None = None):
        self.config = config or TreeConfig()
        self._x, self._ids = np.ascontiguousarray(x, dtype=np.float64), np.asarray(ids, np.int64)
        self._alive, self.size = np.ones(len(self._x), bool), len(self._x)  # rows in use of arrays that grow by doubling
        self.low, self.up = (self.x.min(axis=0), self.x.max(axis=0)) if len(self.x) else (np.full(self._x.shape[1], np.inf), np.full(self._x.shape[1], -np.inf))
        self._rows: dict[int, np.ndarray] = {}
        self._reach: dict[int, float] = {}
        self._leaves: LeafTable | None = None
        self.clusterer = self.config.clusterer or MedoidClusterer()
        self.log: list[dict] = []
        self.nodes = [Node(-1, -1, 0, list(range(len(self.x))), n_total=len(self.x), n_at_build=len(self.x))]
        self._grow(0)

    def __getstate__(self) -> dict:
        """Without what is only kept to save work."""
        return {**self.__dict__, "_x": self.x, "_ids": self.ids, "_alive": self.alive, "_rows": {}, "_reach": {}, "_leaves": None}

    @property
    def x(self) -> np.ndarray:
        return self._x[: self.size]

    @property
    def ids(self) -> np.ndarray:
        return self._ids[: self.size]

    @property
    def alive(self) -> np.ndarray:
        return self._alive[: self.size]

    @property
    def domain(self) -> np.ndarray:
        """Extent of all objects that were ever there."""
        return np.maximum(self.up - self.low, 0.0)

    def rows_of(self, at: int) -> np.ndarray:
        """The rows that a node keeps."""
        own = self._rows.get(at)
        if own is None:
            own = self._rows[at] = np.array(self.nodes[at].own, np.int64)
        return own

    # construction

    def _grow(self, start: int) -> None:
        todo = [start]
        while todo:
            take, rows = 0, 0
            if self.config.schedule == "level":
                take = len(todo)
            elif self.config.score_mode == "full":  # a score depends on how the nodes before were split
                take = 1
            else:  # a choice depends on the nodes above only
                while take < len(todo) and (not take or rows < WAVE):
                    rows, take = rows + len(self.nodes[todo[take]].own), take + 1
            wave, todo = todo[:take], todo[take:]
            own = [at for at in wave if len(self.nodes[at].own) >= self.config.min_size and self.nodes[at].depth < self.config.max_depth]
            for at, best in zip(own, self._best_clusterings(own), strict=True):
                if best is not None:
                    self._split(at, best)
                    todo += self.nodes[at].children

    def _boxes(self, rows: np.ndarray, c: Clustering) -> Boxes:
        if self.config.hull == "rotated":
            return RotatedBoxes.around([self.x[rows[k.rows]] for k in c.clusters], [k.dims for k in c.clusters])
        ends = [bounds_of(self.x[rows[k.rows]], k.dims) for k in c.clusters]
        return Boxes([k.dims for k in c.clusters], [e[0] for e in ends], [e[1] for e in ends])

    def _split(self, at: int, c: Clustering) -> None:
        node, rows = self.nodes[at], self.rows_of(at)
        node.boxes, node.own, node.children = self._boxes(rows, c), rows[c.outliers].tolist(), []
        self._rows.pop(at, None)
        self._leaves = None
        for slot, k in enumerate(c.clusters):
            node.children.append(len(self.nodes))
            self.nodes.append(Node(at, slot, node.depth + 1, rows[k.rows].tolist(), n_total=len(k.rows), n_at_build=len(k.rows)))

    def _tests(self, at: int) -> np.ndarray:
        c = self.config
        rng = np.random.default_rng([c.seed, {"node": at, "level": self.nodes[at].depth}.get(c.redraw, 0)])
        pool = np.array(self._below(at)) if c.test_scope == "subtree" else np.flatnonzero(self.alive)
        return rng.choice(pool, min(c.test_size, len(pool)), replace=False)

    def _reaches(self, tests: np.ndarray) -> np.ndarray:
        """Distance of each test object's k-th nearest object: a search opens just the nodes whose boxes, and those above them, are no farther."""
        new = np.array([t for t in tests.tolist() if t not in self._reach], np.int64)
        own, k = np.flatnonzero(self.alive), self.config.k_score
        if len(new) and self.config.metric == 2.0:
            x = self.x if len(own) == self.size else self.x[own]
            square = np.einsum("ij,ij->i", x, x)
        for i in range(0, len(new), max(1, (1 << 22) // max(1, len(own)))):
            some = new[i : i + max(1, (1 << 22) // max(1, len(own)))]
            if self.config.metric == 2.0:
                far = np.einsum("ij,ij->i", self.x[some], self.x[some])[:, None] + square[None]
                far -= 2 * self.x[some] @ x.T
                np.sqrt(np.maximum(far, 0.0, out=far), out=far)
            else:
                far = np.stack([distances(self.x[t], self.x[own], self.config.metric) for t in some])
            kth = np.partition(far, k - 1, axis=1)[:, k - 1] if len(own) > k else np.full(len(some), np.inf)
            self._reach.update(zip(some.tolist(), kth.tolist(), strict=True))
        return np.array([self._reach[t] for t in tests.tolist()])

    def _opening(self, at: int, tests: np.ndarray, reach: np.ndarray) -> np.ndarray:
        """Which tests open a node."""
        out = np.ones(len(tests), bool)
        for i in self.path(at)[1:]:
            gap = self.nodes[self.nodes[i].parent].boxes.gaps_of_many(self.x[tests], self.config.metric)[:, self.nodes[i].slot]
            out &= ~_beyond_each(gap, reach)
        return out

    def _cost(self, at: int, tests: np.ndarray, reach: np.ndarray) -> int:
        """Calculations of the tests' searches in the tree as it is, from a node that they open."""
        total, todo = 0, [(at, np.arange(len(tests)))]
        while todo:
            i, own = todo.pop()
            node = self.nodes[i]
            total += len(own) * len(node.own)
            if node.boxes is not None and len(own):
                total += len(own) * len(node.boxes)
                opens = ~_beyond_each(node.boxes.gaps_of_many(self.x[tests[own]], self.config.metric), reach[own][:, None])
                todo += [(child, own[opens[:, slot]]) for slot, child in enumerate(node.children)]
        return total

    def _best_clusterings(self, wave: list[int]) -> list[Clustering | None]:
        """Repeats each node's clustering until `stable_steps` in a row bring no gain; the best by search cost stays.

        A search opens a node if and only if the box of the node, and each above it, is no farther than the k-th neighbour, so a
        clustering changes the cost of just the tests that open the node, by what follows below it. Trials that are made in any
        case are fitted side by side, those of all nodes of the wave.
        """
        c = self.config
        trials = [Trials(self, at) for at in wave]
        self._fit(trials, 1)
        if not self.clusterer.deterministic and c.trial_and_score:
            for t in trials:
                t.start(self)
                t.judge(self)
            while going := [t for t in trials if t.open]:
                self._fit(going, None)
                for t in going:
                    t.judge(self)
        for t in trials:
            if t.tests is None:
                t.log = [{"node": t.at, "trial": 0, "score": None, "chosen": True, "calc": 0}]
                t.best = t.found[0] if t.usable(t.found[0]) else None
            self.log += t.log
        return [t.best for t in trials]

    def _fit(self, trials: list[Trials], count: int | None) -> None:
        """The next fits of every node: so many, or as many as it makes in any case."""
        tasks = [(self.x[t.rows], [t.seed(self, t.trial + len(t.found) + i) for i in range(t.sure(self) if count is None else count)]) for t in trials]
        together = getattr(self.clusterer, "fit_together", None)
        found = together(tasks) if together else [[self.clusterer.fit(x, s) for s in seeds] for x, seeds in tasks]
        for t, own in zip(trials, found, strict=True):
            t.found += own

    def _score(self, x: np.ndarray, rows: np.ndarray, found: Clustering, tests: np.ndarray, reach: np.ndarray, base: int, spread: int) -> tuple[float, int]:
        """(minus the mean calculations of the tests with this clustering in place, their sum)."""
        if self.config.criterion == "compactness":
            return -compactness(x, found), 0
        opens = ~_beyond_each(self._boxes(rows, found).gaps_of_many(self.x[tests], self.config.metric), reach[:, None])
        total = base + len(tests) * (len(found.outliers) + len(found.clusters)) + int((opens * np.array([len(k.rows) for k in found.clusters])[None]).sum())
        return -total / max(1, spread), total

    # search

    def search(self, q: np.ndarray, k: int, limit: float = np.inf, seen: set[int] | None = None, bound: str = "own_box", park_last: bool = False, where: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, Cost]:
        """(ids, distances, cost) of the k nearest, best node first. `limit` is a known upper bound on the k-th distance."""
        best, cost, p = Best(k, limit), Cost(), self.config.metric
        heap = [(0.0, 0)]
        while heap:
            gap, at = heapq.heappop(heap)
            if beyond(gap, best.limit):
                break
            if seen is not None:
                seen.add(at)
            node = self.nodes[at]
            gaps = None
            if node.boxes is not None and park_last:
                gaps = node.boxes.gaps(q, p)
                limit_then = best.limit
            if node.own:
                rows = self.rows_of(at)
                cost.n_object += len(rows)
                cost.n_dim_ops += len(rows) * self.x.shape[1]
                d = distances(q, self.x[rows], p)
                if where is not None:
                    rows, d = rows[where[rows]], d[where[rows]]
                best.add(self.ids[rows], d)
            if node.boxes is not None:
                if gaps is None:
                    gaps, limit_then = node.boxes.gaps(q, p), best.limit
                cost.n_region += len(gaps)
                cost.n_dim_ops += node.boxes.effort
                for slot in np.flatnonzero(~np.asarray(beyond(gaps, limit_then))):
                    child = node.children[slot]
                    heapq.heappush(heap, (max(gap, gaps[slot]) if bound == "path_max" else float(gaps[slot]), child))
        return best.ids, best.dist, cost

    def _walk(self, queries: np.ndarray, visit: Callable[[int, np.ndarray], None], reach: Callable[[np.ndarray], np.ndarray], best_child: bool = False) -> None:
        """Calls visit(node, queries) for the nodes that queries open, all queries of a node at once.

        reach(queries) gives the radius of each as it is known by then; with `best_child` a query goes on to its closest child only.
        """
        todo = [(0, np.arange(len(queries)), np.zeros(len(queries)))]
        while todo:
            at, own, gap = todo.pop()
            own = own[~_beyond_each(gap, reach(own))]
            if not len(own):
                continue
            visit(at, own)
            boxes = self.nodes[at].boxes
            if boxes is not None:
                gaps = boxes.gaps_of_many(queries[own], self.config.metric)
                opens = np.arange(len(boxes))[None] == gaps.argmin(axis=1)[:, None] if best_child else ~_beyond_each(gaps, reach(own)[:, None])
                todo += [(child, own[some], gaps[some, slot]) for slot, child in enumerate(self.nodes[at].children) if (some := np.flatnonzero(opens[:, slot])).size]

    def search_many(self, queries: np.ndarray, k: int) -> list[tuple[np.ndarray, np.ndarray]]:
        """(ids, distances) of `search` for every query, node by node for all queries that open it.

        Each query first follows its closest boxes, which bounds its k-th distance; then it opens all other nodes within the bound.
        """
        best, seen = ManyBest(queries, k, self.config.metric), {}

        def look(at: int, own: np.ndarray) -> None:
            rows = self.rows_of(at)
            if at in seen:
                own = own[~seen[at][own]]
            if len(rows) and len(own):
                best.add(own, self.ids[rows], self.x[rows])

        def first(at: int, own: np.ndarray) -> None:
            look(at, own)
            seen[at] = np.zeros(len(queries), bool)
            seen[at][own] = True

        self._walk(queries, first, lambda own: np.full(len(own), np.inf), best_child=True)
        self._walk(queries, look, lambda own: best.limit[own])
        return best.found()

    def search_counted(self, queries: np.ndarray, k: int) -> list[tuple[np.ndarray, np.ndarray, Cost]]:
        """`search` of every query: the neighbours by `search_many`; the nodes opened, and so the counters, follow from the k-th distances."""
        found, d = self.search_many(queries, k), self.x.shape[1]
        kth = np.array([dist[-1] if len(dist) >= k else np.inf for _, dist in found])
        counts = np.zeros((3, len(queries)), np.int64)

        def count(at: int, own: np.ndarray) -> None:
            node = self.nodes[at]
            counts[0, own] += len(node.own)
            if node.boxes is not None:
                counts[1, own] += len(node.boxes)
                counts[2, own] += node.boxes.effort

        self._walk(queries, count, lambda own: kth[own])
        return [(ids, dist, Cost(n_region=int(r), n_object=int(o), n_dim_ops=int(e + o * d))) for (ids, dist), o, r, e in zip(found, *counts, strict=True)]

    def within(self, q: np.ndarray, radius: float) -> tuple[np.ndarray, np.ndarray, Cost]:
        """All objects within the radius."""
        cost, found_ids, found_d, todo = Cost(), [], [], [0]
        while todo:
            at = todo.pop()
            node = self.nodes[at]
            if node.own:
                rows = self.rows_of(at)
                d = distances(q, self.x[rows], self.config.metric)
                cost.n_object += len(rows)
                inside = np.round(d, 9) <= radius
                found_ids.append(self.ids[rows[inside]])
                found_d.append(d[inside])
            if node.boxes is not None:
                gaps = node.boxes.gaps(q, self.config.metric)
                cost.n_region += len(gaps)
                todo += [node.children[s] for s in np.flatnonzero(~np.asarray(beyond(gaps, radius)))]
        return np.concatenate(found_ids) if found_ids else np.zeros(0, np.int64), np.concatenate(found_d) if found_d else np.zeros(0), cost

    def level_candidates(self, q: np.ndarray, level: int, radius: float) -> int:
        """Objects that remain when boxes down to a level filter by the radius."""
        left, total = [(0, 0)], 0
        while left:
            at, depth = left.pop()
            node = self.nodes[at]
            if node.boxes is None or depth >= level:
                total += node.n_total
                continue
            total += len(node.own)
            left += [(node.children[s], depth + 1) for s in np.flatnonzero(~np.asarray(beyond(node.boxes.gaps(q), radius)))]
        return total

    # structure

    def _below(self, at: int) -> list[int]:
        out, todo = [], [at]
        while todo:
            node = self.nodes[todo.pop()]
            out += node.own
            todo += node.children
        return out

    def path(self, at: int) -> list[int]:
        out = []
        while at >= 0:
            out.append(at)
            at = self.nodes[at].parent
        return out[::-1]

    def live(self) -> list[int]:
        out, todo = [], [0]
        while todo:
            out.append(todo.pop())
            todo += self.nodes[out[-1]].children
        return sorted(out)

    def profile(self) -> dict:
        own = [self.nodes[i] for i in self.live()]
        inner = [n for n in own if n.boxes is not None]
        return {"nodes": len(own), "leaves": len(own) - len(inner), "depth": max(n.depth for n in own), "parked": sum(len(n.own) for n in inner), "objects": int(self.alive.sum()), "avg_dims": float(np.mean(np.concatenate([n.boxes.sizes for n in inner]))) if inner else 0.0}

    def tables(self) -> dict[str, list[tuple]]:
        """Rows of the stored form: nodes, boxes (one row for each dimension of a box), members and the log of trials."""
        live = self.live()
        nodes = [(i, self.nodes[i].parent, self.nodes[i].depth, self.path(i), "leaf" if self.nodes[i].boxes is None else "inner", self.nodes[i].n_total, len(self.nodes[i].own) if self.nodes[i].boxes is not None else 0) for i in live]
        boxes = [(i, self.nodes[i].children[slot], int(d), float(lo), float(up)) for i in live if self.nodes[i].boxes is not None for slot in range(len(self.nodes[i].boxes)) for d, lo, up in zip(self.nodes[i].boxes.dims[slot], self.nodes[i].boxes.low[slot], self.nodes[i].boxes.up[slot], strict=True)]
        members = [(int(self.ids[r]), i, self.nodes[i].boxes is not None) for i in live for r in self.nodes[i].own]
        log = [(e["node"], e["trial"], e["score"], e["chosen"], e["calc"]) for e in self.log]
        return {"nodes": nodes, "boxes": boxes, "members": members, "build_log": log}

    def representations(self, vec_id: int) -> list[tuple[int, list[int]]]:
        """(level, dimensions of the box) on the object's path."""
        row = int(np.flatnonzero(self.ids == vec_id)[0])
        at = next(i for i in self.live() if row in self.nodes[i].own)
        return [(self.nodes[i].depth, self.nodes[self.nodes[i].parent].boxes.dims[self.nodes[i].slot].tolist()) for i in self.path(at)[1:]]

    # updates

    def insert(self, ids: np.ndarray, x: np.ndarray, mode: str = "sequential") -> None:
        """One after the other: into the leaf with the closest box, or parked higher up where boxes would grow too much.

        In mode "batch" all objects are placed by the boxes as they stand, so the order within the batch has no effect;
        boxes are stretched afterwards and each overgrown subtree is clustered anew once.
        """
        if mode == "batch":
            self._insert_batch(np.asarray(ids, np.int64), np.asarray(x, np.float64))
            return
        for vec_id, v in zip(np.asarray(ids, np.int64), np.asarray(x, np.float64), strict=True):
            at = self._settle(v)
            self._place(self._append(np.array([vec_id]), v[None]), at)
            self._recluster_overgrown(at)

    def _append(self, ids: np.ndarray, x: np.ndarray) -> int:
        """Adds rows behind those in use; returns the first."""
        first, need = self.size, self.size + len(ids)
        if need > len(self._x):
            room = max(need, 2 * len(self._x))
            fresh = np.zeros((room, x.shape[1]))
            fresh[:first] = self._x[:first]
            self._x, self._ids, self._alive = fresh, np.resize(self._ids, room) if first else np.zeros(room, np.int64), np.concatenate([self._alive[:first], np.ones(room - first, bool)])
        self.size = need
        self._x[first:need], self._ids[first:need], self._alive[first:need] = x, ids, True
        if len(ids):
            self.low, self.up = np.minimum(self.low, x.min(axis=0)), np.maximum(self.up, x.max(axis=0))
        self._reach.clear()
        return first

    def _insert_batch(self, ids: np.ndarray, x: np.ndarray) -> None:
        if not len(ids):
            return
        targets = [self._settle(v) for v in x]
        first = self._append(ids, x)
        for i, at in enumerate(targets):
            self._place(first + i, at)
        for at in sorted(set(targets)):
            if not self.nodes[at].gone:
                self._recluster_overgrown(at)

    def upsert(self, ids: np.ndarray, x: np.ndarray, mode: str = "sequential") -> int:
        """Replaces known ids, adds the others; returns how many were replaced."""
        replaced = self.delete(ids)
        self.insert(ids, x, mode)
        return replaced

    def _settle(self, v: np.ndarray) -> int:
        at = self._closest_leaf(v)
        while at > 0 and self.nodes[self.nodes[at].parent].boxes.growth(self.nodes[at].slot, v, self.domain) > self.config.max_growth:
            at = self.nodes[at].parent
        return at

    def _place(self, row: int, at: int) -> None:
        self.nodes[at].own.append(row)
        self._rows.pop(at, None)
        for i in self.path(at):
            self.nodes[i].n_total += 1
            if i:
                boxes, slot = self.nodes[self.nodes[i].parent].boxes, self.nodes[i].slot
                boxes.stretch(slot, self.x[row])
                if self._leaves is not None and self.nodes[i].boxes is None:
                    self._leaves.follow(i, boxes, slot)

    def _closest_leaf(self, v: np.ndarray) -> int:
        """The leaf whose box is closest; of equally close ones the one whose box grows least, then the first."""
        if self._leaves is None:
            self._leaves = LeafTable(self)
        table = self._leaves
        if not len(table.leaves):
            return 0
        gaps = table.gaps(v)
        close = np.flatnonzero(gaps == gaps.min())
        parents = [self.nodes[self.nodes[table.leaves[i]].parent].boxes for i in close]
        return min((boxes.growth(self.nodes[table.leaves[i]].slot, v, self.domain), table.leaves[i]) for i, boxes in zip(close, parents, strict=True))[1]

    def _recluster_overgrown(self, at: int) -> None:
        for i in self.path(at):  # the topmost one
            node = self.nodes[i]
            if node.n_total > self.config.recluster_factor * max(node.n_at_build, self.config.min_size):
                table, gone = self._leaves, self._leaves_below(i)
                self._flatten(i)
                node.n_at_build = node.n_total
                self._grow(i)
                if i and table is not None and table.rotated is None:  # the other leaves are as they were
                    table.replace(self, gone, self._leaves_below(i))
                    self._leaves = table
                return

    def _leaves_below(self, at: int) -> list[int]:
        out, todo = [], [at]
        while todo:
            i = todo.pop()
            if self.nodes[i].boxes is None:
                out.append(i)
            todo += self.nodes[i].children
        return out

    def _flatten(self, at: int) -> None:
        node = self.nodes[at]
        node.own, todo = self._below(at), list(node.children)
        self._rows.clear()
        self._leaves = None
        while todo:
            gone = self.nodes[todo.pop()]
            todo += gone.children
            gone.gone, gone.own, gone.children, gone.boxes = True, [], [], None
        node.boxes, node.children = None, []

    def delete(self, ids: np.ndarray) -> int:
        """Removes ids (unknown ones are ignored); returns how many were there."""
        wanted, done, touched = set(np.asarray(ids).tolist()), 0, []
        for at in self.live():
            node = self.nodes[at]
            hit = [r for r in node.own if int(self.ids[r]) in wanted]
            if hit:
                done += len(hit)
                touched.append(at)
                self._alive[hit] = False
                self._rows.pop(at, None)
                node.own = [r for r in node.own if self.alive[r]]
                for i in self.path(at):
                    self.nodes[i].n_total -= len(hit)
        if done:
            self._reach.clear()
            self._leaves = None
        for at in touched:
            if self.nodes[at].gone:
                continue
            path = self.path(at)
            self._shrink(path)
            small = next((i for i in path if self.nodes[i].n_total < self.config.min_size), None)  # the highest one
            if small is not None and self.nodes[small].boxes is not None:
                self._flatten(small)
        return done

    def _shrink(self, path: list[int]) -> None:
        for i in reversed(path[1:]):
            boxes, slot = self.nodes[self.nodes[i].parent].boxes, self.nodes[i].slot
            rows = self._below(i)
            if rows:
                boxes.fit(slot, self.x[rows])
