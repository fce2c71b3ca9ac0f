"""The experiments: one function each, over the given tables, with rows
(workload, dataset, x_name, x_value, method, n, d, avg_calc, min_calc, max_calc, std_calc, relative_cost, recall, speed_up, parameter, seconds).

`queries` and sizes are parameters; the defaults follow the published setup as far as the tables allow. Rectangle trees are
built one object at a time, with 4 KB pages of 4-byte coordinates. Where a method has a parameter of dimensionality, every value of its grid is measured on the data
set and the one with the least mean calculations stays (`parameter`; ties to the smaller value).
"""

from __future__ import annotations

import threading
import time
from collections.abc import Callable, Iterator
from concurrent.futures import Future, ThreadPoolExecutor
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines.indexes import LocalReductionIndex, RectTree, ReducedRectTree
from ..operators.box_tree import BoxTree, TreeConfig
from ..operators.clusterers import DenseBoxClusterer, MedoidClusterer
from ..operators.knn import METHODS, medoid_config, search_in_buckets
from ..sources import features, generators
from .measures import collected_report, cost_spread, explained_variance, query_costs

COLUMNS = ["workload", "dataset", "x_name", "x_value", "method", "n", "d", "avg_calc", "min_calc", "max_calc", "std_calc", "relative_cost", "recall", "speed_up", "parameter", "seconds"]
SCHEMA = "workload string, dataset string, x_name string, x_value double, method string, n long, d int, avg_calc double, min_calc long, max_calc long, std_calc double, relative_cost double, recall double, speed_up double, parameter int, seconds double"
ALL = ["scan", "box_tree", "rect_tree", "pca_rect_tree", "cutoff_rect_tree", "local_reduction", "pivot"]

#: Values tried for a method's parameter of dimensionality, and the method with one.
TUNED: dict[str, tuple[tuple[int, ...], Callable[[int], Callable]]] = {
    "box_tree": ((8, 16, 32, 48), lambda a: lambda x, ids: BoxTree(x, ids, medoid_config(avg_dims=a))),
    "pca_rect_tree": ((4, 8, 16), lambda r: lambda x, ids: ReducedRectTree(x, ids, "pca", r, insert="one_by_one", width=4)),
    "cutoff_rect_tree": ((4, 8, 16), lambda r: lambda x, ids: ReducedRectTree(x, ids, "cutoff", r, insert="one_by_one", width=4)),
    "local_reduction": ((8, 16, 32), lambda r: lambda x, ids: LocalReductionIndex(x, ids, max_dim=r)),
}
PLAIN: dict[str, Callable] = METHODS | {"rect_tree": lambda x, ids: RectTree(x, ids, "one_by_one", width=4)}

# Data sets and the methods on them wait in pools of their own, as the former wait for the latter.
_SETS, _METHODS = ThreadPoolExecutor(8), ThreadPoolExecutor(12)
# Builds without trials are many and short: few at once, so that the long ones beside them start early.
_BUILDS = ThreadPoolExecutor(4)


def versions(name: str, build: Callable | None, d: int | None = None) -> list[tuple[int | None, Callable]]:
    """(parameter, builder) of a method: its grid if it is tuned, else the one builder.

    A parameter of dimensionality counts as at most d, so of the values from d on, which give one and the same index, the smallest stands for all (it wins their tie).
    """
    if build is None and name in TUNED:
        grid = TUNED[name][0]
        return [(value, TUNED[name][1](value)) for value in grid if d is None or not any(d <= other < value for other in grid)]
    return [(None, build or PLAIN[name])]


_lock = threading.Lock()
_users: dict[int, int] = {}


@contextmanager
def kept(frame: DataFrame) -> Iterator[DataFrame]:
    """The frame, persisted as long as any measurement uses an equal one (persisting goes by plan)."""
    key = frame.semanticHash()
    with _lock:
        _users[key] = _users.get(key, 0) + 1
        frame.persist()
    try:
        yield frame
    finally:
        with _lock:
            _users[key] -= 1
            if not _users[key]:
                frame.unpersist()


def measure(workload: str, dataset: str, x_name: str, x_value: float | None, vectors: DataFrame, methods: dict[str, Callable | None], n_queries: int = 100, k: int | tuple[int, ...] = 5) -> DataFrame:
    """One row for each method on one data set; a method without a builder is the tuned or plain one of its name.

    With several k one index answers them all, and x is k; tuning goes by the mean over them.
    """
    spark, ks = vectors.sparkSession, k if isinstance(k, tuple) else (k,)
    with kept(vectors.select("vec_id", "vec")) as vectors, kept(generators.sample_queries(vectors, n_queries)) as queries:
        n, asked = vectors.count(), queries.count()
        d = len(vectors.select("vec").first()[0]) if n else 0

        def search(build: Callable) -> DataFrame:
            return search_in_buckets(vectors, queries, build, ks, n=n, n_queries=asked)

        def one(name: str, parameter: int | None, build: Callable) -> list[tuple]:
            began = time.time()
            found = search(build).toPandas()  # at most max(k) rows for each of the stated queries and each bucket
            seconds, rows = time.time() - began, []
            for own in ks:
                r = collected_report(found[found["k"] == own] if isinstance(k, tuple) else found, truth[truth["k"] == own] if isinstance(k, tuple) else truth, n, own)
                rows.append((workload, dataset, x_name, float(own if isinstance(k, tuple) else x_value), name, n, d, r["avg_calc"], r["min_calc"], r["max_calc"], r["std_calc"], r["relative_cost"], r["recall"], r["speed_up"], parameter, seconds))
            return rows

        truth = search(METHODS["scan"]).toPandas()
        jobs = {name: [_METHODS.submit(one, name, *v) for v in versions(name, build, d)] for name, build in methods.items()}
        rows = [r for own in jobs.values() for r in min((j.result() for j in own), key=lambda rs: (sum(r[7] for r in rs), rs[0][14] or 0))]
    return spark.createDataFrame(rows, SCHEMA)


def spread_of_builds(vectors: DataFrame, builds: list[Callable], n_queries: int = 100, k: int = 5) -> DataFrame:
    """`cost_spread` of several builds on the same queries; each is one search, a few side by side, of which the costs are kept."""
    spark = vectors.sparkSession
    with kept(vectors.select("vec_id", "vec")) as vectors, kept(generators.sample_queries(vectors, n_queries)) as queries:
        n, asked = vectors.count(), queries.count()

        def costs(i: int, build: Callable) -> list[tuple]:
            found = query_costs(search_in_buckets(vectors, queries, build, k, n=n, n_queries=asked))
            return [(i, r.q_id, r.n_calc) for r in found.select("q_id", "n_calc").collect()]  # one row for each of the stated queries

        rows = [r for job in [_BUILDS.submit(costs, i, build) for i, build in enumerate(builds)] for r in job.result()]
    return cost_spread(spark.createDataFrame(rows, "build int, q_id long, n_calc long"))


def later(*args: object, **more: object) -> Future:
    """A measurement whose jobs run beside those of others: each keeps few workers busy on small sets."""
    return _SETS.submit(measure, *args, **more)


def sweep(parts: list[DataFrame | Future]) -> DataFrame:
    done = [p.result() if isinstance(p, Future) else p for p in parts]
    out = done[0]
    for p in done[1:]:
        out = out.unionByName(p)
    return out


def _some(names: list[str]) -> dict[str, Callable | None]:
    return dict.fromkeys(names)


def _tree(**config: object) -> Callable:
    return lambda x, ids: BoxTree(x, ids, TreeConfig(**config))


def _part(vectors: DataFrame, rows: int | None) -> DataFrame:
    return vectors if rows is None else generators.by_hash(vectors, rows)


def _up_to_whole(vectors: DataFrame, sizes: tuple[int, ...]) -> list[tuple[int, DataFrame]]:
    """(rows, data set) of the sizes below the table's, then of the whole table."""
    total = vectors.count()
    return [*((n, generators.by_hash(vectors, n)) for n in sizes if n < total), (total, vectors)]


def _planted(spark: SparkSession, sf_dir: str, **p: object) -> DataFrame:
    """Planted clusters over as many objects as the table of orders has, up to the published 10,000."""
    n = min(10_000, features.read(spark, sf_dir, "orders").count()) if "n" not in p else p.pop("n")
    return generators.planted_hierarchy(spark, n=n, **p)


def w00_default(spark: SparkSession, sf_dir: str, n_queries: int = 100, n: int = 10_000) -> DataFrame:
    sets = {"emb": features.embeddings(spark, sf_dir), "charhist": features.char_vectors(spark, sf_dir), "planted": _planted(spark, sf_dir, n=n)}
    return sweep([later("w00", name, "none", 0, v, _some(ALL), n_queries) for name, v in sets.items()])


def w01_trial_effect(spark: SparkSession, sf_dir: str, avg_dims: tuple[int, ...] = (2, 4, 6, 8), rows: int | None = None, builds: int = 5, n_queries: int = 100, dataset: str = "star") -> DataFrame:
    """`on`: one build with trial and score; `off`: five without, over all their queries; `off_best` the least build's mean."""
    with kept(_part({"star": features.star_features, "charhist": features.char_vectors}[dataset](spark, sf_dir), rows)) as v:
        return _trial_effect(spark, v, dataset, avg_dims, builds, n_queries)


def _trial_effect(spark: SparkSession, v: DataFrame, dataset: str, avg_dims: tuple[int, ...], builds: int, n_queries: int) -> DataFrame:
    n = v.count()
    d = len(v.select("vec").first()[0]) if n else 0

    def off(a: int) -> list[tuple]:
        began = time.time()
        r = spread_of_builds(v, [_tree(clusterer=MedoidClusterer(avg_dims=a), trial_and_score=False, seed=100 + b) for b in range(builds)], n_queries).first()
        row = ("w01", dataset, "avg_dims", float(a))
        seconds = time.time() - began
        return [(*row, "off", n, d, r.avg_calc, r.min_calc, r.max_calc, r.std_calc, r.avg_calc / n, None, n / r.avg_calc, r.builds, seconds), (*row, "off_best", n, d, r.least_build, None, None, r.std_build, r.least_build / n, None, n / r.least_build, 1, None)]

    on = [later("w01", dataset, "avg_dims", a, v, {"on": _tree(clusterer=MedoidClusterer(avg_dims=a))}, n_queries) for a in avg_dims]
    rows_off = [x for job in [_SETS.submit(off, a) for a in avg_dims] for x in job.result()]
    out = sweep(on).unionByName(spark.createDataFrame(rows_off, SCHEMA))
    return out


def w02a_clusterers_by_size(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = (500, 1000, 2000), n_queries: int = 100) -> DataFrame:
    both = {"medoid": PLAIN["box_tree"], "dense_box": _tree(clusterer=DenseBoxClusterer())}
    with kept(features.star_features(spark, sf_dir)) as v:
        return sweep([later("w02a", "star", "n", n, part, both, n_queries) for n, part in _up_to_whole(v, sizes)])


def w02b_clusterers_by_dims(spark: SparkSession, sf_dir: str, dims: tuple[int, ...] = (8, 16, 32, 53), rows: int | None = None, n_queries: int = 100) -> DataFrame:
    both = {"medoid": PLAIN["box_tree"], "dense_box": _tree(clusterer=DenseBoxClusterer())}
    with kept(_part(features.char_vectors(spark, sf_dir), rows)) as v:
        return sweep([later("w02b", "charhist", "d", d, generators.take_dims(v, d), both, n_queries) for d in dims])


def w03a_avg_dims(spark: SparkSession, sf_dir: str, grid: tuple[int, ...] = (2, 4, 8, 12, 20, 30), n_queries: int = 100) -> DataFrame:
    v = features.polyline_features(spark, sf_dir)
    return sweep([later("w03a", "polyline", "avg_dims", a, v, {"box_tree": _tree(clusterer=MedoidClusterer(avg_dims=a))}, n_queries) for a in grid])


def w03b_cluster_count(spark: SparkSession, sf_dir: str, grid: tuple[int, ...] = (2, 5, 10, 20, 30), n_queries: int = 100) -> DataFrame:
    v = features.polyline_features(spark, sf_dir)
    return sweep([later("w03b", "polyline", "k", k, v, {"box_tree": _tree(clusterer=MedoidClusterer(k=k))}, n_queries) for k in grid])


def mixed_build(share: float, **config: object) -> Callable:
    """A tree with the last share of the objects (in hash-free id order) inserted one by one."""
    def build(x, ids):  # noqa: ANN001, ANN202
        first = max(1, round(len(x) * (1 - share)))
        tree = BoxTree(x[:first], ids[:first], medoid_config(**config))
        tree.insert(ids[first:], x[first:])
        return tree

    return build


def w04_dynamic_share(spark: SparkSession, sf_dir: str, shares: tuple[float, ...] = (0.0, 0.25, 0.5, 0.75, 1.0), n_queries: int = 100) -> DataFrame:
    v = features.polyline_features(spark, sf_dir)
    return sweep([later("w04", "polyline", "share", s, v, {"box_tree": mixed_build(s)}, n_queries) for s in shares])


def w05_size_histograms(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = (250, 500, 1000), n_queries: int = 100) -> DataFrame:
    with kept(features.char_vectors(spark, sf_dir)) as v:
        return sweep([later("w05", "charhist", "n", n, part, _some(ALL), n_queries) for n, part in _up_to_whole(v, sizes)])


def w06_size_planted(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = (1000, 2000, 4000, 10_000), n_queries: int = 100) -> DataFrame:
    return sweep([later("w06", "planted", "n", n, _planted(spark, sf_dir, n=n), _some([m for m in ALL if m != "scan"]), n_queries) for n in sizes])


def w07_dims(spark: SparkSession, sf_dir: str, dims: tuple[int, ...] = (16, 32, 64, 96), n: int = 10_000, n_queries: int = 100) -> DataFrame:
    return sweep([later("w07", "planted", "d", d, _planted(spark, sf_dir, n=n, d=d), _some(ALL), n_queries) for d in dims])


def w08_noise(spark: SparkSession, sf_dir: str, shares: tuple[float, ...] = (0.0, 0.05, 0.2, 0.4), n: int = 10_000, n_queries: int = 100) -> DataFrame:
    return sweep([later("w08", "planted", "noise", s, _planted(spark, sf_dir, n=n, noise=s), _some(ALL), n_queries) for s in shares])


def _curves(name: str, x_name: str, sets: dict[float, DataFrame]) -> DataFrame:
    return sweep([explained_variance(v).select(F.lit(name).alias("workload"), F.lit(x_name).alias("x_name"), F.lit(float(x)).alias("x_value"), "n_used", "eigenvalue", "share") for x, v in sets.items()])


def w09_variance_depth(spark: SparkSession, sf_dir: str, depths: tuple[int, ...] = (4, 8, 14), n: int = 10_000) -> DataFrame:
    return _curves("w09", "depth", {d: _planted(spark, sf_dir, n=n, depth=d) for d in depths})


def w10_cost_depth(spark: SparkSession, sf_dir: str, depths: tuple[int, ...] = (4, 8, 14), n: int = 10_000, n_queries: int = 100) -> DataFrame:
    return sweep([later("w10", "planted", "depth", d, _planted(spark, sf_dir, n=n, depth=d), _some(ALL), n_queries) for d in depths])


def shifted(spark: SparkSession, sf_dir: str, x: int, whole: bool) -> DataFrame:
    """Supplier profiles, replicated x times by one dimension or by all of them (workloads of several x keep the profiles, so lines are added up once)."""
    d = len(features.PROFILE)
    return generators.shift_replicas(features.supplier_profile(spark, sf_dir), x, d if whole else 1, d, [0.0] * d, [1.0] * d)


def w11_variance_shift1(spark: SparkSession, sf_dir: str, xs: tuple[int, ...] = (1, 4, 8)) -> DataFrame:
    return _curves("w11", "x", {x: shifted(spark, sf_dir, x, False) for x in xs})


def w12_cost_shift1(spark: SparkSession, sf_dir: str, xs: tuple[int, ...] = (1, 4, 8), n_queries: int = 100) -> DataFrame:
    with kept(features.supplier_profile(spark, sf_dir)):
        return sweep([later("w12", "shift1", "x", x, shifted(spark, sf_dir, x, False), _some(ALL), n_queries) for x in xs])


def w13_variance_shiftd(spark: SparkSession, sf_dir: str, xs: tuple[int, ...] = (0, 1, 2, 3)) -> DataFrame:
    return _curves("w13", "percent", {100 * (x + 1): shifted(spark, sf_dir, x, True) for x in xs})


def w14_cost_shiftd(spark: SparkSession, sf_dir: str, xs: tuple[int, ...] = (0, 1, 2, 3), n_queries: int = 100) -> DataFrame:
    with kept(features.supplier_profile(spark, sf_dir)):
        return sweep([later("w14", "shiftd", "percent", 100 * (x + 1), shifted(spark, sf_dir, x, True), _some(ALL), n_queries) for x in xs])


def w15_planted_clusters(spark: SparkSession, sf_dir: str, counts: tuple[int, ...] = (4, 16, 64), n: int = 10_000, n_queries: int = 100) -> DataFrame:
    return sweep([later("w15", "planted", "clusters", c, _planted(spark, sf_dir, n=n, clusters=c), _some(ALL), n_queries) for c in counts])


def w16_k_sweep(spark: SparkSession, sf_dir: str, ks: tuple[int, ...] = (1, 5, 10, 20, 50), n: int = 10_000, n_queries: int = 100) -> DataFrame:
    sets = {"planted": _planted(spark, sf_dir, n=n), "charhist": features.char_vectors(spark, sf_dir)}
    return sweep([later("w16", name, "k", None, v, _some(ALL), n_queries, ks) for name, v in sets.items()])


def w17_isotropic(spark: SparkSession, sf_dir: str, n_queries: int = 100) -> DataFrame:
    return measure("w17", "emb", "none", 0, features.embeddings(spark, sf_dir), _some(ALL), n_queries)


class Switched:
    """A tree searched with other switches."""

    def __init__(self, tree: BoxTree, **switches: object):
        self.tree, self.switches = tree, switches

    def search(self, q, k):  # noqa: ANN001, ANN201
        return self.tree.search(q, k, **self.switches)


def w18_ablations(spark: SparkSession, sf_dir: str, n: int = 10_000, n_queries: int = 100, avg_dims: int = 32) -> DataFrame:
    """What each part of the method brings, on planted clusters and on histograms."""
    def tree(clusterer: dict | None = None, **config: object) -> Callable:
        return _tree(clusterer=MedoidClusterer(avg_dims=avg_dims, **(clusterer or {})), **config)

    switches = {
        "box_tree": tree(),
        "box_tree_single_run": tree(trial_and_score=False),
        "box_tree_flat": tree(max_depth=1),
        "box_tree_no_outliers": tree({"allow_outliers": False}),
        "box_tree_compact": tree(criterion="compactness"),
        "box_tree_subtree_tests": tree(test_scope="subtree"),
        "box_tree_fixed_count": tree({"k_policy": "fixed"}),
        "box_tree_plain_offsets": tree({"relative": "none"}),
        "box_tree_park_last": lambda x, ids: Switched(tree()(x, ids), park_last=True),
        "box_tree_path_max": lambda x, ids: Switched(tree()(x, ids), bound="path_max"),
    }
    sets = {"planted": _planted(spark, sf_dir, n=n), "charhist": features.char_vectors(spark, sf_dir)}
    return sweep([later("w18", name, "switch", 0, v, switches, n_queries) for name, v in sets.items()])


def tune(vectors: DataFrame, name: str, grid: list[int], build: Callable[[int], Callable], n_queries: int = 50) -> tuple[int, DataFrame]:
    """(best value, the grid's rows): the least cost, ties to the smaller value."""
    rows = sweep([later("tune", "given", name, g, vectors, {name: build(g)}, n_queries) for g in grid])
    best = min(rows.collect(), key=lambda r: (r.avg_calc, r.x_value))
    return int(best.x_value), rows


WORKLOADS = {f.__name__: f for f in (w00_default, w01_trial_effect, w02a_clusterers_by_size, w02b_clusterers_by_dims, w03a_avg_dims, w03b_cluster_count, w04_dynamic_share, w05_size_histograms, w06_size_planted, w07_dims, w08_noise, w09_variance_depth, w10_cost_depth, w11_variance_shift1, w12_cost_shift1, w13_variance_shiftd, w14_cost_shiftd, w15_planted_clusters, w16_k_sweep, w17_isotropic, w18_ablations)}
