"""Exact kNN over any local index, in buckets of bounded size, and the two-tier box forest that is stored and reused."""

from __future__ import annotations

import functools
import pickle
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines.indexes import FullScan, LocalReductionIndex, PivotDistanceIndex, RectTree, ReducedRectTree
from .box_tree import BoxTree, TreeConfig
from .boxes import QUERY_BLOCK, nearest
from .clusterers import DenseBoxClusterer, MedoidClusterer
from .inputs import checked_search
from .inputs import sizes as sound_sizes

BUCKET_ROWS = 200_000
#: Fewest rows for which another bucket is worth its own index.
LEAST_ROWS = 250


def medoid_config(avg_dims: int = 8, k: int = 20, **more: object) -> TreeConfig:
    return TreeConfig(clusterer=MedoidClusterer(k=k, avg_dims=avg_dims), **more)


#: Index builders by name: (matrix, ids) -> an index with search(q, k) -> (ids, distances, cost).
METHODS: dict[str, Callable] = {
    "box_tree": lambda x, ids: BoxTree(x, ids, medoid_config()),
    "box_tree_single_run": lambda x, ids: BoxTree(x, ids, medoid_config(trial_and_score=False)),
    "box_tree_dense": lambda x, ids: BoxTree(x, ids, TreeConfig(clusterer=DenseBoxClusterer())),
    "box_tree_fixed_count": lambda x, ids: BoxTree(x, ids, TreeConfig(clusterer=MedoidClusterer(k_policy="fixed"))),
    "box_tree_plain_offsets": lambda x, ids: BoxTree(x, ids, TreeConfig(clusterer=MedoidClusterer(relative="none"))),
    "box_tree_flat": lambda x, ids: BoxTree(x, ids, medoid_config(trial_and_score=False, max_depth=1)),
    "box_tree_no_outliers": lambda x, ids: BoxTree(x, ids, TreeConfig(clusterer=MedoidClusterer(allow_outliers=False), trial_and_score=False)),
    "box_tree_compact": lambda x, ids: BoxTree(x, ids, medoid_config(criterion="compactness")),
    "box_tree_subtree_tests": lambda x, ids: BoxTree(x, ids, medoid_config(test_scope="subtree")),
    "scan": FullScan,
    "rect_tree": RectTree,
    "rect_tree_one_by_one": lambda x, ids: RectTree(x, ids, "one_by_one"),
    "pca_rect_tree": lambda x, ids: ReducedRectTree(x, ids, "pca", 8),
    "cutoff_rect_tree": lambda x, ids: ReducedRectTree(x, ids, "cutoff", 8),
    "local_reduction": LocalReductionIndex,
    "pivot": PivotDistanceIndex,
}


def matrix(vectors: pd.Series) -> np.ndarray:
    return np.stack(vectors.to_numpy()).astype(np.float64) if len(vectors) else np.zeros((0, 0))


def bucketed(vectors: DataFrame, bucket_rows: int, n: int | None = None) -> tuple[DataFrame, int]:
    n_buckets = max(1, -(-(vectors.count() if n is None else n) // bucket_rows))
    return vectors.withColumn("bucket", F.pmod(F.xxhash64("vec_id"), F.lit(n_buckets)).cast("int")), n_buckets


@functools.cache
def numbers_apart(count: int, tasks: int) -> list[int]:
    """Numbers for so many buckets of which the engine's hash deals no two to one of the tasks (at least as many)."""
    found, asked = {}, 8 * tasks
    while len(found) < count:
        dealt = SparkSession.active().range(asked).select(F.col("id").cast("int").alias("number")).select("number", F.pmod(F.hash("number"), F.lit(tasks)).alias("task"))
        found, asked = {r.task: r.number for r in dealt.collect()[::-1]}, 2 * asked
    return sorted(found.values())[:count]


FOUND = "k int, q_id long, vec_id long, raw double, n_region long, n_reduced long, n_object long"


def _answers(index: object, ask: pd.DataFrame, ks: tuple[int, ...]) -> pd.DataFrame:
    out, queries = [], matrix(ask["q_vec"])
    for k in ks if len(ask) else ():
        found = index.search_counted(queries, k) if hasattr(index, "search_counted") else [index.search(q, k) for q in queries]
        for q_id, (ids, dist, cost) in zip(ask["q_id"], found, strict=True):
            out.append((np.full(len(ids), k), np.full(len(ids), q_id), ids, dist, *(np.full(len(ids), c) for c in (cost.n_region, cost.n_reduced, cost.n_object))))
    columns = [np.concatenate(c) for c in zip(*out, strict=True)] if out else [[]] * 7
    return pd.DataFrame(dict(zip(("k", "q_id", "vec_id", "raw", "n_region", "n_reduced", "n_object"), columns, strict=True)))


def _found_by(index: object, ask: pd.DataFrame, k: int) -> pd.DataFrame:
    """(q_id, vec_id, raw) without counters; all queries at once where the index can."""
    queries = matrix(ask["q_vec"])
    found = (index.search_many(queries, k) if hasattr(index, "search_many") else [index.search(q, k)[:2] for q in queries]) if len(ask) else []
    ids, raw = ([np.concatenate(c) for c in zip(*found, strict=True)] if found else ([], []))
    return pd.DataFrame({"q_id": np.repeat(ask["q_id"].to_numpy(), [len(f[0]) for f in found]) if found else [], "vec_id": ids, "raw": raw})


def search_in_buckets(vectors: DataFrame, queries: DataFrame, build: Callable, k: int | tuple[int, ...] = 5, bucket_rows: int = BUCKET_ROWS, block: int = QUERY_BLOCK, n: int | None = None, n_queries: int | None = None, counted: bool = True) -> DataFrame:
    """(q_id, vec_id, raw, n_region, n_reduced, n_object): each bucket's k best; the counters stand on a query's rows of a bucket.

    Several k are asked of the same index; the rows then have a column k in front. Without `counted` there is one k and are no counters.

    Buckets are hash shares of bounded size, so skew cannot enter; queries (a stated set) go to every bucket, in blocks of
    about `block`, so that a worker holds one bucket and one block. Each bucket's index is built once: with one block where
    it is searched, with more ahead of the blocks, to which it goes as bytes.
    """
    rows, n_buckets = bucketed(vectors.select("vec_id", "vec"), bucket_rows, n)
    n_blocks = max(1, -(-(queries.count() if n_queries is None else n_queries) // block))
    numbers = F.lit(numbers_apart(n_buckets, 4 * n_buckets))
    rows = rows.withColumn("bucket", F.get(numbers, "bucket"))
    asks = queries.select("q_id", "q_vec", F.pmod(F.xxhash64("q_id"), F.lit(n_blocks)).cast("int").alias("block"), F.explode(numbers).alias("bucket"))

    ks = k if isinstance(k, tuple) else (k,)
    answers, schema = (lambda index, ask: _answers(index, ask, ks), FOUND) if counted else (lambda index, ask: _found_by(index, ask, ks[0]), "q_id long, vec_id long, raw double")

    def shown(found: DataFrame) -> DataFrame:
        return found if isinstance(k, tuple) or not counted else found.drop("k")

    def grown(data: pd.DataFrame) -> object:
        data = data.sort_values("vec_id")
        return build(matrix(data["vec"]), data["vec_id"].to_numpy(np.int64))

    # whole groups are dealt by a hash: buckets are numbered to meet in no task, of buckets and blocks few meet over several times as many tasks
    tasks, keys = 4 * n_buckets * n_blocks, ["bucket"] if n_blocks == 1 else ["bucket", "block"]
    asks = asks.repartition(tasks, *keys)
    if n_blocks == 1:
        rows = rows.repartition(tasks, *keys)
        return shown(rows.groupBy("bucket").cogroup(asks.groupBy("bucket")).applyInPandas(lambda data, ask: answers(grown(data), ask) if len(data) and len(ask) else answers(None, ask[:0]), schema))
    indexes = rows.repartition(4 * n_buckets, "bucket").groupBy("bucket").applyInPandas(lambda data: pd.DataFrame({"bucket": [data["bucket"].iloc[0]], "index": [pickle.dumps(grown(data))]}), "bucket int, index binary")
    indexes = indexes.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(n_blocks - 1)))).repartition(tasks, *keys)
    return shown(indexes.groupBy("bucket", "block").cogroup(asks.groupBy("bucket", "block")).applyInPandas(lambda held, ask: answers(pickle.loads(held["index"].iloc[0]) if len(held) else None, ask if len(held) else ask[:0]), schema))


def knn(vectors: DataFrame, queries: DataFrame, method: str | Callable = "box_tree", k: int = 5, bucket_rows: int | None = None) -> DataFrame:
    """(q_id, rank, vec_id, dist) by any method; k beyond the table gives all; ValueError for k below 1 and as in `inputs.sizes`.

    Unless `bucket_rows` is given, the rows are dealt over all cores, in buckets of LEAST_ROWS to BUCKET_ROWS; costs of one
    index over all rows are for `search_in_buckets` to measure.
    """
    n, n_queries = checked_search(vectors, queries, k)
    if bucket_rows is None:
        bucket_rows = min(BUCKET_ROWS, max(LEAST_ROWS, -(-n // vectors.sparkSession.sparkContext.defaultParallelism)))
    return nearest(search_in_buckets(vectors, queries, METHODS[method] if isinstance(method, str) else method, k, bucket_rows, n=n, n_queries=n_queries, counted=False), k)


#: Boxes of the upper tier that one broadcast may hold.
MAX_BUCKETS = 1_000_000


def _bounds(tree: BoxTree, dims: list[int]) -> list[dict]:
    x = tree.x[tree.alive]
    return [{"dim": int(d), "low": float(x[:, d].min()), "up": float(x[:, d].max())} for d in dims]


class BoxForest:
    """A two-tier box tree for large data: an upper tree learned on a sample, buckets below it, a local box tree in each.

    The upper tier only routes; every bucket's box is taken from its true members afterwards, so answers never depend on the
    sample. Vectors outside every upper box are parked in buckets of their own, which have no box and are always opened.
    Buckets over `bucket_rows` are dealt out by a hash of the id.
    """

    def __init__(self, trees: DataFrame, boxes: DataFrame):
        self.trees, self.boxes = trees, boxes  # (bucket, n, tree binary), (bucket, n, bounds)

    @classmethod
    def build(cls, vectors: DataFrame, config: TreeConfig | None = None, bucket_rows: int = BUCKET_ROWS, sample_rows: int = 20_000, slack: float = 0.25) -> BoxForest:
        config = config or medoid_config(trial_and_score=False)
        spark = vectors.sparkSession
        n, _ = sound_sizes(vectors)
        sample = vectors.orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample_rows).toPandas()  # a bounded sample
        upper: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        if n > bucket_rows and len(sample) > config.min_size:
            x = matrix(sample["vec"])
            depth_limit = TreeConfig(**{**config.__dict__, "max_depth": 2, "min_size": max(config.min_size, int(bucket_rows * len(sample) / n)), "test_size": config.test_size})
            tree = BoxTree(x, sample["vec_id"].to_numpy(np.int64), depth_limit)
            for i in tree.live():
                node = tree.nodes[i]
                if node.boxes is None and i:
                    p = tree.nodes[node.parent].boxes
                    upper.append((p.dims[node.slot], p.low[node.slot], p.up[node.slot]))
        shared = spark.sparkContext.broadcast(upper)  # a few boxes of the sample

        def route(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for pdf in parts:
                cell = np.full(len(pdf), -1, np.int64)
                if shared.value and len(pdf):
                    x = matrix(pdf["vec"])
                    gap = np.stack([np.sqrt((np.maximum(np.maximum(lo - x[:, d], x[:, d] - up), 0) ** 2).mean(axis=1)) / max(1e-12, float((up - lo).mean())) for d, lo, up in shared.value], axis=1)
                    cell = np.where(gap.min(axis=1) <= slack, gap.argmin(axis=1), -1)
                yield pdf.assign(cell=cell)

        routed = vectors.select("vec_id", "vec").mapInPandas(route, "vec_id long, vec array<double>, cell long")
        sizes = routed.groupBy("cell").agg(F.count("*").alias("cell_rows"))
        parts = routed.join(F.broadcast(sizes), "cell").withColumn("part", F.pmod(F.xxhash64("vec_id"), F.ceil(F.col("cell_rows") / bucket_rows).cast("long")))
        dims = {i: d.tolist() for i, (d, _, _) in enumerate(upper)}

        def grow(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values("vec_id")
            x = matrix(pdf["vec"])
            tree = BoxTree(x, pdf["vec_id"].to_numpy(np.int64), config)
            own = dims.get(int(key[0]), [])
            bounds = [{"dim": d, "low": float(x[:, d].min()), "up": float(x[:, d].max())} for d in own]
            return pd.DataFrame({"cell": [key[0]], "part": [key[1]], "n": [len(x)], "bounds": [bounds], "tree": [pickle.dumps(tree)]})

        trees = parts.groupBy("cell", "part").applyInPandas(grow, "cell long, part long, n long, bounds array<struct<dim:int,low:double,up:double>>, tree binary")
        trees = trees.withColumn("bucket", F.concat_ws(":", "cell", "part"))
        return cls(trees.select("bucket", "n", "tree", "bounds"), trees.select("bucket", "n", "bounds"))

    def held(self) -> BoxForest:
        """The same, with the trees kept by the executors for several searches."""
        trees = self.trees.persist()
        return BoxForest(trees, trees.select("bucket", "n", "bounds"))

    def save(self, path: str) -> None:
        self.trees.write.mode("overwrite").parquet(path)

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> BoxForest:
        trees = spark.read.parquet(path)
        return cls(trees, trees.select("bucket", "n", "bounds"))

    def members(self) -> DataFrame:
        """(vec_id, bucket) of all vectors."""
        def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for pdf in parts:
                for bucket, raw in zip(pdf["bucket"], pdf["tree"], strict=True):
                    tree = pickle.loads(raw)
                    yield pd.DataFrame({"vec_id": tree.ids[tree.alive], "bucket": bucket})

        return self.trees.select("bucket", "tree").mapInPandas(run, "vec_id long, bucket string")

    def insert(self, vectors: DataFrame, bucket_rows: int = BUCKET_ROWS) -> BoxForest:
        """New vectors go to the bucket with the closest box (to the parked ones where no bucket has a box); boxes follow.

        A bucket that outgrows `bucket_rows` twofold is dealt out by a hash of the id and its parts are built anew.
        """
        sound_sizes(vectors)
        rows = self.boxes.orderBy("bucket").limit(MAX_BUCKETS + 1).collect()  # the upper boxes, checked
        if not 0 < len(rows) <= MAX_BUCKETS:
            raise ValueError(f"a forest that takes insertions has between 1 and {MAX_BUCKETS} buckets")
        boxed = [r for r in rows if r.bounds] or rows
        places = [(r.bucket, np.array([b.dim for b in r.bounds], np.int64), np.array([b.low for b in r.bounds]), np.array([b.up for b in r.bounds])) for r in boxed]
        shared = vectors.sparkSession.sparkContext.broadcast(places)

        def route(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for pdf in parts:
                if len(pdf):
                    x = matrix(pdf["vec"])
                    best, at = np.full(len(x), np.inf), np.zeros(len(x), np.int64)
                    for i, (_, d, lo, up) in enumerate(shared.value):
                        gap = (np.maximum(np.maximum(lo - x[:, d], x[:, d] - up), 0) ** 2).sum(axis=1)
                        at[gap < best], best = i, np.minimum(best, gap)
                    yield pdf.assign(to=[shared.value[i][0] for i in at])

        # equal boxes (parts of one cell) share their vectors by a hash, so that the first does not get them all
        groups: dict[tuple, list[str]] = {}
        for name, d, lo, up in places:
            groups.setdefault(name.split(":")[0], []).append(name)
        mates = {name: group for group in groups.values() for name in group}

        def spread(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for pdf in route(parts):
                ids = pdf["vec_id"].to_numpy(np.int64)
                yield pdf.assign(to=[mates[t][int(i) % len(mates[t])] for t, i in zip(pdf["to"], ids, strict=True)])

        def grow(old: pd.DataFrame, new: pd.DataFrame) -> pd.DataFrame:
            columns = ["bucket", "n", "bounds", "tree"]
            if not len(old):
                return pd.DataFrame({c: [] for c in columns})
            if not len(new):
                return old[columns]
            tree, bucket = pickle.loads(old["tree"].iloc[0]), old["bucket"].iloc[0]
            new = new.drop_duplicates("vec_id").sort_values("vec_id")
            tree.insert(new["vec_id"].to_numpy(np.int64), matrix(new["vec"]), "batch")
            own = [b["dim"] for b in old["bounds"].iloc[0]]
            x, ids, trees = tree.x[tree.alive], tree.ids[tree.alive], [(bucket, tree)]
            if len(x) > 2 * bucket_rows:
                parts = -(-len(x) // bucket_rows)
                trees = [(f"{bucket}:{p}", BoxTree(x[ids % parts == p], ids[ids % parts == p], tree.config)) for p in range(parts) if (ids % parts == p).any()]
            return pd.DataFrame([(name, int(t.alive.sum()), _bounds(t, own), pickle.dumps(t)) for name, t in trees], columns=columns)

        asks = vectors.select("vec_id", "vec").mapInPandas(spread, "vec_id long, vec array<double>, to string")
        return self._changed(asks, grow)

    def delete(self, ids: DataFrame) -> BoxForest:
        """Without the given ids (vec_id); a bucket that loses everything goes."""
        def shrink(old: pd.DataFrame, gone: pd.DataFrame) -> pd.DataFrame:
            columns = ["bucket", "n", "bounds", "tree"]
            if not len(old):
                return pd.DataFrame({c: [] for c in columns})
            if not len(gone):
                return old[columns]
            tree = pickle.loads(old["tree"].iloc[0])
            tree.delete(gone["vec_id"].to_numpy(np.int64))
            own = [b["dim"] for b in old["bounds"].iloc[0]]
            return pd.DataFrame([(old["bucket"].iloc[0], int(tree.alive.sum()), _bounds(tree, own), pickle.dumps(tree))] if tree.alive.any() else [], columns=columns)

        return self._changed(self.members().join(ids.select("vec_id").distinct(), "vec_id").select("vec_id", F.col("bucket").alias("to")), shrink)

    def _changed(self, rows: DataFrame, change: Callable) -> BoxForest:
        schema = "bucket string, n long, bounds array<struct<dim:int,low:double,up:double>>, tree binary"
        trees = self.trees.groupBy("bucket").cogroup(rows.groupBy("to")).applyInPandas(change, schema)
        return BoxForest(trees, trees.select("bucket", "n", "bounds"))

    def knn(self, queries: DataFrame, k: int = 5) -> DataFrame:
        """Two waves: the closest buckets give each query's bound, then all buckets whose gap does not exceed it.

        Search a forest that is `held` or loaded: one that has only been built is built again by each wave.
        """
        from pyspark.sql import Window

        from .boxes import gaps

        sound_sizes(queries, "q_id", "q_vec")
        if self.boxes.limit(MAX_BUCKETS + 1).count() > MAX_BUCKETS:
            raise ValueError(f"a forest that is searched has at most {MAX_BUCKETS} buckets, as their boxes are broadcast")
        g = gaps(queries, self.boxes)
        order = Window.partitionBy("q_id").orderBy("gap", "bucket").rowsBetween(Window.unboundedPreceding, -1)
        pairs = g.withColumn("before", F.coalesce(F.sum("n").over(order), F.lit(0))).select("q_id", "q_vec", "bucket", "gap", (F.col("before") < k).alias("seed"))
        first = self._search(pairs.where("seed").withColumn("bound", F.lit(float("inf"))), k).persist()  # it is the bound and a part of the result
        bound = first.groupBy("q_id").agg(F.sort_array(F.collect_list("raw")).alias("d")).select("q_id", F.coalesce(F.get("d", F.lit(k - 1)), F.lit(float("inf"))).alias("bound"))  # at most k rows a seed bucket
        rest = pairs.where("NOT seed").join(bound, "q_id").where(F.col("gap") <= F.col("bound") + 1e-9 * (1 + F.col("bound")))
        return nearest(first.unionByName(self._search(rest, k)), k)

    def _search(self, pairs: DataFrame, k: int) -> DataFrame:
        def run(tree: pd.DataFrame, ask: pd.DataFrame) -> pd.DataFrame:
            out = []
            if len(tree) and len(ask):
                index = pickle.loads(tree["tree"].iloc[0])
                for q_id, q, bound in zip(ask["q_id"], matrix(ask["q_vec"]), ask["bound"], strict=True):
                    ids, dist, _ = index.search(q, k, limit=bound)
                    out.append(pd.DataFrame({"q_id": q_id, "vec_id": ids, "raw": dist}))
            return pd.concat(out) if out else pd.DataFrame({"q_id": [], "vec_id": [], "raw": []})

        asks = pairs.select("q_id", "q_vec", F.col("bucket").alias("ask_bucket"), "bound")
        return self.trees.groupBy("bucket").cogroup(asks.groupBy("ask_bucket")).applyInPandas(run, "q_id long, vec_id long, raw double")
