"""Subspace boxes and their use as DataFrame operators: bounds, gaps, search in bounded rounds, representations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.vectors import box_gap, dist_l2
from .inputs import checked_search, sizes

#: Queries that one broadcast or one worker holds; larger sets are answered in blocks of about this many.
QUERY_BLOCK = 20_000


def label_dims(vectors: DataFrame, m: int, label: str = "label") -> DataFrame:
    """(label, dims): each label's m dimensions of least variance, ties by dimension."""
    var = vectors.select(label, F.posexplode("vec").alias("dim", "v")).groupBy(label, "dim").agg(F.round(F.var_pop("v"), 9).alias("var"))
    order = Window.partitionBy(label).orderBy("var", "dim")
    return var.withColumn("r", F.row_number().over(order)).where(F.col("r") <= m).groupBy(label).agg(F.array_sort(F.collect_list("dim")).alias("dims"))


def subspace_boxes(members: DataFrame, clusters: DataFrame, node: str = "label") -> DataFrame:
    """(node, n, bounds): bounds of every cluster in its own dimensions; members (node, vec), clusters (node, dims).

    Minima and maxima are combined on the map side, so a shuffle moves one row for each cluster, dimension and task.
    """
    cells = members.join(F.broadcast(clusters), node).select(node, F.explode(F.transform("dims", lambda i: F.struct(i.alias("dim"), F.get("vec", i).alias("v")))).alias("c"))
    bounds = cells.groupBy(node, "c.dim").agg(F.min("c.v").alias("low"), F.max("c.v").alias("up"))
    whole = bounds.groupBy(node).agg(F.array_sort(F.collect_list(F.struct("dim", "low", "up"))).alias("bounds"))
    return members.groupBy(node).agg(F.count("*").alias("n")).join(whole, node, "left").withColumn("bounds", F.coalesce("bounds", F.array().cast("array<struct<dim:int,low:double,up:double>>")))


def gaps(queries: DataFrame, boxes: DataFrame) -> DataFrame:
    """(q_id, node..., gap): every query against every box (boxes are the small, broadcast side)."""
    return queries.join(F.broadcast(boxes)).withColumn("gap", box_gap(F.col("q_vec"), F.col("bounds")))


def nearest(pairs: DataFrame, k: int) -> DataFrame:
    """(q_id, rank, vec_id, dist) from (q_id, vec_id, raw): a bounded top-k aggregate, ties by id.

    `min_by`-style partial lists would hold k rows; a window over (round, id) with the row limit pushed to each partition
    (group limit) does the same inside the engine.
    """
    order = Window.partitionBy("q_id").orderBy(F.round("raw", 9), "vec_id")
    return pairs.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("q_id", "rank", "vec_id", F.round("raw", 6).alias("dist"))


def query_blocks(queries: DataFrame, n: int, block: int = QUERY_BLOCK) -> list[DataFrame]:
    """The `n` queries in hash shares of about `block` rows; one share if they are few."""
    n = max(1, -(-n // block))
    return [queries] if n == 1 else [queries.where(F.pmod(F.xxhash64("q_id"), F.lit(n)) == i) for i in range(n)]


def full_scan(vectors: DataFrame, queries: DataFrame, k: int = 5, exclude_self: bool = False, block: int = QUERY_BLOCK) -> DataFrame:
    """Every query (a stated set, broadcast block by block) against every vector; ValueError as in `inputs.sizes`."""
    out = None
    for part in query_blocks(queries, checked_search(vectors, queries, k)[1], block):
        pairs = vectors.join(F.broadcast(part)).select("q_id", "vec_id", dist_l2(F.col("q_vec"), F.col("vec")).alias("raw"))
        found = nearest(pairs.where("q_id <> vec_id") if exclude_self else pairs, k)
        out = found if out is None else out.unionByName(found)
    return out


def rounds_knn(members: DataFrame, boxes: DataFrame, queries: DataFrame, k: int = 5, node: str = "label") -> DataFrame:
    """kNN in bounded rounds: a bound from the closest nodes, then all nodes whose gap does not exceed it.

    Members are read by node through an equi join with the open (query, node) pairs; the closest nodes that together hold k
    objects give the bound, so it is never below the k-th distance and no node with an answer is left out. The open pairs
    are broadcast only if their size, measured when they are there, allows it; else the join shuffles and splits large nodes.
    """
    checked_search(members, queries, k)
    g = gaps(queries, boxes)
    order = Window.partitionBy("q_id").orderBy("gap", node).rowsBetween(Window.unboundedPreceding, -1)
    g = g.withColumn("before", F.coalesce(F.sum("n").over(order), F.lit(0)))
    pairs = g.select("q_id", "q_vec", node, "gap", (F.col("before") < k).alias("seed"))

    def scan(open_pairs: DataFrame) -> DataFrame:
        return members.join(open_pairs, node).select("q_id", "vec_id", dist_l2(F.col("q_vec"), F.col("vec")).alias("raw"))

    bound = nearest_raw(scan(pairs.where("seed")), k).groupBy("q_id").agg(F.max("raw").alias("bound"), F.count("*").alias("have"))
    rest = pairs.where("NOT seed").join(bound, "q_id", "left").where((F.coalesce("have", F.lit(0)) < k) | (F.col("gap") <= F.col("bound") + 1e-9 * (1 + F.col("bound"))))
    return nearest(scan(pairs.where("seed")).unionByName(scan(rest.select("q_id", "q_vec", node))), k)


def nearest_raw(pairs: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("q_id").orderBy(F.round("raw", 9), "vec_id")
    return pairs.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def range_search(members: DataFrame, boxes: DataFrame, queries: DataFrame, radius: float, node: str = "label") -> DataFrame:
    sizes(queries, "q_id", "q_vec", sizes(members)[1] or None)
    open_pairs = gaps(queries, boxes).where(F.col("gap") <= radius + 1e-9 * (1 + radius)).select("q_id", "q_vec", node)
    found = members.join(open_pairs, node).select("q_id", "vec_id", dist_l2(F.col("q_vec"), F.col("vec")).alias("raw"))
    return found.where(F.round("raw", 9) <= radius).select("q_id", "vec_id", F.round("raw", 6).alias("dist"))
