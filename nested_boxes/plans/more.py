"""Further queries: what surrounds a search (sinks, projections, joins, streams of vectors, views), and reports of cost and spread."""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..baselines.indexes import LocalReductionIndex
from ..functions import vectors as V
from ..operators import boxes as B
from ..operators import knn as K
from ..operators.store import ForestStore
from ..sources import features as S
from ..sources import generators
from ..streaming import streams
from . import measures, workloads
from .catalog import BOX_SQL, EMB_SQL, HIST_SQL, L2_SQL, _asks, _emb, _label_boxes, knn_sql, query
from .extra import _SINGLE, _folder, tree_table

# sinks and projections


@query(f"SELECT vec_id, label, round(list_sum(vec), 6) AS total FROM ({EMB_SQL})")
def sink_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vectors written by bucket, with a second version that replaces the first, and read back."""
    path = _folder(spark, "sink")
    v = _emb(spark, sf_dir)
    for half in ("vec_id % 2 = 0", "true"):
        v.where(half).write.mode("overwrite").partitionBy("label").parquet(path)
    return spark.read.parquet(path).select("vec_id", F.col("label").cast("int").alias("label"), F.round(F.aggregate("vec", F.lit(0.0), lambda a, x: a + x), 6).alias("total"))


@query(f"SELECT label, to_json(list(CAST(dim AS INTEGER) ORDER BY dim)) AS dims, round(sum(up - low), 6) AS margin FROM ({BOX_SQL}) GROUP BY label")
def bounds_to_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Boxes as JSON and back again."""
    text = _label_boxes(spark, sf_dir)[1].select("label", F.to_json("bounds").alias("json"))
    back = text.withColumn("bounds", F.from_json("json", "array<struct<dim:int,low:double,up:double>>"))
    return back.select("label", F.to_json(F.col("bounds.dim")).alias("dims"), F.round(V.box_margin(F.col("bounds")), 6).alias("margin"))


@query(f"SELECT vec_id, round(vec[1], 9) AS a, round(vec[6], 9) AS b, round(vec[10], 9) AS c FROM ({EMB_SQL})")
def vec_project_dims(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = F.transform(F.array(F.lit(0), F.lit(5), F.lit(9)), lambda i: F.get("vec", i))
    return _emb(spark, sf_dir).select("vec_id", own.alias("v")).select("vec_id", *(F.round(F.get("v", F.lit(i)), 9).alias(c) for i, c in enumerate("abc")))


@query(f"SELECT vec_id, CAST(len(vec) AS INTEGER) AS d, round(vec[1], 9) AS first_value, round(vec[64], 9) AS last_value FROM ({EMB_SQL})")
def vec_repack(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vectors taken apart into cells and put together again."""
    cells = _emb(spark, sf_dir).select("vec_id", F.posexplode("vec").alias("dim", "v"))
    back = cells.groupBy("vec_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("dim", "v"))), lambda c: c["v"]).alias("vec"))
    return back.select("vec_id", F.size("vec").alias("d"), F.round(F.get("vec", F.lit(0)), 9).alias("first_value"), F.round(F.get("vec", F.lit(63)), 9).alias("last_value"))


@query("SELECT vec_id, 'label ' || label AS name FROM embeddings")
def label_as_string(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _emb(spark, sf_dir).select("vec_id", F.concat(F.lit("label "), F.col("label").cast("string")).alias("name"))


# filters, joins and sets

_INSIDE = f"SELECT v.vec_id, b.label FROM ({EMB_SQL}) v JOIN ({BOX_SQL}) b ON v.vec[b.dim + 1] BETWEEN b.low AND b.up GROUP BY v.vec_id, b.label HAVING count(*) = 8"


@query(f"SELECT v.vec_id, b.label FROM ({EMB_SQL}) v CROSS JOIN (SELECT DISTINCT label FROM ({BOX_SQL})) b WHERE (v.vec_id, b.label) NOT IN ({_INSIDE})")
def outside_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, boxes = _label_boxes(spark, sf_dir)
    return v.drop("label").join(F.broadcast(boxes), ~V.inside(F.col("vec"), F.col("bounds"))).select("vec_id", "label")


@query(f"SELECT vec_id FROM ({EMB_SQL}) WHERE vec_id NOT IN (SELECT vec_id FROM ({_INSIDE}) WHERE label < 2)")
def outlier_rest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What is in neither of two boxes: the rest that a node would park."""
    v, boxes = _label_boxes(spark, sf_dir)
    held = v.drop("label").join(F.broadcast(boxes.where("label < 2")), V.inside(F.col("vec"), F.col("bounds")))
    return v.join(held.select("vec_id"), "vec_id", "left_anti").select("vec_id")


@query("SELECT vec_id, label FROM embeddings WHERE vec_id % 7 <> 0")
def delete_apply(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Members after a deletion of ids, unknown ones among them."""
    v = _emb(spark, sf_dir)
    gone = v.where("vec_id % 7 = 0").select("vec_id").union(spark.createDataFrame([(-1,)], "vec_id long"))
    return v.join(gone, "vec_id", "left_anti").select("vec_id", "label")


_GAPS = f"SELECT q.vec_id AS q_id, b.label, sqrt(sum(power(greatest(b.low - q.vec[b.dim + 1], q.vec[b.dim + 1] - b.up, 0), 2))) AS gap FROM ({EMB_SQL}) q CROSS JOIN ({BOX_SQL}) b WHERE q.vec_id % 100 = 0 GROUP BY q.vec_id, b.label"


@query(f"SELECT vec_id FROM embeddings WHERE label IN (SELECT label FROM ({_GAPS}) WHERE round(gap, 9) <= 0.02)")
def members_of_open_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Members of the nodes that some query opens, each once."""
    v, boxes = _label_boxes(spark, sf_dir)
    return v.join(B.gaps(_asks(v), boxes).where(F.round("gap", 9) <= 0.02).select("label"), "label", "left_semi").select("vec_id")


_PAIRS = f"WITH v AS ({EMB_SQL}) SELECT q.vec_id AS a_id, o.vec_id AS b_id, {L2_SQL} AS raw FROM v q JOIN v o ON q.vec_id % 100 = 0 AND q.vec_id <> o.vec_id"


def _pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distances of the stated queries to all other vectors."""
    v = S.embeddings(spark, sf_dir)
    return v.join(F.broadcast(_asks(v)), F.col("q_id") != F.col("vec_id")).select(F.col("q_id").alias("a_id"), F.col("vec_id").alias("b_id"), V.dist_l2(F.col("q_vec"), F.col("vec")).alias("raw"))


@query(f"SELECT a_id, b_id, round(raw, 6) AS dist FROM ({_PAIRS})")
def pairwise_distances(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs(spark, sf_dir).select("a_id", "b_id", F.round("raw", 6).alias("dist"))


@query(f"SELECT a_id, b_id, round(raw, 6) AS dist FROM ({_PAIRS}) ORDER BY round(raw, 9), a_id, b_id LIMIT 10")
def global_topk_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ten closest pairs (a top-k report)."""
    return _pairs(spark, sf_dir).orderBy(F.round("raw", 9), "a_id", "b_id").limit(10).select("a_id", "b_id", F.round("raw", 6).alias("dist"))


# aggregations, windows, scalars

_VAR = "SELECT dim, var_samp(v) AS s FROM (SELECT unnest(embedding::DOUBLE[]) AS v, unnest(range(64)) AS dim FROM embeddings) GROUP BY dim"


@query(f"SELECT CAST(dim AS INTEGER) AS dim, round(sum(s) OVER (ORDER BY round(s, 12) DESC, dim) / sum(s) OVER (), 6) AS share FROM ({_VAR})")
def cum_variance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of the variance in the dimensions up to each, the widest first."""
    var = S.embeddings(spark, sf_dir).select(F.posexplode("vec").alias("dim", "v")).groupBy("dim").agg(F.var_samp("v").alias("s"))
    total = var.agg(F.sum("s").alias("total"))
    running = F.sum("s").over(Window.orderBy(F.round("s", 12).desc(), "dim").rowsBetween(Window.unboundedPreceding, 0))  # one row a dimension
    return var.withColumn("own", running).crossJoin(F.broadcast(total)).select("dim", F.round(F.col("own") / F.col("total"), 6).alias("share"))


@query("SELECT event_type, true AS close FROM events GROUP BY event_type")
def approx_distinct_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether the sketch's count of users is within a tenth of the exact one."""
    by = S.read(spark, sf_dir, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("about"), F.count_distinct("user_id").alias("exact"))
    return by.select("event_type", (F.abs(F.col("about") - F.col("exact")) <= 0.1 * F.col("exact")).alias("close"))


@query("SELECT substr(low, i, 2) AS gram, count(*) AS n FROM (SELECT low, unnest(range(1, length(low))) AS i FROM (SELECT lower(coalesce(text, '')) AS low FROM benchmark)) GROUP BY gram")
def char_bigram_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    low = S.read(spark, sf_dir, "benchmark").select(F.lower(F.coalesce("text", F.lit(""))).alias("low")).where(F.length("low") > 1)
    return low.select(F.explode(F.transform(F.sequence(F.lit(1), F.length("low") - 1), lambda i: F.substring(F.col("low"), i, F.lit(2)))).alias("gram")).groupBy("gram").agg(F.count("*").alias("n"))


@query("SELECT item_id, len(list_distinct(list_filter(string_split(lower(coalesce(text, '')), ''), lambda c: c <> ''))) AS n_kinds FROM benchmark")
def array_distinct_chars(spark: SparkSession, sf_dir: str) -> DataFrame:
    characters = F.filter(F.split(F.lower(F.coalesce("text", F.lit(""))), ""), lambda c: c != "")
    return S.read(spark, sf_dir, "benchmark").select("item_id", F.size(F.array_distinct(characters)).cast("long").alias("n_kinds"))


@query(f"SELECT a.label AS a_label, b.label AS b_label, count(*) AS shared, bool_and(a.low <= b.up AND b.low <= a.up) AS overlap FROM ({BOX_SQL}) a JOIN ({BOX_SQL}) b ON a.label < b.label AND a.dim = b.dim GROUP BY ALL")
def box_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of boxes with a dimension in common: in how many, and whether they overlap in all of these."""
    cells = _label_boxes(spark, sf_dir)[1].select("label", F.inline("bounds"))
    a, b = (cells.select("dim", F.col("label").alias(f"{n}_label"), F.col("low").alias(f"{n}_low"), F.col("up").alias(f"{n}_up")) for n in "ab")
    both = a.join(b, "dim").where("a_label < b_label")  # a row for each dimension that two boxes share
    return both.groupBy("a_label", "b_label").agg(F.count("*").alias("shared"), F.bool_and(F.expr("a_low <= b_up AND b_low <= a_up")).alias("overlap"))


@query(f"SELECT q_id, CAST(0 AS INTEGER) AS n_dims, 0.0::DOUBLE AS gap FROM (SELECT vec_id AS q_id FROM ({EMB_SQL}) WHERE vec_id % 100 = 0)")
def box_without_dims(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A cluster without relevant dimensions: its box bounds nothing, so its gap is 0 for every query."""
    v = _emb(spark, sf_dir).withColumn("node", F.lit(0))
    none = spark.createDataFrame([(0, [])], "node int, dims array<int>")
    return B.gaps(_asks(v), B.subspace_boxes(v, none, "node")).select("q_id", F.size("bounds").alias("n_dims"), F.round("gap", 6).alias("gap"))


@query(f"SELECT vec_id AS q_id, round(sqrt(power(vec[1] - 0.5, 2)), 6) AS gap FROM ({EMB_SQL}) WHERE vec_id % 100 = 0")
def box_of_zero_width(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A box that is a point in one dimension."""
    box = spark.createDataFrame([(0, [(0, 0.5, 0.5)])], "node int, bounds array<struct<dim:int,low:double,up:double>>")
    return B.gaps(_asks(_emb(spark, sf_dir)), box).select("q_id", F.round("gap", 6).alias("gap"))


# streams of vectors, queries and ids


def _stream(frame: DataFrame, path: str) -> DataFrame:
    frame.write.mode("overwrite").parquet(path)
    return frame.sparkSession.readStream.schema(frame.schema).parquet(path)


@query(knn_sql(EMB_SQL))
def stream_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A stream of queries over the static vectors."""
    v, path = S.embeddings(spark, sf_dir), _folder(spark, "stream_knn")
    streams.stream_knn(_stream(_asks(v), f"{path}/asks"), v, f"{path}/out", f"{path}/state")
    return spark.read.parquet(f"{path}/out").select("q_id", "rank", "vec_id", "dist")


def _upkept(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, ForestStore, str]:
    v, path = S.embeddings(spark, sf_dir), _folder(spark, name)
    store = ForestStore(spark, f"{path}/forest")
    store.commit(K.BoxForest.build(v.where("vec_id % 2 = 0"), bucket_rows=100))
    return v, store, path


@query(knn_sql(EMB_SQL))
def stream_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Half of the vectors are stored, the others come by a stream."""
    v, store, path = _upkept(spark, sf_dir, "stream_insert")
    streams.stream_insert(_stream(v.where("vec_id % 2 = 1"), f"{path}/new"), store, f"{path}/state")
    return store.load().knn(_asks(v))


@query(knn_sql(EMB_SQL, keep="vec_id % 6 <> 0 AND o.vec_id % 2 = 0"))
def stream_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Half of the vectors are stored; a stream of ids removes a third of these."""
    v, store, path = _upkept(spark, sf_dir, "stream_delete")
    streams.stream_delete(_stream(v.where("vec_id % 3 = 0").select("vec_id"), f"{path}/gone"), store, f"{path}/state")
    return store.load().knn(_asks(v))


# a tree's tables as views


def tree_views(spark: SparkSession, vectors: DataFrame, build: Callable = _SINGLE) -> None:
    """Temporary views bt_nodes, bt_boxes and bt_members of a tree over the vectors."""
    for name in ("nodes", "boxes", "members"):
        tree_table(vectors, name, build).createOrReplaceTempView(f"bt_{name}")


@query("SELECT CAST((SELECT count(*) FROM documents) AS BIGINT) AS members, CAST(0 AS BIGINT) AS lost, CAST(0 AS BIGINT) AS odd_boxes")
def tree_views_agree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """By SQL over the views: every member's node is there, and no box has its ends the wrong way round."""
    tree_views(spark, S.char_vectors(spark, sf_dir))
    return spark.sql("""SELECT (SELECT count(*) FROM bt_members) AS members,
        (SELECT count(*) FROM bt_members m LEFT ANTI JOIN bt_nodes n ON m.bucket = n.bucket AND m.node_id = n.node_id) AS lost,
        (SELECT count(*) FROM bt_boxes WHERE low > up) AS odd_boxes""")


# reports of cost


@query()
def build_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five builds without trial and score: spread of the cost over builds and queries."""
    builds = [workloads._tree(trial_and_score=False, seed=100 + b) for b in range(5)]
    return workloads.spread_of_builds(S.char_vectors(spark, sf_dir), builds)


@query(f"""WITH v AS ({HIST_SQL}), d AS (SELECT q.vec_id AS q_id, {L2_SQL} AS raw FROM v q JOIN v o ON q.vec_id % 100 = 0)
    SELECT q_id, CAST(level AS INTEGER) AS level, true AS holds FROM (SELECT DISTINCT q_id FROM d), (SELECT unnest(range(4)) AS level)""")
def level_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Boxes down to a level as one filter: never fewer candidates than true results, and no more than the level above leaves."""
    def run(data: pd.DataFrame, ask: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(data) and len(ask):
            data = data.sort_values("vec_id")
            tree = _SINGLE(K.matrix(data["vec"]), data["vec_id"].to_numpy(np.int64))
            queries = K.matrix(ask["q_vec"])
            for q_id, q, (_, found) in zip(ask["q_id"], queries, tree.search_many(queries, 5), strict=True):
                radius = float(found[-1])
                left = [len(data), *(tree.level_candidates(q, level, radius) for level in range(4))]
                true = len(tree.within(q, round(radius, 9))[0])
                out += [(q_id, level, true <= left[level + 1] <= left[level]) for level in range(4)]
        return pd.DataFrame(out, columns=["q_id", "level", "holds"])

    v = S.char_vectors(spark, sf_dir)
    rows, n_buckets = K.bucketed(v, K.BUCKET_ROWS)
    asks = _asks(v).withColumn("bucket", F.explode(F.sequence(F.lit(0), F.lit(n_buckets - 1))))
    found = rows.groupBy("bucket").cogroup(asks.groupBy("bucket")).applyInPandas(run, "q_id long, level int, holds boolean")
    return found.groupBy("q_id", "level").agg(F.bool_and("holds").alias("holds"))


def _per_bucket(vectors: DataFrame, row: Callable, schema: str) -> DataFrame:
    def run(data: pd.DataFrame) -> pd.DataFrame:
        data = data.sort_values("vec_id")
        return pd.DataFrame(row(K.matrix(data["vec"]), data["vec_id"].to_numpy(np.int64)))

    return K.bucketed(vectors, K.BUCKET_ROWS)[0].groupBy("bucket").applyInPandas(run, schema)


@query()
def outlier_share_local_reduction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of the objects that local reduction leaves to scanning, by the most dimensions of a pattern."""
    return _per_bucket(S.char_vectors(spark, sf_dir), lambda x, ids: [(r, LocalReductionIndex(x, ids, max_dim=r).outlier_share()) for r in (8, 16, 32)], "max_dim int, share double")


@query()
def rect_tree_against_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cost of rectangle trees as a share of the scan's, by how many of the embeddings' dimensions are used: the point from which they are no help."""
    v = S.embeddings(spark, sf_dir)
    parts = [workloads.later("report", "emb", "d", d, generators.take_dims(v, d), {"rect_tree": None}) for d in (2, 4, 8, 16, 32, 64)]
    return workloads.sweep(parts).select(F.col("x_value").cast("int").alias("d"), "n", "avg_calc", "relative_cost", (F.col("relative_cost") < 1).alias("helps"))


@query()
def search_wall_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds, jobs' tasks and distance calculations of each method on the character histograms, one after the other."""
    v = S.char_vectors(spark, sf_dir).persist()
    n, asks = v.count(), _asks(v).persist()
    n_queries, context, rows = asks.count(), spark.sparkContext, []
    for name in workloads.ALL:
        context.setJobGroup(f"wall_clock_{name}", name)
        began = time.time()
        cost = measures.cost_report(K.search_in_buckets(v, asks, workloads.PLAIN[name], n=n, n_queries=n_queries), n).first()
        tracker = context.statusTracker()
        stages = [tracker.getStageInfo(s) for j in tracker.getJobIdsForGroup(f"wall_clock_{name}") for s in tracker.getJobInfo(j).stageIds]
        rows.append((name, time.time() - began, sum(s.numTasks for s in stages if s is not None), cost.avg_calc, cost.speed_up))
    context.setLocalProperty("spark.jobGroup.id", None)
    for held in (v, asks):
        held.unpersist()
    return spark.createDataFrame(rows, "method string, seconds double, tasks int, avg_calc double, speed_up double")


@query()
def clustering_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How well a root clustering of the character histograms of all documents meets the languages: each found cluster with the one it overlaps most."""
    from ..operators.clusterers import MedoidClusterer
    from ..operators.table_fit import fit_table

    known = S.read(spark, sf_dir, "documents").where("lang IS NOT NULL").select(F.col("doc_id").alias("vec_id"), F.col("lang").alias("path"))
    return measures.cluster_agreement(fit_table(S.char_vectors(spark, sf_dir), MedoidClusterer(avg_dims=16), 1), known)
