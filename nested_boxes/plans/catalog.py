"""Queries by name, each with DuckDB SQL that must give the same rows where SQL can express it."""

from __future__ import annotations

import re
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import vectors as V
from ..operators import boxes as B
from ..operators import knn as K
from ..operators import relational as R
from ..baselines.indexes import nearest_centre
from ..operators.box_tree import BoxTree
from ..operators.clusterers import DenseBoxClusterer, mean_offsets, picked_dims
from ..sources import features as S
from ..sources import generators as G
from . import measures, workloads

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):  # noqa: ANN201
    def add(f: Callable[[SparkSession, str], DataFrame]):  # noqa: ANN202
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLES[key] = sql
        return f

    return add


EMB_SQL = "SELECT vec_id, embedding::DOUBLE[] AS vec, label FROM embeddings"
_HIST = ", ".join(f"(length(low) - length(replace(low, '{c}', '')))::DOUBLE / greatest(length(low), 1)::DOUBLE" for c in S.ALPHABET)
HIST_SQL = f"SELECT doc_id AS vec_id, [{_HIST}] AS vec FROM (SELECT doc_id, lower(coalesce(text, '')) AS low FROM documents)"
L2_SQL = "sqrt(list_reduce(list_transform(list_zip(q.vec, o.vec), lambda x: (x[1] - x[2]) * (x[1] - x[2])), lambda x, y: x + y))"


def knn_sql(base: str, ask: str = "vec_id % 100 = 0", keep: str = "vec_id IS NOT NULL", k: int = 5) -> str:
    return f"""WITH v AS ({base}), d AS (SELECT q.vec_id AS q_id, o.vec_id, {L2_SQL} AS raw FROM v q JOIN v o ON q.{ask} AND o.{keep}),
        r AS (SELECT *, row_number() OVER (PARTITION BY q_id ORDER BY round(raw, 9), vec_id) AS rank FROM d)
        SELECT q_id, CAST(rank AS INTEGER) AS rank, vec_id, round(raw, 6) AS dist FROM r WHERE rank <= {k}"""


def _asks(v: DataFrame, every: int = 100) -> DataFrame:
    return v.where(F.col("vec_id") % every == 0).select(F.col("vec_id").alias("q_id"), F.col("vec").alias("q_vec"))


def _emb(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.read(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("vec"), "label")


for _name in K.METHODS:
    def _run(spark: SparkSession, sf_dir: str, m: str = _name) -> DataFrame:
        v = S.embeddings(spark, sf_dir)
        return K.knn(v, _asks(v), m)

    query(knn_sql("SELECT vec_id, embedding::DOUBLE[] AS vec FROM embeddings"), f"knn_{_name}")(_run)

for _name in ("box_tree", "rect_tree", "pca_rect_tree", "local_reduction", "pivot"):
    def _run(spark: SparkSession, sf_dir: str, m: str = _name) -> DataFrame:
        v = S.char_vectors(spark, sf_dir)
        return K.knn(v, _asks(v), m)

    query(knn_sql(HIST_SQL), f"hist_knn_{_name}")(_run)


@query(knn_sql(EMB_SQL))
def knn_full_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = S.embeddings(spark, sf_dir)
    return B.full_scan(v, _asks(v))


@query(knn_sql(EMB_SQL))
def knn_box_tree_rounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = _emb(spark, sf_dir)
    return B.rounds_knn(v, B.subspace_boxes(v, B.label_dims(v, 8)), _asks(v))


@query(knn_sql(EMB_SQL))
def knn_box_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = S.embeddings(spark, sf_dir)
    return K.BoxForest.build(v, bucket_rows=100).held().knn(_asks(v))


@query(knn_sql(EMB_SQL, keep="label < 5"))
def knn_filtered(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = _emb(spark, sf_dir)
    return K.knn(v.where("label < 5"), _asks(v), "box_tree")


@query(knn_sql(EMB_SQL))
def knn_after_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = S.embeddings(spark, sf_dir)
    return K.knn(v, _asks(v), workloads.mixed_build(0.3))


@query(knn_sql(EMB_SQL, keep="vec_id % 3 <> 0"))
def knn_after_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    def build(x, ids):  # noqa: ANN001, ANN202
        tree = BoxTree(x, ids, K.medoid_config(trial_and_score=False))
        tree.delete(ids[ids % 3 == 0])
        return tree

    v = S.embeddings(spark, sf_dir)
    return K.knn(v, _asks(v), build)


@query(knn_sql(EMB_SQL, "vec_id >= 0", k=3))
def knn_join_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = S.embeddings(spark, sf_dir)
    return K.knn(v, _asks(v, 1), "box_tree_single_run", 3)


@query(f"WITH v AS ({EMB_SQL}) SELECT q.vec_id AS q_id, o.vec_id, round({L2_SQL}, 6) AS dist FROM v q JOIN v o ON q.vec_id % 100 = 0 AND round({L2_SQL}, 9) <= 1.2")
def range_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = _emb(spark, sf_dir)
    return B.range_search(v, B.subspace_boxes(v, B.label_dims(v, 8)), _asks(v), 1.2)


LONG_SQL = f"SELECT vec_id, label, unnest(vec) AS v, unnest(range(64)) AS dim FROM ({EMB_SQL})"
DIMS_SQL = f"""SELECT label, dim FROM (SELECT label, dim, row_number() OVER (PARTITION BY label ORDER BY var, dim) AS r
    FROM (SELECT label, dim, round(var_pop(v), 9) AS var FROM ({LONG_SQL}) GROUP BY ALL)) WHERE r <= 8"""
BOX_SQL = f"SELECT label, CAST(dim AS INTEGER) AS dim, min(v) AS low, max(v) AS up FROM ({LONG_SQL}) JOIN ({DIMS_SQL}) USING (label, dim) GROUP BY ALL"


def _label_boxes(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    v = _emb(spark, sf_dir)
    return v, B.subspace_boxes(v, B.label_dims(v, 8))


@query(BOX_SQL)
def box_by_label(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _label_boxes(spark, sf_dir)[1].select("label", F.inline("bounds"))


def gap_sql(p: str) -> str:
    miss = "greatest(b.low - q.vec[b.dim + 1], q.vec[b.dim + 1] - b.up, 0)"
    value = {"2": f"sqrt(sum({miss} * {miss}))", "1": f"sum({miss})", "inf": f"max({miss})"}[p]
    return f"SELECT q.vec_id AS q_id, b.label, round({value}, 6) AS gap FROM ({EMB_SQL}) q CROSS JOIN ({BOX_SQL}) b GROUP BY q.vec_id, b.label"


for _key, _p in (("2", 2.0), ("1", 1.0), ("inf", float("inf"))):
    def _run(spark: SparkSession, sf_dir: str, p: float = _p) -> DataFrame:
        v, boxes = _label_boxes(spark, sf_dir)
        return _asks(v, 1).join(F.broadcast(boxes)).select("q_id", "label", F.round(V.box_gap(F.col("q_vec"), F.col("bounds"), p), 6).alias("gap"))

    query(gap_sql(_key), f"box_gap_by_label_l{_key}")(_run)


@query(f"SELECT q_id, label FROM ({gap_sql('2')}) WHERE gap <= 0.05")
def theta_gap_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, boxes = _label_boxes(spark, sf_dir)
    return B.gaps(_asks(v, 1), boxes).where(F.round("gap", 6) <= 0.05).select("q_id", "label")


@query(f"SELECT v.vec_id, b.label FROM ({EMB_SQL}) v JOIN ({BOX_SQL}) b ON v.vec[b.dim + 1] BETWEEN b.low AND b.up GROUP BY v.vec_id, b.label HAVING count(*) = 8")
def inside_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, boxes = _label_boxes(spark, sf_dir)
    return v.drop("label").join(F.broadcast(boxes), V.inside(F.col("vec"), F.col("bounds"))).select("vec_id", "label")


@query(f"SELECT label, round(sum(up - low), 6) AS margin, round(sum(ln(up - low + 1e-9)), 6) AS volume_log FROM ({BOX_SQL}) GROUP BY label")
def box_margin_volume(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _label_boxes(spark, sf_dir)[1].select("label", F.round(V.box_margin(F.col("bounds")), 6).alias("margin"), F.round(V.box_volume_log(F.col("bounds")), 6).alias("volume_log"))


_GROW = "ln((greatest(b.up, v.vec[b.dim + 1]) - least(b.low, v.vec[b.dim + 1]) + 1e-9) / (b.up - b.low + 1e-9))"


@query(f"SELECT v.vec_id, b.label, round(sum({_GROW}), 6) AS growth_log FROM ({EMB_SQL}) v CROSS JOIN ({BOX_SQL}) b GROUP BY v.vec_id, b.label")
def box_growth(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, boxes = _label_boxes(spark, sf_dir)
    return v.drop("label").join(F.broadcast(boxes)).select("vec_id", "label", F.round(F.ln(V.box_growth(F.col("vec"), F.col("bounds"))), 6).alias("growth_log"))


@query("SELECT vec_id AS q_id, (SELECT count(*) FROM embeddings) AS n_calc FROM embeddings WHERE vec_id % 100 = 0")
def scan_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = S.embeddings(spark, sf_dir)
    return K.search_in_buckets(v, _asks(v), K.METHODS["scan"]).groupBy("q_id").agg(F.max("n_object").alias("n_calc"))


_CUT = "sqrt(list_reduce(list_transform(list_zip(q.vec[1:32], o.vec[1:32]), lambda x: (x[1] - x[2]) * (x[1] - x[2])), lambda x, y: x + y))"


@query(f"""WITH v AS ({EMB_SQL}), d AS (SELECT q.vec_id AS q_id, {L2_SQL} AS raw, {_CUT} AS lower FROM v q JOIN v o ON q.vec_id % 100 = 0),
    b AS (SELECT q_id, max(raw) AS bound FROM (SELECT *, row_number() OVER (PARTITION BY q_id ORDER BY raw) AS r FROM d) WHERE r <= 5 GROUP BY q_id)
    SELECT q_id, count(*) AS n_candidates FROM d JOIN b USING (q_id) WHERE round(lower, 9) <= round(bound, 9) GROUP BY q_id""")
def cutoff_candidates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Objects whose distance in the first 32 dimensions does not exceed the k-th full distance: what filter and refine must fetch."""
    v = S.embeddings(spark, sf_dir)
    d = v.join(F.broadcast(_asks(v))).select("q_id", "vec_id", V.dist_l2(F.col("q_vec"), F.col("vec")).alias("raw"), V.dist_l2(F.slice("q_vec", 1, 32), F.slice("vec", 1, 32)).alias("lower"))
    bound = B.nearest_raw(d, 5).groupBy("q_id").agg(F.max("raw").alias("bound"))
    return d.join(F.broadcast(bound), "q_id").where(F.round("lower", 9) <= F.round("bound", 9)).groupBy("q_id").agg(F.count("*").alias("n_candidates"))


_PIV = f"SELECT o.vec_id, q.vec_id AS ref, {L2_SQL} AS dist FROM v q JOIN v o ON q.vec_id < 8"


@query(f"""WITH v AS ({EMB_SQL}), d AS ({_PIV}), r AS (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY round(dist, 9), ref) AS k FROM d)
    SELECT vec_id, round(ref * 10 + dist, 6) AS key FROM r WHERE k = 1""")
def pivot_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = S.embeddings(spark, sf_dir)
    refs = v.where("vec_id < 8").select(F.col("vec_id").alias("ref"), F.col("vec").alias("r_vec"))
    d = v.join(F.broadcast(refs)).select("vec_id", "ref", V.dist_l2(F.col("r_vec"), F.col("vec")).alias("dist"))
    return d.groupBy("vec_id").agg(F.min(F.struct(F.round("dist", 9), "ref", "dist")).alias("m")).select("vec_id", F.round(F.col("m.ref") * 10 + F.col("m.dist"), 6).alias("key"))


@query(f"""WITH v AS ({EMB_SQL}), d AS ({_PIV}), k AS (SELECT vec_id, min(round(dist, 9)) AS own FROM d GROUP BY vec_id),
    n AS (SELECT vec_id, ref, dist FROM (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY round(dist, 9), ref) AS k FROM d) WHERE k = 1)
    SELECT a.vec_id AS q_id, count(*) AS n_ring FROM n b JOIN d a ON a.ref = b.ref AND a.vec_id % 100 = 0 AND abs(round(a.dist, 9) - round(b.dist, 9)) <= 0.1 GROUP BY a.vec_id""")
def ring_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Objects in the ring around the query's own distance to each reference, by a binned range join."""
    v = S.embeddings(spark, sf_dir)
    refs = v.where("vec_id < 8").select(F.col("vec_id").alias("ref"), F.col("vec").alias("r_vec"))
    d = v.join(F.broadcast(refs)).select("vec_id", "ref", F.round(V.dist_l2(F.col("r_vec"), F.col("vec")), 9).alias("dist"))
    own = d.groupBy("vec_id").agg(F.min(F.struct("dist", "ref")).alias("m")).select("vec_id", "m.ref", "m.dist", F.floor(F.col("m.dist") / 0.1).alias("bin"))
    asks = d.where("vec_id % 100 = 0").select(F.col("vec_id").alias("q_id"), "ref", F.col("dist").alias("dq"), F.explode(F.sequence(F.floor(F.col("dist") / 0.1) - 1, F.floor(F.col("dist") / 0.1) + 1)).alias("bin"))
    return own.join(asks, ["ref", "bin"]).where(F.abs(F.col("dist") - F.col("dq")) <= 0.1).groupBy("q_id").agg(F.count("*").alias("n_ring"))


_SEG = "(abs(o.vec[1] - q.vec[1]) + abs(o.vec[6] - q.vec[6]) + abs(o.vec[10] - q.vec[10])) / 3"


@query(f"WITH v AS ({EMB_SQL}), d AS (SELECT o.vec_id, q.vec_id AS medoid, round({_SEG}, 9) AS away FROM v q JOIN v o ON q.vec_id < 10) SELECT vec_id, medoid FROM (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY away, medoid) AS r FROM d) WHERE r = 1")
def segmental_assign(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The medoid with the least mean offset in its dimensions, by the clusterer's own measure."""
    v = S.embeddings(spark, sf_dir)
    medoids = K.matrix(v.where("vec_id < 10").orderBy("vec_id").toPandas()["vec"])  # ten rows

    def run(parts):  # noqa: ANN001, ANN202
        for pdf in parts:
            away = mean_offsets(K.matrix(pdf["vec"]), medoids, [np.array([0, 5, 9])] * len(medoids)) if len(pdf) else np.zeros((0, 1))
            yield pdf[["vec_id"]].assign(medoid=np.round(away, 9).argmin(axis=1))

    return v.mapInPandas(run, "vec_id long, medoid long")


@query(f"WITH v AS ({EMB_SQL}), m AS (SELECT label, dim, round(avg(abs(l.v - c.vec[l.dim + 1])), 9) AS away FROM ({LONG_SQL}) l JOIN (SELECT label AS cl, vec FROM v WHERE vec_id IN (SELECT min(vec_id) FROM v GROUP BY label)) c ON c.cl = l.label GROUP BY label, dim) SELECT label, CAST(dim AS INTEGER) AS dim FROM (SELECT *, row_number() OVER (PARTITION BY label ORDER BY away, dim) AS r FROM m) WHERE r <= 4")
def medoid_dims(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The four dimensions in which a label's objects stay closest to its medoid, as the clusterer picks them."""
    v = _emb(spark, sf_dir)
    medoid = v.groupBy("label").agg(F.min_by("vec", "vec_id").alias("m_vec"))
    cells = v.join(F.broadcast(medoid), "label").select("label", F.posexplode(F.zip_with("vec", "m_vec", lambda a, b: F.abs(a - b))).alias("dim", "off"))
    means = cells.groupBy("label", "dim").agg(F.round(F.avg("off"), 9).alias("away"))

    def run(pdf):  # noqa: ANN001, ANN202
        chosen = picked_dims(pdf.sort_values("dim")["away"].to_numpy()[None], 4)[0]
        return pdf.sort_values("dim").loc[chosen, ["label", "dim"]]

    return means.groupBy("label").applyInPandas(run, "label int, dim int")


@query(f"WITH v AS ({EMB_SQL}) SELECT o.vec_id, q.vec_id AS medoid, CAST(len(list_filter(list_zip(o.vec, q.vec), lambda x: abs(x[1] - x[2]) <= 0.05)) AS INTEGER) AS n_close FROM v q JOIN v o ON q.vec_id < 5")
def close_dims(spark: SparkSession, sf_dir: str) -> DataFrame:
    """In how many dimensions an object is within the width of a trial medoid, by the dense-box clusterer's own test."""
    v = S.embeddings(spark, sf_dir)
    medoids = v.where("vec_id < 5").orderBy("vec_id").toPandas()  # five rows

    def run(parts):  # noqa: ANN001, ANN202
        for pdf in parts:
            for m, vec in zip(medoids["vec_id"], medoids["vec"], strict=True):
                if len(pdf):
                    yield pdf[["vec_id"]].assign(medoid=m, n_close=DenseBoxClusterer.close(K.matrix(pdf["vec"]), np.asarray(vec), 0.05).sum(axis=1))

    return v.mapInPandas(run, "vec_id long, medoid long, n_close int")


@query(f"WITH v AS ({EMB_SQL}), n AS (SELECT vec_id, ref FROM (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY round(dist, 9), ref) AS k FROM ({_PIV})) WHERE k = 1) SELECT ref, CAST(dim AS INTEGER) AS dim, round(avg(v), 6) AS centre FROM ({LONG_SQL}) JOIN n USING (vec_id) GROUP BY ref, dim")
def lloyd_step(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One round of the references' k-means: objects by the library's nearest centre, means by the engine."""
    v = S.embeddings(spark, sf_dir)
    refs = K.matrix(v.where("vec_id < 8").orderBy("vec_id").toPandas()["vec"])  # eight rows

    def run(parts):  # noqa: ANN001, ANN202
        for pdf in parts:
            if len(pdf):
                yield pdf.assign(ref=nearest_centre(K.matrix(pdf["vec"]), refs))

    near = v.mapInPandas(run, "vec_id long, vec array<double>, ref long")
    return near.select("ref", F.posexplode("vec").alias("dim", "v")).groupBy("ref", "dim").agg(F.round(F.avg("v"), 6).alias("centre"))


@query("SELECT round(sum(s), 4) AS trace FROM (SELECT var_samp(v) AS s FROM (SELECT unnest(embedding::DOUBLE[]) AS v, unnest(range(64)) AS dim FROM embeddings) GROUP BY dim)")
def variance_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Eigenvalues of the covariance add up to its trace."""
    return measures.explained_variance(S.embeddings(spark, sf_dir)).agg(F.round(F.sum("eigenvalue"), 4).alias("trace"))


@query("WITH m AS (SELECT var_samp(l_discount) AS a, var_samp(l_tax) AS c, covar_samp(l_discount, l_tax) AS b FROM lineitem) SELECT round((a + c) / 2 + sqrt((a - c) * (a - c) / 4 + b * b), 9) AS first, round((a + c) / 2 - sqrt((a - c) * (a - c) / 4 + b * b), 9) AS second FROM m")
def eigen_2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = S.read(spark, sf_dir, "lineitem").select(F.array("l_discount", "l_tax").alias("vec"))
    return measures.explained_variance(v).agg(F.round(F.max("eigenvalue"), 9).alias("first"), F.round(F.min("eigenvalue"), 9).alias("second"))


@query(f"SELECT vec_id, CAST(dim AS INTEGER) AS dim, round(v, 9) AS v FROM (SELECT vec_id, unnest(vec) AS v, unnest(range({len(S.ALPHABET)})) AS dim FROM ({HIST_SQL}))")
def char_histogram_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.char_vectors(spark, sf_dir).select("vec_id", F.posexplode("vec").alias("dim", "v")).withColumn("v", F.round("v", 9))


@query("SELECT s_suppkey AS vec_id, round(s_acctbal, 2) AS s_acctbal, count(*) AS n_lines, round(avg(l_quantity), 6) AS avg_qty, count(DISTINCT l_partkey) AS n_parts, CAST(date_diff('day', DATE '1995-01-01', CAST(min(l_shipdate) AS DATE)) AS INTEGER) AS first_ship FROM supplier JOIN lineitem ON l_suppkey = s_suppkey GROUP BY ALL")
def supplier_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.supplier_numbers(spark, sf_dir).select("vec_id", F.round("s_acctbal", 2).alias("s_acctbal"), "n_lines", F.round("avg_qty", 6).alias("avg_qty"), "n_parts", "first_ship")


@query("SELECT count(*) AS n, round(sum(l_quantity), 2) AS quantity, CAST(sum(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE))) AS BIGINT) AS lag, round(sum(c_acctbal), 2) AS balance FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN customer ON o_custkey = c_custkey")
def star_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.star_numbers(spark, sf_dir).agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"), F.sum("lag").alias("lag"), F.round(F.sum("c_acctbal"), 2).alias("balance"))


def line_summary(v: DataFrame, raw: DataFrame) -> DataFrame:
    """(vec_id, first_value, last_value, total) of lines of 24 points and of the same at their 8 events."""
    ends = v.select("vec_id", F.round(F.get("vec", F.lit(24)), 9).alias("first_value"), F.round(F.get("vec", F.lit(47)), 9).alias("last_value"))
    return ends.join(raw.select("vec_id", F.round(F.aggregate(F.slice("vec", 9, 8), F.lit(0.0), lambda a, x: a + x), 6).alias("total")), "vec_id")


@query("""WITH e AS (SELECT user_id, event_id, epoch_us(ts) AS t, coalesce(value, 0) AS value, (row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1) // 8 AS run FROM events),
    r AS (SELECT user_id, run, min(event_id) AS vec_id, list(value ORDER BY t, event_id) AS v FROM e GROUP BY ALL HAVING count(*) = 8)
    SELECT vec_id, round(v[1] / 500, 9) AS first_value, round(v[8] / 500, 9) AS last_value, round(list_sum(v) / 500, 6) AS total FROM r""")
def polyline_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = S.polyline_features(spark, sf_dir)
    raw = S.polyline_features(spark, sf_dir, points=8)  # its points are the events themselves
    return line_summary(v, raw)


def hash_sql(key: str, j: str, seed: int = 42) -> str:
    p = G.P
    one = f"((({key} * 69621 + {j} * 16807 + {seed}) % {p}))"
    a = f"({one} * {one} % {p} + 12345)"
    b = f"(({a} % {p}) * ({a} % {p}) % {p} + 12345 + {key} + {j} * 7)"
    c = f"(({b} % {p}) * ({b} % {p}) % {p} + 12345)"
    return f"({c} % {p}) / {float(p)}"


@query(f"SELECT o_orderkey AS vec_id, CAST(j AS INTEGER) AS dim, round({hash_sql('o_orderkey', 'j')}, 12) AS v FROM orders, (SELECT unnest(range(4)) AS j)")
def planted_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The generator's replayable uniform numbers."""
    rows = S.read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("vec_id"), F.explode(F.sequence(F.lit(0), F.lit(3))).alias("dim"))
    return rows.withColumn("v", F.round(G.unit_hash(F.col("vec_id"), F.col("dim")), 12))


def _shift(x: int, whole: bool) -> tuple[Callable, str]:
    """Replicas: the source window of each copy must be the source vector."""
    d, step = 64, 64 if whole else 1

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v = G.shift_replicas(S.embeddings(spark, sf_dir), x, step, d, [-1.0] * d, [1.0] * d)
        copy = F.pmod(F.col("vec_id"), F.lit(x + 1))
        window = F.slice("vec", (copy * step + 1).cast("int"), d)
        return v.select("vec_id", F.size("vec").alias("d"), F.round(F.aggregate(window, F.lit(0.0), lambda a, b: a + b), 6).alias("window_sum"))

    return run, f"SELECT vec_id * {x + 1} + i AS vec_id, {d + x * step} AS d, round(list_reduce(list_concat([0::DOUBLE], embedding::DOUBLE[]), lambda a, b: a + b), 6) AS window_sum FROM embeddings, (SELECT unnest(range({x + 1})) AS i)"


for _key, _args in (("shift_replicas_1", (3, False)), ("shift_replicas_d", (2, True))):
    _f, _sql = _shift(*_args)
    query(_sql, _key)(_f)


@query()
def explained_variance_planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Variance kept by the strongest factors of the documents' character histograms, which languages plant with groups."""
    return measures.explained_variance(S.char_vectors(spark, sf_dir))


@query()
def tree_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shape of a tree on character histograms."""
    def run(pdf):  # noqa: ANN001, ANN202
        import pandas as pd

        pdf = pdf.sort_values("vec_id")
        return pd.DataFrame([BoxTree(K.matrix(pdf["vec"]), pdf["vec_id"].to_numpy(np.int64), K.medoid_config(trial_and_score=False)).profile()])

    rows, _ = K.bucketed(S.char_vectors(spark, sf_dir), K.BUCKET_ROWS)
    return rows.groupBy("bucket").applyInPandas(run, "nodes long, leaves long, depth long, parked long, objects long, avg_dims double")


def _statement(sql: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """The tables are bound by name to this statement alone."""
        used = {t: S.read(spark, sf_dir, t) for t in R.TABLES if re.search(rf"\b{t}\b", sql)}
        for t, frame in used.items():
            frame.createOrReplaceTempView(t)
        return spark.sql(sql)

    return run


for _name, (_spark_sql, _duck_sql) in R.STATEMENTS.items():
    query(_duck_sql or _spark_sql, _name)(_statement(_spark_sql))


def _regular(name: str) -> Callable[[SparkSession, str], DataFrame]:
    """The workload at its function's settings."""
    return lambda spark, sf_dir: workloads.WORKLOADS[name](spark, sf_dir)


for _name in workloads.WORKLOADS:
    query(None, _name)(_regular(_name))
