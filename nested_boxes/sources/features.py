"""Feature sets from the given tables: (vec_id long, vec array<double>)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

# Fixed value: the characters of the histogram.
ALPHABET = "abcdefghijklmnopqrstuvwxyz0123456789 .,:;-éèàçêôßüöäñ"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("vec"))


def char_histogram(text: Column, alphabet: str = ALPHABET) -> Column:
    """Share of each character in the lower-cased text."""
    low = F.lower(F.coalesce(text, F.lit("")))
    size = F.greatest(F.length(low), F.lit(1)).cast("double")
    return F.array(*(((F.length(low) - F.length(F.replace(low, F.lit(c), F.lit("")))).cast("double") / size) for c in alphabet))


def dealt(frame: DataFrame) -> DataFrame:
    """The rows over at least as many partitions as there are cores: a small file is read by one task."""
    cores = frame.sparkSession.sparkContext.defaultParallelism
    return frame if frame.rdd.getNumPartitions() >= cores else frame.repartition(cores)


def histograms(texts: list[str], alphabet: str = ALPHABET) -> np.ndarray:
    """Share of each character in each text."""
    raw = [t.encode("utf-8", "surrogatepass") for t in texts]
    return byte_histograms(np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(r) for r in raw], dtype=np.int64)]).astype(np.int64), alphabet)


def byte_histograms(data: np.ndarray, ends: np.ndarray, alphabet: str = ALPHABET) -> np.ndarray:
    """Share of each character, of at most two bytes, in texts that are UTF-8 bytes between `ends`: bytes are counted, then the pairs of those that start two-byte characters."""
    data, ends = data[ends[0] : ends[-1]], ends - ends[0]
    counts = np.zeros((len(ends) - 1, 256), np.int64)
    for i, (a, b) in enumerate(zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)):
        counts[i] = np.bincount(data[a:b], minlength=256)
    size = counts.sum(axis=1) - counts[:, 0x80:0xC0].sum(axis=1)  # without the bytes that go on with a character
    out, long = np.zeros((len(counts), len(alphabet))), {}
    for at, c in enumerate(alphabet):
        code = c.encode()
        if len(code) == 1:
            out[:, at] = counts[:, code[0]]
        else:
            long.setdefault(code[0], {})[code[1:]] = at
    for lead, tails in long.items():
        if any(len(t) != 1 for t in tails):
            raise ValueError("characters of the histogram have at most two bytes")
        if counts[:, lead].any():
            starts = np.flatnonzero(data == lead)
            row = np.searchsorted(ends, starts, side="right") - 1
            pairs = np.bincount(row * 256 + data[starts + 1], minlength=len(out) * 256).reshape(-1, 256)
            for tail, at in tails.items():
                out[:, at] = pairs[:, tail[0]]
    return out / np.maximum(1, size)[:, None].astype(np.float64)


def char_vectors(spark: SparkSession, sf_dir: str, name: str = "documents", key: str = "doc_id") -> DataFrame:
    """Character histograms of whole texts; the engine lowers the case, the bytes of a batch are counted where they lie."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            low = batch.column(1).cast(pa.large_string())
            _, ends, data = low.buffers()
            ends = np.frombuffer(ends, np.int64)[low.offset : low.offset + len(low) + 1] if len(low) else np.zeros(1, np.int64)
            own = byte_histograms(np.frombuffer(data or b"", np.uint8), ends)
            vec = pa.ListArray.from_arrays(pa.array(np.arange(len(own) + 1) * own.shape[1], pa.int32()), pa.array(own.reshape(-1)))
            yield pa.RecordBatch.from_arrays([batch.column(0), vec], ["vec_id", "vec"])

    docs = read(spark, sf_dir, name).select(F.col(key).alias("vec_id"), F.lower(F.coalesce("text", F.lit(""))).alias("low"))
    return dealt(docs).mapInArrow(run, "vec_id long, vec array<double>")


def scale_minmax(frame: DataFrame, columns: list[str]) -> DataFrame:
    """(vec_id, vec): columns scaled by their least and greatest value; a constant column becomes 0."""
    ends = frame.agg(*(F.min(c).cast("double").alias(f"lo_{c}") for c in columns), *(F.max(c).cast("double").alias(f"hi_{c}") for c in columns))
    scaled = [F.when(F.col(f"hi_{c}") > F.col(f"lo_{c}"), (F.col(c).cast("double") - F.col(f"lo_{c}")) / (F.col(f"hi_{c}") - F.col(f"lo_{c}"))).otherwise(0.0) for c in columns]
    return frame.crossJoin(F.broadcast(ends)).select("vec_id", F.array(*scaled).alias("vec"))  # one row


def _day(c: str) -> Column:
    return F.date_diff(F.col(c).cast("date"), F.lit("1995-01-01").cast("date"))


def star_numbers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fifteen numbers of every line; vec_id packs (order, part, supplier, ship day)."""
    li, o, p, s, c = (read(spark, sf_dir, t) for t in ("lineitem", "orders", "part", "supplier", "customer"))
    rows = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(p, F.col("l_partkey") == F.col("p_partkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))
    key = ((F.col("l_orderkey") * 32768 + F.col("l_partkey")) * 1024 + F.col("l_suppkey")) * 8192 + _day("l_shipdate") + 4096
    return rows.select(key.alias("vec_id"), "l_quantity", "l_extendedprice", "l_discount", "l_tax", _day("l_shipdate").alias("ship"), "l_linenumber", "o_totalprice", _day("o_orderdate").alias("ordered"), (_day("l_shipdate") - _day("o_orderdate")).alias("lag"), "p_retailprice", "p_size", "s_acctbal", "c_acctbal", "s_nationkey", "c_nationkey")


STAR = ["l_quantity", "l_extendedprice", "l_discount", "l_tax", "ship", "l_linenumber", "o_totalprice", "ordered", "lag", "p_retailprice", "p_size", "s_acctbal", "c_acctbal", "s_nationkey", "c_nationkey"]
PROFILE = ["s_acctbal", "n_lines", "avg_qty", "avg_price", "avg_disc", "avg_tax", "n_parts", "first_ship", "last_ship"]


def star_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scale_minmax(star_numbers(spark, sf_dir), STAR)


def supplier_numbers(spark: SparkSession, sf_dir: str) -> DataFrame:
    li, s = read(spark, sf_dir, "lineitem"), read(spark, sf_dir, "supplier")
    own = li.groupBy("l_suppkey").agg(F.count("*").alias("n_lines"), F.avg("l_quantity").alias("avg_qty"), F.avg("l_extendedprice").alias("avg_price"), F.avg("l_discount").alias("avg_disc"), F.avg("l_tax").alias("avg_tax"), F.countDistinct("l_partkey").alias("n_parts"), F.min(_day("l_shipdate")).alias("first_ship"), F.max(_day("l_shipdate")).alias("last_ship"))
    return s.join(own, F.col("s_suppkey") == F.col("l_suppkey")).select(F.col("s_suppkey").alias("vec_id"), *PROFILE)


def supplier_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scale_minmax(supplier_numbers(spark, sf_dir), PROFILE)


def polyline_features(spark: SparkSession, sf_dir: str, run: int = 8, points: int = 24) -> DataFrame:
    """Runs of eight consecutive events of a user as lines of 24 points (relative time, value/500), linear between neighbours."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = read(spark, sf_dir, "events").select("user_id", "event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"), "ts", F.coalesce("value", F.lit(0.0)).alias("value"))
    rows = rows.withColumn("run", F.floor((F.row_number().over(order) - 1) / run))
    runs = rows.groupBy("user_id", "run").agg(F.array_sort(F.collect_list(F.struct("t", "event_id", "value"))).alias("e"), F.min("event_id").alias("vec_id")).where(F.size("e") == run)
    return lines(runs, run, points)


def lines(runs: DataFrame, run: int = 8, points: int = 24) -> DataFrame:
    """(vec_id, vec) from (vec_id, e): e holds the run's (t, event_id, value) in order."""
    def time(i: int) -> Column:
        span = (F.col("e")[run - 1]["t"] - F.col("e")[0]["t"]).cast("double")
        return F.when(span > 0, (F.col("e")[i]["t"] - F.col("e")[0]["t"]).cast("double") / span).otherwise(0.0)

    cells = []
    for value in (time, lambda i: F.col("e")[i]["value"] / 500.0):
        for j in range(points):
            at = j * (run - 1) / (points - 1)
            i = min(int(at), run - 2)
            w = at - i
            cells.append(value(i) * (1.0 - w) + value(i + 1) * w)
    return runs.select("vec_id", F.array(*cells).alias("vec"))
