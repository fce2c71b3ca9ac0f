"""Structured Streaming twins: windows over events, stateless and stateful features, kNN over a stream of queries, index upkeep."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.knn import knn
from ..operators.store import ForestStore
from ..sources.features import lines


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/events.parquet*").withColumn("at", F.col("ts").cast("timestamp"))


def windowed(events: DataFrame, kind: str = "tumbling", late: str = "10 minutes") -> DataFrame:
    """(start, event_type, n, total) of tumbling, sliding or session windows; rows later than the watermark are dropped by the engine."""
    marked = events.withWatermark("at", late)
    window = {"tumbling": F.window("at", "1 hour"), "sliding": F.window("at", "2 hours", "1 hour"), "session": F.session_window("at", "30 minutes")}[kind]
    return marked.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def run_to_table(stream: DataFrame, name: str, checkpoint: str, mode: str = "complete") -> DataFrame:
    """Runs all that is available into a memory table."""
    stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.table(name)


def run_to_files(stream: DataFrame, folder: str, mode: str) -> DataFrame:
    """Runs all that is available into Parquet under the batch number, in a shared folder; in complete mode the last batch is the result."""
    last: list[int] = []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/out/batch={number}")
        last.append(number)

    stream.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
    spark = stream.sparkSession
    if not last:
        return spark.createDataFrame([], stream.schema)
    return spark.read.parquet(f"{folder}/out/batch={last[-1]}") if mode == "complete" else spark.read.option("basePath", f"{folder}/out").parquet(f"{folder}/out").select(*stream.columns)


def deduplicated(events: DataFrame, key: str = "event_id", late: str = "10 minutes") -> DataFrame:
    """Each key once, with state kept no longer than the watermark asks."""
    return events.withWatermark("at", late).dropDuplicatesWithinWatermark([key])


def interval_join(first: DataFrame, then: DataFrame, within: str, late: str = "10 minutes") -> DataFrame:
    """(click_id, purchase_id): events of a user followed by another within an interval; both sides' state is bounded by time."""
    a = first.withWatermark("at", late).select(F.col("user_id").alias("a_user"), F.col("event_id").alias("click_id"), F.col("at").alias("a_at"))
    b = then.withWatermark("at", late).select(F.col("user_id").alias("b_user"), F.col("event_id").alias("purchase_id"), F.col("at").alias("b_at"))
    return a.join(b, F.expr(f"a_user = b_user AND b_at >= a_at AND b_at <= a_at + INTERVAL {within}")).select("click_id", "purchase_id")


def stream_knn(queries: DataFrame, vectors: DataFrame, out: str, checkpoint: str, k: int = 5) -> None:
    """Each micro-batch of queries (q_id, q_vec) is answered over a static set and written under its batch number, so a replay overwrites itself."""
    def answer(batch: DataFrame, number: int) -> None:
        knn(vectors, batch, "box_tree_single_run", k).write.mode("overwrite").parquet(f"{out}/batch={number}")

    queries.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def stream_insert(vectors: DataFrame, store: ForestStore, checkpoint: str) -> None:
    """New vectors go into a stored forest, a version for each micro-batch; a replayed batch changes nothing."""
    vectors.writeStream.foreachBatch(lambda batch, number: store.insert(batch.dropDuplicates(["vec_id"]), batch=number)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def stream_delete(ids: DataFrame, store: ForestStore, checkpoint: str) -> None:
    """Ids (vec_id) leave the stored forest; numbers of deleting batches are negative, apart from those of inserting ones."""
    ids.writeStream.foreachBatch(lambda batch, number: store.delete(batch.distinct(), batch=-1 - number)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def polylines(events: DataFrame, run: int = 8, points: int = 24) -> DataFrame:
    """(vec_id, vec) of every run of consecutive events of a user, as the batch features have them.

    A user's state is the events of an unfinished run, fewer than `run`. Within a micro-batch a user's events are put in order
    of (time, id); an event later than its micro-batch joins the run then open. Limit files a trigger to bound a micro-batch.
    """
    columns = ["t", "event_id", "value"]

    def step(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:  # noqa: ANN001
        fresh = pd.concat([p[columns] for p in parts]).sort_values(["t", "event_id"])
        if state.exists:
            held = state.get
            fresh = pd.concat([pd.DataFrame({c: list(h) for c, h in zip(columns, held, strict=True)}), fresh])
        whole = len(fresh) // run * run
        rest = fresh.iloc[whole:]
        state.update((rest["t"].astype(int).tolist(), rest["event_id"].astype(int).tolist(), rest["value"].astype(float).tolist()))
        done = [fresh.iloc[i : i + run] for i in range(0, whole, run)]
        yield pd.DataFrame({"vec_id": [int(d["event_id"].min()) for d in done], "e": [[{"t": int(t), "event_id": int(i), "value": float(v)} for t, i, v in zip(d["t"], d["event_id"], d["value"], strict=True)] for d in done]})

    rows = events.select("user_id", "event_id", F.unix_micros("at").alias("t"), F.coalesce("value", F.lit(0.0)).alias("value"))
    runs = rows.groupBy("user_id").applyInPandasWithState(step, "vec_id long, e array<struct<t:long,event_id:long,value:double>>", "t array<long>, event_id array<long>, value array<double>", "append", "NoTimeout")
    return lines(runs, run, points)
