"""Vectors in files: Parquet and ORC as arrays, JSON lines as lists, CSV with the list as JSON text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "vec_id long, vec array<double>"
FORMATS = ("parquet", "orc", "json", "csv")


def write_vectors(vectors: DataFrame, path: str, kind: str = "parquet") -> None:
    """(vec_id, vec) to files; numbers keep all their digits in the text formats."""
    out = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("vec").cast("array<double>").alias("vec"))
    if kind == "csv":
        out.withColumn("vec", F.to_json("vec")).write.mode("overwrite").csv(path, header=True, quote="'")
    else:
        out.write.mode("overwrite").format(kind).save(path)


def read_vectors(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """(vec_id, vec) from files, by a stated schema: no pass over the data to guess one."""
    if kind not in FORMATS:
        raise ValueError(f"kind is one of {FORMATS}")
    if kind == "csv":
        raw = spark.read.schema("vec_id long, vec string").csv(path, header=True, quote="'")
        return raw.withColumn("vec", F.from_json("vec", "array<double>"))
    return spark.read.schema(SCHEMA).format(kind).load(path)
