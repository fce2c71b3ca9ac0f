"""What every search asks of its vectors, found out by one aggregation before any index is built."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def sizes(vectors: DataFrame, vec_id: str = "vec_id", vec: str = "vec", d: int | None = None) -> tuple[int, int]:
    """(rows, dimensions); ValueError if a vector is null, ragged, of another length than `d` or not finite, or if an id is null or repeated."""
    v = F.col(vec)
    bad = v.isNull() | F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) | F.col(vec_id).isNull()
    r = vectors.agg(F.count("*").alias("rows"), F.sum(bad.cast("int")).alias("bad"), F.min(F.size(v)).alias("shortest"), F.max(F.size(v)).alias("longest"), F.count_distinct(vec_id).alias("ids")).first()
    if r.bad or r.ids != r.rows or r.rows and (r.shortest != r.longest or d is not None and r.shortest != d):
        raise ValueError(f"vectors must be finite and of one length{'' if d is None else f' ({d})'}, ids neither null nor repeated: {r.asDict()}")
    return r.rows, (r.shortest if r.rows else d or 0)


def checked_search(vectors: DataFrame, queries: DataFrame, k: int) -> tuple[int, int]:
    """(rows of the vectors, rows of the queries) of a sound search."""
    if k < 1:
        raise ValueError("k must be at least 1")
    n, d = sizes(vectors)
    return n, sizes(queries, "q_id", "q_vec", d if n else None)[0]
