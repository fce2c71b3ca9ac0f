"""Exact top-k inner products by no-random-access aggregation.

The score of a candidate is a sum over dimensions, so each dimension is a sorted list of candidates: by value where the
query's component is positive, by negated value where it is negative. Lists are read in step. After a depth, a component
that has been read counts as it is; one that has not is at most the list's current value (upper bound) and at least its last
value (lower bound). A candidate whose upper bound is below the k-th best lower bound is an outsider for good. A query stops
in a shard as soon as the candidates that are no outsiders are few (`resolved_at`); only their scores are then resolved,
exactly. Depths double from 1/64 of the lists, beyond the half what is left is halved; a query that never stops has read
its lists whole, and its bounds are the scores. Bounds of all queries of a block are two matrix products a depth: with `at`
the current values, the upper bound is the product with max(x, at), for negative components with min(x, at). A depth at which
none of a few probing queries would stop is read past without looking at the others; that costs time at most, never a result.

Bounds are floating point. Where products of the shard's integers stay below 2**24 or 2**53 they are exact, otherwise a margin
for rounding keeps a candidate in; final scores and the order are those of exact integers (Python's where 64 bits may not do).

Shards are runs of a partition's candidates; the query set is broadcast if it has at most `BROADCAST_BYTES`, otherwise
blocks of queries meet blocks of candidates by a shuffle. The shards' k best are merged by (score, smaller id).

Defined results: vectors that are null or hold null or non-finite components take no part, nor do rows without id; a vector
shorter than another has zeros in the missing places; fewer candidates than k: all; rows with repeated ids are separate
candidates, and no row with the query's own id is a candidate; a score beyond 64 bits is ranked by its exact value and given as the
nearest 64-bit number; other columns, whatever their names, are not read; an empty table or query set gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .textcore import prepare

SHARD_ROWS = 8192
QUERY_ROWS = 1024
BROADCAST_BYTES = 32 << 20
PROBES = 8
DEPTHS = (1 / 64, 1 / 32, 1 / 16, 1 / 8, 1 / 4, 1 / 2, 3 / 4, 7 / 8, 15 / 16, 31 / 32, 63 / 64, 1.0)
LONG = 2**63


def resolved_at(k: int, n: int) -> int:
    """How many candidates may be left when a query stops reading: a few times k, and never a large share of the shard."""
    return max(k, min(8 * k, n // 8))


def exact_integers(x: np.ndarray, factor: float) -> np.ndarray:
    """floor(factor * x) as Python integers."""
    from fractions import Fraction

    by = Fraction(factor)
    return np.array([[(f := Fraction(v) * by).numerator // f.denominator for v in row] for row in x.tolist()], dtype=object).reshape(x.shape)


class SortedLists:
    """A shard's candidates with their lists; `raw` are the vectors, read as floor(factor * raw)."""

    def __init__(self, raw: np.ndarray, factor: float):
        self.raw, self.factor = raw, factor
        with np.errstate(over="ignore"):
            self.x = np.floor(raw * factor)
        self.ordered = np.sort(self.x, axis=0)
        self.most = np.abs(self.x).max(axis=0, initial=0.0)

    def bounded(self, depth: int, kind: type) -> tuple[np.ndarray, np.ndarray]:
        """What to multiply queries' (positive, negative) parts with for upper and for lower bounds, after `depth` entries of each list."""
        n, x = len(self.x), self.x
        top, bottom = self.ordered[n - depth], self.ordered[depth - 1]
        upper = np.concatenate([np.maximum(x, top), np.minimum(x, bottom)], axis=1)
        lower = np.concatenate([np.where(x >= top, x, self.ordered[0]), np.where(x <= bottom, x, self.ordered[-1])], axis=1)
        return upper.astype(kind).T, lower.astype(kind).T


def search_shard(lists: SortedLists, ids: np.ndarray, raw_queries: np.ndarray, query_ids: np.ndarray, k: int) -> Iterator[tuple[int, np.ndarray, list[int], float]]:
    """(query number, candidate rows, scores, share of the lists read) of each query's k best in the shard."""
    n, d = lists.raw.shape
    with np.errstate(over="ignore", invalid="ignore"):
        q = np.floor(raw_queries * lists.factor)
        size = np.abs(q) @ lists.most if n else np.zeros(len(q))
        wide = ~(size < 2.0**53)  # overflow counts as wide
    groups = [np.flatnonzero(~wide & (size < 2**24)), np.flatnonzero(~wide & (size >= 2**24)), np.flatnonzero(wide)]
    by_id: dict = {}
    for row, own in enumerate(ids.tolist()):
        by_id.setdefault(own, []).append(row)
    for numbers, kind, is_wide in zip(groups, (np.float32, np.float64, np.float64), (False, False, True), strict=True):
        if len(numbers) and n:
            yield from _search(lists, ids, by_id, raw_queries, q, query_ids, numbers, k, kind, is_wide)


def _finite(raw: np.ndarray, factor: float) -> tuple[np.ndarray, float]:
    """factor * raw in a unit in which it stays below 2**310, and what 1 is in that unit."""
    down = max(0, int(np.frexp(np.abs(raw).max(initial=0.0))[1]) - 300)
    return np.ldexp(raw, -down) * factor, float(np.ldexp(1.0, -down))


def _search(lists: SortedLists, ids: np.ndarray, by_id: dict, raw_queries: np.ndarray, q: np.ndarray, query_ids: np.ndarray, numbers: np.ndarray, k: int, kind: type, wide: bool) -> Iterator[tuple[int, np.ndarray, list[int], float]]:
    n, d = lists.raw.shape
    slack = np.zeros(len(q))
    if wide:  # reals scaled by powers of two, so that products stay finite; the margin covers what floor() would take
        near = SortedLists(lists.raw, lists.factor)
        near.x, x_unit = _finite(lists.raw, lists.factor)
        near.ordered = np.sort(near.x, axis=0)
        q, q_unit = _finite(raw_queries, lists.factor)
        most = np.abs(near.x).max(axis=0)
        slack = x_unit * np.abs(q).sum(axis=1) + q_unit * most.sum() + d * x_unit * q_unit + (4 * d + 8) * 2.0**-52 * (np.abs(q) @ most)
        lists = near
    both = np.concatenate([np.maximum(q, 0.0), np.minimum(q, 0.0)], axis=1).astype(kind)
    still = numbers

    def bounds(some: np.ndarray, upper: np.ndarray, lower: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(candidates that are no outsiders, how many, how many candidates there are) of some queries."""
        up, low = both[some] @ upper, both[some] @ lower
        candidates = np.full(len(some), n)
        for row, number in enumerate(some.tolist()):
            own = by_id.get(query_ids[number].item() if hasattr(query_ids[number], "item") else query_ids[number])
            if own:
                up[row, own], low[row, own] = -np.inf, -np.inf
                candidates[row] -= len(own)
        inside = np.isfinite(up)
        for m in np.unique(candidates):
            at = np.flatnonzero(candidates == m)
            if 0 < (m_ := min(k, int(m))) < n:
                kth = np.partition(low[at], n - m_, axis=1)[:, n - m_]
                inside[at] &= up[at] >= (kth - 2 * slack[some[at]])[:, None]
        return inside, inside.sum(axis=1), candidates

    for share in DEPTHS:
        depth = max(1, int(np.ceil(n * share)))
        matrices = lists.bounded(depth, kind)
        limit = resolved_at(k, n)
        if depth < n:
            probes = still[:: max(1, len(still) // PROBES)][:PROBES]
            if not (bounds(probes, *matrices)[1] <= limit).any():
                continue
        inside, left, candidates = bounds(still, *matrices)
        stop = left <= limit if depth < n else np.ones(len(still), bool)
        for row in np.flatnonzero(stop).tolist():
            number, own = int(still[row]), np.flatnonzero(inside[row])
            scores = resolve(lists, raw_queries[number], own, wide)
            best = sorted(range(len(own)), key=lambda i: (-scores[i], ids[own[i]]))[: min(k, int(candidates[row]))]
            yield number, own[best], [scores[i] for i in best], share
        still = still[~stop]
        if not len(still):
            return


def resolve(lists: SortedLists, raw_query: np.ndarray, rows: np.ndarray, wide: bool) -> list[int]:
    """Exact scores of some candidates."""
    if wide:
        q = exact_integers(raw_query[None], lists.factor)[0]
        return [int(sum(a * b for a, b in zip(q, x, strict=True))) for x in exact_integers(lists.raw[rows], lists.factor)]
    return (lists.x[rows] @ np.floor(raw_query * lists.factor)).astype(np.int64).tolist()


def _matrix(vectors: pa.Array, d: int) -> np.ndarray:
    """Vectors as rows of d components, zeros where they are shorter."""
    if isinstance(vectors, pa.ChunkedArray):
        vectors = vectors.combine_chunks()
    sizes, flat = np.asarray(vectors.value_lengths().to_numpy(zero_copy_only=False), np.int64), vectors.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    if (sizes == d).all():
        return flat.reshape(len(sizes), d)
    out = np.zeros((len(sizes), d))
    out[np.arange(d)[None, :] < sizes[:, None]] = flat
    return out


class _Found:
    """Rows (query_id, vec_id, score, share) of solved shards."""

    def __init__(self, kind: pa.DataType):
        self.kind, self.rows = kind, []

    def solve(self, ids: pa.Array, vectors: pa.Array, query_ids: pa.Array, queries: pa.Array, k: int, factor: float) -> pa.RecordBatch:
        d = max((int(np.max(v.value_lengths().to_numpy(zero_copy_only=False), initial=0)) for v in (vectors, queries)), default=0)
        own, asks = ids.to_numpy(zero_copy_only=False), query_ids.to_numpy(zero_copy_only=False)
        lists, all_queries, rows = SortedLists(_matrix(vectors, d), factor), _matrix(queries, d), []
        for a in range(0, len(asks), QUERY_ROWS):
            some = asks[a : a + QUERY_ROWS]
            for number, best, scores, share in search_shard(lists, own, all_queries[a : a + QUERY_ROWS], some, k):
                rows += [(some[number], own[b], s, share) for b, s in zip(best, scores, strict=True)]
        columns = list(zip(*rows, strict=True)) if rows else [(), (), (), ()]
        return pa.RecordBatch.from_arrays([pa.array(columns[0], self.kind), pa.array(columns[1], self.kind), pa.array([str(s) for s in columns[2]], pa.string()), pa.array(columns[3], pa.float64())], ["query_id", "vec_id", "score", "share"])


def scored(vectors: DataFrame, is_query: Column, k: int, vec_id: str, vector: str, factor: float, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """(query_id, vec_id, score as a decimal string, share): each shard's k best of each query."""
    prepare(vectors.sparkSession)
    value = F.col(vector)
    sound = value.isNotNull() & F.forall(value, lambda v: v.isNotNull() & ~F.isnan(v.cast("double")) & (F.abs(v.cast("double")) != F.lit(float("inf"))))
    rows = vectors.where(sound & F.col(vec_id).isNotNull()).select(F.col(vec_id).alias("vec_id"), F.transform(value, lambda v: v.cast("double")).alias("v"), is_query.alias("asks"))
    kind = rows.schema["vec_id"].dataType.simpleString()
    schema = f"query_id {kind}, vec_id {kind}, score string, share double"
    asks = rows.where("asks").select("vec_id", "v")
    size = asks.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.size("v") + 2), F.lit(0)).alias("numbers")).first()
    if 8 * size.numbers <= broadcast_bytes:
        held = rows.sparkSession.sparkContext.broadcast(asks.toArrow())  # of checked size

        def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            queries, part, n = held.value.combine_chunks(), [], 0

            def solve() -> pa.RecordBatch:
                whole = pa.Table.from_batches(part).combine_chunks()
                ids = whole.column(0).combine_chunks()
                return _Found(ids.type).solve(ids, whole.column(1).combine_chunks(), queries.column(0).combine_chunks().cast(ids.type), queries.column(1).combine_chunks(), k, factor)

            for batch in batches:
                if not queries.num_rows:
                    continue
                part.append(batch)
                n += batch.num_rows
                if n >= SHARD_ROWS:
                    yield solve()
                    part, n = [], 0
            if n:
                yield solve()

        return rows.select("vec_id", "v").mapInArrow(search, schema)

    def blocks(frame: DataFrame, n: int, name: str) -> DataFrame:
        return frame.withColumn(name, F.pmod(F.xxhash64("vec_id"), F.lit(n)).cast("int"))

    n_shards, n_blocks = max(1, -(-rows.count() // SHARD_ROWS)), max(1, -(-size.n // QUERY_ROWS))
    left = blocks(rows, n_shards, "shard").select("vec_id", "v", "shard", F.explode(F.sequence(F.lit(0), F.lit(n_blocks - 1))).alias("block"), F.lit(False).alias("asks"))
    right = blocks(rows.where("asks"), n_blocks, "block").select("vec_id", "v", F.explode(F.sequence(F.lit(0), F.lit(n_shards - 1))).alias("shard"), "block", F.lit(True).alias("asks"))
    cells = left.unionByName(right.select(*left.columns)).repartition(max(1, min(n_shards * n_blocks, 2000)), "shard", "block").sortWithinPartitions("shard", "block")

    def search_cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part: list[pa.RecordBatch] = []
        now = None

        def solve() -> pa.RecordBatch:
            whole = pa.Table.from_batches(part)
            ask = whole.column("asks").combine_chunks()
            there, own = whole.filter(pa.compute.invert(ask)).combine_chunks(), whole.filter(ask).combine_chunks()
            columns = [t.column(c).combine_chunks() for t in (there, own) for c in ("vec_id", "v")]
            return _Found(columns[0].type).solve(*columns, k, factor)

        for batch in batches:
            shard, block = batch.column(2).to_numpy(), batch.column(3).to_numpy()
            edge = np.flatnonzero((shard[1:] != shard[:-1]) | (block[1:] != block[:-1])) + 1
            for a, b in zip([0, *edge.tolist()], [*edge.tolist(), batch.num_rows], strict=True):
                if b > a:
                    cell = (shard[a], block[a])
                    if now is not None and cell != now:
                        yield solve()
                        part = []
                    now = cell
                    part.append(batch.slice(a, b - a))
        if part:
            yield solve()

    return cells.mapInArrow(search_cells, schema)


def top_k(vectors: DataFrame, is_query: Column, k: int = 20, vec_id: str = "vec_id", vector: str = "embedding", factor: float = 64.0, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """(query_id, rank, vec_id, score): the k highest inner products of each query row with all other rows."""
    best = scored(vectors, is_query, k, vec_id, vector, factor, broadcast_bytes)
    small = F.length("score") <= 18
    number = F.when(small, F.col("score").cast("long")).when(F.col("score").startswith("-"), F.coalesce(F.expr("try_cast(score AS long)"), F.lit(-LONG))).otherwise(F.coalesce(F.expr("try_cast(score AS long)"), F.lit(LONG - 1)))
    # beyond 64 bits the order is by sign, then by number of digits, then by the digits
    negative = F.col("score").startswith("-")
    digits = F.length("score")
    best = best.withColumns({"number": number, "far": F.when(negative, -digits).otherwise(digits)})
    order = Window.partitionBy("query_id").orderBy(F.desc("number"), F.desc("far"), F.when(negative, F.lit("")).otherwise(F.col("score")).desc(), F.when(negative, F.col("score")).otherwise(F.lit("")).asc(), "vec_id")
    return best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", F.col("number").alias("score"))


def shares_read(vectors: DataFrame, is_query: Column, k: int = 20, vec_id: str = "vec_id", vector: str = "embedding", factor: float = 64.0) -> DataFrame:
    """(query_id, share): the share of its lists that a query read before it stopped, the most of any shard."""
    return scored(vectors, is_query, k, vec_id, vector, factor).groupBy("query_id").agg(F.max("share").alias("share"))
