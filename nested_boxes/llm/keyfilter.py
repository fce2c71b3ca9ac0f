"""A fixed-size Bloom filter over 64-bit keys, built in parallel.

It only spares rows a shuffle: what passes is still joined, so false positives cost time and never change a result. Its size
does not depend on the data (`BITS`), so broadcasting it is bounded; over a huge key set it lets more rows pass.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textcore import mix

BITS = 25
BLOCKS = 6
_SALTS = (np.uint64(0x1B873593CC9E2D51), np.uint64(0x85EBCA6BC2B2AE35))


def slots(keys: np.ndarray) -> list[np.ndarray]:
    return [(mix(keys.astype(np.uint64) ^ s) >> np.uint64(64 - BITS)).astype(np.int64) for s in _SALTS]


def build(keys: DataFrame, column: str) -> np.ndarray:
    """2**BITS bits, packed."""
    low = BITS - BLOCKS

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = np.unique(np.concatenate(slots(batch.column(0).to_numpy().view(np.uint64))))
            yield pa.RecordBatch.from_arrays([pa.array(own >> low, pa.int32()), pa.array(own & ((1 << low) - 1), pa.int32())], ["block", "bit"])

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blocks: dict[int, np.ndarray] = {}
        for batch in batches:
            block, bit = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            for b in np.unique(block).tolist():
                blocks.setdefault(b, np.zeros(1 << low, bool))[bit[block == b]] = True
        for b, own in blocks.items():
            yield pa.RecordBatch.from_arrays([pa.array([b], pa.int32()), pa.array([np.packbits(own).tobytes()], pa.binary())], ["block", "bits"])

    out = np.zeros((1 << BLOCKS, 1 << (low - 3)), np.uint8)
    for r in keys.select(F.col(column).cast("long").alias("k")).where("k IS NOT NULL").mapInArrow(spread, "block int, bit int").repartition("block").mapInArrow(gather, "block int, bits binary").collect():  # 2**BLOCKS rows
        out[r.block] = np.frombuffer(r.bits, np.uint8)
    return out.reshape(-1)


def may_hold(bits: np.ndarray, keys: np.ndarray) -> np.ndarray:
    out = np.ones(len(keys), bool)
    for s in slots(keys):
        out &= (bits[s >> 3] >> (7 - (s & 7)).astype(np.uint8)) & 1 == 1
    return out


def passing(rows: DataFrame, column: str, bits: np.ndarray, passes: bool = True) -> DataFrame:
    """The rows whose key may be in the filter (or surely isn't)."""
    shared, place = rows.sparkSession.sparkContext.broadcast(bits), rows.columns.index(column)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(may_hold(shared.value, batch.column(place).to_numpy().view(np.uint64)) == passes))

    return rows.mapInArrow(run, rows.schema)
