"""A Python data source over a folder of members partitioned by bucket (`bucket=N/*.parquet`): filters on the bucket drop whole folders."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, In, InputPartition


class Bucket(InputPartition):
    def __init__(self, bucket: int, files: list[str]):
        super().__init__(bucket)
        self.bucket, self.files = bucket, files


class BucketReader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.wanted = path, None

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("bucket",):
                values = {f.value}
            elif isinstance(f, In) and f.attribute == ("bucket",):
                values = set(f.value)
            else:
                yield f
                continue
            self.wanted = values if self.wanted is None else self.wanted & values

    def _files(self) -> tuple[pafs.FileSystem, dict[int, list[str]]]:
        fs, root = pafs.FileSystem.from_uri(self.path if "://" in self.path else f"file://{self.path.removeprefix('file:')}")
        out: dict[int, list[str]] = {}
        for info in fs.get_file_info(pafs.FileSelector(root, recursive=True)):
            at = info.path.find("/bucket=")
            if info.is_file and at >= 0 and info.path.endswith(".parquet"):
                out.setdefault(int(info.path[at + 8 :].split("/")[0]), []).append(info.path)
        return fs, out

    def partitions(self) -> list[Bucket]:
        _, files = self._files()
        return [Bucket(b, sorted(f)) for b, f in sorted(files.items()) if self.wanted is None or b in self.wanted]

    def read(self, partition: Bucket) -> Iterator[pa.RecordBatch]:
        fs, _ = pafs.FileSystem.from_uri(self.path if "://" in self.path else f"file://{self.path.removeprefix('file:')}")
        for name in partition.files:
            with fs.open_input_file(name) as opened:
                for batch in pq.ParquetFile(opened).iter_batches(10_000, columns=["vec_id", "vec"]):
                    whole = pa.table({"vec_id": batch.column(0), "vec": batch.column(1), "bucket": pa.array([partition.bucket] * len(batch), pa.int32())})
                    yield from whole.cast(pa.schema([("vec_id", pa.int64()), ("vec", pa.list_(pa.float64())), ("bucket", pa.int32())])).to_batches()


class NestedBoxesSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "nested_boxes"

    def schema(self) -> str:
        return "vec_id long, vec array<double>, bucket int"

    def reader(self, schema: object) -> BucketReader:
        return BucketReader(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(NestedBoxesSource)
