"""A stored forest in versions: each change writes a new folder and then one row in the table of commits, which readers go by."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .knn import BUCKET_ROWS, BoxForest


class ForestStore:
    """`commits` (version, batch) names the finished versions; a folder without a row there is a failed write and is never read.

    A batch number that is already in the table is not applied again, so replayed micro-batches change nothing.
    """

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")

    def commits(self) -> DataFrame:
        try:
            return self.spark.read.schema("version long, batch long").parquet(f"{self.root}/commits")
        except AnalysisException as error:
            if error.getCondition() != "PATH_NOT_FOUND":
                raise
            return self.spark.createDataFrame([], "version long, batch long")

    def version(self) -> int:
        """The newest version, 0 for none."""
        return self.commits().agg(F.coalesce(F.max("version"), F.lit(0))).first()[0]

    def commit(self, forest: BoxForest, batch: int | None = None) -> int:
        version = self.version() + 1
        forest.save(f"{self.root}/version={version}")
        self.spark.createDataFrame([(version, batch)], "version long, batch long").coalesce(1).write.mode("append").parquet(f"{self.root}/commits")
        return version

    def load(self, version: int | None = None) -> BoxForest:
        version = version or self.version()
        if not version:
            raise ValueError(f"no version in {self.root}")
        return BoxForest.load(self.spark, f"{self.root}/version={version}")

    def _seen(self, batch: int | None) -> bool:
        return batch is not None and not self.commits().where(F.col("batch") == batch).isEmpty()

    def insert(self, vectors: DataFrame, batch: int | None = None, bucket_rows: int = BUCKET_ROWS) -> int:
        if self._seen(batch):
            return self.version()
        forest = self.load().insert(vectors, bucket_rows) if self.version() else BoxForest.build(vectors, bucket_rows=bucket_rows)
        return self.commit(forest, batch)

    def delete(self, ids: DataFrame, batch: int | None = None) -> int:
        """Unknown ids are ignored."""
        return self.version() if self._seen(batch) or not self.version() else self.commit(self.load().delete(ids), batch)
