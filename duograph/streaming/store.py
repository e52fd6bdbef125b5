"""Versioned store of a matcher: a base of graph and matches, and per version what changed; a version counts once it is
committed."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


class VersionedStore:
    """``root`` is a folder all executors share.  A table's version is complete when its commit row is; a batch that is
    tried again overwrites its own files only, so steps are idempotent."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")

    def _path(self, path: str):
        hadoop = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return hadoop, hadoop.getFileSystem(self.spark._jsc.hadoopConfiguration())

    def exists(self, table: str) -> bool:
        path, files = self._path(f"{self.root}/{table}")
        return files.exists(path)

    def _last(self, marks: str) -> int | None:
        return self.spark.read.parquet(f"{self.root}/{marks}").agg(F.max("version")).first()[0] if self.exists(marks) else None

    def version(self) -> int:
        """The last committed version; -1 for none."""
        found = self._last("commits")
        return -1 if found is None else found

    def base(self) -> int | None:
        """The version of the last complete base."""
        return self._last("bases")

    def write(self, table: str, version: int, rows: DataFrame) -> None:
        rows.write.mode("overwrite").parquet(f"{self.root}/{table}/version={version}")

    def _mark(self, marks: str, version: int) -> None:
        self.spark.range(1).select(F.lit(version).cast("long").alias("version")).write.mode("append").parquet(f"{self.root}/{marks}")

    def commit(self, version: int) -> None:
        self._mark("commits", version)

    def write_base(self, version: int, tables: dict[str, DataFrame]) -> None:
        """Whole tables of a version; older bases and the changes up to it are no longer read and go."""
        old = self.base()
        for name, rows in tables.items():
            self.write(f"base_{name}", version, rows)
        self._mark("bases", version)
        if old is not None and old < version:
            for name in tables:
                path, files = self._path(f"{self.root}/base_{name}/version={old}")
                files.delete(path, True)

    def read(self, table: str, version: int) -> DataFrame:
        return self.spark.read.parquet(f"{self.root}/{table}/version={version}")

    def read_all(self, table: str, upto: int, after: int = -1) -> DataFrame | None:
        """Rows of the versions after ``after`` up to ``upto`` with their version; None if nothing was ever written."""
        if not self.exists(table):
            return None
        return self.spark.read.parquet(f"{self.root}/{table}").where((F.col("version") > after) & (F.col("version") <= upto))

    @staticmethod
    def bucketed(edges: DataFrame, buckets: int, key: str = "src") -> DataFrame:
        """Edges clustered for storage: by bucket of one end, label pairs together, so scans prune both ways."""
        b = F.pmod(F.xxhash64(key), F.lit(buckets)).cast("int")
        return edges.withColumn("bucket", b).repartition(buckets, "bucket").sortWithinPartitions("src_label", "dst_label", "src")
