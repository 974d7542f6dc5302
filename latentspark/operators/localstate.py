"""Out-of-core local state: constant evidence and versioned assignments in tables bucketed alike.

A pass reads both in bucket order and writes only the assignments, one directory for each epoch.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession, functions as F

TIERS = {"MEMORY": StorageLevel.MEMORY_ONLY, "MEMORY_AND_DISK": StorageLevel.MEMORY_AND_DISK, "DISK": StorageLevel.DISK_ONLY}


class LocalStore:
    """Two tables, ``<name>_evidence`` and ``<name>_z_<epoch>``, bucketed and sorted by doc_id."""

    def __init__(self, spark: SparkSession, name: str, buckets: int = 8):
        self.spark, self.name, self.buckets = spark, name, buckets

    def _save(self, df: DataFrame, table: str) -> None:
        # one file for each bucket, so a bucketed join needs no exchange and no sort
        df.repartition(self.buckets, "doc_id").write.mode("overwrite").format("parquet").bucketBy(self.buckets, "doc_id").sortBy("doc_id").saveAsTable(table)

    def write_evidence(self, evidence: DataFrame) -> None:
        self._save(evidence, f"{self.name}_evidence")

    def write_z(self, z: DataFrame, epoch: int, mode: str = "mutable") -> None:
        """``mutable`` writes the assignments only; ``full`` is the baseline that rewrites the evidence too."""
        self._save(z, f"{self.name}_z_{epoch}")
        if mode == "full":
            self._save(self.spark.table(f"{self.name}_evidence"), f"{self.name}_evidence_{epoch}")

    def read(self, epoch: int) -> DataFrame:
        """Evidence zipped with the epoch's assignments."""
        return self.spark.table(f"{self.name}_evidence").join(self.spark.table(f"{self.name}_z_{epoch}"), "doc_id")

    def scan_update(self, epoch: int, fn: Callable[[DataFrame], DataFrame], tier: str = "PARQUET") -> DataFrame:
        """Apply ``fn`` to the zipped rows of an epoch and store what it returns (doc_id, z) as the next."""
        rows = self.read(epoch)
        if tier != "PARQUET":
            rows = rows.persist(TIERS[tier])
        self.write_z(fn(rows), epoch + 1)
        if tier != "PARQUET":
            rows.unpersist()
        return self.spark.table(f"{self.name}_z_{epoch + 1}")

    def drop(self, epoch: int) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.name}_z_{epoch}")


def modelled_bytes(docs: DataFrame, sweeps: int, word_bytes: int = 4, z_bytes: int = 2) -> DataFrame:
    """(mode, read, written) of ``sweeps`` passes over documents with n tokens."""
    n = docs.agg(F.sum("n").alias("n"))
    row = lambda mode, w: n.select(F.lit(mode).alias("mode"), (F.col("n") * (word_bytes + z_bytes) * sweeps).alias("read"), (F.col("n") * w * sweeps).alias("written"))
    return row("mutable", z_bytes).unionByName(row("full", word_bytes + z_bytes))


def locality_report(edges: DataFrame, parts: int) -> DataFrame:
    """(partition, internal, cross): references inside and across partitions, for edges (src, dst)."""
    p = lambda c: F.pmod(F.conv(F.substring(F.md5(F.col(c).cast("string")), 1, 8), 16, 10).cast("long"), F.lit(parts)).cast("int")
    e = edges.select(p("src").alias("partition"), p("dst").alias("q"))
    return e.groupBy("partition").agg(F.sum(F.when(F.col("partition") == F.col("q"), 1).otherwise(0)).alias("internal"), F.sum(F.when(F.col("partition") != F.col("q"), 1).otherwise(0)).alias("cross"))
