"""Consistent snapshots, recovery, and the baseline that rebuilds counts from local state."""

from __future__ import annotations

import gc
import json
import math
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder shared by driver and executors, from the session's spark.checkpoint.dir.

    Where that is unset, a session that runs in one process keeps its files below its warehouse; on a cluster this is an error.
    """
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/checkpoints"
    return base.rstrip("/")


def materialiser(spark: SparkSession, base: str | None = None) -> Callable[[DataFrame], DataFrame]:
    """A function that writes a table to the shared folder, split by columns if any are named, and reads it back, which ends its lineage.

    Its ``drop`` deletes the files of tables that it returned and lets go of shuffles that nothing refers to any more.
    """
    root = base or f"{shared_dir(spark)}/state-{uuid.uuid4().hex}"
    count = iter(range(10**9))

    def cut(df: DataFrame, *by: str) -> DataFrame:
        path = f"{root}/{next(count)}"
        (df.write.partitionBy(*by) if by else df.write).parquet(path)
        out = spark.read.schema(df.schema).parquet(path)
        out.cut_path = path
        return out

    def drop(*tables: DataFrame | None, collect: bool = True) -> None:
        for path in [t.cut_path for t in tables if t is not None]:
            target = spark._jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)
        if collect:
            gc.collect()
            spark._jvm.System.gc()

    cut.drop = drop
    return cut


def checksum(df: DataFrame) -> tuple[int, int]:
    """Rows and an order-free sum of row hashes."""
    r = df.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.pmod(F.xxhash64(*[F.col(c).cast("string") if t.startswith("map") else F.col(c) for c, t in df.dtypes]), F.lit(1 << 40))), F.lit(0))).first()
    return int(r[0]), int(r[1])


def write_snapshot(path: str, epoch: int, state: dict[str, DataFrame], parts: dict[str, list[str]] | None = None) -> None:
    """Every worker writes its own parts; the manifest is written last, and only a snapshot with a manifest exists."""
    spark = next(iter(state.values())).sparkSession
    rows = []
    for name, df in state.items():
        w = df.write.mode("overwrite")
        if parts and name in parts:
            w = w.partitionBy(*parts[name])
        w.parquet(f"{path}/epoch={epoch}/{name}")
        n, total = checksum(spark.read.parquet(f"{path}/epoch={epoch}/{name}").select(*df.columns))
        rows.append((epoch, name, f"{path}/epoch={epoch}/{name}", n, total, json.dumps(df.columns)))
    spark.createDataFrame(rows, "epoch int, table string, path string, n_rows long, checksum long, columns string").coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest/epoch_{epoch}")


def epochs(spark: SparkSession, path: str) -> list[int]:
    """Complete snapshots, oldest first."""
    root = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/manifest")
    fs = root.getFileSystem(spark._jsc.hadoopConfiguration())
    if not fs.exists(root):
        return []
    names = [s.getPath() for s in fs.listStatus(root)]
    done = [p for p in names if fs.exists(spark._jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS"))]
    return sorted(int(p.getName().split("_")[1]) for p in done)


def restore(spark: SparkSession, path: str, epoch: int | None = None, parts: dict[str, str] | None = None) -> tuple[int, dict[str, DataFrame]]:
    """The tables of one snapshot, the newest complete one by default; ``parts`` filters tables to lost parts, which prunes partitions."""
    known = epochs(spark, path)
    if not known:
        raise FileNotFoundError(f"no complete snapshot under {path}")
    epoch = known[-1] if epoch is None else epoch
    out = {}
    for r in spark.read.parquet(f"{path}/manifest/epoch_{epoch}").collect():  # one row for each table
        df = spark.read.parquet(r["path"]).select(*json.loads(r["columns"]))
        out[r["table"]] = df.where(parts[r["table"]]) if parts and r["table"] in parts else df
    return epoch, out


def rebuild_globals(local: DataFrame) -> DataFrame:
    """Baseline: topic-word counts from all local assignments (words, z)."""
    from latentspark.operators.lda import long_counts

    return long_counts(local)


def snapshot_via_sync(path: str, epoch: int, master: DataFrame, replica: DataFrame) -> None:
    """Baseline: a full synchronisation pass over all keys first, then one table is written."""
    from latentspark.operators.sync import quiesce

    settled, _ = quiesce(master, replica)
    write_snapshot(path, epoch, {"master": settled})


def checkpoint_plan(mtbf: float, cost: float, machines: int, recovery: float = 0.0) -> dict[str, float]:
    """Interval that balances the cost of snapshots against work lost, by the square-root rule, and the expected overhead."""
    rate = mtbf / machines
    interval = math.sqrt(2 * cost * rate)
    return {"interval": interval, "overhead": cost / interval + (interval / 2 + recovery) / rate}


def drop_snapshots(spark: SparkSession, path: str, keep: int) -> None:
    """Remove all but the newest complete snapshots, manifests first."""
    for e in epochs(spark, path)[:-keep]:
        for p in (f"{path}/manifest/epoch_{e}", f"{path}/epoch={e}"):
            target = spark._jvm.org.apache.hadoop.fs.Path(p)
            target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)
