"""Cutting lineage with tables in the shared checkpoint folder.

Iterative operators write their state as Parquet below the folder that the
cluster names in ``spark.checkpoint.dir``. Such a table survives the loss of
any executor, is computed once, and keeps column pruning for later readers.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of this session. Where none is set, a temporary one in local mode; a cluster must name one."""
    named = spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        named = tempfile.mkdtemp(prefix="kroutes-")
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


class Scratch:
    """Tables of one operator run. ``keep`` writes and rereads, ``drop`` deletes what is no longer read."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
        self._n = 0

    def keep(self, df: DataFrame, partitions: int | None = None) -> DataFrame:
        self._n += 1
        path = f"{self.root}/t{self._n}"
        (df.coalesce(partitions) if partitions else df).write.parquet(path)
        back = self.spark.read.schema(df.schema).parquet(path)
        back._scratch = {"path": path}  # lives and dies with the frame
        return back

    def rows(self, kept: DataFrame) -> int:
        """Row count of a kept table (answered from Parquet footers)."""
        about = vars(kept).get("_scratch")
        if about is None:
            return kept.count()
        if "rows" not in about:
            about["rows"] = kept.count()
        return about["rows"]

    def side(self, df: DataFrame, bytes_per_row: int) -> DataFrame:
        """The frame for one side of a join: kept, counted, and marked for broadcast if its size allows."""
        kept = df if "_scratch" in vars(df) else self.keep(df)
        return F.broadcast(kept) if small_enough(self.rows(kept), bytes_per_row) else kept

    def written(self) -> int:
        """Bytes below this run's folder that have not been dropped."""
        where = self.spark._jvm.org.apache.hadoop.fs.Path(self.root)
        files = where.getFileSystem(self.spark._jsc.hadoopConfiguration())
        return files.getContentSummary(where).getLength() if files.exists(where) else 0

    def drop(self, *frames: DataFrame | None) -> None:
        for df in frames:
            about = vars(df).pop("_scratch", None) if df is not None else None
            if about:
                where = self.spark._jvm.org.apache.hadoop.fs.Path(about["path"])
                where.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(where, True)


def small_enough(rows: int, bytes_per_row: int, limit_bytes: int = 8 << 20) -> bool:
    """Whether a counted side may be broadcast; callers shuffle instead when it may not."""
    return rows * bytes_per_row <= limit_bytes
