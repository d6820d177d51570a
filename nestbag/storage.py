"""Shared storage for tables that cut lineage.

Everything written here goes to the folder named by ``spark.checkpoint.dir``,
which the driver and every executor can reach, so a result survives the loss
of the executor that made it.  Only in local mode, and only when that setting
is absent, is a folder of our own chosen.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """The shared folder for intermediate tables of this session."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    sc = spark.sparkContext
    known = sc.getCheckpointDir()
    if known:
        return known.rstrip("/")
    if sc.master.startswith("local") and not sc.master.startswith("local-cluster"):
        root = "file://" + tempfile.mkdtemp(prefix="nestbag-")
    else:
        root = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_nestbag"
    sc.setCheckpointDir(root)
    return sc.getCheckpointDir().rstrip("/")


def written(df: DataFrame, tag: str, partitions: int | None = None) -> DataFrame:
    """Write ``df`` as a table in the shared folder and return a frame that reads it.

    Unlike ``checkpoint()`` the plan runs once, the columns are compressed and
    later readers prune columns.  ``partitions`` coalesces small results.
    """
    spark = df.sparkSession
    path = f"{shared_root(spark)}/nestbag/{tag}-{uuid.uuid4().hex}"
    out = df if partitions is None else df.coalesce(partitions)
    out.write.option("compression", "zstd").parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._nestbag_path = path
    return back


def forget(df: DataFrame | None) -> None:
    """Delete the table behind a frame that ``written`` returned; other frames are left alone.

    For loops, whose older states nothing reads once the next one is stored.
    """
    path = getattr(df, "_nestbag_path", None)
    if path:
        spark = df.sparkSession
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def drop_written(spark: SparkSession) -> None:
    """Delete every table that ``written`` has left in the shared folder."""
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{shared_root(spark)}/nestbag")
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
