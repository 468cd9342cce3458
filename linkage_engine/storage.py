"""Shared scratch storage: lineage is cut by tables in the folder the cluster names.

``spark.checkpoint.dir`` is read from the session.  Where it is unset, a local
master gets a temporary folder, and a cluster a folder in the warehouse if that was set: its
default is a folder of one machine, so a cluster that names neither is refused.

Results read the last tables they are made from, so those stay until ``sweep`` is called.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def scratch_root(spark: SparkSession) -> str:
    """The folder that driver and executors share."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    master = spark.conf.get("spark.master", "local")
    if master.startswith("local") and not master.startswith("local-cluster"):
        root = "file://" + tempfile.gettempdir() + "/linkage_scratch"
    elif spark.sparkContext.getConf().contains("spark.sql.warehouse.dir"):
        root = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_scratch"
    else:
        raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
    return root


_stashed: dict[str, set[str]] = {}


def new_path(spark: SparkSession, name: str) -> str:
    return f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex[:12]}"


def stash(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back.

    Later plans start from the files, so a lost executor costs a re-read and not a
    recomputation, and every consumer sees the same rows.
    """
    spark = df.sparkSession
    path = new_path(spark, name)
    _stashed.setdefault(spark.sparkContext.applicationId, set()).add(path)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stash_path = path
    return out


def _delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
    _stashed.get(spark.sparkContext.applicationId, set()).discard(path)


def discard(*tables: DataFrame) -> None:
    """Delete stashed tables that nothing will read again."""
    for df in tables:
        path = getattr(df, "_stash_path", None)
        if path:
            _delete(df.sparkSession, path)


def sweep(spark: SparkSession) -> int:
    """Delete every table that this session stashed; call it when its results are written. The number of tables."""
    paths = sorted(_stashed.get(spark.sparkContext.applicationId, ()))
    for path in paths:
        _delete(spark, path)
    return len(paths)
