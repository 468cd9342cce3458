"""Readers and writers."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given Parquet table."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_vectors(spark: SparkSession, path: str, dims: int) -> DataFrame:
    """(id, features) from files of fixed-width little-endian float64 rows.

    Ids number the rows of all files, in path order; file lengths give each file its first id.
    """
    width = 8 * dims
    files = spark.read.format("binaryFile").load(path)
    sizes = sorted((r["path"], r["length"]) for r in files.select("path", "length").collect())
    if any(n % width for _, n in sizes):
        raise ValueError(f"a file is no whole number of rows of {dims} values")
    first, at = [], 0
    for p, n in sizes:
        first.append((p, at))
        at += n // width
    offsets = spark.createDataFrame(first, "path string, first long") if first else spark.createDataFrame([], "path string, first long")

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                x = np.frombuffer(batch.column(0)[r].as_py(), dtype="<f8")
                n = len(x) // dims
                ids = batch.column(1)[r].as_py() + np.arange(n)
                for a in range(0, n, 65_536):
                    part = x[a * dims : (a + 65_536) * dims]
                    off = np.arange(0, len(part) + 1, dims, dtype=np.int32)
                    yield pa.RecordBatch.from_arrays([pa.array(ids[a : a + 65_536]), pa.ListArray.from_arrays(pa.array(off), pa.array(part))], names=["id", "features"])

    return files.join(F.broadcast(offsets), "path").select("content", "first").mapInArrow(scan, "id long, features array<double>")


def read_points(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    """CSV, JSON, ORC or text with a schema that must be given."""
    if not schema:
        raise ValueError("a schema is required; nothing is inferred")
    return spark.read.format(fmt).schema(schema).load(path)


def read_edges(spark: SparkSession, path: str) -> DataFrame:
    """(u, v, w) edge list in Parquet."""
    return spark.read.parquet(path).select(F.col("u").cast("long"), F.col("v").cast("long"), F.col("w").cast("double"))


def as_views(result, prefix: str = "", height: float | None = None) -> list[str]:
    """Temporary views of a result: the tree, the dendrogram, and with a height the clusters there."""
    names = [f"{prefix}mst", f"{prefix}dendrogram"]
    result.mst.createOrReplaceTempView(names[0])
    result.dendrogram().createOrReplaceTempView(names[1])
    if height is not None:
        names.append(f"{prefix}clusters")
        result.cut_height(height).createOrReplaceTempView(names[2])
    return names


def write_result(df: DataFrame, path: str, partition_by: list[str] | None = None, mode: str = "overwrite") -> None:
    writer = df.write.mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)


def write_block_trees(edges: DataFrame, path: str) -> None:
    """Block trees by block, so that a later merge reads only what it needs."""
    write_result(edges, path, ["block"])
