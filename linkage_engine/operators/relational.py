"""Sorts, pages and set operations."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def sort_edges(edges: DataFrame) -> DataFrame:
    """Edges in the total order: a range exchange and a sort."""
    return edges.orderBy("w", "u", "v")


def sort_blocks(edges: DataFrame) -> DataFrame:
    """Edges sorted within their partitions, as a merge reads them."""
    return edges.sortWithinPartitions("block", "w", "u", "v")


def page(df: DataFrame, order: list[str], offset: int, n: int) -> DataFrame:
    return df.orderBy(*order).offset(offset).limit(n)


def union_trees(*trees: DataFrame) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), trees)


def shared_edges(a: DataFrame, b: DataFrame, every: bool = False) -> DataFrame:
    return a.intersectAll(b) if every else a.intersect(b)


def only_in(a: DataFrame, b: DataFrame, every: bool = False) -> DataFrame:
    return a.exceptAll(b) if every else a.subtract(b)


def distinct_edges(edges: DataFrame) -> DataFrame:
    """One row of each pair of vertices: the lightest."""
    return edges.groupBy("u", "v").agg(F.min("w").alias("w"))
