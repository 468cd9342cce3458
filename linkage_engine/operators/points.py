"""Building and checking point tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def quantise(x: Column, scale: float) -> Column:
    """Whole number nearest to x * scale, halves up."""
    return F.floor(x.cast("double") * F.lit(float(scale)) + F.lit(0.5)).cast("long")


def assemble(df: DataFrame, key: str, columns: list[str | Column], scales: list[float] | None = None) -> DataFrame:
    """(id, features) with quantised features, so that weights are exact."""
    cols = [F.col(c) if isinstance(c, str) else c for c in columns]
    parts = [quantise(c, k) for c, k in zip(cols, scales or [1.0] * len(cols))]
    return df.select(F.col(key).cast("long").alias("id"), F.array(*parts).alias("features"))


def from_vector(df: DataFrame, key: str, vector: str, dims: int, scale: float = 1000) -> DataFrame:
    """(id, features) from the first ``dims`` components of a vector column."""
    part = F.slice(F.col(vector), 1, dims)
    return df.select(F.col(key).cast("long").alias("id"), F.transform(part, lambda x: quantise(x, scale)).alias("features"))


def take_dims(pts: DataFrame, dims: int) -> DataFrame:
    return pts.withColumn("features", F.slice("features", 1, dims))


def rescale(pts: DataFrame, how: str, dims: int) -> DataFrame:
    """Features scaled by column: ``minmax`` to 0..1, ``zscore``, or each row to ``unit`` length."""
    f = F.col("features")
    if how == "unit":
        size = F.sqrt(F.aggregate(f, F.lit(0.0), lambda a, x: a + x.cast("double") * x))
        return pts.withColumn("features", F.transform(f, lambda x: F.when(size > 0, x / size).otherwise(0.0)))
    each = [f[d].cast("double") for d in range(dims)]
    if how == "minmax":
        stat = pts.agg(F.array(*(F.min(c) for c in each)).alias("_a"), F.array(*(F.max(c) - F.min(c) for c in each)).alias("_b"))
    elif how == "zscore":
        stat = pts.agg(F.array(*(F.avg(c) for c in each)).alias("_a"), F.array(*(F.stddev_pop(c) for c in each)).alias("_b"))
    else:
        raise ValueError(how)
    joined = pts.crossJoin(F.broadcast(stat))  # one row
    scaled = [F.when(F.col("_b")[d] > 0, (c - F.col("_a")[d]) / F.col("_b")[d]).otherwise(0.0) for d, c in enumerate(each)]
    return joined.select("id", F.array(*scaled).alias("features"))


def is_valid(features: str = "features", dims: int | None = None) -> Column:
    """No null, NaN or infinite component, and the wanted length."""
    f = F.col(features)
    fine = f.isNotNull() & F.forall(f, lambda x: x.isNotNull() & ~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) != float("inf")))
    if dims is not None:
        fine = fine & (F.size(f) == dims)
    return F.coalesce(fine, F.lit(False)) & F.col("id").isNotNull()


def valid_points(pts: DataFrame, dims: int | None = None, on_bad: str = "fail") -> DataFrame:
    """Points that can be measured.  ``drop`` leaves others out, ``fail`` raises when one is
    met, ``quarantine`` gives all rows with a flag ``bad``."""
    ok = is_valid(dims=dims)
    if on_bad == "drop":
        return pts.where(ok)
    if on_bad == "quarantine":
        return pts.withColumn("bad", ~ok)
    return pts.where(F.when(ok, F.lit(True)).otherwise(F.raise_error(F.concat(F.lit("bad point "), F.coalesce(F.col("id").cast("string"), F.lit("without id")))).cast("boolean")))


def canonical_edges(df: DataFrame, a: str = "a", b: str = "b", w: str = "w") -> DataFrame:
    """(u, v, w) with u < v; self loops go."""
    return df.where(F.col(a) != F.col(b)).select(F.least(a, b).alias("u"), F.greatest(a, b).alias("v"), F.col(w).alias("w"))


def edges_within(edges: DataFrame, h: float) -> DataFrame:
    return edges.where(F.col("w") <= h)


def edges_between(edges: DataFrame, lo: float, hi: float) -> DataFrame:
    return edges.where((F.col("w") >= lo) & (F.col("w") < hi))


def text_filter(df: DataFrame, column: str, like: str | None = None, pattern: str | None = None, words: list[str] | None = None, isin: list | None = None) -> DataFrame:
    """Rows whose text matches every given test."""
    c = F.col(column)
    if like is not None:
        df = df.where(c.like(like))
    if pattern is not None:
        df = df.where(c.rlike(pattern))
    for w in words or []:
        df = df.where(c.contains(w))
    return df.where(c.isin(isin)) if isin is not None else df


def pick_columns(df: DataFrame, columns: dict[str, tuple[str, str]]) -> DataFrame:
    """Columns renamed and cast: new name -> (old name, type)."""
    return df.select(*(F.col(old).cast(kind).alias(new) for new, (old, kind) in columns.items()))
