"""The experiment workloads on the given tables; features are whole numbers, weights exact."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkage_engine.operators.points import assemble, from_vector, quantise
from linkage_engine.plans.splits import ranked
from linkage_engine.sources.synthetic import clustered_points, uniform_points
from linkage_engine.sources.tables import load


def _events(spark: SparkSession, sf_dir: str, n: int | None) -> DataFrame:
    ids = load(spark, sf_dir, "events").select(F.col("event_id").cast("long").alias("id"))
    return ids.where(F.col("id") < n) if n else ids


def clustered(spark: SparkSession, sf_dir: str, dims: int, n: int | None = None) -> DataFrame:
    return clustered_points(_events(spark, sf_dir, n), load(spark, sf_dir, "embeddings"), dims)


def uniform(spark: SparkSession, sf_dir: str, dims: int, n: int | None = None) -> DataFrame:
    return uniform_points(_events(spark, sf_dir, n), dims)


def numbered_lineitem(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    """Line items with an id from the four columns that make them unique, and the columns asked for."""
    keys = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    return ranked(load(spark, sf_dir, "lineitem").select(*keys, *columns), [F.col(k) for k in keys]).withColumn("id", F.col("_rank").cast("long")).drop("_rank", "_part", "_total")


def embeddings(spark: SparkSession, sf_dir: str, dims: int) -> DataFrame:
    return from_vector(load(spark, sf_dir, "embeddings"), "vec_id", "embedding", dims)


def lineitem_points(spark: SparkSession, sf_dir: str, dims: int, below: int | None = None) -> DataFrame:
    """Natural line-item dimensions; ten of them with orders and parts joined."""
    rows = numbered_lineitem(spark, sf_dir, "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate")
    rows = rows.where(F.col("l_orderkey") < below) if below else rows
    days = lambda c: F.datediff(F.col(c).cast("date"), F.lit("1992-01-01").cast("date"))
    five = [quantise(F.col("l_quantity"), 1), F.floor(F.col("l_extendedprice") / 100).cast("long"), quantise(F.col("l_discount"), 100), quantise(F.col("l_tax"), 100), days("l_shipdate").cast("long")]
    if dims == 5:
        return rows.select("id", F.array(*five).alias("features"))
    orders = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_totalprice", "o_orderdate")
    parts = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_size", "p_retailprice")
    wide = rows.join(orders, "l_orderkey").join(parts, "l_partkey")
    more = [F.floor(F.col("o_totalprice") / 1000).cast("long"), days("o_orderdate").cast("long"), F.col("p_size").cast("long"), F.floor(F.col("p_retailprice")).cast("long"), F.col("l_linenumber").cast("long")]
    return wide.select("id", F.array(*five, *more).alias("features"))


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Buying patterns: orders, total and largest order in thousands."""
    cents = quantise(F.col("o_totalprice"), 100)
    per = load(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"), F.sum(cents).alias("total"), F.max(cents).alias("top"))
    return per.select(F.col("o_custkey").cast("long").alias("id"), F.array(F.col("n"), F.expr("total div 100000"), F.expr("top div 100000")).alias("features"))


def customer_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Buying patterns in five dimensions: those of ``customers``, different parts, mean days between orders."""
    cents, day = quantise(F.col("o_totalprice"), 100), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date"))
    orders = load(spark, sf_dir, "orders")
    per = orders.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"), F.sum(cents).alias("total"), F.max(cents).alias("top"), (F.max(day) - F.min(day)).cast("long").alias("span"))
    lines = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_partkey")
    parts = orders.select("o_orderkey", "o_custkey").join(lines, "o_orderkey").groupBy("o_custkey").agg(F.countDistinct("l_partkey").alias("parts"))
    wide = per.join(parts, "o_custkey", "left")
    five = [F.col("n"), F.expr("total div 100000"), F.expr("top div 100000"), F.coalesce("parts", F.lit(0)), F.expr("span div greatest(n - 1, 1)")]
    return wide.select(F.col("o_custkey").cast("long").alias("id"), F.array(*(c.cast("long") for c in five)).alias("features"))


def user_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Service usage: events and summed value in cents of each type by user."""
    events = load(spark, sf_dir, "events")
    kinds = event_types(events)
    counts = [F.count(F.when(F.col("event_type") == k, 1)) for k in kinds]
    cents = [F.coalesce(F.sum(F.when(F.col("event_type") == k, quantise(F.col("value"), 100))), F.lit(0)) for k in kinds]
    return events.groupBy(F.col("user_id").cast("long").alias("id")).agg(F.array(*(c.cast("long") for c in (*counts, *cents))).alias("features"))


def sign_words(spark: SparkSession, sf_dir: str, bits: int = 62) -> DataFrame:
    """Signs of the first ``bits`` components of each embedding as one word."""
    word = F.lit(0).cast("long")
    for k in range(bits):
        word = word + F.when(F.col("embedding")[k] > 0, F.lit(1 << k).cast("long")).otherwise(F.lit(0).cast("long"))
    return load(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("id"), word.alias("features"))


def conversation_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations by the set of words of all their turns."""
    turns = load(spark, sf_dir, "conversations").where("text is not null").select(F.col("conv_id").cast("long").alias("id"), F.explode(F.split("text", " ")).alias("word"))
    return turns.groupBy("id").agg(F.collect_set("word").alias("features"))


def usage_matrix(events: DataFrame, types: tuple[str, ...] | None = None) -> DataFrame:
    """(user_id, one count per event type); the types that occur, unless they are given."""
    return events.groupBy("user_id").pivot("event_type", list(types or event_types(events))).count().na.fill(0)


def users(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Service usage: events of each type by user."""
    events = load(spark, sf_dir, "events")
    kinds = event_types(events)
    return assemble(usage_matrix(events, kinds), "user_id", list(kinds))


def event_types(events: DataFrame, most: int = 100) -> tuple[str, ...]:
    """The types that occur, in order; each becomes a dimension, so more than ``most`` are refused."""
    found = tuple(r[0] for r in events.select("event_type").where("event_type is not null").distinct().orderBy("event_type").limit(most + 1).collect())
    if len(found) > most:
        raise ValueError(f"more than {most} event types")
    return found


def supplier_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quantity by calendar month of each supplier."""
    rows = load(spark, sf_dir, "lineitem").select(F.col("l_suppkey").cast("long").alias("id"), F.month("l_shipdate").alias("m"), quantise(F.col("l_quantity"), 1).alias("q"))
    each = [F.sum(F.when(F.col("m") == k, F.col("q")).otherwise(0)).alias(f"m{k}") for k in range(1, 13)]
    per = rows.groupBy("id").agg(*each)
    return per.select("id", F.array(*(F.col(f"m{k}") for k in range(1, 13))).alias("features"))


def document_prefixes(spark: SparkSession, sf_dir: str, below: int | None = None, chars: int | None = None) -> DataFrame:
    """Texts, by their first ``chars`` characters if given."""
    return _documents(spark, sf_dir, below).select(F.col("doc_id").cast("long").alias("id"), _start("text", chars).alias("features")).where("features is not null")


def large_set(spark: SparkSession, sf_dir: str, kind: str, dims: int, n: int | None = None) -> DataFrame:
    """The larger sets: ids of numbered line items under the same arithmetic."""
    ids = numbered_lineitem(spark, sf_dir).select("id")
    ids = ids.where(F.col("id") < n) if n else ids
    return uniform_points(ids, dims) if kind == "uniform" else clustered_points(ids, load(spark, sf_dir, "embeddings"), dims)


def page_words(spark: SparkSession, sf_dir: str, chars: int | None = None) -> DataFrame:
    """Pages by their set of words."""
    pages = load(spark, sf_dir, "pages")
    return pages.select(F.col("page_id").cast("long").alias("id"), F.array_distinct(F.split(_start("html", chars), " ")).alias("features")).where("features is not null")


def document_words(spark: SparkSession, sf_dir: str, below: int | None = None, chars: int | None = None) -> DataFrame:
    """Texts by their set of words."""
    return _documents(spark, sf_dir, below).select(F.col("doc_id").cast("long").alias("id"), F.array_distinct(F.split(_start("text", chars), " ")).alias("features")).where("features is not null")


def _documents(spark: SparkSession, sf_dir: str, below: int | None) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return docs.where(F.col("doc_id") < below) if below else docs


def _start(column: str, chars: int | None) -> Column:
    return F.substring(column, 1, chars) if chars else F.col(column)
