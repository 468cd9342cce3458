"""Streaming and function-surface queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from linkage_engine import oracles as O
from linkage_engine import sqlapi
from linkage_engine import workloads as W
from linkage_engine.api import single_linkage
from linkage_engine.functions import scalars as S
from linkage_engine.plans import splits as X
from linkage_engine.sources import tables
from linkage_engine.storage import new_path
from linkage_engine.streaming import streams as T

QUERIES: dict = {}
ORACLES: dict = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return keep


def _points(spark, sf_dir):
    return W.embeddings(spark, sf_dir, 5)


@query("stream_extend_available_now")
def _extend(spark, sf_dir):
    root = new_path(spark, "streamed")
    pts = W.uniform(spark, sf_dir, 5).withColumn("features", F.col("features").cast("array<double>"))
    for i in range(3):
        pts.where(f"pmod(id, 3) = {i}").coalesce(1).write.mode("append").parquet(f"{root}/in")
    stream = spark.readStream.schema("id long, features array<double>").option("maxFilesPerTrigger", 1).parquet(f"{root}/in")
    state = T.StreamedTree(spark, f"{root}/state", splits=3)
    T.stream_extend(stream, state, f"{root}/checkpoint").awaitTermination()
    return state.latest().select("u", "v", F.col("w").cast("long").alias("w"))


@query("stream_windows", "SELECT user_id::BIGINT AS user_id, epoch_us(time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01'))::BIGINT AS begin, count(*)::BIGINT AS n FROM events GROUP BY 1, 2")
def _windows(spark, sf_dir):
    found = _counted(spark, sf_dir, "tumbling")
    return found.select("user_id", F.unix_micros("begin").alias("begin"), "n")


def _counted(spark, sf_dir, kind):
    """(user_id, begin, n) of an event stream that is read in three batches."""
    root = new_path(spark, "events")
    ev = tables.load(spark, sf_dir, "events").select("event_id", "ts", "user_id")
    for i in range(3):
        ev.where(f"pmod(event_id, 3) = {i}").coalesce(1).write.mode("append").parquet(f"{root}/in")
    stream = spark.readStream.schema("event_id long, ts timestamp_ntz, user_id long").option("maxFilesPerTrigger", 1).parquet(f"{root}/in")
    stream = stream.withColumn("ts", F.timestamp_micros(S.micros("ts")))  # whatever the session's zone is
    used = T.windowed_usage(T.with_event_time(stream, "ts", "3650 days"), kind)
    T.write_whole(used, f"{root}/out", f"{root}/checkpoint").awaitTermination()
    return spark.read.schema("user_id long, begin timestamp, n long").parquet(f"{root}/out")


def _windowed(kind):
    def run(spark, sf_dir):
        return _counted(spark, sf_dir, kind).groupBy("user_id").agg(F.count(F.lit(1)).alias("windows"), F.sum("n").alias("rows"))

    return run


query("stream_sliding", "SELECT user_id::BIGINT AS user_id, count(*)::BIGINT AS windows, sum(n)::BIGINT AS rows FROM (SELECT user_id, floor((epoch_us(ts) - k * 21600000000) / 21600000000) AS b, count(*) AS n FROM events CROSS JOIN (SELECT unnest([0, 1, 2, 3]) AS k) GROUP BY 1, 2) GROUP BY 1")(_windowed("sliding"))
query("stream_sessions", "SELECT user_id::BIGINT AS user_id, sum(fresh)::BIGINT AS windows, count(*)::BIGINT AS rows FROM (SELECT user_id, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 1800000000 THEN 0 ELSE 1 END AS fresh FROM events) GROUP BY 1")(_windowed("session"))


def _event_stream(spark, sf_dir, root):
    tables.load(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type").write.parquet(f"{root}/in")
    return spark.readStream.schema("event_id long, ts timestamp_ntz, user_id long, event_type string").parquet(f"{root}/in")


@query("stream_dedup", "SELECT count(DISTINCT event_id)::BIGINT AS n FROM events")
def _dedup(spark, sf_dir):
    root = new_path(spark, "events")
    twice = _event_stream(spark, sf_dir, root)
    twice = twice.unionByName(twice)
    T.write_stream(T.stream_dedup(twice, ["event_id"], delay="3650 days"), f"{root}/out", f"{root}/checkpoint").awaitTermination()
    return spark.read.parquet(f"{root}/out").agg(F.count(F.lit(1)).alias("n"))


@query("stream_pairs", "SELECT a.event_id::BIGINT AS a, b.event_id::BIGINT AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 60 MINUTE WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def _pairs(spark, sf_dir):
    root = new_path(spark, "events")
    ev = _event_stream(spark, sf_dir, root)
    other = spark.readStream.schema(ev.schema).parquet(f"{root}/in")
    pairs = T.pair_streams(ev.where("event_type = 'click'"), other.where("event_type = 'purchase'"), "user_id", delay="3650 days", within="60 minutes")
    T.write_stream(pairs.select("a", "b"), f"{root}/out", f"{root}/checkpoint").awaitTermination()
    return spark.read.parquet(f"{root}/out").select("a", "b")


@query("stream_static_labels", "SELECT doc_id::BIGINT AS id, coalesce(quality, -1)::INTEGER AS quality FROM documents LEFT JOIN labels USING (doc_id)")
def _labels(spark, sf_dir):
    root = new_path(spark, "docs")
    tables.load(spark, sf_dir, "documents").select(F.col("doc_id").alias("id")).write.parquet(f"{root}/in")
    labels = tables.load(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), F.col("quality").cast("int").alias("quality"))
    stream = T.stream_labels(spark.readStream.schema("id long").parquet(f"{root}/in"), labels)
    T.write_stream(stream, f"{root}/out", f"{root}/checkpoint").awaitTermination()
    return spark.read.schema("id long, quality int").parquet(f"{root}/out").select("id", F.coalesce("quality", F.lit(-1)).alias("quality"))


@query("stream_assign")
def _assign(spark, sf_dir):
    root = new_path(spark, "points")
    pts = W.clustered(spark, sf_dir, 5).select((F.col("id") % 10).alias("part"), "id", F.col("features").cast("array<double>").alias("features"))
    pts.write.parquet(f"{root}/in")
    before = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        stream = spark.readStream.schema("part long, id long, features array<double>").parquet(f"{root}/in")
        T.write_stream(T.stream_assign(stream, "part", 100_000.0), f"{root}/out", f"{root}/checkpoint").awaitTermination()
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", before)
    return spark.read.schema("part long, id long, cluster long").parquet(f"{root}/out").select("part", "id", "cluster")


_PTS = f"({O.embeddings(5)})"


@query("udf_distance", O.pairs(O.embeddings(5), O.SQ))
def _udf(spark, sf_dir):
    p = _points(spark, sf_dir)
    a, b = p.select(F.col("id").alias("u"), F.col("features").cast("array<double>").alias("fa")), p.select(F.col("id").alias("v"), F.col("features").cast("array<double>").alias("fb"))
    return a.join(b, F.col("u") < F.col("v")).select("u", "v", sqlapi.distance_udf("sqeuclidean")("fa", "fb").cast("long").alias("w"))


@query("udtf_block_pairs", "WITH s AS (SELECT vec_id % 9 AS k, count(embedding)::BIGINT AS n FROM embeddings GROUP BY 1) SELECT (8 * i.k - i.k * (i.k - 1) // 2 + j.k - i.k - 1)::INTEGER AS block, i.k::INTEGER AS first, j.k::INTEGER AS second, (i.n * j.n)::BIGINT AS distances FROM s i JOIN s j ON i.k < j.k")
def _pairs_udtf(spark, sf_dir):
    """The blocks of nine splits of the embeddings by the table function, with the distances of each."""
    sqlapi.register(spark)
    _points(spark, sf_dir).createOrReplaceTempView("block_points")
    return spark.sql("""
        WITH s AS (SELECT cast(id % 9 AS int) AS k, count(features) AS n FROM block_points GROUP BY 1)
        SELECT p.block, p.first, p.second, i.n * j.n AS distances FROM block_pairs(9) p JOIN s i ON i.k = p.first JOIN s j ON j.k = p.second""")


@query("udtf_linkage_per_label", "WITH l AS (SELECT label FROM embeddings GROUP BY 1) SELECT label::VARCHAR AS part, (count(*) - 1)::BIGINT AS edges FROM embeddings GROUP BY 1")
def _linkage_udtf(spark, sf_dir):
    sqlapi.register(spark)
    tables.load(spark, sf_dir, "embeddings").select(F.col("label").cast("string").alias("part"), F.col("vec_id").alias("id"), F.slice("embedding", 1, 5).cast("array<double>").alias("features")).createOrReplaceTempView("parted_points")
    return spark.sql("SELECT part, count(*) AS edges FROM linkage_per_partition(TABLE(parted_points) PARTITION BY part ORDER BY id) GROUP BY part")


@query("grouped_prim", " UNION ALL ".join(f"SELECT '{k}' AS part, * FROM ({O.tree(O.embeddings(5, f'vec_id % 5 = {k}'))})" for k in range(5)))
def _grouped(spark, sf_dir):
    pts = _points(spark, sf_dir).withColumn("part", F.pmod("id", F.lit(5)).cast("string"))
    return sqlapi.prim_grouped(pts, "part").select("part", "u", "v", F.col("w").cast("long").alias("w"))


@query("cogrouped_prim", "SELECT (7 * count(*) - 28)::BIGINT AS edges FROM embeddings")
def _cogrouped(spark, sf_dir):
    pts = X.assign_splits(_points(spark, sf_dir), 8, "modulo")
    other, split = F.explode(F.sequence(F.lit(0), F.lit(7))).alias("other"), F.col("split").cast("int")
    every = pts.select("id", "features", split.alias("split"), other)
    left = every.where("split < other").withColumn("part", F.concat_ws("-", "split", "other"))
    right = every.where("split > other").withColumn("part", F.concat_ws("-", "other", "split"))
    return sqlapi.prim_cogrouped(left, right, "part").agg(F.count(F.lit(1)).alias("edges"))


@query("udaf_tree", O.tree(O.embeddings(5)))
def _udaf(spark, sf_dir):
    from linkage_engine.plans.baselines import all_pairs

    forest = all_pairs(_points(spark, sf_dir)).agg(sqlapi.mst_agg("u", "v", "w").alias("t"))
    return forest.select(F.explode("t").alias("e")).select("e.u", "e.v", F.col("e.w").cast("long").alias("w"))


@query("sql_views", f"SELECT count(*)::BIGINT AS merges, max(w)::BIGINT AS top FROM ({O.tree(O.embeddings(5))})")
def _views(spark, sf_dir):
    tables.as_views(single_linkage(_points(spark, sf_dir), splits=2, allow_quadratic=True), "linked_")
    return spark.sql("SELECT count(*) AS merges, cast(max(height) AS bigint) AS top FROM linked_dendrogram")


@query("ancestors", f'SELECT step, height, size FROM ({O.hierarchy(O.embeddings(5))}) WHERE "left" = 0 OR "right" = 0')
def _ancestors(spark, sf_dir):
    from linkage_engine.storage import stash

    r = single_linkage(_points(spark, sf_dir), splits=2, allow_quadratic=True)
    stash(r.dendrogram(), "dendrogram").createOrReplaceTempView("small_dendrogram")
    return sqlapi.ancestors(spark, "small_dendrogram", 0).withColumn("height", F.col("height").cast("long"))


@query("late_rows", "SELECT event_id::BIGINT AS event_id FROM events WHERE ts < TIMESTAMP '2024-01-05 00:00:00' - INTERVAL 3600 SECOND")
def _late(spark, sf_dir):
    ev = tables.load(spark, sf_dir, "events").select("event_id", "ts")
    return T.late_rows(ev, "2024-01-05 00:00:00", 3600)[1].select("event_id")
