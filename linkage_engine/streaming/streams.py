"""Streams of points and events: incremental tree, event time, windows, dedup, labels."""

from __future__ import annotations

import sys
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQueryListener

from linkage_engine.api import single_linkage
from linkage_engine.plans.incremental import extend_tree
from linkage_engine.schema import EDGES, POINTS
from linkage_engine.storage import _delete


def _exists(spark: SparkSession, path: str) -> bool:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()).exists(where)


class StreamedTree:
    """Tree of all points seen, kept as numbered states in a folder.

    A micro-batch reads the tree of state n and the points of all states so far, writes its own new points and the
    tree as state n + 1 and then its marker; a batch that is run again writes the same state anew, so nothing is
    applied twice.  Points are written once; a tree goes when the next but one is there.
    """

    def __init__(self, spark: SparkSession, root: str, metric: str = "sqeuclidean", splits: int = 4):
        self.spark, self.root, self.metric, self.splits = spark, root.rstrip("/"), metric, splits

    def _state(self, batch: int) -> str:
        return f"{self.root}/state-{batch:08d}"

    def read(self, batch: int) -> tuple[DataFrame, DataFrame]:
        """(points, tree) after a batch; empty before the first."""
        while batch >= 0 and not _exists(self.spark, f"{self._state(batch)}/tree/_SUCCESS"):
            batch -= 1
        if batch < 0:
            return self.spark.createDataFrame([], POINTS), self.spark.createDataFrame([], EDGES)
        every = [p for p in (f"{self._state(b)}/points" for b in range(batch + 1)) if _exists(self.spark, p)]
        return self.spark.read.schema(POINTS).parquet(*every), self.spark.read.schema(EDGES).parquet(f"{self._state(batch)}/tree")

    def apply(self, batch: DataFrame, batch_id: int) -> None:
        """Extend the tree by the points of a batch; ids already seen are left out."""
        old, tree = self.read(batch_id - 1)
        new = batch.select("id", F.col("features").cast("array<double>").alias("features")).dropDuplicates(["id"]).join(old.select("id"), "id", "left_anti").persist()
        path = self._state(batch_id)
        if old.limit(1).count():
            grown = extend_tree(tree, old, new, metric=self.metric, s=self.splits)
        else:
            grown = single_linkage(new, metric=self.metric, splits=self.splits, allow_quadratic=True).mst
        new.write.mode("overwrite").parquet(f"{path}/points")
        grown.write.mode("overwrite").parquet(f"{path}/tree")
        new.unpersist()
        if batch_id >= 2:
            _delete(self.spark, f"{self._state(batch_id - 2)}/tree")

    def latest(self) -> DataFrame:
        where = self.spark._jvm.org.apache.hadoop.fs.Path(self.root)
        names = [s.getPath().getName() for s in where.getFileSystem(self.spark._jsc.hadoopConfiguration()).listStatus(where)]
        return self.read(max((int(n.split("-")[1]) for n in names if n.startswith("state-")), default=-1))[1]


def stream_extend(stream: DataFrame, state: StreamedTree, checkpoint: str):
    """Start a query that extends the tree by all that is available, batch by batch."""
    return stream.writeStream.foreachBatch(state.apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def write_stream(stream: DataFrame, path: str, checkpoint: str):
    """Append a stream to numbered folders; a batch that is repeated overwrites its own."""

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def with_event_time(df: DataFrame, column: str = "ts", delay: str = "1 hour") -> DataFrame:
    """Event time as a TIMESTAMP (watermarks refuse time without a zone) with a watermark."""
    return df.withColumn(column, F.col(column).cast("timestamp")).withWatermark(column, delay)


def write_whole(stream: DataFrame, path: str, checkpoint: str):
    """Keep the whole result of an aggregated stream in one folder, written anew by each batch."""

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(path)

    return stream.writeStream.outputMode("complete").foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_usage(df: DataFrame, kind: str = "tumbling", column: str = "ts", size: str = "1 day", slide: str = "6 hours", gap: str = "30 minutes") -> DataFrame:
    """(user_id, begin, n) by tumbling, sliding or session windows; batch or stream."""
    w = {"tumbling": lambda: F.window(column, size), "sliding": lambda: F.window(column, size, slide), "session": lambda: F.session_window(column, gap)}[kind]()
    return df.groupBy("user_id", w.alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("begin"), "n")


def stream_dedup(df: DataFrame, keys: list[str], column: str = "ts", delay: str = "1 hour") -> DataFrame:
    """One row of each key within the watermark."""
    return with_event_time(df, column, delay).dropDuplicatesWithinWatermark(keys)


def late_rows(batch: DataFrame, seen_until, delay_seconds: int, column: str = "ts") -> tuple[DataFrame, DataFrame]:
    """(in time, late) rows of a batch against the largest event time seen before it."""
    if seen_until is None:
        return batch, batch.limit(0)
    edge = F.lit(seen_until).cast("timestamp") - F.make_interval(secs=F.lit(delay_seconds))
    t = F.col(column).cast("timestamp")
    return batch.where(t >= edge), batch.where(t < edge)


def pair_streams(a: DataFrame, b: DataFrame, key: str, column: str = "ts", delay: str = "1 hour", within: str = "10 minutes") -> DataFrame:
    """Pairs of rows of two streams with equal key and the second within an interval after the first."""
    x = with_event_time(a, column, delay).select(F.col(key).alias("key_a"), F.col(column).alias("at_a"), F.col("event_id").alias("a"))
    y = with_event_time(b, column, delay).select(F.col(key).alias("key_b"), F.col(column).alias("at_b"), F.col("event_id").alias("b"))
    return x.join(y, F.expr(f"key_a = key_b AND at_b >= at_a AND at_b <= at_a + interval {within}"))


def stream_labels(stream: DataFrame, labels: DataFrame, key: str = "id") -> DataFrame:
    """Stream rows with their label from a static table; the label is null where there is none."""
    return stream.join(labels, key, "left")


class NearestCluster(StatefulProcessor):
    """Labels points of a key with the first centre within reach, else opens a new cluster; idle centres expire."""

    def __init__(self, reach: float, ttl_ms: int | None = None):
        self.reach, self.ttl_ms = reach, ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.centres = handle.getMapState("centres", "cluster long", "x array<double>", self.ttl_ms)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        known = {k[0]: np.array(v[0]) for k, v in self.centres.iterator()}
        for part in rows:
            out = []
            for i, f in zip(part["id"], part["features"]):
                x = np.asarray(f, dtype=float)
                near = sorted((float(((x - c) ** 2).sum()), k) for k, c in known.items())
                cluster = near[0][1] if near and near[0][0] <= self.reach else int(i)
                if cluster not in known:
                    known[cluster] = x
                    self.centres.updateValue((cluster,), (x.tolist(),))
                out.append((key[0], int(i), int(cluster)))
            yield pd.DataFrame(out, columns=["part", "id", "cluster"])

    def close(self) -> None:
        pass


def stream_assign(stream: DataFrame, part: str, reach: float, ttl_ms: int | None = None) -> DataFrame:
    """(part, id, cluster) of a point stream, state by ``part``.

    The processor travels by value: the runner that sets up a streaming query does not see shipped archives.
    """
    cloudpickle.register_pickle_by_value(sys.modules[__name__])
    return stream.groupBy(part).transformWithStateInPandas(NearestCluster(reach, ttl_ms), outputStructType="part long, id long, cluster long", outputMode="Append", timeMode="ProcessingTime" if ttl_ms else "None")


class Progress(StreamingQueryListener):
    """Rows and durations of every batch of the session's queries."""

    def __init__(self):
        self.batches: list[dict] = []

    def onQueryStarted(self, event) -> None:
        pass

    def onQueryProgress(self, event) -> None:
        p = event.progress
        self.batches.append({"batch": p.batchId, "rows": p.numInputRows, "ms": dict(p.durationMs)})

    def onQueryIdle(self, event) -> None:
        pass

    def onQueryTerminated(self, event) -> None:
        pass
