"""Blocks: which task gets which splits, and the points' way there."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkage_engine.functions.kernels import solve_block
from linkage_engine.functions.metrics import Metric
from linkage_engine.functions.setindex import indexed
from linkage_engine.plans.splits import block_count


#: Blocks whose table is broadcast: 2 rows of some 40 bytes each, 40 MB in all.
BROADCAST_BLOCKS = 500_000


def enumerate_blocks(spark: SparkSession, s: int) -> DataFrame:
    """(block, kind, side, split): bipartite ids first, in lexicographic order of their splits,
    so that consecutive blocks share the left one; then packs of two complete blocks."""
    ids = spark.range(s).select(F.col("id").cast("int").alias("i"))
    pairs = ids.crossJoin(ids.select(F.col("i").alias("j"))).where("i < j")
    number = (F.col("i") * s - F.expr("i * (i + 1) div 2") + F.col("j") - F.col("i") - 1).cast("int")
    cross = pairs.select(number.alias("block"), F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("i").alias("split")), F.struct(F.lit(1).alias("side"), F.col("j").alias("split")))).alias("m"))
    cross = cross.select("block", F.lit("bipartite").alias("kind"), F.col("m.side").alias("side"), F.col("m.split").alias("split"))
    own = ids.select((F.lit(s * (s - 1) // 2) + F.expr("i div 2")).cast("int").alias("block"), F.lit("complete").alias("kind"), F.pmod(F.col("i"), F.lit(2)).alias("side"), F.col("i").alias("split"))
    return cross.unionAll(own)


def decode_block(g: int, s: int) -> tuple[str, list[int]]:
    """Kind and splits of a block id."""
    pairs = s * (s - 1) // 2
    if g >= pairs:
        first = 2 * (g - pairs)
        return "complete", [x for x in (first, first + 1) if x < s]
    i = 0
    while g >= s - 1 - i:
        g -= s - 1 - i
        i += 1
    return "bipartite", [i, i + 1 + g]


def route_points(split_pts: DataFrame, blocks: DataFrame, n: int, fuse: int = 1) -> DataFrame:
    """Points tagged with each block of their split, one partition for ``fuse`` consecutive blocks.

    The block table has two rows for each of ``n`` blocks at most; up to ``BROADCAST_BLOCKS`` it is broadcast, a
    larger one is joined by its splits.  The exchange places by partition id, which adaptive execution leaves
    as it is.
    """
    tagged = split_pts.join(F.broadcast(blocks) if n <= BROADCAST_BLOCKS else blocks, "split").select("block", "kind", "side", "id", "features")
    return tagged.withColumn("_to", F.expr(f"cast(block div {fuse} as int)")).repartitionById(-(-n // fuse), "_to").drop("_to")


def _gather(batches: Iterator[pa.RecordBatch], m: Metric):
    """Rows of a partition by block and side."""
    table = pa.Table.from_batches(list(batches)) if batches else None
    if table is None or not table.num_rows:
        return
    block, side = table["block"].to_numpy(), table["side"].to_numpy()
    ids = table["id"].to_numpy()
    kinds = table["kind"].combine_chunks()
    col = table["features"].combine_chunks()
    col = col.combine_chunks() if isinstance(col, pa.ChunkedArray) else col
    for b in np.unique(block):
        sides = {}
        for x in (0, 1):
            at = np.flatnonzero((block == b) & (side == x))
            if len(at):
                at = at[np.argsort(ids[at])]
                rows = col.take(pa.array(at))
                if m.kind == "vector":
                    points = np.ascontiguousarray(np.asarray(rows.flatten(), dtype=np.float64).reshape(len(at), -1).T)
                else:
                    points = np.empty((1, len(at)), dtype=object)
                    held = rows.to_pylist()
                    points[0, :] = [(m.prepare or tuple)(r) for r in held] if pa.types.is_list(rows.type) else held
                sides[x] = (ids[at], points)
        yield int(b), kinds[int(np.flatnonzero(block == b)[0])].as_py(), sides


def _sets(batches: Iterator[pa.RecordBatch]):
    """Blocks of sets of numbers as ``_gather`` has them, each with a kernel over an index of its sets."""
    held, kinds = {}, {}
    for batch in batches:
        block = batch.column("block").to_numpy()
        for b in np.unique(block):
            part = batch if (block == b).all() else batch.filter(pa.array(block == b))
            kinds[b] = part.column("kind")[0].as_py()
            words = part.column("features")
            held.setdefault(b, []).append((part.column("id").to_numpy().copy(), part.column("side").to_numpy().copy(), pc.list_value_length(words).to_numpy().astype(np.int64), words.flatten().to_numpy().copy()))
    for b in sorted(held):
        *rest, words = map(list, zip(*held.pop(b)))
        yield int(b), kinds[b], *indexed(*map(np.concatenate, rest), words)


def numbered_sets(pts: DataFrame) -> DataFrame:
    """Sets of words as sets of 64-bit numbers: a hash that is different for all words there are."""
    seed = 0
    word = pts.select(F.explode("features").alias("word"))
    while True:
        key = F.lit(seed)
        number = lambda w: F.xxhash64(w, key)  # noqa: E731,B023
        same = word.groupBy(number(F.col("word")).alias("number")).agg(F.min("word").alias("a"), F.max("word").alias("b"), F.count("word").alias("n"), F.count(F.lit(1)).alias("all"))
        if not same.where("a != b or n > 0 and n < all").limit(1).count():
            return pts.select("id", F.array_distinct(F.transform("features", number)).alias("features"))
        seed += 1


#: Where boxes sort out pairs: dimensions at most, and points of a block at least.
BOX_DIMS, BOX_POINTS = 6, 4096
#: Points of a block at least where it is solved by matrix products (squared Euclidean weights).
MATRIX_POINTS = 8192


def _kernel(local: str, m: Metric, sides: dict) -> str:
    """``auto``: boxes or matrix products where they pay, else Prim."""
    if local != "auto":
        return local
    n = sum(len(i) for i, _ in sides.values())
    if m.box and n >= BOX_POINTS and all(x.shape[0] <= BOX_DIMS for _, x in sides.values()):
        return "box"
    return "matrix" if m.name in ("sqeuclidean", "euclidean") and n >= MATRIX_POINTS else "prim"


def solve_blocks(routed: DataFrame, m: Metric, local: str = "prim", fuse: int = 1, height: float = float("inf")) -> DataFrame:
    """(block, u, v, w): the tree of each block; with ``fuse`` > 1, of that many blocks merged.  ``height``, a kernel's
    weight, is for ``local="box"``."""
    from linkage_engine.functions.kernels import kruskal

    sets = m.name == "jaccard_ppm" and dict(routed.dtypes)["features"] == "array<bigint>"

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        for b, kind, sides, dist in _sets(batches) if sets else ((*x, m.kernel) for x in _gather(list(batches), m)):
            (u, v, w), _ = solve_block(kind, sides, dist, _kernel(local, m, sides), height)
            held.setdefault(b // fuse, []).append((u, v, w))
        for b, parts in held.items():
            u, v, w = (np.concatenate(x) for x in zip(*parts))
            if fuse > 1:
                u, v, w = kruskal(u, v, w)
            for a in range(0, len(u), 65_536):
                z = slice(a, a + 65_536)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(u[z]), b, np.int32)), pa.array(u[z]), pa.array(v[z]), pa.array(w[z])], names=["block", "u", "v", "w"])

    return routed.mapInArrow(scan, "block int, u long, v long, w double")


def nearest_in_blocks(routed: DataFrame, m: Metric, k: int) -> DataFrame:
    """(id, other, w): in each block the ``k`` nearest of every point on the other side, in a complete one those of its
    own; ties go to the smaller id.  The nearest of all are among them."""

    def few(ids, points, others, many, same):
        for i in range(len(ids)):
            w = m.kernel(points[:, i], many)
            if same:
                w[i] = np.inf
            most = min(k, len(w) - same)
            if most > 0:
                at = np.flatnonzero(w <= np.partition(w, most - 1)[most - 1])
                at = at[np.lexsort((others[at], w[at]))[:most]]
                yield np.full(len(at), ids[i]), others[at], w[at]

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, kind, sides in _gather(list(batches), m):
            pairs = [(x, x, True) for x in sides.values()] if kind == "complete" else [(sides[0], sides[1], False), (sides[1], sides[0], False)] if len(sides) == 2 else []
            for x, y, same in pairs:
                found = list(few(*x, *y, same))
                if found:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*found)], names=["id", "other", "w"])

    return routed.mapInArrow(scan, "id long, other long, w double")


def block_loads(routed: DataFrame, m: Metric, local: str = "prim") -> DataFrame:
    """(block, kind, points, distances, edges, bytes, seconds, task_seconds) of each block: its counted work.

    ``bytes`` are those of the points and of the state of Prim's kernel, array by array; ``seconds`` are the kernel's,
    ``task_seconds`` all that its task took for it: reading and sorting the points into blocks, and the kernel.
    """
    from linkage_engine.functions.kernels import _Outside

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import time

        rows, began = [], time.perf_counter()
        for b, kind, sides in _gather(list(batches), m):
            held = sum(i.nbytes + x.nbytes + _Outside(i, x).nbytes for i, x in sides.values())
            t = time.perf_counter()
            (u, _, _), work = solve_block(kind, sides, m.kernel, local)
            n = sum(len(s[0]) for s in sides.values())
            now = time.perf_counter()
            rows.append((b, kind, n, work, len(u), held, now - t, now - began))
            began = now
        if rows:
            c = list(zip(*rows))
            yield pa.RecordBatch.from_arrays([pa.array(c[0], pa.int32()), pa.array(c[1]), *(pa.array(x, pa.int64()) for x in c[2:6]), *(pa.array(x, pa.float64()) for x in c[6:])], names=["block", "kind", "points", "distances", "edges", "bytes", "seconds", "task_seconds"])

    return routed.mapInArrow(scan, "block int, kind string, points long, distances long, edges long, bytes long, seconds double, task_seconds double")


__all__ = ["block_count", "block_loads", "decode_block", "enumerate_blocks", "route_points", "solve_blocks"]
