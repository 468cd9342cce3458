"""Connected components of an edge table, labelled by the smallest member id.

Each round every vertex points at the smallest vertex among itself and its
neighbours.  Pointers strictly decrease, so they form a forest; pointer jumping
takes each vertex to its root, and the edges are rewritten between roots.  The
rewritten graph has at most half of the non-isolated vertices, so the number of rounds
is logarithmic and no group is ever gathered into one task.  Before the first shuffle,
chunks of edges of a bounded size are contracted to stars where they are.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkage_engine.storage import discard, stash


def _jump(parents: DataFrame) -> DataFrame:
    """Pointer jumping on (node, root) until every root points at itself."""
    while True:
        up = parents.select(F.col("node").alias("root"), F.col("root").alias("above"))
        hop = stash(parents.join(up, "root", "left").select("node", F.coalesce("above", "root").alias("root"), (F.coalesce("above", "root") != F.col("root")).alias("moved")), "jump")
        moved = hop.where("moved").limit(1).count()
        if not moved:
            discard(hop)
            return parents
        discard(parents)
        parents = hop.select("node", "root")
        parents._stash_path = hop._stash_path


#: Edges that are contracted at once before they are shuffled.
CHUNK = 1 << 20


def _stars(batches, chunk):
    """Edges of a chunk as edges from the smallest vertex of each of its components."""
    import numpy as np
    import pyarrow as pa

    def contract(parts):
        a, b = (np.concatenate(x) for x in zip(*parts))
        names, place = np.unique(np.concatenate([a, b]), return_inverse=True)
        i, j = place[: len(a)], place[len(a) :]
        root = np.arange(len(names))
        while True:
            low = np.minimum(root[i], root[j])
            new = root.copy()
            np.minimum.at(new, root[i], low)
            np.minimum.at(new, root[j], low)
            new = new[new]
            if (new == root).all():
                break
            root = new
        star = np.flatnonzero((root != np.arange(len(names))) | (np.bincount(root, minlength=len(names)) == 1))
        return pa.RecordBatch.from_arrays([pa.array(names[root[star]]), pa.array(names[star])], names=["a", "b"])

    held, n = [], 0
    for batch in batches:
        held.append((batch.column(0).to_numpy(), batch.column(1).to_numpy()))
        n += batch.num_rows
        if n >= chunk:
            yield contract(held)
            held, n = [], 0
    if n:
        yield contract(held)


def components(edges: DataFrame, left: str = "u", right: str = "v", chunk: int = CHUNK) -> DataFrame:
    """(node, component) for every vertex that occurs in ``edges``.

    Null endpoints and self loops carry no link: nulls are dropped, a self loop alone
    yields its vertex with itself as component.
    """
    pairs = edges.select(F.col(left).cast("long").alias("a"), F.col(right).cast("long").alias("b")).where("a is not null and b is not null")
    live = stash(pairs.mapInArrow(lambda batches: _stars(batches, chunk), "a long, b long").distinct(), "edges")
    label = None
    while True:
        both = live.unionAll(live.select(F.col("b").alias("a"), F.col("a").alias("b")))
        parents = both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("low")).select("node", F.least("node", "low").alias("root"))
        parents = _jump(stash(parents, "parents"))
        before = label
        if label is None:
            label = parents
        else:
            step = parents.select(F.col("node").alias("root"), F.col("root").alias("next"))
            label = stash(before.join(step, "root", "left").select("node", F.coalesce("next", "root").alias("root")), "labels")
        pa = parents.select(F.col("node").alias("a"), F.col("root").alias("ra"))
        pb = parents.select(F.col("node").alias("b"), F.col("root").alias("rb"))
        moved = live.join(pa, "a").join(pb, "b").where("ra != rb").select(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")).distinct()
        nxt = stash(moved, "edges")
        discard(live)
        live = nxt
        if before is not None:
            discard(before)
        if not live.limit(1).count():
            return label.select("node", F.col("root").alias("component"))
        if before is not None:
            discard(parents)
