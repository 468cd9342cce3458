"""Maximum-inner-product search over anisotropically quantised vectors.

Vectors are cut into subspaces of two dimensions with 16 centres each, four bits a code.
Training and encoding minimise a score-aware loss: the part of a vector's residual that is
parallel to the vector is weighted more than the rest, because it is the part that
changes large inner products.  A query makes a table of its inner products with all
centres; blocks of codes are scanned by table look-ups, the best ``scan`` rows of a block are weighed by
their components in eight bits, and the best ``rerank`` rows of each query are ranked again by exact
double-precision inner products.

All rows are indexed; only the centres are fitted on a bounded sample (``sample``, rows of
the smallest id hash).  Queries and rows meet in blocks: a query block is sent to a few lanes, each
with a part of the row blocks, and keeps its best rows from one row block to the next.  Codes
(half a byte a subspace) and eight-bit components alone go to every query block; vectors are joined once to the
rows that are left, so what is shuffled of them grows with the queries, not with queries times rows.

Defined cases: vectors that are null, zero, of another length than the most common one, or
hold null or non-finite components take no part; equal scores rank by id; a row whose id
repeats is a candidate as often as it occurs, and rows of the query's own id are never
candidates; null ids take no part; an empty table, or no query, gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linkage_engine.storage import stash

LEVELS = 16


class Quantiser:
    """Product quantiser with a score-aware loss."""

    def __init__(self, centres: np.ndarray, parallel: float):
        self.centres, self.parallel = centres, parallel  # (subspaces, 16, width), extra weight of the parallel part

    @staticmethod
    def extra_weight(dims: int, threshold: float) -> float:
        """Ratio of parallel to orthogonal weight, less 1, for scores above a share of the norm."""
        t = threshold * threshold
        return max((dims - 1) * t / (1 - t) - 1, 0.0)

    def _parts(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Residual energy and parallel residual of each subspace and centre: (n, s, 16) each."""
        s, _, w = self.centres.shape
        sub = x.reshape(len(x), s, w)
        norm = np.sqrt((x * x).sum(axis=1))[:, None, None]
        dot = np.einsum("nsw,skw->nsk", sub, self.centres)
        own = (sub * sub).sum(axis=2)[:, :, None]
        return own - 2 * dot + (self.centres**2).sum(axis=2)[None], (own - dot) / norm

    def encode(self, x: np.ndarray, sweeps: int = 2) -> np.ndarray:
        """Codes (n, s): nearest centres, then each subspace in turn given the others."""
        out = np.empty((len(x), len(self.centres)), dtype=np.uint8)
        for a in range(0, len(x), 4096):
            energy, par = self._parts(x[a : a + 4096])
            code = energy.argmin(axis=2)
            each = np.arange(len(code))
            total = np.take_along_axis(par, code[:, :, None], 2)[:, :, 0].sum(axis=1)
            for _ in range(sweeps if self.parallel else 0):
                for j in range(code.shape[1]):
                    rest = total - par[each, j, code[:, j]]
                    loss = energy[:, j] + self.parallel * (rest[:, None] + par[:, j]) ** 2
                    code[:, j] = loss.argmin(axis=1)
                    total = rest + par[each, j, code[:, j]]
            out[a : a + 4096] = code
        return out

    @classmethod
    def fit(cls, x: np.ndarray, width: int = 2, threshold: float = 0.2, rounds: int = 6, seed: int = 7) -> "Quantiser":
        n, d = x.shape
        pad = -d % width
        x = np.pad(x, ((0, 0), (0, pad)))
        s = x.shape[1] // width
        sub = x.reshape(n, s, width)
        start = np.random.default_rng(seed).integers(0, n, LEVELS)
        own = cls(np.ascontiguousarray(sub[start].transpose(1, 0, 2)), cls.extra_weight(d, threshold))
        norm = np.sqrt((x * x).sum(axis=1))
        for step in range(rounds):
            code = own.encode(x, 0 if step < rounds // 2 else 1)
            resid = sub - own.centres[np.arange(s), code]
            par = (resid * sub).sum(axis=2) / norm[:, None]
            extra = own.parallel if step >= rounds // 2 else 0.0
            for j in range(s):
                other = par.sum(axis=1) - par[:, j]
                for k in range(LEVELS):
                    at = code[:, j] == k
                    if not at.any():
                        far = int((resid[:, j] ** 2).sum(axis=1).argmax())
                        own.centres[j, k] = sub[far, j]
                        continue
                    v, u = sub[at, j], sub[at, j] / norm[at, None]
                    left = at.sum() * np.eye(width) + extra * u.T @ u
                    right = v.sum(axis=0) + extra * ((other[at] + (v * u).sum(axis=1))[:, None] * u).sum(axis=0)
                    own.centres[j, k] = np.linalg.solve(left, right)
        return own

    def tables(self, q: np.ndarray) -> np.ndarray:
        """(queries, s, 16) inner products with every centre."""
        s, _, w = self.centres.shape
        q = np.pad(q, ((0, 0), (0, s * w - q.shape[1])))
        return np.einsum("nsw,skw->nsk", q.reshape(len(q), s, w), self.centres)


def pack_codes(code: np.ndarray) -> np.ndarray:
    """Two four-bit codes to a byte; an odd last subspace is paired with code 0."""
    if code.shape[1] % 2:
        code = np.pad(code, ((0, 0), (0, 1)))
    return code[:, ::2] << 4 | code[:, 1::2]


def scan_codes(tables: np.ndarray, packed: np.ndarray) -> np.ndarray:
    """Approximate scores (queries, rows): one look-up for each byte of a packed row."""
    if tables.shape[1] % 2:
        tables = np.pad(tables, ((0, 0), (0, 1), (0, 0)))
    pair = (tables[:, ::2, :, None] + tables[:, 1::2, None, :]).reshape(len(tables), -1, 256).astype(np.float32)
    out = np.zeros((len(tables), len(packed)), dtype=np.float32)
    columns = np.ascontiguousarray(packed.T)
    for q in range(len(tables)):
        row = out[q]
        for j, byte in enumerate(columns):
            row += pair[q, j].take(byte)
    return out


def usable(rows: DataFrame, key: str, vector: str) -> DataFrame:
    """(id, v) of the vectors that take part."""
    kind = rows.schema[vector].dataType.simpleString()
    out = rows.select(F.col(key).cast("long").alias("id"), F.col(vector).cast(kind if kind == "array<float>" else "array<double>").alias("v"))
    v = F.col("v")
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return out.where(F.col("id").isNotNull() & v.isNotNull() & fine & F.exists(v, lambda x: x != 0))


def _blocks(rows: DataFrame, size: int, owner: Quantiser | None) -> DataFrame:
    """Rows gathered into blocks of at most ``size``: ids, and codes, steps and eight-bit components (vectors without an ``owner``), as bytes."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, vecs, count = [], [], 0

        def flush():
            i, x = np.concatenate(ids), np.concatenate(vecs)
            order = np.argsort(i, kind="stable")
            i, x = i[order], x[order]
            if owner is not None:
                width = owner.centres.shape[0] * owner.centres.shape[2]
                code = pack_codes(owner.encode(np.pad(x, ((0, 0), (0, width - x.shape[1])))))
                step = (np.abs(x).max(axis=1) / 127).astype(np.float32)
                body = code.tobytes() + step.tobytes() + np.rint(x / np.maximum(step, 1e-30)[:, None]).clip(-127, 127).astype(np.int8).tobytes()
            else:
                body = x.tobytes()
            return pa.RecordBatch.from_arrays([pa.array([i.tobytes()], pa.binary()), pa.array([body], pa.binary())], names=["ids", "body"])

        for batch in batches:
            for a in range(0, batch.num_rows, size):
                part = batch.slice(a, size)
                x = np.asarray(part.column(1).flatten(), dtype=np.float64)
                if count and count + part.num_rows > size:
                    yield flush()
                    ids, vecs, count = [], [], 0
                if part.num_rows:
                    ids.append(np.asarray(part.column(0), dtype=np.int64))
                    vecs.append(x.reshape(part.num_rows, -1))
                    count += part.num_rows
        if count:
            yield flush()

    return rows.mapInArrow(scan, "ids binary, body binary")


class _Best:
    """The best rows so far of each query of a block, ties to smaller ids; of equal ones no more than are asked for."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, owner: Quantiser, scan: int, most: int, k: int):
        self.ids, self.owner, self.scan, self.most, self.k = ids, owner, scan, most, k
        self.vectors = vectors
        self.kept = [(np.zeros(0, np.int64), np.zeros(0, np.float32))] * len(ids)

    def meet(self, ids: np.ndarray, body: np.ndarray, queries: int = 64) -> None:
        n, width = len(ids), -(-len(self.owner.centres) // 2)
        packed = body[: n * width].reshape(n, width)
        step = np.frombuffer(body[n * width : n * (width + 4)].tobytes(), np.float32)
        small = body[n * (width + 4) :].view(np.int8).reshape(n, -1)
        for a in range(0, len(self.ids), queries):
            rough = scan_codes(self.owner.tables(self.vectors[a : a + queries]), packed)
            for j, score in enumerate(rough):
                place = n - min(self.scan + 1, n)
                some = np.flatnonzero(score >= np.partition(score, place)[place])
                some = some[ids[some] != self.ids[a + j]]
                near = step[some] * np.einsum("nd,d->n", small[some].astype(np.float32), self.vectors[a + j].astype(np.float32))
                i, s = (np.concatenate(x) for x in zip(self.kept[a + j], (ids[some], near)))
                order = np.lexsort((i, -s))
                i, s = i[order], s[order]
                at = np.arange(len(s))
                first = np.maximum.accumulate(np.where(np.append(True, s[1:] != s[:-1])[: len(s)], at, 0))
                live = at[at - first < self.k][: self.most]
                self.kept[a + j] = i[live], s[live]

    def rows(self) -> pa.RecordBatch:
        cols = [np.repeat(self.ids, [len(i) for i, _ in self.kept]), *(np.concatenate(x) for x in zip(*self.kept))]
        return pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["query_id", "id", "rough"])


def search(rows: DataFrame, key: str = "vec_id", vector: str = "embedding", every: int = 20, k: int = 20, rerank: int = 64, scan: int = 512, sample: int = 16_384, block: int = 16_384, queries: int = 2048) -> DataFrame:
    """(query_id, rank, vec_id, score): the k largest inner products found for each query.

    Queries are the rows whose id is divisible by ``every``; the ``rerank`` best rows of each, of the ``scan`` best by
    codes of each block, are scored exactly.
    """
    if rerank < k:
        raise ValueError("rerank is k at least")
    spark = rows.sparkSession
    empty = spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    base = stash(usable(rows, key, vector), "vectors")
    sizes = base.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").limit(1).collect()
    if not sizes:
        return empty
    dims = sizes[0]["d"]
    base = base.where(F.size("v") == dims)
    fit = base.orderBy(F.xxhash64("id"), "id").limit(sample).select("v").toArrow()
    x = np.asarray(fit.column(0).combine_chunks().flatten(), dtype=np.float64).reshape(-1, dims)
    owner = Quantiser.fit(x)
    asking = base.where(F.col("id") % every == 0)
    asked = stash(_blocks(asking, queries, None).withColumn("qb", F.monotonically_increasing_id()), "query-blocks")
    n_asked = asked.count()
    if not n_asked:
        return empty
    # Blocks are numbered 0.. so that each row block can name those it meets: places within a
    # partition plus the counts of the partitions before it; the vectors stay where they are.
    low = (1 << 33) - 1
    counts = asked.groupBy(F.shiftright("qb", 33).alias("part")).agg(F.count(F.lit(1)).alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    first = counts.select("part", before.alias("first"))
    numbered = asked.withColumn("part", F.shiftright("qb", 33)).join(F.broadcast(first), "part")
    # Few query blocks go to several lanes, so that every core has work; many have one lane each.
    lanes = max(1, -(-2 * spark.sparkContext.defaultParallelism // n_asked))
    each = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    q_rows = numbered.select((F.col("first") + F.col("qb").bitwiseAND(F.lit(low))).cast("int").alias("qb"), each(lanes).alias("lane"), F.lit(0).alias("kind"), "ids", "body")
    held = _blocks(base, block, owner).withColumn("lane", F.pmod(F.xxhash64("ids"), F.lit(lanes)).cast("int"))
    r_rows = held.select(each(n_asked).alias("qb"), "lane", F.lit(1).alias("kind"), "ids", "body")
    met = q_rows.unionAll(r_rows).repartition(n_asked * lanes, "qb", "lane").sortWithinPartitions("qb", "lane", "kind")

    def visit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best = None
        for batch in batches:
            for r in range(batch.num_rows):
                kind, ids, body = (batch.column(i)[r] for i in (2, 3, 4))
                ids, body = np.frombuffer(ids.as_buffer(), np.int64), body.as_buffer()
                if kind.as_py() == 0:
                    if best is not None:
                        yield best.rows()
                    best = _Best(ids, np.frombuffer(body).reshape(len(ids), -1), owner, scan, rerank, k)
                else:
                    best.meet(ids, np.frombuffer(body, np.uint8))
        if best is not None:
            yield best.rows()

    rough = met.mapInArrow(visit, "query_id long, id long, rough float").groupBy("query_id", "id").agg(F.max("rough").alias("rough"))
    near = Window.partitionBy("query_id").orderBy(F.desc("rough"), "id")
    few = rough.withColumn("_place", F.row_number().over(near)).where(F.col("_place") <= rerank).select("query_id", "id")
    pairs = few.join(base, "id").join(asking.select(F.col("id").alias("query_id"), F.col("v").alias("q")), "query_id")
    product = F.aggregate(F.zip_with("v", "q", lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda a, b: a + b)
    found = pairs.select("query_id", F.col("id").alias("vec_id"), product.alias("score"))
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
