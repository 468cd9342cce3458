"""Space-filling-curve packing.

Words are hashed to fixed random directions, so that the sum over a text is a hashed
document vector projected to a few dimensions; its angles are cut to a grid and the grid
cell gets its Hilbert key.  Texts are range-partitioned by that key (cuts come from a sample, equal
keys are cut by doc_id) and sorted by it, and each partition's tokens are laid along the curve into sequences of a fixed length, a
document being cut where a sequence is full.  What is left at the end of a partition becomes
sequences whose lengths are powers of two, so no sequence needs padding.

Defined cases: a null or blank text is its closing id alone and has key 0; equal texts
share a key and are ordered by doc_id; repeated rows are packed as often as they
occur; a null doc_id sorts first; an empty table gives no pieces; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linkage_engine.llm import tokens
from linkage_engine.storage import stash

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, part long, seq long, offset long, curve_key long"


def hilbert_keys(cells: np.ndarray, bits: int) -> np.ndarray:
    """Hilbert index of grid cells (n, dims); bits * dims must stay under 64.

    Bit planes are walked from the top: inversions and exchanges of the axes undo the
    turns of the curve, then the Gray code of the interleaved planes is undone.
    """
    x = cells.astype(np.uint64).T.copy()
    dims = len(x)
    q = 1 << (bits - 1)
    while q > 1:
        low = np.uint64(q - 1)
        for i in range(dims):
            high = (x[i] & np.uint64(q)) != 0
            swap = np.where(high, np.uint64(0), (x[0] ^ x[i]) & low)
            x[0] ^= np.where(high, low, swap)
            x[i] ^= swap
        q >>= 1
    for i in range(1, dims):
        x[i] ^= x[i - 1]
    fix = np.zeros(x.shape[1], dtype=np.uint64)
    q = 1 << (bits - 1)
    while q > 1:
        fix ^= np.where((x[-1] & np.uint64(q)) != 0, np.uint64(q - 1), np.uint64(0))
        q >>= 1
    x ^= fix
    key = np.zeros(x.shape[1], dtype=np.uint64)
    for b in range(bits - 1, -1, -1):
        for i in range(dims):
            key = (key << np.uint64(1)) | ((x[i] >> np.uint64(b)) & np.uint64(1))
    return key


class Cuts:
    """Places along the curve at which its ranges begin, as (key, doc_id) in rising order."""

    def __init__(self, found: list[tuple[int, int]]):
        self.key, self.doc = (np.array([x[i] for x in found], dtype=np.int64) for i in (0, 1))

    def part(self, key: np.ndarray, doc: np.ndarray) -> np.ndarray:
        """Range of each (key, doc_id): the number of cuts up to it."""
        low, high = np.searchsorted(self.key, key, "left"), np.searchsorted(self.key, key, "right")
        for r in np.flatnonzero(low < high):  # equal keys are cut by doc_id
            low[r] += np.searchsorted(self.doc[low[r] : high[r]], doc[r], "right")
        return low.astype(np.int32)


def curve_cuts(docs: DataFrame, parts: int, dims: int = 4, bits: int = 12, each: int = 200) -> Cuts:
    """Cuts into ``parts`` ranges of about as many rows, from a sample of about ``each`` rows a range: keys of all rows are
    made once, when rows are sent, and not a second time to find the cuts.  The sample moves cuts only; every row is placed."""
    of = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    share = max(1, docs.count() // (parts * each))
    some = curve_keys(of.where(F.rand(17) < 1 / share), dims, bits)
    low = np.iinfo(np.int64).min
    seen = sorted((r["curve_key"], low if r["doc_id"] is None else r["doc_id"]) for r in some.select("curve_key", "doc_id").collect())
    return Cuts(sorted({seen[len(seen) * p // parts] for p in range(1, parts)}) if seen else [])


def curve_keys(docs: DataFrame, dims: int = 4, bits: int = 12, cuts: Cuts | None = None) -> DataFrame:
    """(doc_id, text, curve_key) of every row, and its range between ``cuts``."""
    schema = "doc_id long, text string, curve_key long" + ", range int" * (cuts is not None)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import Words, mix, slices, word_hashes

        axes = np.arange(1, dims + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        for whole in batches:
            for batch in slices(whole, keep="tokens"):
                words = Words(batch.column(1))
                h = word_hashes(*words.packed())
                total = np.zeros((dims, len(h) + 1), dtype=np.int64)
                for i, a in enumerate(axes):  # directions are whole numbers: sums do not depend on order
                    np.cumsum((mix(h ^ a) >> np.uint64(44)).astype(np.int64) - (1 << 19), out=total[i, 1:])
                v = (total[:, words.rows[1:]] - total[:, words.rows[:-1]]).T.astype(np.float64)
                norm = np.sqrt((v * v).sum(axis=1, keepdims=True))
                unit = np.divide(v, norm, out=np.zeros_like(v), where=norm > 0)
                cell = np.minimum((unit + 1) * (1 << (bits - 1)), (1 << bits) - 1).astype(np.uint64)
                key = np.where(norm[:, 0] > 0, hilbert_keys(cell, bits), np.uint64(0))
                cols = [batch.column(0), batch.column(1), pa.array(key.astype(np.int64))]
                if cuts is not None:
                    cols.append(pa.array(cuts.part(key.astype(np.int64), np.asarray(batch.column(0).fill_null(np.iinfo(np.int64).min)))))
                yield pa.RecordBatch.from_arrays(cols, names=[f.split()[0] for f in schema.split(", ")])

    if bits * dims > 62:
        raise ValueError("bits * dims must be 62 or less")
    base = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    return base.mapInArrow(scan, schema)


def _binary_tail(left: int) -> list[int]:
    return [1 << b for b in range(left.bit_length() - 1, -1, -1) if left >> b & 1]


def pack(docs: DataFrame, length: int = 2048, end_id: int = 1, tokenizer: str | None = None, dims: int = 4, bits: int = 12, partitions: int | None = None) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, curve_key."""
    path = tokenizer or tokens.default_path()
    parts = partitions or int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keyed = curve_keys(docs, dims, bits, curve_cuts(docs, parts, dims, bits))
    order = [F.col("curve_key"), F.col("doc_id")]
    ranged = keyed.repartitionById(parts, "range").sortWithinPartitions(*order)
    ranged = ranged.select("doc_id", "text", "curve_key", F.spark_partition_id().cast("long").alias("part"))

    def lay(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import slices

        rows: list[tuple] = []  # pieces of the sequence that is being filled
        seq = fill = 0
        part = 0
        kept: list[np.ndarray] = []  # ids of those pieces

        def out(pieces):
            cols = list(zip(*pieces)) if pieces else [()] * 9
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=[f.split()[0] for f in PIECES.split(", ")])

        for whole in batches:
            for batch in slices(whole, most=2 << 20, keep="tokens"):
                enc = tokens.Encoded(batch.column(1), path)
                ids, off = enc.ids()
                done: list[tuple] = []
                keys = batch.column(2).to_pylist()
                part = batch.column(3)[0].as_py()
                for r, doc in enumerate(batch.column(0).to_pylist()):
                    own = np.append(ids[off[r] : off[r + 1]], np.uint32(end_id)).astype("<u4")
                    at = 0
                    while at < len(own):
                        n = min(length - fill, len(own) - at)
                        bit = own[at : at + n]
                        rows.append((doc, at, n, zlib.crc32(bit.tobytes()), len(own), part, seq, fill, keys[r]))
                        kept.append(bit)
                        at += n
                        fill += n
                        if fill == length:
                            done += rows
                            rows, kept, fill, seq = [], [], 0, seq + 1
                if done:
                    yield out(done)
        tail: list[tuple] = []
        sizes = _binary_tail(fill)
        room = sizes[0] if sizes else 0
        here = 0
        for (doc, start, n, _, total, p, _, _, key), bit in zip(rows, kept):
            at = 0
            while at < n:
                m = min(room - here, n - at)
                tail.append((doc, start + at, m, zlib.crc32(bit[at : at + m].tobytes()), total, p, seq, here, key))
                at += m
                here += m
                if here == room:
                    seq, here = seq + 1, 0
                    sizes = sizes[1:]
                    room = sizes[0] if sizes else 0
        if tail:
            yield out(tail)

    laid = stash(ranged.mapInArrow(lay, PIECES), "pieces")
    # One row per partition of the range exchange: a bounded table.
    used = laid.groupBy("part").agg((F.max("seq") + 1).alias("n"))
    before = F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    base = used.select("part", F.coalesce(before, F.lit(0)).alias("base"))
    return laid.join(F.broadcast(base), "part").select("doc_id", "start", "length", "ids_crc32", "doc_tokens", (F.col("base") + F.col("seq")).alias("sequence_id"), "offset", "curve_key")
