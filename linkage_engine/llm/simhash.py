"""SimHash near-duplicates, candidates pruned by the pigeonring.

A 64-bit fingerprint is cut into a ring of five segments.  If two fingerprints differ
in at most t bits, then some segment starts a chain along the ring in which the first j
segments together differ in at most floor(j*t/5) bits, for every j.  For t = 4 the budgets
are 0, 1, 2, 3, 4.  The first three budgets become equi-join keys: the first segment is
equal, and of the four halves of the next two at least two are equal.  Pairs that share
a key are held against the remaining budgets in turn, and only then the whole
distance is taken.

Equal fingerprints are one vertex.  Of a bucket, links that connect whatever its pairs connect are
asked for, not all pairs.  Buckets of more than ``large`` members are searched breadth first under the
same budgets, one vertex against the unvisited rest; a smaller bucket tries its pairs at once.

``near_copies`` is for similarity of shingle sets, of which most fingerprints say too little: its pairs come from
prefix keys of the sets.

Defined cases: a null or blank text has fingerprint zero and links like any other;
fewer words than a shingle give one shingle of all words; repeated rows of one doc_id
give as many output rows; a null doc_id is carried through and is never a
representative unless its component has no other id; an empty table gives no rows; other
columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkage_engine.plans.components import components
from linkage_engine.storage import stash

#: Widths of the ring's segments, in bits.
WIDTHS = (13, 13, 13, 13, 12)
FINGERPRINTS = "doc_id long, fp long"


def fold(h: np.ndarray, per: np.ndarray) -> np.ndarray:
    """Fingerprints of runs of ``per`` hashes: the bits set in over half of a run."""
    fp = np.zeros(len(per), dtype=np.uint64)
    full = np.flatnonzero(per)
    if len(full):
        edge = np.cumsum(per)[full] - per[full]
        for byte in range(8):
            bits = np.unpackbits(((h >> np.uint64(8 * byte)) & np.uint64(255)).astype(np.uint8)[:, None], axis=1, bitorder="little")
            on = 2 * np.add.reduceat(bits, edge, axis=0, dtype=np.int64) > per[full][:, None]
            fp[full] |= np.packbits(on, axis=1, bitorder="little")[:, 0].astype(np.uint64) << np.uint64(8 * byte)
    return fp


def fingerprints(docs: DataFrame, shingle: int = 4, seed: int = 42) -> DataFrame:
    """(doc_id, fp): bit set if it is set in over half the XXH64 of the shingles."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh64_intdigest

        from linkage_engine.llm.words import Words, slices

        for whole in batches:
            for batch in slices(whole):
                words = Words(batch.column(1), lower=True)
                flat, at = words.joined()
                size = words.end - words.start
                text = flat.tobytes()
                rows = words.rows
                n = np.diff(rows)
                per = np.where(n == 0, 0, np.maximum(n - shingle + 1, 1))
                head = np.repeat(rows[:-1], per) + (np.arange(per.sum()) - np.repeat(np.cumsum(per) - per, per))
                tail = np.minimum(head + shingle, np.repeat(rows[1:], per)) - 1
                begin, end = at[head].tolist(), (at[tail] + size[tail]).tolist()
                h = np.fromiter((xxh64_intdigest(text[a:b], seed) for a, b in zip(begin, end)), dtype=np.uint64, count=len(begin))
                yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(fold(h, per).view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(scan, FINGERPRINTS)


def _segments(widths: tuple[int, ...]) -> list[tuple[int, int]]:
    shift, out = 0, []
    for w in widths:
        out.append((shift, w))
        shift += w
    return out


def _part(fp, shift: int, width: int):
    return F.shiftrightunsigned(fp, shift).bitwiseAND(F.lit((1 << width) - 1))


def chain_keys(fps: DataFrame) -> DataFrame:
    """(start, key, fp): 30 rows for each fingerprint, 25 to 26 key bits each.

    Chain of three segments from each start: the first equal, two of the four halves
    of the next two equal.
    """
    ring, fp = _segments(WIDTHS), F.col("fp")
    keys = []
    for i in range(len(ring)):
        halves = []
        for j in (1, 2):
            shift, width = ring[(i + j) % len(ring)]
            halves += [(shift, width // 2), (shift + width // 2, width - width // 2)]
        for k, (x, y) in enumerate(combinations(halves, 2)):
            key = F.lit(i * 6 + k).cast("long")
            for shift, width in (ring[i], x, y):
                key = F.shiftleft(key, width).bitwiseOR(_part(fp, shift, width))
            keys.append(F.struct(F.lit(i).alias("start"), key.alias("key")))
    return fps.select("fp", F.explode(F.array(*keys)).alias("k")).select("k.start", "k.key", "fp")


def _chain_ok(x: np.ndarray, start: np.ndarray, limit: int) -> np.ndarray:
    """Whether differences x pass the cumulative budgets of the chain, then the whole check."""
    ring = np.array(_segments(WIDTHS), dtype=np.uint64)
    live, total = np.arange(len(x)), np.zeros(len(x), dtype=np.int64)
    m = len(ring)
    for j in range(1, m):
        seg = (start[live] + j) % m
        part = (x[live] >> ring[seg, 0]) & ((np.uint64(1) << ring[seg, 1]) - np.uint64(1))
        total = total + np.bitwise_count(part)
        keep = total <= (j + 1) * limit // m
        live, total = live[keep], total[keep]
    return live[np.bitwise_count(x[live]) <= limit]


def _forest(fps: np.ndarray, start: int, limit: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Links of a spanning forest of a large bucket, found breadth first."""
    rest, u, v = fps.copy(), [], []
    while len(rest):
        seen, rest = [rest[0]], rest[1:]
        at = 0
        while at < len(seen) and len(rest):
            near = np.zeros(len(rest), dtype=bool)
            near[_chain_ok(rest ^ seen[at], np.full(len(rest), start), limit)] = True
            if near.any():
                seen.extend(rest[near])
                u.append(np.full(int(near.sum()), seen[at]))
                v.append(rest[near])
                rest = rest[~near]
            at += 1
    return u, v


def near_links(keys: DataFrame, limit: int = 4, large: int = 64) -> DataFrame:
    """(u, v): links that connect whatever pairs within ``limit`` bits share a key."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def solve(start, key, fp):
            u, v = [], []
            first = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
            size = np.diff(np.append(first, len(key)))
            big = size > large
            for a, n in zip(first[big], size[big]):
                p, q = _forest(fp[a : a + n], int(start[a]), limit)
                u += p
                v += q
            small = np.repeat(~big & (size > 1), size)
            bucket = np.repeat(np.arange(len(size)), size)
            rows = np.flatnonzero(small)
            for d in range(1, large):
                rows = rows[rows + d < len(key)]
                rows = rows[bucket[rows] == bucket[rows + d]]
                if not len(rows):
                    break
                ok = _chain_ok(fp[rows] ^ fp[rows + d], start[rows], limit)
                u.append(fp[rows[ok]])
                v.append(fp[rows[ok] + d])
            if u:
                u, v = np.concatenate(u).view(np.int64), np.concatenate(v).view(np.int64)
                pairs = np.unique(np.stack([np.minimum(u, v), np.maximum(u, v)], axis=1), axis=0)
                yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], names=["u", "v"])

        held: list[list[np.ndarray]] = []  # the runs of rows since the last key began
        for batch in batches:
            now = [batch.column(0).to_numpy().astype(np.int64), batch.column(1).to_numpy(), batch.column(2).to_numpy().view(np.uint64)]
            if not len(now[1]):
                continue
            cut = int(np.searchsorted(now[1], now[1][-1]))
            if cut or held and held[0][1][0] != now[1][-1]:
                yield from solve(*(np.concatenate(x) for x in zip(*held, [x[:cut] for x in now])))
                held = [[x[cut:] for x in now]]
            else:
                held.append(now)
        if held:
            yield from solve(*(np.concatenate(x) for x in zip(*held)))

    return keys.repartition("key").sortWithinPartitions("key").mapInArrow(scan, "u long, v long").distinct()


def near_duplicates(docs: DataFrame, limit: int = 4, shingle: int = 4) -> DataFrame:
    """(doc_id, fp, component_id) for every row of ``docs``."""
    if limit != 4:
        raise ValueError("the chain keys are those of four bits over five segments")
    prints = stash(fingerprints(docs, shingle), "fingerprints")
    heads = stash(prints.groupBy("fp").agg(F.min("doc_id").alias("head")), "heads")
    links = near_links(chain_keys(heads.select("fp")), limit)
    groups = components(links)
    label = heads.join(groups.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "head", F.coalesce("component", "fp").alias("component"))
    low = label.groupBy("component").agg(F.min("head").alias("component_id"))
    named = stash(label.join(low, "component").select("fp", "component_id"), "classes")
    return prints.join(named, "fp").select("doc_id", "fp", "component_id")


def near_copies(docs: DataFrame, similarity: float = 0.8, shingle: int = 5) -> DataFrame:
    """(doc_id, node, component_id) for every row of ``docs``: components of all pairs of shingle sets
    with an exact Jaccard similarity of ``similarity`` or more.

    The prefix keys of ``setjoin`` find every such pair, so pairs of near fingerprints would add no link.
    """
    from linkage_engine.llm import setjoin

    return setjoin.near_copies(docs, similarity, shingle)


def keep_one(docs: DataFrame, groups: DataFrame | None = None) -> DataFrame:
    """One row of each near-duplicate group: that of the smallest doc_id; columns as given.

    ``groups`` has doc_id and component_id; those of ``near_duplicates`` by default.

    Rows that repeat a doc_id are one document: one of them stays.  Rows without a doc_id
    cannot be named by a group; one of each text stays if no document with an id is near it.
    """
    from linkage_engine.llm.words import fresh

    key, own = fresh(docs.columns, "_keep"), fresh(docs.columns, "_own")
    stay = (near_duplicates(docs) if groups is None else groups).where("doc_id <=> component_id").select(F.col("doc_id").alias(key)).distinct().hint("merge")
    kept = docs.join(stay, F.col("doc_id").cast("long").eqNullSafe(F.col(key)), "left_semi")
    unnamed = F.when(F.col("doc_id").isNull(), F.md5(F.coalesce(F.col("text").cast("string"), F.lit(""))))
    return kept.withColumn(own, F.coalesce(F.col("doc_id").cast("string"), unnamed)).dropDuplicates([own]).drop(own)
