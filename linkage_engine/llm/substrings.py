"""Repeated word windows by level-wise doubling, and their removal.

A window of ``window`` words that occurs in two documents contains shorter windows that
occur in both.  So length doubles level by level and each level looks only at what the
level before found repeated:

1. seeds of about a quarter of the window, taken at minimisers: every window holds its
   smallest seed, so equal windows hold equal seeds at equal places;
2. the two windows of half the length that a repeated seed can begin or end;
3. windows of the full length around a repeated half.

A level without survivors ends the search.  Only the smallest doc_id of equal texts goes
past the first level; the other copies are covered whole by it.  Windows of the full length are equal
if two independent 64-bit hashes of their words are.

Hash groups are reduced by partial minima and maxima; group members are never gathered.

Defined cases: null text has no words; texts shorter than a window lose nothing; a doc_id
that occurs in several rows is one document in "a smaller doc_id", and each of its rows, named by
doc_id and a key of its text, gets its own result; rows with a null doc_id are kept whole and count as no
other document's original; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkage_engine.storage import discard, stash


#: Low half of a packed (seed hash, position) pair.
_LOW = np.uint64((1 << 32) - 1)


def levels(window: int) -> tuple[int, int, int]:
    """Seed, half and full length; each at most twice the one before."""
    half = (window + 1) // 2
    return (half + 1) // 2, half, window


def _gram(h: np.ndarray, start: np.ndarray, n: int) -> np.ndarray:
    from linkage_engine.llm.words import run_hashes

    return run_hashes(h, start, start + n)


def _window_starts(rows: np.ndarray, n: int) -> np.ndarray:
    """Positions at which n words of one row start."""
    per = np.maximum(np.diff(rows) - n + 1, 0)
    return np.repeat(rows[:-1], per) + np.arange(per.sum()) - np.repeat(np.cumsum(per) - per, per)


def _hashed(batch: pa.RecordBatch, text: str):
    from linkage_engine.llm.words import Words, word_hashes

    words = Words(batch.column(batch.schema.get_field_index(text)))
    return words, word_hashes(*words.packed())


def seeds(docs: DataFrame, window: int) -> DataFrame:
    """(h, doc_id, key, at): minimiser seeds of every window of (doc_id, key, text); ``at`` is the word position."""
    short, _, full = levels(window)
    span = full - short + 1

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import signed, slices

        for whole in batches:
            for batch in slices(whole):
                words, h = _hashed(batch, "text")
                first = _window_starts(words.rows, full)
                if not len(first):
                    continue
                n = len(h) - short + 1
                gram = _gram(h, np.arange(n), short)
                place = np.arange(n, dtype=np.uint64)
                low = (gram & ~_LOW) | place
                width = 1
                while 2 * width <= span:
                    low[: len(low) - width] = np.minimum(low[: len(low) - width], low[width:])
                    width *= 2
                best = np.minimum(low[first], low[first + span - width]) & _LOW
                at = np.unique(best[np.append(True, best[1:] != best[:-1])]).astype(np.int64)
                row = np.searchsorted(words.rows, at, side="right") - 1
                own = pa.array(row)
                yield pa.RecordBatch.from_arrays([pa.array(signed(gram[at])), batch.column(0).take(own), batch.column(1).take(own), pa.array((at - words.rows[row]).astype(np.int32))], names=["h", "doc_id", "key", "at"])

    return docs.mapInArrow(scan, "h long, doc_id long, key long, at int")


def _repeated(rows: DataFrame, name: str, *by: str) -> DataFrame:
    """(by, low): hashes that occur in two documents or more, and the smallest document."""
    found = rows.groupBy(*by).agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("top")).where("low < top")
    return stash(found.select(*by, "low"), name)


#: Fixed value: turns the word hashes of a window into those of its second hash.
_TURN = np.uint64(0xA24BAED4963EE407)


def _spread(table: DataFrame, length: int, column: str, reach, twice: bool = False) -> DataFrame:
    """Windows of ``length`` words at the positions ``reach`` derives from a row's hits: (h, doc_id, key, at), and h2 if asked for."""
    schema = "h long, doc_id long, key long, at int" + ", h2 long" * twice

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import mix, signed, slices

        for whole in batches:
            for batch in slices(whole):
                words, h = _hashed(batch, "text")
                hits = batch.column(batch.schema.get_field_index(column))
                row = np.repeat(np.arange(len(hits)), np.diff(np.asarray(hits.offsets)))
                at, row = reach(np.asarray(hits.flatten(), dtype=np.int64), row)
                size = np.diff(words.rows)
                ok = (at >= 0) & (at + length <= size[row])
                code = np.unique(row[ok] * (1 << 32) + at[ok])
                row, at = code >> 32, code & ((1 << 32) - 1)
                if len(at):
                    begin, own = words.rows[row] + at, pa.array(row)
                    cols = [pa.array(signed(_gram(h, begin, length))), batch.column(0).take(own), batch.column(1).take(own), pa.array(at.astype(np.int32))]
                    if twice:
                        cols.append(pa.array(signed(_gram(mix(h ^ _TURN), begin, length))))
                    yield pa.RecordBatch.from_arrays(cols, names=[f.split()[0] for f in schema.split(", ")])

    return table.mapInArrow(scan, schema)


def _per_text(rows: DataFrame) -> DataFrame:
    return rows.groupBy("doc_id", "key").agg(F.collect_set("at").alias("hits"))


def _texts(docs: DataFrame) -> DataFrame:
    """(doc_id, key, text); doc_id and key name a text, a row that repeats is the same one."""
    text = F.col("text").cast("string")
    return docs.select(F.col("doc_id").cast("long"), F.xxhash64(text).alias("key"), text.alias("text"))


def repeated_spans(docs: DataFrame, window: int = 50) -> tuple[DataFrame, DataFrame]:
    """(doc_id, key, rep) of every text that repeats one of a smaller doc_id, and (doc_id, key, hits): starts
    of the windows of the other texts that also start in a smaller doc_id."""
    short, half, full = levels(window)
    docs = _texts(docs).where("doc_id is not null")
    digests = stash(docs.select("doc_id", "key", F.unhex(F.md5(F.coalesce("text", F.lit("")))).alias("digest")), "digests")
    heads = stash(digests.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.max("doc_id").alias("top")).where("rep < top").drop("top"), "heads")
    copies = stash(digests.join(heads, "digest").where("doc_id > rep").select("doc_id", "key", "rep").dropDuplicates(["doc_id", "key"]), "copies")
    discard(digests, heads)
    none = copies.select("doc_id", "key", F.array().cast("array<int>").alias("hits")).limit(0)

    first = stash(seeds(docs, window), "seeds")
    again = _repeated(first, "seeds-again", "h")
    if not again.limit(1).count():
        return copies, none
    hits = _per_text(first.join(again, "h").select("doc_id", "key", "at"))
    table = docs.join(hits, ["doc_id", "key"]).join(copies.select("doc_id", "key"), ["doc_id", "key"], "left_anti")
    held = stash(table.select("doc_id", "key", "text", "hits"), "candidates")
    discard(first, again)

    def around_seed(at, row):
        return np.concatenate([at, at + short - half]), np.concatenate([row, row])

    second = stash(_spread(held, half, "hits", around_seed), "halves")
    again = _repeated(second, "halves-again", "h")
    if not again.limit(1).count():
        return copies, none
    hits = _per_text(second.join(again, "h").select("doc_id", "key", "at"))
    nxt = stash(held.drop("hits").join(hits, ["doc_id", "key"]).select("doc_id", "key", "text", "hits"), "candidates")
    discard(held, second, again)

    def around_half(at, row):
        step = np.arange(half - full, 1)
        return (at[:, None] + step).ravel(), np.repeat(row, len(step))

    third = stash(_spread(nxt, full, "hits", around_half, twice=True), "windows")
    again = _repeated(third, "windows-again", "h", "h2")
    later = third.join(again, ["h", "h2"]).where("doc_id > low").select("doc_id", "key", "at")
    spans = stash(_per_text(later), "spans")
    discard(nxt, third, again)
    return copies, spans


def drop_repeats(docs: DataFrame, window: int = 50) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256) of every row of ``docs``."""
    copies, spans = repeated_spans(docs, window)
    own = ["doc_id", "key"]
    joined = _texts(docs).join(copies, own, "left").join(spans, own, "left").select("doc_id", "text", F.col("rep").isNotNull().alias("copy"), "hits")

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import Words, slices

        for whole in batches:
            for batch in slices(whole):
                words = Words(batch.column(1))
                flat, at = words.joined()
                size, rows = np.diff(words.rows), words.rows
                hits = batch.column(3)
                edge = np.asarray(hits.offsets, dtype=np.int64)
                starts = np.asarray(hits.flatten(), dtype=np.int64)
                copy = batch.column(2).to_pylist()
                lost, digest = [], []
                base_edge = edge - edge[0] if len(edge) else edge
                for r in range(len(size)):
                    a, b = rows[r], rows[r + 1]
                    if copy[r] and size[r] >= window:
                        lost.append(int(size[r]))
                        digest.append(hashlib.sha256(b"").hexdigest())
                        continue
                    own = starts[base_edge[r] : base_edge[r + 1]]
                    if not len(own):
                        text = flat[at[a] : at[b] - 1].tobytes() if b > a else b""
                        lost.append(0)
                    else:
                        step = np.zeros(size[r] + 1, dtype=np.int64)
                        np.add.at(step, own, 1)
                        np.add.at(step, own + window, -1)
                        gone = np.cumsum(step[:-1]) > 0
                        keep = np.repeat(~gone, np.diff(at[a : b + 1]))
                        text = flat[at[a] : at[b]][keep].tobytes()[:-1]
                        lost.append(int(gone.sum()))
                    digest.append(hashlib.sha256(text).hexdigest())
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(size.astype(np.int64)), pa.array(lost, pa.int64()), pa.array(digest, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return joined.mapInArrow(finish, "doc_id long, n_words long, n_removed long, kept_sha256 string")
