"""Line dedup by pairwise alignment.

Lines are hashed in the scan.  A document is aligned by patience diff with every document of a
smaller doc_id that shares a line with it (lines that are unique on both sides anchor, the
longest increasing run of anchors is kept, gaps are solved in turn, blocks grow along equal
neighbours, and a gap without unique lines gets a longest common subsequence).  A line is marked if one
of these alignments holds it.  Marked lines that follow one another are a common block, and blocks
of at least ``least_words`` words are deleted.

What makes that affordable is exact, and no count switches the rule:

* Lines that only one document has never align.  Texts with the same sequence of shared lines
  (runs of other lines are one gap) align alike, so a sequence is one vertex, named by its smallest
  doc_id; later texts of the sequence are marked whole.  Copies and documents that share no more than a
  frequent line so meet in a few vertices.
* A pair of vertices sends only the lines that it has in common, from the side that has fewer.
* A vertex first meets the first holder of each of its lines and of each two lines that follow one
  another.  Lines that stay unmarked go on to the other earlier holders, a growing hashed part of them
  at a time, until they are marked or all were tried.

Defined cases: null text has no lines and stays null; texts are cut at line feeds and nothing
else, kept lines are joined by line feeds; blank lines take no part in alignments and go only inside a
block; rows that share a doc_id are texts of their own, none of them earlier than another; rows with
a null doc_id are kept whole; an empty table gives no rows; other columns pass through by name.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkage_engine.storage import discard, stash


class Lines:
    """Lines of each row of a string column: byte slices, hashes, word counts."""

    def __init__(self, col: pa.Array):
        from linkage_engine.llm.words import Words, run_hashes, word_hashes

        words = Words(col)
        self.data, off = words.data, words.off
        stop = np.flatnonzero(self.data == 10)
        row_end = off[1:]
        # Every row ends one more line than it has line feeds.
        ends = np.concatenate([stop, row_end])
        kind = np.concatenate([np.zeros(len(stop), np.int64), np.ones(len(row_end), np.int64)])
        row = np.concatenate([np.searchsorted(off, stop, side="right") - 1, np.arange(len(row_end))])
        order = np.lexsort((kind, ends, row))
        self.end, self.row = ends[order], row[order]
        self.start = np.empty_like(self.end)
        if len(self.end):
            self.start[0] = off[self.row[0]]
            same = self.row[1:] == self.row[:-1]
            self.start[1:] = np.where(same, self.end[:-1] + 1, off[self.row[1:]])
        self.rows = np.searchsorted(self.row, np.arange(len(row_end) + 1))
        at = np.searchsorted(words.start, np.stack([self.start, self.end]))
        self.words = at[1] - at[0]
        self.hash = run_hashes(word_hashes(*words.packed()), at[0], at[1])


def _text_rows(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))


def line_table(docs: DataFrame) -> DataFrame:
    """(doc_id, key, hashes): the hashes of the lines that have words, for each text; ``key`` names the text."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import signed, slices

        for whole in batches:
            for batch in slices(whole):
                lines = Lines(batch.column(1))
                full = lines.words > 0
                off = np.append(0, np.cumsum(full))[lines.rows]
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.ListArray.from_arrays(pa.array(off.astype(np.int32)), pa.array(signed(lines.hash)[full]))], names=["doc_id", "key", "hashes"])

    named = _text_rows(docs).where("doc_id is not null and text is not null").withColumn("key", F.xxhash64("text"))
    return named.mapInArrow(scan, "doc_id long, key long, hashes array<long>")


def _lengths(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Longest common subsequence of x with every prefix of y."""
    row = np.zeros(len(y) + 1, dtype=np.int64)
    for v in x:
        row[1:] = np.maximum.accumulate(np.maximum(row[1:], row[:-1] + (y == v)))
    return row


def common_lines(a: list, b: list) -> list[tuple[int, int]]:
    """Longest common subsequence as (i, j), by halving a; blank lines (0) are left out."""
    here, there = set(a), set(b)
    ia = [i for i, v in enumerate(a) if v != 0 and v in there]
    ib = [j for j, v in enumerate(b) if v != 0 and v in here]
    code = {v: k for k, v in enumerate(here)}
    x, y = (np.array([code[side[i]] for i in own], dtype=np.int64) for side, own in ((a, ia), (b, ib)))
    out, todo = [], [(0, len(x), 0, len(y))]
    while todo:
        a0, a1, b0, b1 = todo.pop()
        if a0 == a1 or b0 == b1:
            continue
        if a1 - a0 == 1:
            hit = np.flatnonzero(y[b0:b1] == x[a0])
            if len(hit):
                out.append((ia[a0], ib[b0 + hit[0]]))
            continue
        half = (a0 + a1) // 2
        cut = b0 + int(np.argmax(_lengths(x[a0:half], y[b0:b1]) + _lengths(x[half:a1][::-1], y[b0:b1][::-1])[::-1]))
        todo += [(a0, half, b0, cut), (half, a1, cut, b1)]
    return sorted(out)


def patience(a: list, b: list) -> list[tuple[int, int]]:
    """Aligned (i, j) with a[i] == b[j], rising in both; iterative, no recursion."""
    out: list[tuple[int, int]] = []
    todo = [(0, len(a), 0, len(b))]
    while todo:
        a0, a1, b0, b1 = todo.pop()
        while a0 < a1 and b0 < b1 and a[a0] == b[b0]:
            out.append((a0, b0))
            a0, b0 = a0 + 1, b0 + 1
        while a0 < a1 and b0 < b1 and a[a1 - 1] == b[b1 - 1]:
            a1, b1 = a1 - 1, b1 - 1
            out.append((a1, b1))
        if a0 == a1 or b0 == b1:
            continue
        once: dict = {}
        for i in range(a0, a1):
            once[a[i]] = -1 if a[i] in once else i
        there: dict = {}
        for j in range(b0, b1):
            if once.get(b[j], -1) >= 0:
                there[b[j]] = -1 if b[j] in there else j
        anchors = sorted((once[x], j) for x, j in there.items() if j >= 0)
        tails: list[int] = []
        ends: list[int] = []
        back = [-1] * len(anchors)
        for k, (_, j) in enumerate(anchors):
            p = bisect_left(tails, j)
            back[k] = ends[p - 1] if p else -1
            if p == len(tails):
                tails.append(j)
                ends.append(k)
            else:
                tails[p], ends[p] = j, k
        chain = []
        k = ends[-1] if ends else -1
        while k >= 0:
            chain.append(anchors[k])
            k = back[k]
        pa_, pb = a0, b0
        if chain:
            for i, j in reversed(chain):
                todo.append((pa_, i, pb, j))
                out.append((i, j))
                pa_, pb = i + 1, j + 1
            todo.append((pa_, a1, pb, b1))
        else:
            out += [(a0 + i, b0 + j) for i, j in common_lines(a[a0:a1], b[b0:b1])]
    return sorted(out)


def sequences(table: DataFrame) -> DataFrame:
    """(doc_id, key, sig, seq, pos): the shared lines of each text, 0 for a gap, and their places.

    A line is shared if two doc_ids hold it; texts without one are left out.
    """
    flat = table.select("doc_id", "key", F.size("hashes").alias("n"), F.posexplode("hashes").alias("pos", "h"))
    shared = flat.groupBy("h").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("top")).where("low < top").select("h")
    held = flat.join(stash(shared, "shared-lines"), "h").groupBy("doc_id", "key").agg(F.first("n").alias("n"), F.sort_array(F.collect_set(F.struct("pos", "h"))).alias("at"))
    listed = held.select("doc_id", "key", "n", F.col("at.pos").alias("pos"), F.col("at.h").alias("h"))

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import give_back

        for batch in batches:
            sigs, seqs, places = [], [], []
            for n, pos, h in zip(batch.column(2).to_pylist(), batch.column(3), batch.column(4)):
                pos, h = pos.values.to_numpy(), h.values.to_numpy()
                gap = np.diff(pos, prepend=-1) > 1
                size = len(pos) + int(gap.sum()) + int(pos[-1] < n - 1)
                at = np.arange(len(pos)) + np.cumsum(gap)
                seq, place = np.zeros(size, np.int64), np.full(size, -1, np.int32)
                seq[at], place[at] = h, pos
                sigs.append(hashlib.md5(seq.tobytes()).digest())
                seqs.append(seq)
                places.append(place)
            off = pa.array(np.cumsum([0, *map(len, seqs)]).astype(np.int32))
            flat_seq, flat_pos = np.concatenate([np.zeros(0, np.int64), *seqs]), np.concatenate([np.zeros(0, np.int32), *places])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(sigs, pa.binary()), pa.ListArray.from_arrays(off, pa.array(flat_seq)), pa.ListArray.from_arrays(off, pa.array(flat_pos))], names=["doc_id", "key", "sig", "seq", "pos"])
            give_back()

    return listed.mapInArrow(scan, "doc_id long, key long, sig binary, seq array<long>, pos array<int>")


_HELD = "sig binary, first long, len int, lines int, h long, ks array<int>"


def _holdings(classes: DataFrame) -> DataFrame:
    """One row for each line of a vertex with its places, and one without places for each two that follow one another."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import give_back, mix, signed

        kinds = (pa.binary(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.list_(pa.int32()))
        for batch in batches:
            for r in range(0, batch.num_rows, 256):
                part, rows = batch.slice(r, 256), []
                for sig, first, seq in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), part.column(2)):
                    seq = seq.values.to_numpy()
                    own: dict[int, list[int]] = {}
                    for k, h in enumerate(seq.tolist()):
                        if h:
                            own.setdefault(h, []).append(k)
                    kept = seq[seq != 0].view(np.uint64)
                    two = np.unique(signed(mix(kept[:-1] * np.uint64(3) ^ mix(kept[1:])))).tolist()
                    rows += [(sig, first, len(seq), len(own), h, ks) for h, ks in own.items()]
                    rows += [(sig, first, len(seq), len(own), h, None) for h in two]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=[f.split()[0] for f in _HELD.split(", ")])
            give_back()

    return classes.select("sig", "first", "seq").mapInArrow(scan, _HELD)


def _sequence(items: list[tuple[int, int]], size: int, side: int) -> tuple[list, list[int]]:
    """Common lines in order, with a value that nothing equals in each gap; their places, -1 for a gap."""
    out, at, last = [], [], -1
    for k, h in items:
        if k > last + 1:
            out.append((side, k))
            at.append(-1)
        out.append(h)
        at.append(k)
        last = k
    if last < size - 1:
        out.append((side, size))
        at.append(-1)
    return out, at


def _aligned(pairs: DataFrame, lines: DataFrame) -> DataFrame:
    """(d, k): places of a later vertex inside its alignments with earlier ones.

    ``pairs`` has e and d, each with len and lines.  The side with fewer lines is sent to meet the other's.
    """
    near = F.col("d_lines") <= F.col("e_lines")
    asked = pairs.select("e", "d", "e_len", "d_len", near.alias("near"), F.when(near, F.col("d")).otherwise(F.col("e")).alias("probe"), F.when(near, F.col("e")).otherwise(F.col("d")).alias("other"))
    one = asked.join(lines.select(F.col("sig").alias("probe"), "h", F.col("ks").alias("k1")), "probe")
    both = one.join(lines.select(F.col("sig").alias("other"), "h", F.col("ks").alias("k2")), ["other", "h"])
    common = F.struct("h", F.when(F.col("near"), F.col("k2")).otherwise(F.col("k1")).alias("ke"), F.when(F.col("near"), F.col("k1")).otherwise(F.col("k2")).alias("kd"))
    groups = both.groupBy("e", "d", "e_len", "d_len").agg(F.collect_list(common).alias("c")).select("d", "e_len", "d_len", "c")

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import give_back

        for batch in batches:
            for r in range(0, batch.num_rows, 256):
                ids, ks = [], []
                for d, n, m, found in zip(*(c.to_pylist() for c in batch.slice(r, 256).columns)):
                    a, _ = _sequence(sorted((k, x["h"]) for x in found for k in x["ke"]), n, 0)
                    b, at = _sequence(sorted((k, x["h"]) for x in found for k in x["kd"]), m, 1)
                    own = [at[j] for _, j in patience(a, b)]
                    ids += [d] * len(own)
                    ks += own
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.binary()), pa.array(ks, pa.int32())], names=["d", "k"])
            give_back()

    return stash(groups.mapInArrow(scan, "d binary, k int").distinct(), "aligned-lines")


def marks(docs: DataFrame, step: int = 16) -> DataFrame:
    """(doc_id, key, _marked): places, among the lines with words, that an alignment with an earlier document holds."""
    table = stash(line_table(docs), "lines")
    seqs = stash(sequences(table), "line-sequences")
    classes = stash(seqs.groupBy("sig").agg(F.min("doc_id").alias("first"), F.first("seq").alias("seq")), "line-classes")
    held = stash(_holdings(classes), "line-holders")
    lines = held.where("ks is not null")
    owners = held.groupBy("h").agg(F.min(F.struct("first", "sig", "len", "lines")).alias("own"), F.max("first").alias("top"), F.count(F.lit(1)).alias("n")).where("own.first < top")
    # A table of its own, so that a line of very many vertices can be split in the next join.
    owners = stash(owners.drop("top"), "line-owners")
    met = stash(held.join(owners, "h").where("own.first < first"), "later-holders")
    side = [F.col(c).alias(f"d_{c}") for c in ("first", "len", "lines")]
    pairs = met.select(F.col("own.sig").alias("e"), F.col("own.len").alias("e_len"), F.col("own.lines").alias("e_lines"), F.col("sig").alias("d"), *side).distinct()
    tried = stash(pairs, "line-pairs")
    found = [_aligned(tried, lines)]
    opened = met.where("ks is not null").select(F.col("sig").alias("d"), *side, "h", "n", F.explode("ks").alias("k"))
    left = stash(opened.join(found[0], ["d", "k"], "left_anti"), "unmarked-lines")
    old, limit = [table, classes, held, owners, met, tried, left], 4
    top = left.agg(F.max("n")).first()[0]
    while top:
        lot = left.select("h", "n").distinct()
        some = lines.join(lot, "h").where(F.pmod(F.xxhash64("sig"), F.col("n")) < limit).select("h", F.col("sig").alias("e"), F.col("first").alias("e_first"), F.col("len").alias("e_len"), F.col("lines").alias("e_lines"))
        asked = left.select("d", "d_first", "d_len", "d_lines", "h").distinct().join(some, "h").where("e_first < d_first").drop("h", "e_first").distinct()
        more = stash(asked.join(tried.select("e", "d"), ["e", "d"], "left_anti"), "line-pairs")
        old.append(more)
        if more.limit(1).count():
            found.append(_aligned(more, lines))
            tried = tried.select("e", "d").unionAll(more.select("e", "d"))
            left = stash(left.join(found[-1], ["d", "k"], "left_anti"), "unmarked-lines")
            old.append(left)
        if limit >= top:
            break
        limit *= step
        top = left.agg(F.max("n")).first()[0]
    every = found[0]
    for part in found[1:]:
        every = every.unionAll(part)
    own = every.groupBy(F.col("d").alias("sig")).agg(F.collect_set("k").alias("ks"))
    # The marks of a vertex are a table of their own: a vertex of very many texts can be split in the next join.
    label = stash(classes.select("sig", "first").join(own, "sig", "left"), "vertex-marks")
    named = seqs.join(label, "sig")
    places = F.when(F.col("doc_id") > F.col("first"), F.filter("pos", lambda x: x >= 0)).otherwise(F.transform("ks", lambda k: F.element_at("pos", k + 1)))
    out = stash(named.select("doc_id", "key", places.alias("_marked")).where("size(_marked) > 0").dropDuplicates(["doc_id", "key"]), "marks")
    discard(*old, seqs, label, *found)
    return out


def _doomed(words: np.ndarray, marked: np.ndarray, least_words: int) -> np.ndarray:
    """Which lines of one text go: blocks of marked lines with enough words, blank lines between counted in."""
    gone = np.zeros(len(words), dtype=bool)
    gone[marked] = True
    run = gone | (words == 0)
    edge = np.flatnonzero(np.diff(np.concatenate([[False], run, [False]]).astype(np.int8)))
    out = np.zeros(len(words), dtype=bool)
    for a, b in zip(edge[::2], edge[1::2]):
        own = np.flatnonzero(gone[a:b])
        if len(own) and words[a:b].sum() >= least_words:
            out[a + own[0] : a + own[-1] + 1] = True
    return out


def cut_lines(docs: DataFrame, least_words: int = 8) -> DataFrame:
    """``docs`` with the deleted lines out of ``text``, and ``_n_lines``, ``_n_removed``."""
    from pyspark.sql import types as T

    from linkage_engine.llm.words import fresh

    doc, key, mark = (fresh(docs.columns, c) for c in ("_id", "_key", "_marked"))
    found = marks(docs).select(F.col("doc_id").alias(doc), F.col("key").alias(key), F.col("_marked").alias(mark))
    # Always sort-merge: the marks grow with the documents, and the plan is the same at every size.
    same = (F.col("doc_id").cast("long") == F.col(doc)) & (F.xxhash64(F.col("text").cast("string")) == F.col(key))
    joined = docs.join(found.hint("merge"), same, "left").drop(doc, key)
    text_at = docs.columns.index("text")
    keep = T.StructType([*docs.schema.fields, T.StructField("_n_lines", T.LongType()), T.StructField("_n_removed", T.LongType())])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import slices

        for whole in batches:
            for batch in slices(whole):
                lines = Lines(batch.column(text_at))
                texts = batch.column(text_at).to_pylist()
                marked = batch.column(batch.num_columns - 1).to_pylist()
                n = np.diff(lines.rows)
                lost = np.zeros(len(n), dtype=np.int64)
                for r, own in enumerate(marked):
                    if texts[r] is None:
                        n[r] = 0
                    elif own:
                        a, b = lines.rows[r], lines.rows[r + 1]
                        gone = _doomed(lines.words[a:b], np.flatnonzero(lines.words[a:b])[own], least_words)
                        lost[r] = gone.sum()
                        if lost[r]:
                            s, e = lines.start[a:b][~gone], lines.end[a:b][~gone]
                            texts[r] = b"\n".join(lines.data[x:y].tobytes() for x, y in zip(s, e)).decode("utf-8")
                cols = [pa.array(texts, pa.string()) if i == text_at else batch.column(i) for i in range(batch.num_columns - 1)]
                yield pa.RecordBatch.from_arrays([*cols, pa.array(n.astype(np.int64)), pa.array(lost)], names=keep.names)

    return joined.mapInArrow(scan, keep)


def line_report(docs: DataFrame, least_words: int = 8) -> DataFrame:
    """(doc_id, n_lines, n_removed, kept_sha256) of every row."""
    cut = cut_lines(_text_rows(docs), least_words)
    return cut.select("doc_id", F.col("_n_lines").alias("n_lines"), F.col("_n_removed").alias("n_removed"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))
