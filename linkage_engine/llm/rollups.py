"""Token totals kept by signed deltas.

A batch is a table of changes: inserts count +, deletes count -, a revised count is the
old one taken off and the new one put on.  Changes are summed by source, language and
tokenizer version before anything is stored, and one batch is one folder of sums with a name of its own.
A numbered manifest says which folders are live and which batch ids were ever applied.  Only the
next manifest, which is created and never overwritten, makes a folder count, so a batch can be retried
at any point, a stopped run leaves a folder that nothing names, and of two writers one starts again
from the other's manifest.  Totals are the sum of the live folders; ``compact`` folds them into one by one new
manifest, and ids that were applied before stay applied.

Defined cases: null source or language is a group of its own; a null text has no tokens
and still counts as a document; groups whose documents come to 0 are left out; an empty
batch commits and changes nothing; repeated rows count as often as they occur; other columns
are ignored.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkage_engine.llm import tokens
from linkage_engine.storage import stash

KEYS = ("source", "lang", "tokenizer_version")
SUMS = ("documents", "tokens", "bytes")
_SCHEMA = "source string, lang string, tokenizer_version string, documents long, tokens long, bytes long, batch_id string"


def token_counts(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """(doc_id, key, source, lang, n_words, n_tokens, n_bytes) of every row; ``key`` names the text."""
    path = tokenizer or tokens.default_path()

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import slices

        for whole in batches:
            for batch in slices(whole, most=2 << 20, keep="tokens"):
                enc = tokens.Encoded(batch.column(4), path)
                n = [np.diff(enc.words.rows), enc.size, np.diff(enc.words.off)]
                yield pa.RecordBatch.from_arrays([*batch.columns[:4], *(pa.array(x.astype(np.int64)) for x in n)], names=["doc_id", "key", "source", "lang", "n_words", "n_tokens", "n_bytes"])

    base = docs.select(F.col("doc_id").cast("long"), F.xxhash64(F.col("text").cast("string")).alias("key"), *(F.col(c).cast("string") for c in ("source", "lang", "text")))
    return base.mapInArrow(scan, "doc_id long, key long, source string, lang string, n_words long, n_tokens long, n_bytes long")


def changes(rows: DataFrame, sign: int, version: str, count: str) -> DataFrame:
    """Signed change rows: +1 inserts, -1 deletes."""
    return rows.select("source", "lang", F.lit(version).alias("tokenizer_version"), F.lit(sign).cast("long").alias("documents"), (sign * F.col(count)).alias("tokens"), (sign * F.col("n_bytes")).alias("bytes"))


def revise(rows: DataFrame, old: tuple[str, str], new: tuple[str, str]) -> DataFrame:
    """Both halves of a revision, each (version, count column), from one scan of the rows."""
    half = lambda sign, x: F.struct(F.lit(x[0]).alias("v"), F.lit(sign).alias("s"), F.col(x[1]).alias("n"))
    both = rows.select("source", "lang", "n_bytes", F.explode(F.array(half(-1, old), half(1, new))).alias("c"))
    return both.select("source", "lang", F.col("c.v").alias("tokenizer_version"), F.col("c.s").cast("long").alias("documents"), (F.col("c.s") * F.col("c.n")).alias("tokens"), (F.col("c.s") * F.col("n_bytes")).alias("bytes"))


class Rollup:
    """The batches below one folder."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")

    def _path(self, *parts: str):
        return self.spark._jvm.org.apache.hadoop.fs.Path("/".join([self.root, *parts]))

    def _fs(self):
        return self._path().getFileSystem(self.spark._jsc.hadoopConfiguration())

    def _versions(self) -> list[str]:
        fs, folder = self._fs(), self._path("manifests")
        return sorted(x.getPath().getName() for x in fs.listStatus(folder)) if fs.exists(folder) else []

    def _manifest(self) -> tuple[int, dict]:
        """Number of the newest manifest file, and the newest content; a file that was cut short counts as a number only."""
        names = self._versions()
        for name in reversed(names):
            stream = self._fs().open(self._path("manifests", name))
            try:
                body = self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
            finally:
                stream.close()
            if body.endswith("\n"):
                return int(names[-1]), json.loads(body)
        return int(names[-1]) if names else 0, {"live": [], "applied": []}

    def _publish(self, change: Callable[[dict], dict | None]) -> bool:
        """Write the next manifest; made anew if another writer was first.  False if ``change`` has nothing to do."""
        while True:
            number, now = self._manifest()
            new = change(now)
            if new is None:
                return False
            try:
                out = self._fs().create(self._path("manifests", f"{number + 1:012d}"), False)
            except Py4JJavaError as e:
                if "AlreadyExists" not in e.java_exception.getClass().getName():
                    raise
                continue
            out.write((json.dumps(new) + "\n").encode())
            out.close()
            return True

    def batches(self) -> list[str]:
        """Ids of the batches that were applied."""
        return sorted(self._manifest()[1]["applied"])

    def _write(self, sums: DataFrame, batch_id: str) -> str:
        name = f"{batch_id}-{uuid.uuid4().hex[:12]}"
        sums.withColumn("batch_id", F.lit(batch_id)).write.parquet(f"{self.root}/data/{name}")
        return name

    def commit(self, batch_id: str, rows: DataFrame) -> bool:
        """Apply a batch once; False if its id was applied before."""
        if batch_id in self.batches():
            return False
        name = self._write(rows.groupBy(*KEYS).agg(*(F.sum(c).alias(c) for c in SUMS)), batch_id)

        def add(now: dict) -> dict | None:
            return None if batch_id in now["applied"] else {"live": [*now["live"], name], "applied": [*now["applied"], batch_id]}

        return self._publish(add)

    def _sums(self, live: list[str]) -> DataFrame:
        folders = [f"{self.root}/data/{b}" for b in live]
        rows = self.spark.read.schema(_SCHEMA).parquet(*folders) if folders else self.spark.createDataFrame([], _SCHEMA)
        return rows.groupBy(*KEYS).agg(*(F.sum(c).alias(c) for c in SUMS))

    def totals(self) -> DataFrame:
        """Current totals of every group that has documents."""
        return self._sums(self._manifest()[1]["live"]).where("documents != 0")

    def compact(self, name: str = "folded") -> None:
        """Fold the live folders into one; batches that come meanwhile stay beside it."""
        old = self._manifest()[1]["live"]
        new = self._write(self._sums(old), name)

        def swap(now: dict) -> dict | None:
            if not set(old) <= set(now["live"]):
                return None  # another run has folded them
            return {"live": [new, *(b for b in now["live"] if b not in old)], "applied": now["applied"]}

        self._publish(swap)

    def vacuum(self) -> list[str]:
        """Delete the folders that the newest manifest does not name; not while a batch is being written."""
        live, fs, folder = set(self._manifest()[1]["live"]), self._fs(), self._path("data")
        gone = [x.getPath() for x in fs.listStatus(folder) if x.getPath().getName() not in live] if fs.exists(folder) else []
        for p in gone:
            fs.delete(p, True)
        return sorted(p.getName() for p in gone)


def copies(docs: DataFrame) -> DataFrame:
    """(doc_id, key) of every text that a row of a smaller doc_id has; a row without a doc_id is no copy and no original."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long"), F.xxhash64(F.col("text").cast("string")).alias("key"), F.sha2(text, 256).alias("digest")).where("doc_id is not null")
    # A table of its own, so that a digest of very many rows can be split in the join.
    low = stash(rows.groupBy("digest").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("top")).where("low < top"), "originals")
    return rows.join(low, "digest").where("doc_id > low").select("doc_id", "key").distinct()


def rebuild_totals(docs: DataFrame, root: str, tokenizer: str | None = None) -> DataFrame:
    """Whole-table run: all rows are inserted with word counts, exact copies are deleted, the rest is revised to
    the tokenizer's counts; all is sent again after a compaction, which changes nothing."""
    spark = docs.sparkSession
    counted = stash(token_counts(docs, tokenizer), "counts")
    again = stash(copies(docs), "copies")
    kept, gone = (counted.join(again, ["doc_id", "key"], how) for how in ("left_anti", "left_semi"))
    book = Rollup(spark, root)
    for _ in range(2):
        book.commit("0001-load", changes(counted, 1, "words-1", "n_words"))
        book.commit("0002-copies", changes(gone, -1, "words-1", "n_words"))
        book.commit("0003-revise", revise(kept, ("words-1", "n_words"), ("word_bpe_49k-1", "n_tokens")))
        book.compact()
    return book.totals()
