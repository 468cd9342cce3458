"""The llm queries of ``__spark_entry__``; each applies one operator to its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op5_temperature_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkage_engine.llm.mixing import mix

    drawn, _ = mix(_table(spark, sf_dir, "documents"), entropy=0.98, repetition=4.0)
    return drawn.select("doc_id", "source", "tokens", "epoch", "block", "order_key")


def op6_anisotropic_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkage_engine.llm.vectors import search

    return search(_table(spark, sf_dir, "embeddings"), every=20, k=20)


def op7_line_alignment(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkage_engine.llm.lines import line_report

    return line_report(_table(spark, sf_dir, "documents"))


def op8_token_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkage_engine.llm.rollups import rebuild_totals
    from linkage_engine.storage import new_path

    return rebuild_totals(_table(spark, sf_dir, "documents"), new_path(spark, "rollup"))


def op9_media_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkage_engine.llm.media import read_back, store

    return read_back(store(_table(spark, sf_dir, "documents")))


def op10_virtual_slots(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkage_engine.llm.sharding import shard_documents

    rows, _, _ = shard_documents(_table(spark, sf_dir, "documents"), shards=8)
    return rows.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "virtual_slot", "map_version", "next_shard")


def op1_hilbert_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkage_engine.llm.packing import pack

    return pack(_table(spark, sf_dir, "documents"), length=2048, end_id=1)


def op2_repeated_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkage_engine.llm.substrings import drop_repeats

    return drop_repeats(_table(spark, sf_dir, "documents"), window=50)


def op3_cnn_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkage_engine.llm.toxicity import score, train

    docs = _table(spark, sf_dir, "documents")
    return score(docs, train(docs, _table(spark, sf_dir, "labels")))


def op4_simhash_pigeonring(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkage_engine.llm.simhash import near_duplicates

    rows = near_duplicates(_table(spark, sf_dir, "documents"))
    return rows.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


QUERIES = {
    f.__name__: f
    for f in (
        op1_hilbert_packing,
        op2_repeated_windows,
        op3_cnn_toxicity,
        op4_simhash_pigeonring,
        op5_temperature_mixing,
        op6_anisotropic_search,
        op7_line_alignment,
        op8_token_rollup,
        op9_media_shards,
        op10_virtual_slots,
    )
}
ORACLES: dict[str, str] = {
    "op2_repeated_windows": r"""
WITH d AS MATERIALIZED (SELECT doc_id, coalesce(regexp_extract_all(text, '[^\x20\x09-\x0D]+'), []) AS ws FROM documents),
g AS MATERIALIZED (SELECT doc_id, i, array_to_string(ws[i:i + 49], ' ') AS s FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 48)) AS i FROM d WHERE len(ws) >= 50)),
f AS (SELECT s, min(doc_id) AS low FROM g GROUP BY s),
gone AS MATERIALIZED (SELECT DISTINCT doc_id, p FROM (SELECT doc_id, unnest(range(i, i + 50)) AS p FROM g JOIN f USING (s) WHERE doc_id > low)),
w AS (SELECT doc_id, unnest(ws) AS word, generate_subscripts(ws, 1) AS p FROM d),
k AS (SELECT w.doc_id, string_agg(word, ' ' ORDER BY w.p) AS kept, count(*) AS n FROM w ANTI JOIN gone ON w.doc_id = gone.doc_id AND w.p = gone.p GROUP BY 1)
SELECT d.doc_id::BIGINT AS doc_id, len(ws)::BIGINT AS n_words, (len(ws) - coalesce(k.n, 0))::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM d LEFT JOIN k ON k.doc_id = d.doc_id""",
}
