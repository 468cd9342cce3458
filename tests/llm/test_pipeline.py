"""The pipeline against the operators' own rules, stage by stage."""

import random

import corpus_pipeline as C
from linkage_engine.llm import packing, simhash


def _tables(spark, tmp_path):
    rnd = random.Random(7)
    vocab = ["".join(rnd.choices("abcdefghijk", k=6)) for _ in range(500)]
    text = lambda n: " ".join(rnd.choices(vocab, k=n))
    docs, labels = [], []
    for i in range(300):
        bad = i % 4 == 0
        body = "\n".join(text(12) for _ in range(3)) + (" grotty" if bad else "")
        docs.append((i, body, "en", "s0" if i % 3 else "s1", len(body)))
        labels.append((i, 1, int(bad)))
    docs += [(1000 + i, docs[i][1], "en", "s0", docs[i][4]) for i in (1, 2, 3)]
    docs.append((2000, docs[5][1].replace(docs[5][1].split(" ")[4], "other", 1), "en", "s2", docs[5][4]))
    docs += [(3000, None, "en", "s0", 0), (3001, "", "en", None, 0)]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    return {d[0]: d for d in docs}


def test_stages(spark, tmp_path):
    docs = _tables(spark, tmp_path)
    sf = str(tmp_path)
    now = spark.read.parquet(f"{sf}/documents.parquet")
    columns = now.columns
    after = {}
    for name, stage in C.STAGES[:-1]:
        now = stage(spark, now, sf)
        now.write.parquet(f"{sf}/{name}")
        now = spark.read.parquet(f"{sf}/{name}")
        assert now.columns == columns
        after[name] = [tuple(r) for r in now.collect()]
    ids = lambda name: {r[0] for r in after[name]}
    toxic = {k for k in docs if k < 300 and k % 4 == 0}
    assert len(ids("toxicity") & toxic) <= len(toxic) // 5
    assert len(ids("toxicity")) >= len(docs) - len(toxic) - 10
    copied = {1000 + k for k in (1, 2, 3) if k in ids("toxicity")}
    assert ids("line_dedup") == ids("toxicity") - copied
    assert all(len(r[1] or "") == r[4] for r in after["line_dedup"])
    kept = [r[0] for r in after["near_duplicates"]]
    assert len(kept) == len(set(kept)) and not {3000, 3001} <= set(kept)
    assert ids("mixing") == ids("near_duplicates") and len(after["mixing"]) > len(kept)
    pieces = C.STAGES[-1][1](spark, now, sf)
    assert {r["doc_id"] for r in pieces.collect()} == ids("mixing")
    assert [n for n, _ in C.STAGES] == ["toxicity", "line_dedup", "near_duplicates", "mixing", "packing"]
    assert sorted(r["doc_id"] for r in C.run(spark, sf).select("doc_id").distinct().collect()) == sorted(ids("mixing"))


def test_empty_corpus(spark, tmp_path):
    _tables(spark, tmp_path)
    empty = spark.read.parquet(f"{tmp_path}/documents.parquet").limit(0)
    for _, stage in C.STAGES:
        assert stage(spark, empty, str(tmp_path)).count() == 0
    assert simhash.keep_one(empty).columns == empty.columns and packing.pack(empty).count() == 0
