"""Near copies of the pipeline against the Jaccard similarity of every pair."""

import random

import corpus_pipeline as C
import pytest
from linkage_engine.llm import setjoin

SCHEMA = "doc_id long, text string"


def _texts():
    rnd = random.Random(11)
    vocab = ["".join(rnd.choices("abcdefghij", k=5)) for _ in range(300)]
    text = lambda n: rnd.choices(vocab, k=n)
    out = [None, "", " \n", "One two", "one TWO", "x"]
    passage = text(30)
    for base in [text(rnd.randrange(20, 200)) for _ in range(25)]:
        for edits in (0, 1, 1, 2, 3, 4, 6):
            copy = list(base)
            for _ in range(edits):
                copy[rnd.randrange(len(copy))] = "".join(rnd.choices("klmn", k=6))
            out.append(" ".join(copy))
    out += [" ".join(text(60) + passage + text(60)) for _ in range(50)]
    crowd = text(120)
    out += [" ".join(crowd[:60] + [f"v{i}"] + crowd[61:]) for i in range(60)]
    return out


def _grams(text):
    w = (text or "").lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


@pytest.mark.parametrize("large", [32, 3])
def test_components_of_every_pair(spark, large):
    texts = _texts()
    sets = [_grams(t) for t in texts]
    up = list(range(len(texts)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            if 5 * len(a & b) >= 4 * len(a | b):
                x, y = find(i), find(j)
                up[max(x, y)] = min(x, y)
    docs = spark.createDataFrame(list(enumerate(texts)), SCHEMA).repartition(3)
    got = {r["doc_id"]: r["component_id"] for r in setjoin.near_copies(docs, large=large).collect()}
    assert got == {i: find(i) for i in range(len(texts))}
    assert sorted(r["doc_id"] for r in C.keep_one_of_near_copies(spark, docs, "").collect()) == sorted({find(i) for i in range(len(texts))})


def test_empty(spark):
    assert setjoin.near_copies(spark.createDataFrame([], SCHEMA)).count() == 0


def test_no_stage_without_effect(spark, monkeypatch):
    """Pairs of near fingerprints were made and verified beside prefix keys that find every pair."""
    from linkage_engine.llm import simhash

    monkeypatch.setattr(simhash, "chain_keys", lambda *_: pytest.fail("fingerprints of the pipeline's near copies"))
    docs = spark.createDataFrame(list(enumerate(_texts())), SCHEMA)
    assert C.keep_one_of_near_copies(spark, docs, "").count() > 0
