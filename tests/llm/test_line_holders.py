"""Line alignment against every earlier holder, not the first one only."""

import random

import pytest

from linkage_engine.llm import lines

X, Y, Z = (" ".join(f"{c}{i}" for i in range(9)) for c in "xyz")


def _removed(spark, texts):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return {r["doc_id"]: r["n_removed"] for r in lines.line_report(docs).collect()}


def test_second_holder_has_the_order(spark):
    assert _removed(spark, [f"{X}\n{Y}", f"{Y}\n{X}", f"{Y}\n{X}"]) == {0: 0, 1: 1, 2: 2}


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_every_earlier_document(spark, seed):
    rnd = random.Random(seed)
    stock = [" ".join(f"w{k}q{i}" for i in range(9)) for k in range(12)]
    texts = ["\n".join(rnd.choices(stock, k=rnd.randrange(1, 9))) for _ in range(25)]
    want = {}
    for k, text in enumerate(texts):
        own, marked = text.split("\n"), set()
        for earlier in texts[:k]:
            marked |= {j for _, j in lines.patience(earlier.split("\n"), own)}
        want[k] = len(marked)
    assert _removed(spark, texts) == want


def test_gap_without_unique_lines():
    assert len(lines.patience([9, 1, 1, 2, 2, 8], [7, 1, 2, 1, 2, 6])) == 3
    rnd = random.Random(5)
    for _ in range(200):
        a, b = ([rnd.randrange(1, 5) for _ in range(rnd.randrange(12))] for _ in range(2))
        best = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                best[i + 1][j + 1] = best[i][j] + 1 if x == y else max(best[i][j + 1], best[i + 1][j])
        got = lines.common_lines(a, b)
        assert len(got) == best[-1][-1] and all(a[i] == b[j] for i, j in got)
        assert all(p[0] < q[0] and p[1] < q[1] for p, q in zip(got, got[1:]))


def _kept_chain(a, b):
    """Places in b of the longest common subsequence, by a plain table."""
    best = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i in range(len(a) - 1, -1, -1):
        for j in range(len(b) - 1, -1, -1):
            best[i][j] = best[i + 1][j + 1] + 1 if a[i] == b[j] else max(best[i + 1][j], best[i][j + 1])
    i = j = 0
    out = set()
    while i < len(a) and j < len(b):
        if a[i] == b[j]:
            out.add(j)
            i, j = i + 1, j + 1
        elif best[i + 1][j] >= best[i][j + 1]:
            i += 1
        else:
            j += 1
    return out


@pytest.mark.parametrize("seed", [4, 5])
def test_blocks_of_different_sizes(spark, seed):
    """Blocks of 1, 2, 4 .. lines: only one alignment is longest, so a table of another make must agree; ids repeat."""
    rnd = random.Random(seed)
    blocks = [[f"b{k}n{i} " + " ".join(f"w{k}q{i}r{j}" for j in range(rnd.randrange(3, 9))) for i in range(1 << k)] for k in range(5)]
    rows = []
    for k in range(90):
        own = [line for b in rnd.sample(blocks, rnd.randrange(1, 5)) for line in [*b, *([f"own line {k}"] if rnd.random() < 0.3 else [])]]
        rows.append((rnd.randrange(40), "\n".join(own)))
    want = []
    for doc, text in rows:
        own, marked = text.split("\n"), set()
        for earlier, other in rows:
            if earlier < doc:
                marked |= _kept_chain(other.split("\n"), own)
        gone, run = 0, []
        for j in range(len(own) + 1):
            if j < len(own) and j in marked:
                run.append(j)
            else:
                gone += len(run) if sum(len(own[i].split()) for i in run) >= 8 else 0
                run = []
        want.append((doc, len(own), gone))
    got = [(r["doc_id"], r["n_lines"], r["n_removed"]) for r in lines.line_report(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()]
    assert sorted(got) == sorted(want) and sum(r[2] for r in want)


def _six(spark, holders):
    """A six-line block that ``holders`` documents have, the first in reverse order."""
    block = [f"l{i} " + " ".join(f"v{i}u{j}" for j in range(8)) for i in range(6)]
    texts = ["\n".join(block[::-1])] + ["\n".join([f"own {k}", *block]) for k in range(1, holders)]
    return _removed(spark, texts)


@pytest.mark.parametrize("holders", [3, 64, 65, 130])
def test_the_number_of_holders_changes_nothing(spark, holders):
    got = _six(spark, holders)
    assert got[0] == 0 and got[1] == 1 and all(got[k] == 6 for k in range(2, holders))


def test_rows_of_one_document(spark):
    docs = spark.createDataFrame([(1, X), (1, Y), (2, Y), (2, Z), (3, f"{Z}\n{X}"), (None, X), (4, None)], "doc_id long, text string")
    got = sorted((str(r["doc_id"]), r["n_lines"], r["n_removed"]) for r in lines.line_report(docs).collect())
    assert got == [("1", 1, 0), ("1", 1, 0), ("2", 1, 0), ("2", 1, 1), ("3", 2, 2), ("4", 0, 0), ("None", 1, 0)]
