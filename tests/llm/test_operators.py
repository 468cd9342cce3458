"""Each operator against brute force on a small table with nulls, empty and long texts, ties, repeats and clashing names."""

import hashlib
import io
import random
import re
import string
import struct
import tarfile
import zlib

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from linkage_engine.llm import lines, media, mixing, packing, queries, rollups, sharding, simhash, substrings, tokens, toxicity, vectors, words
from linkage_engine.storage import new_path

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, h long, at int, hits string, fp int, shard string, slot string, tokens string, cell string, key string, part string, _marked string, component string"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def make_docs():
    rnd = random.Random(4)
    vocab = ["".join(rnd.choices("abcdefgh", k=rnd.randrange(2, 7))) for _ in range(400)]
    text = lambda n: " ".join(rnd.choices(vocab, k=n))
    passage, base = text(70), text(150)
    shared_lines = "\n".join(text(12) for _ in range(3))
    near = base.split(" ")
    texts = [None, "", " \t\n ", "one", "a b c", base, base, text(6000), passage, f"{text(30)} {passage} {text(20)}", f"{text(9)}\n{passage}"]
    for i in (3, 60, 149):
        copy = list(near)
        copy[i] = "zz"
        texts.append(" ".join(copy))
    texts += [f"{text(10)}\n{shared_lines}\n{text(11)}", f"{text(8)}\n{shared_lines}\n\n{text(9)}", f"{shared_lines}\n{text(13)}"]
    texts += ["É naïve   café x, Don't STOP!! <|endoftext|> 12a \U0001f600", "x\x0by\x0cz\r\nw", text(40) + "\x00" + text(3)]
    texts += ["\n".join([text(12)] * 3)] * 3 + [text(rnd.randrange(1, 120)) for _ in range(40)]
    rows = [(i, t, rnd.choice(["en", "de", None]), rnd.choice(["s0"] * 5 + ["s1", "s2", None]), len(t or "")) for i, t in enumerate(texts)]
    rnd.shuffle(rows)
    rows.append((5, base, "en", "s0", len(base)))  # a repeated row
    return [r + (1, 2, "x", 3, "x", "x", "x", "x", "x", "x", "x", "x") for r in rows]


@pytest.fixture(scope="module")
def rows():
    return make_docs()


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def test_packing(docs, empty, rows):
    from linkage_engine import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    ids = {r[0]: np.array(tok.encode(r[1] or "", add_special_tokens=False).ids + [1], dtype="<u4") for r in rows}
    got = [r.asDict() for r in packing.pack(docs, length=256).collect()]
    held = {}
    for r in got:
        own = ids[r["doc_id"]]
        assert r["doc_tokens"] == len(own) and zlib.crc32(own[r["start"] : r["start"] + r["length"]].tobytes()) == r["ids_crc32"]
        held[r["doc_id"]] = held.get(r["doc_id"], 0) + r["length"]
    assert held == {k: len(v) * (2 if k == 5 else 1) for k, v in ids.items()}
    seqs = {}
    for r in sorted(got, key=lambda r: (r["sequence_id"], r["offset"])):
        assert r["offset"] == seqs.get(r["sequence_id"], 0)
        seqs[r["sequence_id"]] = r["offset"] + r["length"]
    assert sorted(seqs) == list(range(len(seqs)))
    assert all(n == 256 or n & (n - 1) == 0 for n in seqs.values())
    assert packing.pack(empty).count() == 0


def test_ranges_follow_the_curve(spark):
    """One key that most rows share is cut by doc_id; ranges never overlap, and none has far more rows than another."""
    data = [(i, "the same words" if i % 3 else f"own {i} words {i * i}") for i in range(3000)] + [(None, "x y")]
    docs = spark.createDataFrame(data, "doc_id long, text string").repartition(4)
    cuts = packing.curve_cuts(docs, 8)
    rows = packing.curve_keys(docs, cuts=cuts).collect()
    spans = {}
    for r in rows:
        spans.setdefault(r["range"], []).append((r["curve_key"], -1 if r["doc_id"] is None else r["doc_id"]))
    assert len(rows) == 3001 and len(spans) == 8 and max(map(len, spans.values())) < 3 * 3001 / 8
    assert all(max(spans[p]) < min(spans[p + 1]) for p in range(7))
    pieces = packing.pack(docs, length=16, partitions=8).collect()
    assert sum(r["start"] == 0 for r in pieces) == 3001 and sum(r["length"] for r in pieces) == sum(r["doc_tokens"] for r in pieces if r["start"] == 0)


def test_hilbert_keys_are_a_path():
    side = 8
    cells = np.array([(x, y, z) for x in range(side) for y in range(side) for z in range(side)], dtype=np.uint64)
    key = packing.hilbert_keys(cells, 3)
    assert sorted(key.tolist()) == list(range(side**3))
    walk = cells[np.argsort(key)].astype(int)
    assert (np.abs(np.diff(walk, axis=0)).sum(axis=1) == 1).all()


def brute_windows(rows, window):
    words = {}
    for r in rows:
        words.setdefault(r[0], []).append(WORD.findall(r[1] or ""))
    first, out = {}, []
    for k in sorted(words):
        for w in words[k]:
            for i in range(len(w) - window + 1):
                first.setdefault(tuple(w[i : i + window]), k)
    for k in words:
        for w in words[k]:
            gone = [False] * len(w)
            for i in range(len(w) - window + 1):
                if first[tuple(w[i : i + window])] < k:
                    gone[i : i + window] = [True] * window
            kept = " ".join(x for x, g in zip(w, gone) if not g)
            out.append((k, len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out)


@pytest.mark.parametrize("window", [50, 7])
def test_repeated_windows(docs, empty, rows, window):
    got = sorted(tuple(r) for r in substrings.drop_repeats(docs, window).collect())
    assert got == brute_windows(rows, window)
    assert any(r[2] for r in got)
    assert substrings.drop_repeats(empty, window).count() == 0


@pytest.mark.parametrize("ids", ["1A 2B 3A 3C 4C", "1A 2B 3A 3B", "2A 2A 1B 3B 3B", "5A 5B 6AB 7BA"])
def test_repeated_windows_of_several_rows(spark, ids):
    text = {c: " ".join(f"{c}{i}" for i in range(60)) for c in "ABC"}
    data = [(int(x[0]), " ".join(text[c] for c in x[1:])) for x in ids.split()]
    got = substrings.drop_repeats(spark.createDataFrame(data, "doc_id long, text string"), 50).collect()
    assert sorted(map(tuple, got)) == brute_windows(data, 50)


def test_levels_double():
    for n in (4, 7, 50, 51):
        a, b, c = substrings.levels(n)
        assert c == n and b < c <= 2 * b and a < b <= 2 * a


def brute_simhash(rows):
    lower = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)
    out = []
    for r in rows:
        w = WORD.findall((r[1] or "").translate(lower))
        grams = [" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))] if w else []
        h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
        out.append((r[0], sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))))
    return out


def test_simhash(docs, empty, rows):
    want = brute_simhash(rows)
    up = {i: i for i, _ in want}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in want:
        for j, b in want:
            if (a ^ b).bit_count() <= 4 and find(i) != find(j):
                x, y = find(i), find(j)
                up[max(x, y)] = min(x, y)
    got = sorted((r["doc_id"], r["fp"] & (1 << 64) - 1, r["component_id"]) for r in simhash.near_duplicates(docs).collect())
    assert got == sorted((i, a, find(i)) for i, a in want)
    kept = sorted(r["doc_id"] for r in simhash.keep_one(docs).collect())
    assert kept == sorted({find(i) for i, _ in want})
    assert simhash.near_duplicates(empty).count() == 0


def test_large_buckets_and_chain_keys_lose_no_link(spark):
    rnd = random.Random(8)
    centre = rnd.getrandbits(64)
    prints = {centre}
    for _ in range(400):  # a ball around one fingerprint, and strays
        x = centre
        for b in rnd.sample(range(64), rnd.randrange(1, 6)):
            x ^= 1 << b
        prints.add(x)
    prints |= {rnd.getrandbits(64) for _ in range(300)}
    for x in list(prints)[:200]:
        y = x
        for b in rnd.sample(range(64), 4):
            y ^= 1 << b
        prints.add(y)
    prints = sorted(prints)
    up = {p: p for p in prints}

    def find(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    arr = np.array(prints, dtype=np.uint64)
    for i, p in enumerate(prints):
        for j in np.flatnonzero(np.bitwise_count(arr ^ arr[i]) <= 4):
            a, b = find(p), find(prints[j])
            up[max(a, b)] = min(a, b)
    want = {}
    for p in prints:
        want.setdefault(find(p), set()).add(p)
    sgn = lambda x: x - (1 << 64) if x >> 63 else x
    links = simhash.near_links(simhash.chain_keys(spark.createDataFrame([(sgn(p),) for p in prints], "fp long")), large=16).collect()
    mine = {p: p for p in prints}

    def root(x):
        while mine[x] != x:
            x = mine[x]
        return x

    for r in links:
        u, v = r["u"] & (1 << 64) - 1, r["v"] & (1 << 64) - 1
        a, b = root(u), root(v)
        mine[max(a, b)] = min(a, b)
    got = {}
    for p in prints:
        got.setdefault(root(p), set()).add(p)
    assert got == want


def test_toxicity(spark, empty):
    rnd = random.Random(2)
    vocab = ["".join(rnd.choices(string.ascii_lowercase, k=6)) for _ in range(300)]
    data, labels = [], []
    for i in range(900):
        words = rnd.choices(vocab, k=rnd.randrange(5, 60))
        bad = rnd.random() < 0.3
        if bad:
            words.insert(rnd.randrange(len(words)), rnd.choice(["grotty", "vilely", "nasty!"]))
        data.append((i, " ".join(words), "x"))
        labels.append((i, int(bad)))
    data += [(9001, None, "x"), (9002, "", "x"), (9002, "", "x")]
    docs = spark.createDataFrame(data, "doc_id long, text string, score string")
    known = spark.createDataFrame([*labels, (9001, None)], "doc_id long, toxic int")
    model = toxicity.train(docs, known)
    got = {r["doc_id"]: r for r in toxicity.score(docs, model).collect()}
    truth = dict(labels)
    held = [k for k in truth if zlib.crc32(str(k).encode()) % 3 == 1]
    assert all(got[k]["held_out"] == (k in set(held)) for k in truth)
    hit = sum(got[k]["predicted"] == truth[k] for k in held)
    assert hit / len(held) > 0.95
    assert all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.7) for r in got.values())
    assert got[9001]["score"] == got[9002]["score"]
    kept = toxicity.keep_clean(docs, model)
    assert kept.columns == docs.columns and kept.count() == sum(1 for r in toxicity.score(docs, model).collect() if not r["predicted"])
    assert toxicity.score(empty, model).count() == 0
    none = toxicity.train(empty, known.limit(0))
    assert {r["score"] for r in toxicity.score(docs, none).collect()} == {0.0}


def test_mixing(spark, docs, empty, rows):
    drawn, mixture = mixing.mix(docs, entropy=0.95, repetition=3.0, block_tokens=500)
    plan = {r["source"]: r for r in mixture.collect()}
    assert abs(sum(r["weight"] for r in plan.values()) - 1) < 1e-9
    assert max(r["epochs"] for r in plan.values()) <= 3.0 + 1e-6 and min(r["epochs"] for r in plan.values()) >= 1
    out = drawn.collect()
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(tokens.default_path())
    long = {r[0]: max(1, len(tok.encode(r[1] or "", add_special_tokens=False).ids)) for r in rows}
    assert all(r["tokens"] == long[r["doc_id"]] for r in out)
    total = {}
    for r in rows:
        total[r[3]] = total.get(r[3], 0) + long[r[0]]
    share = np.array([total[s] for s in sorted(total, key=str)], dtype=float)

    def mixed(alpha):
        w = share**alpha / (share**alpha).sum()
        return w, w / share / (w / share).min()

    # The largest exponent on a fine grid that reaches the entropy, and the least that keeps the repetition.
    grid = np.linspace(0, 1, 20001)
    reach = [a for a in grid if -(mixed(a)[0] * np.log(mixed(a)[0])).sum() >= 0.95 * np.log(len(share))]
    bound = min(a for a in grid if mixed(a)[1].max() <= 3.0 + 1e-9)
    alpha = max(max(reach, default=0.0), bound)
    for s, w, e in zip(sorted(total, key=str), *mixed(alpha)):
        assert abs(plan[s]["weight"] - w) < 1e-3 and abs(plan[s]["epochs"] - e) < 5e-3
    counts, size, seen = {}, {}, {}
    for r in rows:
        counts[r[0]] = counts.get(r[0], 0) + 1
    for r in out:
        size[r["source"]] = size.get(r["source"], 0) + r["tokens"]
        seen.setdefault(r["doc_id"], []).append(r["epoch"])
    assert set(seen) == set(counts)
    longest = max(r["tokens"] for r in out)
    for s, r in plan.items():
        want = r["epochs"] * r["tokens"]
        assert want <= size[s] <= want + longest
    assert all(max(v) - 1 <= len(v) / counts[k] for k, v in seen.items())
    again, _ = mixing.mix(docs, entropy=0.95, repetition=3.0, block_tokens=500)
    key = lambda r: tuple(str(x) for x in (r["doc_id"], r["epoch"], r["block"], r["order_key"]))
    assert sorted(map(key, out)) == sorted(map(key, again.collect()))
    assert mixing.mix(empty)[0].count() == 0 and mixing.mix_documents(empty).columns == empty.columns
    alpha = mixing.temperature(spark.createDataFrame([("a", 1000), ("b", 10)], "source string, tokens long"), repetition=10.0).first()["alpha"]
    assert abs(alpha - 0.5) < 1e-6


def test_search(spark):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(1500, 24))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    x[700:1000] = x[40]  # a very common vector
    data = [(int(i), [float(v) for v in x[i]]) for i in range(1500)]
    data += [(5000, None), (5020, [0.0] * 24), (5040, [float("nan")] * 24), (5060, [1.0, 2.0]), (5080, [None] * 24)]
    df = spark.createDataFrame(data, "vec_id long, embedding array<double>").repartition(4)
    got = {}
    for r in vectors.search(df, every=20, k=20, rerank=128, block=512, queries=32).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    assert sorted(got) == list(range(0, 1500, 20))
    hit = 0
    for q, found in got.items():
        found.sort()
        assert [f[0] for f in found] == list(range(1, 21)) and q not in {f[1] for f in found}
        assert all(abs(f[2] - float(x[f[1]] @ x[q])) < 1e-12 for f in found)
        s = x @ x[q]
        s[q] = -np.inf
        hit += len({f[1] for f in found} & set(np.lexsort((np.arange(1500), -np.round(s, 12)))[:20].tolist()))
    assert hit / (20 * len(got)) >= 0.9
    assert vectors.search(df.limit(0)).count() == 0
    few = spark.createDataFrame(data[:5], "vec_id long, embedding array<double>")
    assert vectors.search(few).count() == 4


def test_score_aware_loss_keeps_large_products():
    rng = np.random.default_rng(1)
    x = rng.normal(size=(2000, 16))
    x /= np.linalg.norm(x, axis=1, keepdims=True)

    def parallel_error(threshold):
        q = vectors.Quantiser.fit(x, threshold=threshold)
        code = q.encode(x)
        back = q.centres[np.arange(8), code].reshape(len(x), -1)
        return float(np.mean(((x - back) * x).sum(axis=1) ** 2))

    assert parallel_error(0.6) < parallel_error(0.0)
    code = rng.integers(0, 16, (50, 8)).astype(np.uint8)
    tables = rng.normal(size=(3, 8, 16))
    want = np.array([[sum(t[j, c[j]] for j in range(8)) for c in code] for t in tables])
    assert np.allclose(vectors.scan_codes(tables, vectors.pack_codes(code)), want, atol=1e-5)


def brute_lines(rows, least):
    """Every text against every document of a smaller id, over its lines with words."""
    key = lambda t: tuple(WORD.findall(t))
    texts = {(r[0], r[1]) for r in rows if r[1] is not None}
    out = []
    for r in rows:
        if r[1] is None:
            out.append((r[0], 0, 0))
            continue
        own = [key(t) for t in r[1].split("\n")]
        full = [i for i, k in enumerate(own) if k]
        marked = set()
        for _, other in (t for t in texts if t[0] < r[0]):
            a = [k for k in map(key, other.split("\n")) if k]
            marked |= {full[j] for _, j in lines.patience(a, [own[i] for i in full])}
        gone, at = 0, 0
        while at < len(own):  # blocks of marked lines, blank lines between counted in
            end = at
            while end < len(own) and (end in marked or not own[end]):
                end += 1
            inner = [i for i in range(at, end) if i in marked]
            if inner and sum(len(own[i]) for i in range(at, end)) >= least:
                gone += inner[-1] - inner[0] + 1
            at = end + 1
        out.append((r[0], len(own), gone))
    return sorted(out)


def test_lines(docs, empty, rows):
    got = sorted((r["doc_id"], r["n_lines"], r["n_removed"]) for r in lines.line_report(docs).collect())
    assert got == brute_lines(rows, 8)
    assert sum(1 for r in got if r[2]) >= 3
    cut = lines.cut_lines(docs)
    assert cut.columns == [*docs.columns, "_n_lines", "_n_removed"]
    assert lines.line_report(empty).count() == 0


def test_patience_alignment():
    rnd = random.Random(6)
    for _ in range(200):
        a, b = ([rnd.randrange(12) for _ in range(rnd.randrange(14))] for _ in range(2))
        got = lines.patience(a, b)
        assert all(a[i] == b[j] for i, j in got)
        assert all(p[0] < q[0] and p[1] < q[1] for p, q in zip(got, got[1:]))
    assert lines.patience(list("abcdef"), list("xabcyef")) == [(0, 1), (1, 2), (2, 3), (4, 5), (5, 6)]


def test_rollups(spark, docs, empty, rows):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(tokens.default_path())
    root = new_path(spark, "rollup")
    sums = lambda df: {(r["source"], r["lang"], r["tokenizer_version"]): (r["documents"], r["tokens"], r["bytes"]) for r in df.collect()}
    low, want = {}, {}
    for r in rows:
        low[r[1] or ""] = min(r[0], low.get(r[1] or "", r[0]))
    for r in rows:
        if low[r[1] or ""] == r[0]:
            at = (r[3], r[2], "word_bpe_49k-1")
            one = (1, len(tok.encode(r[1] or "", add_special_tokens=False).ids), len((r[1] or "").encode()))
            want[at] = tuple(x + y for x, y in zip(want.get(at, (0, 0, 0)), one))
    assert sums(rollups.rebuild_totals(docs, root)) == want and sum(x[0] for x in want.values()) < len(rows)
    book = rollups.Rollup(spark, root)
    assert book.batches() == ["0001-load", "0002-copies", "0003-revise"] and len(book._manifest()[1]["live"]) == 1
    counted = rollups.token_counts(docs)
    load = rollups.changes(counted, 1, "v", "n_words")
    assert not book.commit("0001-load", load)
    # A run that stops before its manifest, or inside it, changes nothing; the id can be sent again.
    book._write(load.groupBy(*rollups.KEYS).agg(*(F.sum(c).alias(c) for c in rollups.SUMS)), "0004-more")
    out = book._fs().create(book._path("manifests", f"{book._manifest()[0] + 1:012d}"), False)
    out.write(b'{"live": []')
    out.close()
    assert sums(book.totals()) == want
    assert book.commit("0004-more", load) and not book.commit("0004-more", load)
    both = sums(book.totals())
    assert sum(x[0] for x in both.values()) == sum(x[0] for x in want.values()) + len(rows)
    # Two writers that both read the same manifest: the second starts again from the first one's.
    seen = book._manifest()
    one, two = rollups.Rollup(spark, root), rollups.Rollup(spark, root)
    stale = [seen]
    two._manifest = lambda: stale.pop() if stale else rollups.Rollup._manifest(two)
    assert one.commit("0005-less", rollups.changes(counted, -1, "v", "n_words"))
    assert not two._publish(lambda now: None if "0005-less" in now["applied"] else {"live": [], "applied": []})
    assert sums(book.totals()) == want
    book.compact()
    assert sums(book.totals()) == want and not book.commit("0004-more", load)
    assert len(book.vacuum()) >= 5 and sums(book.totals()) == want
    assert rollups.rebuild_totals(empty, new_path(spark, "rollup")).count() == 0


def test_media(spark, docs, empty, rows, tmp_path):
    root = f"file://{tmp_path}/media"
    pointers = media.store(docs, root)
    got = {r["doc_id"]: r for r in media.read_back(pointers).collect()}
    for r in rows:
        raw = (r[1] or "").encode()
        payload = media.padded(raw)
        x = got[r[0]]
        assert (x["n_bytes"], x["payload_bytes"]) == (len(raw), len(payload)) and len(payload) % 192 == 0 and payload
        assert x["payload_sha256"] == hashlib.sha256(payload).hexdigest() and x["tail_crc32"] == zlib.crc32(payload[-16:])
        assert x["media_sha256"] == hashlib.sha256(media.encode(payload)).hexdigest() and x["width"] * x["height"] == len(payload)
    names = set()
    for shard in (tmp_path / "media").iterdir():
        with tarfile.open(shard) as t:
            for m in t:
                body = t.extractfile(m).read()
                names.add(m.name)
                assert hashlib.sha256(media.decode(body)).hexdigest() == m.name.split("/")[1].removesuffix(".png")
    assert len(names) == len({r[1] or "" for r in rows})
    assert media.read_back(media.store(empty, root)).count() == 0
    damaged = bytearray(media.encode(media.padded(b"abc")))
    damaged[60] ^= 1
    with pytest.raises((ValueError, zlib.error)):
        media.decode(bytes(damaged))
    assert io.BytesIO(media.encode(media.padded(b""))).read(8) == b"\x89PNG\r\n\x1a\n"


def test_sharding(spark, docs, empty, rows):
    out, sizes, root = sharding.shard_documents(docs, shards=4, slots=64)
    got = out.collect()
    assert sorted((r["doc_id"], r["size"], r["text_crc32"]) for r in got) == sorted((r[0], len((r[1] or "").encode()) + 1, zlib.crc32((r[1] or "").encode())) for r in rows)
    for s in range(4):
        assert sorted(r["slot"] for r in got if r["shard"] == s) == list(range(sum(r["shard"] == s for r in got)))
    assert sharding.load_map(spark, root, 1).count() == 64 and sizes.agg(F.sum("rows")).first()[0] == len(rows)
    _, sizes, root = sharding.shard_documents(spark.range(5000).select(F.col("id").alias("doc_id"), F.repeat(F.lit("x"), (F.col("id") % 90).cast("int")).alias("text")), shards=4, slots=64)
    old, new = ({r["virtual_slot"]: r["shard"] for r in sharding.load_map(spark, root, v).collect()} for v in (1, None))
    assert len(old) == len(new) == 64 and any(new[k] == 4 for k in new) and all(new[k] in (old[k], 4) for k in old)
    assert sharding.shard_documents(empty)[0].count() == 0
    even = {r["shard"]: r["b"] for r in sharding.assign(sizes, sharding.load_map(spark, root, 1), "virtual_slot").groupBy("shard").agg(F.sum("bytes").alias("b")).collect()}
    assert max(even.values()) - min(even.values()) <= max(r["bytes"] for r in sizes.collect())


def test_sharding_as_the_query_does(spark, tmp_path, docs, rows):
    """Slots, map and its edit at 8 shards and 4,096 slots, worked out anew."""
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    slot = lambda k: xxhash.xxh64_intdigest(struct.pack("<q", k), 42) % 4096
    size = [0] * 4096
    for r in rows:
        size[slot(r[0])] += len((r[1] or "").encode()) + 1
    load, to = [0] * 8, {}
    for s in sorted(range(4096), key=lambda s: (-size[s], s)):
        to[s] = min(range(8), key=lambda x: (load[x], x))
        load[to[s]] += size[s]
    more = dict(to)
    for x in range(8):
        given = 0
        for s in sorted((s for s in to if to[s] == x), key=lambda s: (size[s], s)):
            given += size[s]
            if size[s] and given <= load[x] - sum(load) / 9:
                more[s] = 8
    got = queries.op10_virtual_slots(spark, str(tmp_path)).collect()
    assert sorted((r["doc_id"], r["shard"], r["next_shard"]) for r in got) == sorted((r[0], to[slot(r[0])], more[slot(r[0])]) for r in rows)
    assert {(r["law"], r["map_version"], r["grown_shard"]) for r in got} == {("bytes", 1, None)}


ODD = "doc_id long, text string, lang string, source string, n_chars long"


def _counts(docs):
    """Rows that each operator returns, by name."""
    clean = toxicity.Classifier(None, {}, 0.0)
    return {
        "pieces": packing.pack(docs).where("start = 0").count(),
        "windows": substrings.drop_repeats(docs).count(), "toxicity": toxicity.score(docs, clean).count(), "simhash": simhash.near_duplicates(docs).count(), "near": simhash.near_copies(docs).count(),
        "mixed": mixing.mix(docs)[0].where("epoch = 1").count(), "lines": lines.line_report(docs).count(), "tokens": rollups.token_counts(docs).count(), "media": media.read_back(media.store(docs)).count(), "shards": sharding.shard_documents(docs)[0].count(),
    }


def test_rows_without_an_id(spark):
    text = "\n".join(" ".join(f"w{i}q{j}" for i in range(30)) for j in range(3))
    data = [(None, text, None, None, None), (None, text, None, None, None), (None, None, None, None, None), (1, text, None, "s", None), (2, text, "en", "s", 5), (3, "", None, None, 0)]
    docs = spark.createDataFrame(data, ODD)
    assert set(_counts(docs).values()) == {6}
    kept = {(r["doc_id"], r["n_removed"]) for r in substrings.drop_repeats(docs).collect()}
    assert kept == {(None, 0), (1, 0), (2, 90), (3, 0)}
    assert {(r["doc_id"], r["n_removed"]) for r in lines.line_report(docs).collect()} == {(None, 0), (1, 0), (2, 3), (3, 0)}
    ids = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(docs).collect()}
    assert ids[1] == ids[2] == 1
    stays = [r["doc_id"] for r in simhash.keep_one(docs).collect()]
    assert sorted(x for x in stays if x is not None) == [1, 3]
    vec = spark.createDataFrame([(None, [1.0, 0.0]), (0, [1.0, 0.0]), (1, [0.0, 1.0])], "vec_id long, embedding array<double>")
    assert [tuple(r)[:3] for r in vectors.search(vec).collect()] == [(0, 1, 1)]
    assert rollups.rebuild_totals(docs, new_path(spark, "rollup")).agg(F.sum("documents")).first()[0] == 5


def test_one_very_long_text(spark):
    rnd = random.Random(9)
    long = "\n".join(" ".join("".join(rnd.choices("abcdefghij", k=6)) for _ in range(12)) for _ in range(15_000))
    part = "\n".join(long.split("\n")[7000:7010])
    docs = spark.createDataFrame([(1, long, "en", "s", len(long)), (2, f"own words\n{part}", "en", "t", 0), (3, long, "en", "s", 0)], ODD)
    assert set(_counts(docs).values()) == {3}
    assert {r["doc_id"]: (r["n_lines"], r["n_removed"]) for r in lines.line_report(docs).collect()} == {1: (15_000, 0), 2: (11, 10), 3: (15_000, 15_000)}
    assert {r["doc_id"]: (r["n_words"], r["n_removed"]) for r in substrings.drop_repeats(docs).collect()} == {1: (180_000, 0), 2: (122, 120), 3: (180_000, 180_000)}
    assert {r["doc_id"]: r["component_id"] for r in simhash.near_copies(docs).collect()} == {1: 1, 2: 2, 3: 1}
    pieces = packing.pack(docs).where("doc_id = 1").orderBy("start").collect()
    assert [r["start"] + r["length"] for r in pieces[:-1]] == [r["start"] for r in pieces[1:]] and pieces[-1]["start"] + pieces[-1]["length"] == pieces[0]["doc_tokens"]


def test_words_of_equal_hashes_are_told_apart(monkeypatch):
    """With the length as the hash, ids of a text are still the tokenizer's."""
    from tokenizers import Tokenizer

    monkeypatch.setattr(words.WordTable, "_hash", staticmethod(lambda w: np.array([len(x) % 3 for x in w.to_pylist()], dtype=np.uint64)))
    table = words.WordTable(pa.large_string())
    table.add(pa.array(["a", "bb", "c"], pa.large_string()))
    assert table.find(pa.array(["bb", "a", "x", "ccc", ""], pa.large_string())).tolist() == [1, 0, -1, -1, -1]
    monkeypatch.setattr(tokens, "_caches", {})
    text = pa.array(["one two three, four five. one six!", None, "two  two ONE", "seven one"], pa.large_string())
    tok = Tokenizer.from_file(tokens.default_path())
    for _ in range(2):
        ids, off = tokens.Encoded(text, tokens.default_path()).ids()
        assert [ids[off[k] : off[k + 1]].tolist() for k in range(4)] == [tok.encode(t or "", add_special_tokens=False).ids for t in text.to_pylist()]


def test_other_operators_empty_the_caches(monkeypatch):
    monkeypatch.setattr(words, "CACHES", {})
    monkeypatch.setattr(tokens, "_caches", {})
    batch = pa.RecordBatch.from_arrays([pa.array(["some words"])], names=["text"])
    cache = tokens.word_ids(tokens.default_path())
    assert len(cache.words) and list(words.slices(batch, keep="tokens")) and len(cache.words)
    assert list(words.slices(batch)) and not len(cache.words)


def test_a_tokenizer_that_joins_words_is_refused(tmp_path):
    from tokenizers import Tokenizer, models, pre_tokenizers

    tok = Tokenizer(models.WordLevel({"word": 0, "?": 1, "<|endoftext|>": 2}, unk_token="?"))
    tok.pre_tokenizer = pre_tokenizers.CharDelimiterSplit(",")
    tok.save(f"{tmp_path}/t.json")
    with pytest.raises(ValueError, match="does not have"):
        tokens.word_ids(f"{tmp_path}/t.json")
    tok.add_special_tokens(["<|endoftext|>"])
    tok.save(f"{tmp_path}/u.json")
    with pytest.raises(ValueError, match="word by word"):
        tokens.word_ids(f"{tmp_path}/u.json")
    tokens.word_ids(tokens.default_path())


def test_registry():
    assert [f"op{n}_" for n in range(1, 11)] == sorted((name.split("_")[0] + "_" for name in queries.QUERIES), key=lambda s: int(s[2:-1]))
