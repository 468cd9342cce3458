"""Convolutional toxicity classifier, trained in numpy.

A word's vector is the scaled sum of hashed rows: one for the word and one for each of its
byte n-grams with boundary marks.  Filters of several widths slide over the words of the
whole text, each keeps its largest and its second largest response (one word of a kind may be chance, two are
less so), and a logistic layer reads these maxima.  One dimension of the hashed rows begins with how much more often
toxic rows of the sample hold them, and one filter begins by reading it, so that few labels suffice; all is
trained from there.  Training runs on a bounded, documented sample of labelled rows; a part of that
sample fits one threshold for each language, which is told from common words of the text
itself, and scores are stretched so that every language's threshold is ``POINT``.

Defined cases: a null or blank text has one empty position and gets the score of that; null
labels are ignored, a document with several labels counts as toxic if one says so; with no
toxic or no clean row in the sample every score is 0, or 1; an empty table gives no
rows; repeated rows are scored alike; other columns are ignored.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

POINT = 0.7
#: Frequent function words by language.
COMMON = {
    "en": "the of and to in is that for it with on by this are be was as",
    "de": "der die das und mit den von zu nicht ist ein eine auf für des dem",
    "fr": "le la les des et un une du que qui dans pour sur au par pas",
    "es": "el los y las por con para del se una al lo como más",
}
BUCKETS, DIM, WIDTHS, FILTERS, GRAMS = 1 << 16, 16, (1, 2, 3), 12, (4, 5, 6)


def _spread(first: np.ndarray, count: np.ndarray) -> np.ndarray:
    return np.repeat(first - (np.cumsum(count) - count), count) + np.arange(int(count.sum()))


def _word_features(d: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(hash buckets, how many of each word): the word and its byte n-grams, with a mark at either end."""
    from linkage_engine.llm.words import run_hashes

    n = len(d)
    off = np.frombuffer(d.buffers()[1], dtype=np.int64)[d.offset : d.offset + n + 1]
    data = np.frombuffer(d.buffers()[2], dtype=np.uint8)[off[0] : off[-1]] if off[-1] > off[0] else np.zeros(0, np.uint8)
    size = np.diff(off)
    at = np.zeros(n + 1, dtype=np.int64)
    np.cumsum(size + 2, out=at[1:])
    flat = np.full(at[-1], 257, dtype=np.uint64)
    flat[_spread(at[:-1] + 1, size)] = data
    flat[at[:-1]] = 256
    per = [np.ones(n, dtype=np.int64)] + [np.maximum(size + 2 - g + 1, 0) for g in GRAMS]
    total = np.sum(per, axis=0)
    begin = np.cumsum(total) - total
    out = np.empty(int(total.sum()), dtype=np.uint16)
    for g, count in zip((0, *GRAMS), per):
        start = _spread(at[:-1], count)
        end = start + g if g else at[1:]
        out[_spread(begin, count)] = (run_hashes(flat * np.uint64(0x9FB21C651E98DF25), start, end) >> np.uint64(48)) % np.uint64(BUCKETS)
        begin = begin + count
    return out, total


class Text:
    """Coded words of the rows of a column: ``code`` per word, features of each different word."""

    def __init__(self, col: pa.Array):
        from linkage_engine.llm.words import Words

        words = Words(col, lower=True)
        coded = words.arrow().dictionary_encode()
        self.rows = words.rows
        self.code = np.asarray(coded.indices, dtype=np.int64)
        self.dictionary = coded.dictionary.cast(pa.large_binary())
        self._made = None

    @property
    def features(self) -> tuple[np.ndarray, np.ndarray]:
        """(hash buckets, offsets) of the different words."""
        if self._made is None:
            self._made = self._features()
        return self._made

    def subset(self, picked: np.ndarray) -> "Text":
        """Some of the rows, with the words that occur there."""
        out = object.__new__(Text)
        size = np.diff(self.rows)[picked]
        out.rows = np.append(0, np.cumsum(size))
        used, out.code = np.unique(self.code[_spread(self.rows[:-1][picked], size)], return_inverse=True)
        buckets, off = self.features
        count = off[used + 1] - off[used]
        out._made = buckets[_spread(off[used], count)], np.append(0, np.cumsum(count))
        out.dictionary = self.dictionary.take(pa.array(used))
        return out

    def _features(self) -> tuple[np.ndarray, np.ndarray]:
        """Made in runs of words, so that the scratch arrays stay small."""
        d = self.dictionary
        off = np.zeros(len(d) + 1, dtype=np.int64)
        parts = [_word_features(d.slice(a, 32_768)) for a in range(0, len(d), 32_768)]
        if parts:
            np.cumsum(np.concatenate([n for _, n in parts]), out=off[1:])
        return (np.concatenate([x for x, _ in parts]) if parts else np.zeros(0, np.uint16)), off

    def language(self) -> np.ndarray:
        """Index into COMMON of the language with the most common words, -1 for none or a draw."""
        import pyarrow.compute as pc

        votes = []
        for listed in COMMON.values():
            known = pc.is_in(self.dictionary, value_set=pa.array([w.encode() for w in listed.split()], pa.large_binary()))
            run = np.append(0, np.cumsum(np.asarray(known)[self.code])) if len(self.code) else np.zeros(1, np.int64)
            votes.append(run[self.rows[1:]] - run[self.rows[:-1]])
        v = np.array(votes)
        best = v.argmax(axis=0)
        return np.where((v == v.max(axis=0)).sum(axis=0) == 1, best, -1)


class Net:
    """Hashed embeddings, filters, pooled maxima, logistic output."""

    def __init__(self, seed: int = 11):
        rng = np.random.default_rng(seed)
        self.table = rng.normal(0, 0.1, (BUCKETS, DIM)).astype(np.float32)
        self.filters = [rng.normal(0, 0.5 / np.sqrt(w), (w, DIM, FILTERS)).astype(np.float32) for w in WIDTHS]
        self.bias = np.zeros(2 * FILTERS * len(WIDTHS), dtype=np.float32)
        self.out = rng.normal(0, 0.3, 2 * FILTERS * len(WIDTHS)).astype(np.float32)
        self.base = np.float32(0)
        self.name = uuid.uuid4().hex
        self.grad = {k: np.full(v.shape, 1e-3, np.float32) for k, v in (("table", self.table), ("bias", self.bias), ("out", self.out))}
        self.grad["filters"] = [np.full(f.shape, 1e-3, np.float32) for f in self.filters]
        self.grad["base"] = np.float32(1e-3)

    def begin_with(self, text: Text, y: np.ndarray) -> None:
        """Put the standard score of each hashed row, the share of toxic rows that hold it less that of clean ones, into the first dimension."""
        buckets, off = text.features
        held = np.zeros((2, BUCKETS))
        for r in range(len(y)):
            words = np.unique(text.code[text.rows[r] : text.rows[r + 1]])
            held[int(y[r])][np.unique(buckets[_spread(off[words], off[words + 1] - off[words])])] += 1
        n = np.array([len(y) - y.sum(), y.sum()])[:, None] + 1.0
        share = (held[0] + held[1] + 1) / n.sum()
        z = (held[1] / n[1] - held[0] / n[0]) / np.sqrt(share * (1 - np.minimum(share, 0.999)) * (1 / n).sum())
        self.table[:, 0] = z / 20
        self.filters[0][0, :, 0] = 0
        self.filters[0][0, 0, 0] = 1
        self.out[0] = self.out[FILTERS] = 0.5

    def vectors(self, text: Text) -> np.ndarray:
        """Vector of each different word, and a zero row last for what lies beyond a text."""
        buckets, off = text.features
        n = len(off) - 1
        out = np.zeros((n + 1, DIM), dtype=np.float32)
        for a in range(0, n, 8192):
            b = min(a + 8192, n)
            lo, hi = off[a], off[b]
            out[a:b] = np.add.reduceat(self.table[buckets[lo:hi]], off[a:b] - lo, axis=0)
        out[:-1] /= np.sqrt(np.diff(off))[:, None].astype(np.float32)
        return out

    def pooled(self, text: Text, vec: np.ndarray, where: bool = False):
        """The two largest responses of each filter in each row, and their positions if asked for; a row of one position has 0 as its second."""
        size = np.maximum(np.diff(text.rows), 1)
        begin = np.append(0, np.cumsum(size))
        code = np.full(begin[-1], len(vec) - 1, dtype=np.int64)
        code[_spread(begin[:-1], np.diff(text.rows))] = text.code
        last = np.repeat(begin[1:], size)
        maxima, places = [], []
        for f in self.filters:
            proj = [vec @ f[j] for j in range(len(f))]
            resp = proj[0][code]
            for j in range(1, len(f)):
                nxt = np.arange(len(code)) + j
                inside = nxt < last
                resp[inside] += proj[j][code[nxt[inside]]]
            each = np.arange(resp.shape[1])
            for turn in (0, 1):
                top = np.maximum.reduceat(resp, begin[:-1], axis=0)
                if turn == 0 or where:
                    hit = resp == np.repeat(top, size, axis=0)
                    spot = np.minimum.reduceat(np.where(hit, np.arange(len(resp), dtype=np.int32)[:, None], np.int32(len(resp))), begin[:-1], axis=0)
                    if turn == 0:
                        resp[spot, each[None, :]] = -np.inf
                    places.append(spot)
                maxima.append(np.where(np.isneginf(top), np.float32(0), top))
        m = np.concatenate(maxima, axis=1) + self.bias
        return (m, places, code, last) if where else m

    def probability(self, text: Text, vec: np.ndarray | None = None) -> np.ndarray:
        hidden = np.maximum(self.pooled(text, self.vectors(text) if vec is None else vec), 0)
        return 1 / (1 + np.exp(-(hidden @ self.out + self.base).astype(np.float64)))

    def _move(self, name: str, value, grad, rate: float):
        store = self.grad[name]
        store += grad * grad
        value -= rate * grad / np.sqrt(store)

    def step(self, text: Text, y: np.ndarray, weight: np.ndarray, rate: float) -> float:
        vec = self.vectors(text)
        m, places, code, last = self.pooled(text, vec, where=True)
        hidden = np.maximum(m, 0)
        p = 1 / (1 + np.exp(-(hidden @ self.out + self.base)))
        err = ((p - y) * weight / len(y)).astype(np.float32)
        back = err[:, None] * self.out * (m > 0)
        g_vec = np.zeros_like(vec)
        g_filters = []
        single = np.diff(text.rows) < 2
        for i, f in enumerate(self.filters):
            g = np.zeros_like(f)
            for turn in (0, 1):
                own, spot = back[:, (2 * i + turn) * FILTERS : (2 * i + turn + 1) * FILTERS], places[2 * i + turn]
                own = np.where(single[:, None], 0, own) if turn else own
                for j in range(len(f)):
                    at = spot + j
                    beyond = at >= last[spot]
                    w = np.where(beyond, len(vec) - 1, code[np.minimum(at, len(code) - 1)])
                    g[j] += np.einsum("rk,rkd->dk", own, vec[w])
                    np.add.at(g_vec, w.ravel(), (own[:, :, None] * f[j].T[None]).reshape(-1, DIM))
            g_filters.append(g)
        used = np.flatnonzero(np.abs(g_vec[:-1]).sum(axis=1))
        if len(used):
            buckets, off = text.features
            count = off[used + 1] - off[used]
            feats = buckets[_spread(off[used], count)]
            rows, place = np.unique(feats, return_inverse=True)
            g_rows = np.zeros((len(rows), DIM), dtype=np.float32)
            np.add.at(g_rows, place, np.repeat(g_vec[used] / np.sqrt(count)[:, None].astype(np.float32), count, axis=0))
            store = self.grad["table"][rows] + g_rows * g_rows
            self.grad["table"][rows] = store
            self.table[rows] -= rate * g_rows / np.sqrt(store)
        self._move("out", self.out, hidden.T @ err, rate)
        self._move("bias", self.bias, back.sum(axis=0), rate)
        for f, g, s in zip(self.filters, g_filters, self.grad["filters"]):
            s += g * g
            f -= rate * g / np.sqrt(s)
        b = err.sum()
        self.grad["base"] += b * b
        self.base -= rate * b / np.sqrt(self.grad["base"])
        q = np.clip(p, 1e-6, 1 - 1e-6)
        return float(-(weight * (y * np.log(q) + (1 - y) * np.log(1 - q))).mean())


#: Vectors of words that this worker has met, for one net; emptied when full.
CACHE_WORDS = 400_000
_cache: dict = {"net": None}


def _empty() -> None:
    _cache.clear()
    _cache["net"] = None


def _known(net: Net, text: Text) -> np.ndarray:
    """``net.vectors(text)``, each word's vector made on first sight."""
    from linkage_engine.llm.words import CACHES, WordTable

    CACHES["toxicity"] = _empty
    if _cache["net"] != net.name or len(_cache["words"]) + len(text.dictionary) > CACHE_WORDS:
        _cache.update(net=net.name, words=WordTable(pa.large_binary()), vec=np.zeros((0, DIM), np.float32))
    place = _cache["words"].find(text.dictionary)
    unknown = np.flatnonzero(place < 0)
    if len(unknown):
        new = object.__new__(Text)
        new.dictionary, new._made = text.dictionary.take(pa.array(unknown)), None
        place[unknown] = len(_cache["words"]) + np.arange(len(unknown))
        _cache["words"].add(new.dictionary)
        _cache["vec"] = np.concatenate([_cache["vec"], net.vectors(new)[:-1]])
    out = np.zeros((len(place) + 1, DIM), dtype=np.float32)
    out[:-1] = _cache["vec"][place]
    return out


def _threshold(p: np.ndarray, y: np.ndarray) -> float:
    """Cut with the best F-measure (precision counts twice), half way to the next lower score.

    A cut must be right more often than wrong; if none is, almost nothing passes.
    """
    order = np.argsort(-p, kind="stable")
    hit = np.cumsum(y[order])
    n = np.arange(1, len(p) + 1)
    last = np.append(np.diff(p[order]) != 0, True)  # equal scores stay together
    value = np.where(last & (2 * hit > n), 1.25 * hit / (n + 0.25 * y.sum()), 0.0)
    best = int(value.argmax())
    if not value[best]:
        return 0.98
    low = p[order[best + 1]] if best + 1 < len(p) else 0.0
    return float(np.clip((p[order[best]] + low) / 2, 0.02, 0.98))


class Classifier:
    """Trained net and the threshold of each language, -1 for all others."""

    def __init__(self, net: Net | None, thresholds: dict[int, float], constant: float = 0.0):
        self.net, self.thresholds, self.constant = net, thresholds, constant

    @classmethod
    def fit(cls, texts: list[str] | pa.Array, y: np.ndarray, epochs: int = 4, steps: int = 200, batch: int = 48, least: int = 12, seed: int = 11) -> "Classifier":
        y = np.asarray(y, dtype=np.float32)
        if not len(y) or y.min() == y.max():
            return cls(None, {}, float(len(y) > 0 and y.max()))
        rng = np.random.default_rng(seed)
        order = rng.permutation(len(y))
        part = np.zeros(len(y), dtype=bool)
        for v in (0, 1):  # a fifth of either class calibrates
            part[order[y[order] == v][::5]] = True
        net, every = Net(seed), Text(texts if isinstance(texts, pa.Array) else pa.array(texts, pa.large_string()))
        train = np.flatnonzero(~part)
        weight = np.where(y == 1, len(train) / (2 * max(y[train].sum(), 1)), len(train) / (2 * max((1 - y[train]).sum(), 1))).astype(np.float32)
        net.begin_with(every.subset(train), y[train])
        epochs = max(epochs, -(-steps * batch // len(train)))
        for _ in range(epochs):
            train = rng.permutation(train)
            for a in range(0, len(train), batch):
                rows = train[a : a + batch]
                net.step(every.subset(rows), y[rows], weight[rows], 0.05)
        rows = np.flatnonzero(part)
        held = every.subset(rows)
        p, lang = net.probability(held), held.language()
        common = _threshold(p, y[rows])
        found = {-1: common}
        for k in range(len(COMMON)):
            at = lang == k
            if y[rows][at].sum() >= least and (1 - y[rows][at]).sum() >= least:
                found[k] = _threshold(p[at], y[rows][at])
        net.grad = {}
        return cls(net, found)

    def score(self, col: pa.Array) -> np.ndarray:
        """Scores of whole texts, 0 to 1."""
        if self.net is None:
            return np.full(len(col), self.constant)
        text = Text(col)
        p, lang = self.net.probability(text, _known(self.net, text)), text.language()
        cut = np.array([self.thresholds.get(k, self.thresholds[-1]) for k in range(-1, len(COMMON))])[lang + 1]
        return np.where(p < cut, POINT * p / cut, POINT + (1 - POINT) * (p - cut) / (1 - cut))


def train(docs: DataFrame, labels: DataFrame, toxic_rows: int = 1500, clean_rows: int = 3000) -> Classifier:
    """Fit on at most ``toxic_rows`` + ``clean_rows`` labelled rows, those of the smallest id hash.

    Rows whose crc32(doc_id as text) mod 3 is 1 are held out and never used.
    """
    known = labels.where("toxic is not null and doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").alias("toxic"))
    known = known.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 != 1).withColumn("h", F.xxhash64("doc_id"))
    some = lambda v, n: known.where(F.col("toxic") == v).orderBy("h", "doc_id").limit(n)
    from linkage_engine.llm.words import give_back

    picked = some(1, toxic_rows).unionAll(some(0, clean_rows)).select("doc_id", "toxic")
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).join(F.broadcast(picked), "doc_id").select("doc_id", "text", "toxic").toArrow()
    rows = rows.sort_by([("doc_id", "ascending"), ("text", "ascending")])
    texts, y = rows["text"].combine_chunks(), np.asarray(rows["toxic"])
    del rows
    model = Classifier.fit(texts, y)
    give_back()
    return model


def score(docs: DataFrame, model: Classifier) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import slices

        for whole in batches:
            for batch in slices(whole, most=1 << 20, keep="toxicity"):
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(model.score(batch.column(1)))], names=["doc_id", "score"])

    out = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(scan, "doc_id long, score double")
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))
    return out.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= POINT).cast("int").alias("predicted"))


def keep_clean(docs: DataFrame, model: Classifier) -> DataFrame:
    """Rows of ``docs`` that are not predicted toxic, columns as given, in one scan."""
    kept = docs.schema

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from linkage_engine.llm.words import slices

        for whole in batches:
            for batch in slices(whole, most=1 << 20, keep="toxicity"):
                s = model.score(batch.column(batch.schema.get_field_index("text")))
                yield batch.filter(pa.array(s < POINT))

    return docs.mapInArrow(scan, kept)
