"""Token ids of whole texts by a public tokenizer, each different word encoded once.

The tokenizer must lower-case ASCII, drop white space and never join pieces across it or before closing
punctuation, so that a text's ids are those of its words in order; ``word_ids`` holds that against
probe texts and refuses another tokenizer.  Words are looked up in a cache of the worker process; its
bound is ``CACHE_WORDS`` and it is emptied when it is full.
"""

from __future__ import annotations

import os

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CACHE_WORDS = 800_000
_TRAIL = ".,;:!?"
_caches: dict[str, "WordIds"] = {}


def _empty() -> None:
    for cache in _caches.values():
        if len(cache.words):
            cache.clear()


def default_path() -> str:
    from linkage_engine import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def _spread(first: np.ndarray, count: np.ndarray) -> np.ndarray:
    """Positions first[i] .. first[i]+count[i]-1 of all runs, one after the other."""
    total = int(count.sum())
    return np.repeat(first - (np.cumsum(count) - count), count) + np.arange(total)


class WordIds:
    """Ids of words, encoded on first sight."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.mark = self.tok.token_to_id("<|endoftext|>")
        if self.tok.encode("word<|endoftext|>word<|endoftext|>", add_special_tokens=False).ids.count(self.mark) != 2:
            raise ValueError(f"{path}: words are encoded between <|endoftext|> marks, which it does not have")
        self.clear()

    def clear(self) -> None:
        from linkage_engine.llm.words import WordTable

        self.words = WordTable(pa.large_string())
        self.off = np.zeros(1, dtype=np.int64)
        self.ids = np.zeros(0, dtype=np.uint32)

    def _encode(self, new: pa.Array) -> None:
        texts = new.to_pylist()
        odd = [i for i, t in enumerate(texts) if "<|" in t or not t]
        plain = [t if "<|" not in t else "" for t in texts]
        size = np.zeros(len(texts), dtype=np.int64)
        found = []
        for a in range(0, len(plain), 4096):
            enc = self.tok.encode("<|endoftext|>".join(plain[a : a + 4096]) + "<|endoftext|>", add_special_tokens=False)
            ids = np.array(enc.ids, dtype=np.uint32)
            stop = np.flatnonzero(ids == self.mark)
            size[a : a + 4096] = np.diff(np.append(-1, stop)) - 1
            found.append(ids[ids != self.mark])
        flat = np.concatenate(found) if found else np.zeros(0, np.uint32)
        if any(texts[i] for i in odd):
            parts = np.split(flat, np.cumsum(size)[:-1])
            for i in odd:
                parts[i] = np.array(self.tok.encode(texts[i], add_special_tokens=False).ids, dtype=np.uint32)
                size[i] = len(parts[i])
            flat = np.concatenate(parts).astype(np.uint32)
        self.words.add(new)
        self.off = np.concatenate([self.off, self.off[-1] + np.cumsum(size)])
        self.ids = np.concatenate([self.ids, flat])

    def lookup(self, words: pa.Array) -> np.ndarray:
        """Cache positions of different words."""
        if len(self.words) + len(words) > CACHE_WORDS:
            self.clear()
        at = self.words.find(words)
        new = np.flatnonzero(at < 0)
        if len(new):
            at[new] = len(self.words) + np.arange(len(new))
            self._encode(words.take(pa.array(new)))
        return at

    def of_words(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For different words: (first, count) of a main part and of a closing
        punctuation run, as positions in ``ids``; shape (2, n) each, and the ids."""
        low = pc.if_else(pc.match_substring(words, "<|"), words, pc.ascii_lower(words))
        core = pc.ascii_rtrim(low, _TRAIL)
        cut = pc.match_substring_regex(core, "[a-z0-9à-öø-ÿ]$")
        cut = pc.and_(cut, pc.invert(pc.match_substring(low, "<|")))
        core = pc.if_else(cut, core, low)
        tail = pc.binary_slice(low.cast(pa.large_binary()), 0, 0).cast(pa.large_string()) if not len(low) else None
        if tail is None:
            size = np.asarray(pc.binary_length(core), dtype=np.int64)
            full = np.asarray(pc.binary_length(low), dtype=np.int64)
            data = np.frombuffer(low.buffers()[2], dtype=np.uint8)
            begin = np.frombuffer(low.buffers()[1], dtype=np.int64)[low.offset : low.offset + len(low)] + size
            off = np.append(0, np.cumsum(full - size))
            tail = pa.Array.from_buffers(pa.large_string(), len(low), [None, pa.py_buffer(off.astype(np.int64)), pa.py_buffer(data[_spread(begin, full - size)])])
        both = pa.concat_arrays([core, tail]).dictionary_encode()
        known = self.lookup(both.dictionary)[np.asarray(both.indices, dtype=np.int64)]
        first, count = self.off[known], self.off[known + 1] - self.off[known]
        return first.reshape(2, -1), count.reshape(2, -1), self.ids


#: Texts on which the ids by words must be the tokenizer's own.
PROBES = (
    "Hello, World!! It's 12a; don't STOP... (x) [y]", "É naïve   café ÀÖ ß œuvre\tx\x0by\r\nz", "a.b,c d;e f: g? h! i", "\U0001f600 mixed-case CamelCase snake_case 3.14 1,000",
    "word", "WORD", " word ", "word.", "word .", "words,words", "...", "!?", "<|x|>",
)


def word_ids(path: str) -> WordIds:
    """The cache of a tokenizer; one that words alone cannot stand for is refused."""
    from linkage_engine.llm.words import CACHES

    CACHES["tokens"] = _empty
    if path not in _caches:
        cache = _caches[path] = WordIds(path)
        ids, off = Encoded(pa.array(PROBES, pa.large_string()), path).ids()
        for k, text in enumerate(PROBES):
            if ids[off[k] : off[k + 1]].tolist() != cache.tok.encode(text, add_special_tokens=False).ids:
                del _caches[path]
                raise ValueError(f"{path}: {text!r} has other ids than its words; only tokenizers that work word by word can be used")
    return _caches[path]


class Encoded:
    """Token ids of the rows of one Arrow string column."""

    def __init__(self, col: pa.Array, path: str):
        from linkage_engine.llm.words import Words

        self.words = Words(col)
        coded = self.words.arrow().cast(pa.large_string()).dictionary_encode()
        self.codes = np.asarray(coded.indices, dtype=np.int64)
        self.dictionary = coded.dictionary
        self._first, self._count, self._ids = word_ids(path).of_words(self.dictionary)
        per = self._count.sum(axis=0)[self.codes]
        total = np.zeros(len(per) + 1, dtype=np.int64)
        np.cumsum(per, out=total[1:])
        self.size = np.diff(total[self.words.rows])

    def ids(self) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all rows, offsets by row)."""
        first = self._first[:, self.codes].T.ravel()
        count = self._count[:, self.codes].T.ravel()
        off = np.zeros(len(self.size) + 1, dtype=np.int64)
        np.cumsum(self.size, out=off[1:])
        return self._ids[_spread(first, count)], off
