"""Jaccard weights of one set to all sets of a side of a block, by what its words have in common with them.

Words are numbers.  A word in many sets is a row of a matrix of bytes, added up over the sets; the others have lists of
the sets that hold them.  No set is held as a Python object.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

#: Words of a side that get a row of bytes, and the share of its sets that hold such a word.
ROWS, SHARE, AT_ONCE = 1024, 1 / 64, 1 << 20


class _Side:
    def __init__(self, code: np.ndarray, place: np.ndarray, n: int, words: int):
        at = np.argsort(code, kind="stable")
        held = np.bincount(code, minlength=words)
        self.n, self.lists, self.cut = n, place[at], np.append(0, np.cumsum(held))
        often = np.flatnonzero(held > max(1, n * SHARE))
        often = often[np.argsort(-held[often], kind="stable")[:ROWS]]
        self.row = np.full(words, -1, np.int32)
        self.row[often] = np.arange(len(often))
        self.bytes = np.zeros((len(often), n), np.uint8)
        for line, c in zip(self.bytes, often):
            line[self.lists[self.cut[c] : self.cut[c + 1]]] = 1

    def common(self, code: np.ndarray) -> np.ndarray:
        """Words of a set that each set of this side has too."""
        row = self.row[code]
        out = np.zeros(self.n, np.int64)
        often = row[row >= 0]
        for a in range(0, len(often), 255):  # as many as a byte counts
            some = np.zeros(self.n, np.uint8)
            for r in often[a : a + 255]:
                some += self.bytes[r]
            out += some
        rare = code[row < 0]
        if len(rare):
            out += np.bincount(np.concatenate([self.lists[a:b] for a, b in zip(self.cut[rare], self.cut[rare + 1])]), minlength=self.n)
        return out


def indexed(ids: np.ndarray, side: np.ndarray, size: np.ndarray, words: list[np.ndarray]) -> tuple[dict[int, tuple[np.ndarray, np.ndarray]], Callable]:
    """Sides (ids, numbers of their sets) and the kernel over such numbers; ``words`` holds the sets one after the other,
    in parts that are used up."""
    every = np.sort(np.concatenate(words))
    again = every[1:] == every[:-1]
    names = every[:-1][again & np.append(True, ~again[:-1])] if len(again) else every[:0]  # a word of one set is common to none
    del every, again
    codes = []
    while words:  # a part goes as it is numbered
        part = words.pop(0)
        codes.append(np.full(len(part), -1, np.int32))
        for a in range(0, len(part) if len(names) else 0, AT_ONCE):
            some = part[a : a + AT_ONCE]
            at = np.minimum(np.searchsorted(names, some), len(names) - 1)
            codes[-1][a : a + AT_ONCE] = np.where(names[at] == some, at, -1)
        del part
    code = np.concatenate(codes)
    del codes
    row = np.repeat(np.arange(len(ids), dtype=np.int32), size)[code >= 0]
    code = code[code >= 0]
    start = np.append(0, np.cumsum(np.bincount(row, minlength=len(ids))))
    place, index, sides = np.empty(len(ids), np.int32), {}, {}
    for s in np.unique(side):
        own = np.flatnonzero(side == s)
        place[own] = np.arange(len(own))
        on = side[row] == s
        index[s] = _Side(code[on], place[row[on]], len(own), len(names))
        sides[int(s)] = (ids[own], own[None, :].astype(np.int64))

    def kernel(x: np.ndarray, many: np.ndarray) -> np.ndarray:
        i, j = int(x[0]), many[0]
        if not len(j):
            return np.zeros(0)
        both = index[side[j[0]]].common(code[start[i] : start[i + 1]])[place[j]]
        union = size[i] + size[j] - both
        return (1_000_000 - np.where(union > 0, 1_000_000 * both // np.maximum(union, 1), 1_000_000)).astype(np.float64)

    return sides, kernel
