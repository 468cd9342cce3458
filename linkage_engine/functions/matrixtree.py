"""Tree of a block under squared Euclidean weights by matrix products, where the dimensions are too many for boxes.

A first tree joins each point to near ones of the tiles around it.  Its dendrogram's leaves, the larger part first, are the
order of the points: the largest step between two places is the height at which that tree joins the two points, and a pair
that is heavier closes a cycle of lighter edges.  So all pairs are weighed once, a tile of pairs at a time, in single
precision with a bound of its error; only those that are not heavier are weighed again as the other kernels do, and thinned to a forest.
Edges are ordered by (weight, smaller id, larger id) as everywhere, so the tree is that of the other kernels.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

from linkage_engine.functions.kernels import Edges, Forest, boruvka, prim_bipartite, prim_complete

#: Points of a tile, tiles around one for the first tree, and links of a point to them.
TILE, NEAR, FEW = 1024, 16, 4
#: Points that link the parts of the first tree, and the largest steps that no tile goes across.
LINKING, STEPS = 4096, 64
#: Where more than this share of the pairs, of at least so many, is left to be weighed again, a better first tree is needed or the plain kernel.
#: It is tried so often, each time from the tree of what was seen before.
SHARE, AT_LEAST, TURNS = 0.04, 1 << 23, 2


def _compact(x: np.ndarray, at: np.ndarray) -> list[np.ndarray]:
    """Points in tiles by cuts at the median of the widest dimension."""
    out, left = [], [at]
    while left:
        at = left.pop()
        if len(at) <= TILE:
            out.append(at)
            continue
        part = x[:, at]
        at = at[np.argpartition(part[np.ptp(part, axis=1).argmax()], len(at) // 2)]
        left += [at[len(at) // 2 :], at[: len(at) // 2]]
    return out


class _Tiles:
    """Tiles of points with their boxes."""

    def __init__(self, x: np.ndarray, tiles: list[np.ndarray]):
        self.x, self.at = x, tiles
        self.lo = np.stack([x[:, t].min(axis=1) for t in tiles], axis=1)
        self.hi = np.stack([x[:, t].max(axis=1) for t in tiles], axis=1)

    def gaps(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """How far each tile lies from a box, by dimension."""
        return np.maximum(np.maximum(self.lo - hi[:, None], lo[:, None] - self.hi), 0.0)


class _Weigh:
    """Weights of the points of a tile to those of others, in single precision and units of ``unit`` squared."""

    def __init__(self, x: np.ndarray, at: np.ndarray, unit: float):
        self.x, self.unit = x, unit
        self.mid = x[:, at].mean(axis=1)[:, None]
        own = ((x[:, at] - self.mid) / unit).astype(np.float32)
        square = np.einsum("ij,ij->j", own, own)
        self.own, self.most = np.concatenate([-2 * own, square[None], np.ones_like(square)[None]]).T.copy(), float(square.max())

    def to(self, at: np.ndarray) -> tuple[np.ndarray, float]:
        """The weights, and a bound of their error."""
        other = np.empty((len(self.x) + 2, len(at)), np.float32)
        other[:-2] = (self.x[:, at] - self.mid) / self.unit
        other[-2] = 1
        np.einsum("ij,ij->j", other[:-2], other[:-2], out=other[-1])
        error = (4 * len(self.x) + 32) * 2.0**-24 * (self.most + float(other[-1].max())) + 1e-36
        return self.own @ other, error


class _Steps:
    """Leaves of the dendrogram of a tree over the points 0 .. n - 1, the larger part first, and the largest step between two."""

    def __init__(self, n: int, u: np.ndarray, v: np.ndarray, w: np.ndarray):
        at = np.lexsort((v, u, w))
        up, size, after, last, step = list(range(n)), [1] * n, [-1] * n, list(range(n)), [0.0] * n
        for a, b, h in zip(u[at].tolist(), v[at].tolist(), w[at].tolist()):
            while up[a] != a:
                up[a] = a = up[up[a]]
            while up[b] != b:
                up[b] = b = up[up[b]]
            if size[a] < size[b]:
                a, b = b, a
            up[b] = a  # a part's first leaf is its root
            size[a] += size[b]
            after[last[a]], last[a], step[b] = b, last[b], h
        leaf, order = next(i for i in range(n) if up[i] == i), []
        while leaf >= 0:
            order.append(leaf)
            leaf = after[leaf]
        self.order = np.array(order)
        self.step = np.array(step)[self.order]
        self.table = [self.step]
        while 2 << (len(self.table) - 1) <= n:
            low = self.table[-1]
            half = 1 << (len(self.table) - 1)
            self.table.append(np.maximum(low[:-half], low[half:]))

    def between(self, p: np.ndarray, q: np.ndarray) -> np.ndarray:
        """The largest step from place p up to a later place q; 0 if they are one."""
        wide = q - p
        out = np.zeros(len(wide))
        level = np.frexp(np.maximum(wide, 1))[1] - 1
        for k in np.unique(level):
            on = np.flatnonzero((level == k) & (wide > 0))
            out[on] = np.maximum(self.table[k][p[on] + 1], self.table[k][q[on] + 1 - (1 << int(k))])
        return out


def _first(x: np.ndarray, sides: list[np.ndarray], dist: Callable, unit: float) -> Edges | None:
    """A spanning tree of light edges, or nothing if near points make too many parts."""
    n, zero = x.shape[1], np.zeros(len(x))
    tiles = [_Tiles(x, _compact(x, s)) for s in sides]
    a, b = [], []
    for own, other in ([(tiles[0], tiles[0])] if len(sides) == 1 else [tiles, tiles[::-1]]):
        for k, at in enumerate(own.at):
            weigh = _Weigh(x, at, unit)
            gap = (other.gaps(own.lo[:, k], own.hi[:, k]) / unit) ** 2
            apart = ((other.lo + other.hi - (own.lo[:, k] + own.hi[:, k])[:, None]) / unit) ** 2
            near = np.lexsort((apart.sum(axis=0), gap.sum(axis=0)))[:NEAR]
            best, to = [], []
            for far, j in enumerate(near):
                w, _ = weigh.to(other.at[j])
                if own is other and j == k:
                    np.fill_diagonal(w, np.inf)
                for _ in range(FEW if far < FEW else 1):
                    low = w.argmin(axis=1)
                    best.append(w[np.arange(len(at)), low])
                    to.append(other.at[j][low])
                    w[np.arange(len(at)), low] = np.inf
            best, to = np.stack(best), np.stack(to)
            few = np.argpartition(best, FEW - 1, axis=0)[:FEW] if len(best) > FEW else np.broadcast_to(np.arange(len(best))[:, None], best.shape)
            a.append(np.broadcast_to(at, few.shape).ravel())
            b.append(np.take_along_axis(to, few, axis=0).ravel())
    a, b = np.concatenate(a), np.concatenate(b)
    a, b = np.minimum(a, b)[a != b], np.maximum(a, b)[a != b]
    u, v, w = boruvka(a, b, dist(zero, x[:, a] - x[:, b]))
    if len(u) < n - 1:
        part = np.arange(n)
        while True:
            low = np.minimum(part[u], part[v])
            new = part.copy()
            np.minimum.at(new, part[u], low)
            np.minimum.at(new, part[v], low)
            new = new[new]
            if (new == part).all():
                break
            part = new
        part = np.unique(part, return_inverse=True)[1]
        count = int(part.max()) + 1
        if count * len(sides) > LINKING:
            return None
        some = [s[_spread(part[s], LINKING // (count * len(sides)))] for s in sides]
        link = prim_complete(some[0], x[:, some[0]], dist) if len(some) == 1 else prim_bipartite(some[0], x[:, some[0]], some[1], x[:, some[1]], dist)
        u, v, w = boruvka(*map(np.concatenate, zip((u, v, w), link)))
    return (u, v, w) if len(u) == n - 1 else None


def _spread(part: np.ndarray, most: int) -> np.ndarray:
    """Up to ``most`` places of each part, evenly far from each other."""
    at = np.argsort(part, kind="stable")
    first = np.flatnonzero(np.append(True, np.diff(part[at]) > 0))
    size = np.diff(np.append(first, len(at)))
    return np.concatenate([at[f + np.unique(np.linspace(0, k - 1, min(k, most)).astype(np.int64))] for f, k in zip(first, size)])


def matrix_tree(ids: np.ndarray, points: np.ndarray, side: np.ndarray | None, dist: Callable) -> Edges | None:
    """(u, v, w) of the tree of the complete graph, or with ``side`` (0 or 1) of the edges between both sides.

    Nothing where too many pairs are about as light as the heights at which the first tree joins them, as with equal points, or with two
    sides that lie apart.
    """
    by = np.argsort(ids, kind="stable")
    ids, x = ids[by], points[:, by]  # places are in the order of ids
    n = len(ids)
    unit = float(np.ptp(x, axis=1).max()) if n else 0.0
    sides = [np.arange(n)] if side is None else [np.flatnonzero(side[by] == k) for k in (0, 1)]
    if n < 2 or min(map(len, sides)) == 0 or not 1e-100 < unit < 1e100:
        return None
    tree = _first(x, sides, dist, unit)
    for turn in range(TURNS if tree else 0):
        tree, whole = _lighter(x, sides, tree, dist, unit, turn)
        if whole:
            return ids[tree[0]], ids[tree[1]], tree[2]
    return None


def _lighter(x: np.ndarray, sides: list[np.ndarray], tree: Edges, dist: Callable, unit: float, turn: int) -> tuple[Edges, bool]:
    """A tree over the places of all points from a first one and all pairs that are not heavier than it joins them; if they
    are too many, from some of them, and not the last one."""
    n, zero, whole = x.shape[1], np.zeros(len(x)), len(sides) == 1
    steps = _Steps(n, *tree)
    place = np.empty(n, np.int64)
    place[steps.order] = np.arange(n)
    ends = np.sort(np.argpartition(steps.step, -min(STEPS, n))[-min(STEPS, n) :])
    own = []
    for s in sides:
        at = s[np.argsort(place[s])]
        cut = np.unique(np.searchsorted(place[at], ends))
        runs = [r for r in np.split(at, cut) if len(r)]
        own.append(_Tiles(x, [t for r in runs for t in np.array_split(r, -(-len(r) // TILE))]))
    left, right = own[0], own[-1]
    ahead, behind = (np.array([place[t[k]] for t in right.at]) for k in (0, -1))
    forest = Forest(boruvka)
    forest.add(*tree)
    seen = again = 0
    for k in np.random.default_rng(turn).permutation(len(left.at)):
        at = left.at[k]
        weigh = _Weigh(x, at, unit)
        bound = steps.between(np.minimum(ahead, place[at[0]]), np.maximum(behind, place[at[-1]]))
        close = dist(zero, right.gaps(left.lo[:, k], left.hi[:, k])) <= bound
        for j in np.flatnonzero(close):
            if whole and j < k:
                continue
            to = right.at[j]
            w, error = weigh.to(to)
            flat = np.flatnonzero(w.ravel() <= np.float32(bound[j] / unit**2 * (1 + 1e-6) + error))
            seen += w.size
            if not len(flat):
                continue
            a, b = at[flat // len(to)], to[flat % len(to)]
            light = w.ravel()[flat]
            p, q = place[a], place[b]
            most = steps.between(np.minimum(p, q), np.maximum(p, q))
            on = np.flatnonzero((light <= most / unit**2 * (1 + 1e-6) + error) & ((p < q) if whole and j == k else True))
            a, b, most = a[on], b[on], most[on]
            w = dist(zero, x[:, a] - x[:, b])
            on = np.flatnonzero(w <= most)
            a, b = a[on], b[on]
            forest.add(np.minimum(a, b), np.maximum(a, b), w[on])
            again += len(flat)
            if seen > AT_LEAST and again > SHARE * seen:
                return forest.settle(), False
    return forest.settle(), True
