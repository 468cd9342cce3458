"""Tree of a point set without all its distances: Boruvka rounds over a binary tree of boxes.

Points are cut at medians of the widest dimension; a box bounds the distances to its points, so for metrics of coordinate
differences (``Metric.box``) pairs of boxes that are farther apart than the best known edge of every component in them
are left out, and so are those within one component.  Edges are ordered by (weight, smaller id, larger id) as everywhere,
and a bound only rules out what is strictly farther, so the tree is that of the other kernels.

Before the rounds, all edges up to some small heights are listed and thinned to a forest as they come: near neighbours are
measured once, and the rounds are left with the few components that lie apart.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

from linkage_engine.functions.kernels import Forest, boruvka

#: Points of a leaf, pairs of points that are measured at once, and how often a search looks at its bounds anew.
LEAF, AT_ONCE, PASSES = 16, 1 << 17, 16
#: Pairs of nodes that are held at once, some 24 bytes each.
MOST_PAIRS = 1 << 22
#: Heights up to which edges are listed: quantiles, over some points, of the weight to the neighbour of a rank; a height
#: at which more pairs of leaves are near, per leaf, is left to the rounds.
SOME, RANK, SHARES, PER_LEAF = 64, 8, (0.1, 0.3, 0.5, 0.7, 0.9), 128


class _Boxes:
    """Points in the order of the leaves; ``cut[t]`` begins the nodes of level t, whose boxes are ``lo[t]`` and ``hi[t]``."""

    def __init__(self, x: np.ndarray):
        n = x.shape[1]
        self.depth = depth = max(0, int(np.ceil(np.log2(max(1, n) / LEAF))))
        self.cut = [n * np.arange((1 << t) + 1) // (1 << t) for t in range(depth + 1)]
        at = np.arange(n)
        for t in range(depth):
            cut = self.cut[t]
            wide = np.stack([np.maximum.reduceat(r[at], cut[:-1]) - np.minimum.reduceat(r[at], cut[:-1]) for r in x]).argmax(axis=0)
            node = np.repeat(np.arange(1 << t), np.diff(cut))
            at = at[np.lexsort((x[wide[node], at], node))]
        self.order, self.x = at, np.ascontiguousarray(x[:, at])
        self.lo = self._up(np.stack([np.minimum.reduceat(r, self.cut[depth][:-1]) for r in self.x]), np.minimum)
        self.hi = self._up(np.stack([np.maximum.reduceat(r, self.cut[depth][:-1]) for r in self.x]), np.maximum)
        first, size = self.cut[depth][:-1], np.diff(self.cut[depth])
        step = np.arange(size.max())[:, None]
        self.rows = first + np.where(step < size, step, 0)  # places of each leaf; a shorter one repeats its first

    @staticmethod
    def _up(leaves: np.ndarray, f: np.ufunc) -> list[np.ndarray]:
        """Values of all levels from those of the leaves."""
        out = [leaves]
        while out[-1].shape[-1] > 1:
            out.append(f(out[-1][..., ::2], out[-1][..., 1::2]))
        return out[::-1]

    def spread(self, values: np.ndarray, f: np.ufunc) -> list[np.ndarray]:
        return self._up(f.reduceat(values, self.cut[self.depth][:-1]), f)


class _Round:
    """One search: for each component its smallest edge to another one."""

    def __init__(self, tree: _Boxes, comp: np.ndarray, dist: Callable, height: float):
        self.tree, self.comp, self.dist = tree, comp, dist
        self.best = np.full(int(comp.max()) + 1, height)  # no edge above it is wanted
        self.low, self.high = tree.spread(comp, np.minimum), tree.spread(comp, np.maximum)
        self.zero = np.zeros(len(tree.x))
        self.found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []

    def mixed(self, t: int, p: np.ndarray, q: np.ndarray) -> np.ndarray:
        """Pairs of nodes that do not lie in one component."""
        return np.minimum(self.low[t][p], self.low[t][q]) != np.maximum(self.high[t][p], self.high[t][q])

    def apart(self, t: int, p: np.ndarray, q: np.ndarray) -> np.ndarray:
        lo, hi = self.tree.lo[t], self.tree.hi[t]
        return self.dist(self.zero, np.maximum(np.maximum(lo[:, p] - hi[:, q], lo[:, q] - hi[:, p]), 0.0))

    def bounds(self) -> list[np.ndarray]:
        """Largest weight that a component of a node still looks for."""
        return self.tree.spread(self.best[self.comp], np.maximum)

    def guess(self, t: int, p: np.ndarray, q: np.ndarray) -> None:
        """Weights of a pair of points of each pair of nodes, as bounds."""
        mid = (self.tree.cut[t][:-1] + self.tree.cut[t][1:]) // 2
        a, b = mid[p], mid[q]
        on = self.comp[a] != self.comp[b]
        a, b = a[on], b[on]
        w = self.dist(self.zero, self.tree.x[:, a] - self.tree.x[:, b])
        np.minimum.at(self.best, self.comp[a], w)
        np.minimum.at(self.best, self.comp[b], w)

    def pays(self, pairs: int) -> bool:
        """Whether so many more pairs of leaves are measured."""
        return True

    def measure(self, p: np.ndarray, q: np.ndarray) -> None:
        """Pairs of leaves, as the search takes them."""
        self.compare(p, q)

    def compare(self, p: np.ndarray, q: np.ndarray) -> None:
        """All pairs of points of pairs of leaves; keeps those that are the best of either component.

        Pairs of leaves lie along the last axis, so that numpy's loops are long.
        """
        tree, comp = self.tree, self.comp
        a, b = tree.rows[:, p], tree.rows[:, q]
        ca, cb = comp[a], comp[b]
        diff = np.empty((len(tree.x), len(a), len(b), len(p)))
        for row, x in zip(diff, tree.x):
            np.subtract(x[a][:, None, :], x[b][None, :, :], out=row)
        w = self.dist(self.zero, diff.reshape(len(diff), -1)).reshape(diff.shape[1:])
        np.copyto(w, np.inf, where=ca[:, None, :] == cb[None, :, :])
        low_a, low_b = w.min(axis=1), w.min(axis=0)
        np.minimum.at(self.best, ca.ravel(), low_a.ravel())
        np.minimum.at(self.best, cb.ravel(), low_b.ravel())
        i, k = np.nonzero((low_a == self.best[ca]) & (low_a < np.inf))
        r, j = np.nonzero(w[i, :, k] == low_a[i, k][:, None])
        self.found.append((low_a[i, k][r], a[i, k][r], b[j, k[r]]))
        j, k = np.nonzero((low_b == self.best[cb]) & (low_b < np.inf))
        r, i = np.nonzero(w[:, j, k].T == low_b[j, k][:, None])
        self.found.append((low_b[j, k][r], a[i, k[r]], b[j, k][r]))

    def batches(self, p: np.ndarray, q: np.ndarray):
        step = max(1, AT_ONCE // len(self.tree.rows) ** 2)
        for a in range(0, len(p), step):
            yield p[a : a + step], q[a : a + step]

    def run(self) -> None:
        deep = self.tree.depth
        leaf = np.arange(1 << deep)
        for shift in range(1 << min(deep, 2)):  # a first bound from the leaves around
            other = leaf ^ shift
            p = leaf[leaf <= other]
            p = p[self.mixed(deep, p, p ^ shift)]
            for x, y in self.batches(p, p ^ shift):
                self.measure(x, y)
        root = np.zeros(1, np.int64)
        self.descend(0, root, root)

    def descend(self, t: int, p: np.ndarray, q: np.ndarray) -> None:
        """Pairs of nodes of level t down to the leaves; many at once are taken in parts, one after the other."""
        deep = self.tree.depth
        while True:
            keep = self.mixed(t, p, q)
            p, q = p[keep], q[keep]
            self.guess(t, p, q)
            least, most = self.apart(t, p, q), self.bounds()[t]
            keep = least <= np.maximum(most[p], most[q])
            p, q, least = p[keep], q[keep], least[keep]
            if t == deep:
                break
            t += 1
            same = p[p == q]
            a, b = p[p != q], q[p != q]
            p = np.concatenate([2 * same, 2 * same, 2 * same + 1, 2 * a, 2 * a, 2 * a + 1, 2 * a + 1])
            q = np.concatenate([2 * same, 2 * same + 1, 2 * same + 1, 2 * b, 2 * b + 1, 2 * b, 2 * b + 1])
            if len(p) > MOST_PAIRS:
                for x, y in zip(np.array_split(p, 8), np.array_split(q, 8)):
                    self.descend(t, x, y)
                return
        if not self.pays(len(p)):
            return
        # The nearest first, so that the rest is ruled out before it is measured.
        fresh = p >> min(deep, 2) != q >> min(deep, 2)
        at = np.flatnonzero(fresh)[np.argsort(least[fresh], kind="stable")]
        for some in np.array_split(at, PASSES):
            most = self.bounds()[deep]
            some = some[least[some] <= np.maximum(most[p[some]], most[q[some]])]
            for x, y in self.batches(p[some], q[some]):
                self.measure(x, y)

    def picked(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(weight, place, place) of the smallest edge of each component."""
        w, a, b = (np.concatenate(x) for x in zip(*self.found)) if self.found else (np.zeros(0), np.zeros(0, np.int64), np.zeros(0, np.int64))
        ca, cb = self.comp[a], self.comp[b]
        on = (w == self.best[ca]) | (w == self.best[cb])
        w, a, b, ca, cb = (x[on] for x in (w, a, b, ca, cb))
        at = np.lexsort((np.maximum(ids[a], ids[b]), np.minimum(ids[a], ids[b]), w))
        w, a, b, ca, cb = (x[at] for x in (w, a, b, ca, cb))
        first = np.full(len(self.best), len(w))
        np.minimum.at(first, ca, np.arange(len(w)))
        np.minimum.at(first, cb, np.arange(len(w)))
        pick = np.unique(first[first < len(w)])
        return w[pick], a[pick], b[pick]


class _Below(_Round):
    """A search for all edges between components up to a height."""

    def __init__(self, tree: _Boxes, comp: np.ndarray, dist: Callable, height: float, names: np.ndarray, forest: Forest):
        super().__init__(tree, comp, dist, height)
        self.height, self.names, self.forest = height, names, forest
        self.size = np.diff(tree.cut[tree.depth])
        self.pairs, self.whole = 0, True

    def pays(self, pairs: int) -> bool:
        self.pairs += pairs
        self.whole = self.pairs <= PER_LEAF << self.tree.depth
        return self.whole

    def guess(self, t: int, p: np.ndarray, q: np.ndarray) -> None:
        """The height is the bound."""

    def compare(self, p: np.ndarray, q: np.ndarray) -> None:
        """Points of the first leaf that are near the second one's box, with the second one's points."""
        x, lo, hi = self.tree.x, self.tree.lo[-1][:, None, q], self.tree.hi[-1][:, None, q]
        a = self.tree.rows[:, p]
        gap = np.maximum(np.maximum(lo - x[:, a], x[:, a] - hi), 0.0)
        near = self.dist(self.zero, gap.reshape(len(x), -1)).reshape(a.shape) <= self.height
        i, k = np.nonzero(near & (np.arange(len(a))[:, None] < self.size[p]))
        a, b = a[i, k], self.tree.rows[:, q[k]]
        w = self.dist(self.zero, (x[:, None, a] - x[:, b]).reshape(len(x), -1)).reshape(b.shape)
        j, k = np.nonzero((w <= self.height) & (self.comp[a] != self.comp[b]))
        u, v = self.names[a[k]], self.names[b[j, k]]
        self.forest.add(np.minimum(u, v), np.maximum(u, v), w[j, k])


def _lightest(tree: _Boxes, names: np.ndarray, dist: Callable, height: float) -> tuple[tuple[np.ndarray, np.ndarray, np.ndarray], np.ndarray]:
    """All edges of the tree up to some height, and the components that they make."""
    n = len(names)
    comp, forest, by_name = np.arange(n), Forest(boruvka), np.argsort(names)
    some = np.unique(np.linspace(0, n - 1, SOME).astype(np.int64))
    ranked = [np.partition(dist(tree.x[:, i], tree.x), min(RANK, n - 1))[min(RANK, n - 1)] for i in some]
    heights = np.unique(np.minimum(np.quantile(ranked, SHARES, method="lower"), height)).tolist()
    light, last = forest.tree, heights[0]
    while heights:
        h = heights[0]
        if h > 3 * last > 0:  # no large step over points that lie closer than those before
            h = 3 * last
        else:
            heights.pop(0)
        search = _Below(tree, comp, dist, h, names, forest)
        search.run()
        if not search.whole:
            break
        light, last = forest.settle(), h
        comp = _joined(np.arange(n), *(by_name[np.searchsorted(names, c, sorter=by_name)] for c in light[:2]))
    return light, comp


def _joined(comp: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Components after the links between points a and b, numbered from 0."""
    root = np.arange(int(comp.max()) + 1)
    ca, cb = comp[a], comp[b]
    while True:
        low = np.minimum(root[ca], root[cb])
        new = root.copy()
        np.minimum.at(new, root[ca], low)
        np.minimum.at(new, root[cb], low)
        new = new[new]
        if (new == root).all():
            return np.unique(root, return_inverse=True)[1].reshape(-1)[comp]
        root = new


def box_tree(ids: np.ndarray, points: np.ndarray, dist: Callable, height: float = np.inf) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(u, v, w) of the tree of the complete graph, or of its edges up to ``height``; ``dist`` is the kernel of a metric
    of coordinate differences.  Equal points meet in the smallest id first: their zero edges to it precede all others."""
    at = np.argsort(ids, kind="stable")
    ids, points = ids[at], points[:, at]
    if len(ids) < 2:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    order = np.lexsort((np.arange(len(ids)), *points))
    new = np.append(True, (points[:, order[1:]] != points[:, order[:-1]]).any(axis=0))
    head = np.maximum.accumulate(np.where(new, np.arange(len(ids)), 0))
    twin = ~new
    out = [(ids[order[head[twin]]], ids[order[twin]], np.zeros(int(twin.sum())))]
    tree = _Boxes(points[:, order[new]])
    names = ids[order[new]][tree.order]
    light, comp = _lightest(tree, names, dist, height)
    out.append(light)
    while comp.max() > 0:
        search = _Round(tree, comp, dist, height)
        search.run()
        w, a, b = search.picked(names)
        if not len(w):
            break
        out.append((np.minimum(names[a], names[b]), np.maximum(names[a], names[b]), w))
        comp = _joined(comp, a, b)
    return tuple(np.concatenate(x) for x in zip(*out))


class _Crossing(_Round):
    """A search between two sides: within a side, the best edges are those of its own tree."""

    def __init__(self, tree: _Boxes, comp: np.ndarray, dist: Callable, sides: list[np.ndarray], own: tuple[np.ndarray, np.ndarray, np.ndarray]):
        super().__init__(tree, comp, dist, np.inf)
        self.sides = sides
        w, a, b = own
        np.minimum.at(self.best, comp[a], w)
        np.minimum.at(self.best, comp[b], w)
        self.found.append(own)

    def mixed(self, t: int, p: np.ndarray, q: np.ndarray) -> np.ndarray:
        one = self.sides[t][p] | self.sides[t][q]
        return (one == 3) & super().mixed(t, p, q)


def cross_tree(ids: np.ndarray, points: np.ndarray, side: np.ndarray, u: np.ndarray, v: np.ndarray, w: np.ndarray, dist: Callable) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(u, v, w): with the edges ``u, v, w`` of the own trees of both sides (0 and 1), all edges of the tree of their union.

    The smallest edge by which a component leaves itself within a side is one of that side's tree, so only edges between
    the sides are searched, no farther than those.
    """
    at = np.argsort(ids, kind="stable")
    ids, points, side = ids[at], points[:, at], side[at].astype(np.int64)
    if not len(ids) or side.min() == side.max():
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    order = np.lexsort((np.arange(len(ids)), *points))
    new = np.append(True, (points[:, order[1:]] != points[:, order[:-1]]).any(axis=0))
    head = order[np.maximum.accumulate(np.where(new, np.arange(len(ids)), 0))]
    over = side[order] != side[head]
    out = [(ids[head[over]], ids[order[over]], np.zeros(int(over.sum())))]  # equal points of both sides
    tree = _Boxes(points[:, order[new]])
    place = np.empty(len(tree.order), np.int64)
    place[tree.order] = np.arange(len(tree.order))
    spot = np.empty(len(ids), np.int64)
    spot[order] = place[np.cumsum(new) - 1]  # where each point lies in the tree of boxes
    names = ids[order[new]][tree.order]
    has = np.zeros(len(names), np.int64)
    np.bitwise_or.at(has, spot, 1 << side)
    sides = tree.spread(has, np.bitwise_or)
    a, b = (spot[np.searchsorted(ids, x)] for x in (u, v))
    apart = a != b
    a, b, w = a[apart], b[apart], w[apart].astype(np.float64)
    gap = np.maximum(*(points[:, side == k].min(axis=1) - points[:, side == 1 - k].max(axis=1) for k in (0, 1)))
    light = w < dist(np.zeros(len(points)), np.maximum(gap, 0.0)[:, None])[0]  # than any edge between the sides
    comp = _joined(np.arange(len(names)), a[light], b[light])
    while comp.max() > 0:
        on = comp[a] != comp[b]
        a, b, w = a[on], b[on], w[on]
        search = _Crossing(tree, comp, dist, sides, (w, a, b))
        search.run()
        pw, pa, pb = search.picked(names)
        if not len(pw):
            break
        cross = (has[pa] | has[pb]) == 3
        out.append((np.minimum(names[pa], names[pb])[cross], np.maximum(names[pa], names[pb])[cross], pw[cross]))
        comp = _joined(comp, pa, pb)
    return tuple(np.concatenate(x) for x in zip(*out))
