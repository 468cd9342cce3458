"""Tree kernels of one task, in numpy.

Edges are ordered by (weight, smaller id, larger id), so every input has one tree, and
Prim, Kruskal and Boruvka, however the input is cut, give the same edges.  Points are a matrix
with one contiguous row per dimension.  For one vertex, the edge to a smaller
parent is the smaller edge at equal weight, whichever side of the vertex the parents lie on.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

Edges = tuple[np.ndarray, np.ndarray, np.ndarray]


def _none() -> Edges:
    return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)


class _Outside:
    """Vertices not in the tree yet, each with its best edge into the tree; removal keeps arrays dense."""

    def __init__(self, ids: np.ndarray, points: np.ndarray):
        self.ids, self.x = ids.copy(), points.copy()
        self.w = np.full(len(ids), np.inf)
        self.parent = np.full(len(ids), np.iinfo(np.int64).max)
        self.n = len(ids)

    @property
    def nbytes(self) -> int:
        return sum(a.nbytes for a in (self.ids, self.x, self.w, self.parent))

    def relax(self, vertex: int, point: np.ndarray, dist: Callable) -> None:
        n = self.n
        if not n:
            return
        old = self.w[:n]
        w = dist(point, self.x[:, :n], old) if getattr(dist, "bounded", False) else dist(point, self.x[:, :n])
        better = w < old
        tie = w == old
        if tie.any():
            better |= tie & (vertex < self.parent[:n])
        self.w[:n][better] = w[better]
        self.parent[:n][better] = vertex

    def best(self) -> tuple[float, int, int, int]:
        """(weight, smaller id, larger id, place) of the smallest edge."""
        if not self.n:
            return np.inf, 0, 0, -1
        w = self.w[: self.n]
        k = int(w.argmin())
        at = np.flatnonzero(w == w[k])
        if len(at) > 1:
            a, b = self.ids[at], self.parent[at]
            k = int(at[np.lexsort((np.maximum(a, b), np.minimum(a, b)))[0]])
        a, b = int(self.ids[k]), int(self.parent[k])
        return float(w[k]), min(a, b), max(a, b), k

    def take(self, k: int) -> tuple[int, np.ndarray]:
        vertex, point = int(self.ids[k]), self.x[:, k].copy()
        self.n -= 1
        last = self.n
        for a in (self.ids, self.w, self.parent):
            a[k] = a[last]
        self.x[:, k] = self.x[:, last]
        return vertex, point


def prim_complete(ids: np.ndarray, points: np.ndarray, dist: Callable) -> Edges:
    """Tree of the complete graph over a point set: quadratic time, linear memory."""
    m = len(ids)
    if m < 2:
        return _none()
    out = _Outside(ids, points)
    vertex, point = out.take(int(np.argmin(ids)))
    u, v, w = np.empty(m - 1, np.int64), np.empty(m - 1, np.int64), np.empty(m - 1)
    for i in range(m - 1):
        out.relax(vertex, point, dist)
        w[i], u[i], v[i], k = out.best()
        vertex, point = out.take(k)
    return u, v, w


def prim_bipartite(ids_l: np.ndarray, left: np.ndarray, ids_r: np.ndarray, right: np.ndarray, dist: Callable) -> Edges:
    """Tree of the complete bipartite graph between two disjoint sets; no edges if a side is empty."""
    m, n = len(ids_l), len(ids_r)
    if not m or not n:
        return _none()
    sides = (_Outside(ids_l, left), _Outside(ids_r, right))
    vertex, point = sides[0].take(int(np.argmin(ids_l)))
    at = 0
    total = m + n - 1
    u, v, w = np.empty(total, np.int64), np.empty(total, np.int64), np.empty(total)
    for i in range(total):
        sides[1 - at].relax(vertex, point, dist)
        found = (sides[0].best(), sides[1].best())
        at = 0 if found[0][:3] < found[1][:3] else 1
        w[i], u[i], v[i], k = found[at]
        vertex, point = sides[at].take(k)
    return u, v, w


def ordered(u: np.ndarray, v: np.ndarray, w: np.ndarray) -> np.ndarray:
    return np.lexsort((v, u, w))


class DisjointSet:
    """Union by size with path halving, over any ids; survives from one batch to the next."""

    def __init__(self):
        self.up: dict[int, int] = {}
        self.size: dict[int, int] = {}

    def find(self, x: int) -> int:
        up = self.up
        if x not in up:
            up[x] = x
            self.size[x] = 1
            return x
        while up[x] != x:
            up[x] = x = up[up[x]]
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        if self.size[a] < self.size[b]:
            a, b = b, a
        self.up[b] = a
        self.size[a] += self.size[b]
        return True


def kruskal_filter(sets: DisjointSet, u: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Which of the edges, in ascending order, close no cycle."""
    join = sets.join
    return np.fromiter((join(a, b) for a, b in zip(u.tolist(), v.tolist())), dtype=bool, count=len(u))


def kruskal(u: np.ndarray, v: np.ndarray, w: np.ndarray) -> Edges:
    """Forest of an edge list in any order."""
    at = ordered(u, v, w)
    u, v, w = u[at], v[at], w[at]
    keep = kruskal_filter(DisjointSet(), u, v)
    return u[keep], v[keep], w[keep]


def boruvka(u: np.ndarray, v: np.ndarray, w: np.ndarray) -> Edges:
    """Forest of an edge list: every component takes its smallest edge, round by round."""
    at = ordered(u, v, w)
    u, v, w = u[at], v[at], w[at]
    names, place = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = place[: len(u)], place[len(u) :]
    comp = np.arange(len(names))
    chosen = np.zeros(len(u), dtype=bool)
    live = np.arange(len(u))  # in ascending order, so a place is a rank
    while len(live):
        ca, cb = comp[a[live]], comp[b[live]]
        live = live[ca != cb]
        if not len(live):
            break
        ca, cb = comp[a[live]], comp[b[live]]
        best = np.full(len(names), len(u))
        np.minimum.at(best, ca, live)
        np.minimum.at(best, cb, live)
        pick = np.unique(best[best < len(u)])
        chosen[pick] = True
        root = np.arange(len(names))
        pa_, pb = comp[a[pick]], comp[b[pick]]
        while True:  # label propagation with jumps over the picked edges
            low = np.minimum(root[pa_], root[pb])
            new = root.copy()
            np.minimum.at(new, pa_, low)
            np.minimum.at(new, pb, low)
            new = new[new]
            if (new == root).all():
                break
            root = new
        comp = root[comp]
    return u[chosen], v[chosen], w[chosen]


LOCAL = ("prim", "kruskal", "boruvka")


def all_edges(ids: np.ndarray, points: np.ndarray, dist: Callable) -> Edges:
    """Every edge of a complete graph: what ``complete_forest`` never lists at once."""
    us, vs, ws = [], [], []
    for i in range(len(ids) - 1):
        w = dist(points[:, i], points[:, i + 1 :])
        us.append(np.minimum(ids[i], ids[i + 1 :]))
        vs.append(np.maximum(ids[i], ids[i + 1 :]))
        ws.append(w)
    return (np.concatenate(us), np.concatenate(vs), np.concatenate(ws)) if us else _none()


def cross_edges(ids_l, left, ids_r, right, dist: Callable) -> Edges:
    us, vs, ws = [], [], []
    for i in range(len(ids_l)):
        us.append(np.minimum(ids_l[i], ids_r))
        vs.append(np.maximum(ids_l[i], ids_r))
        ws.append(dist(left[:, i], right))
    return (np.concatenate(us), np.concatenate(vs), np.concatenate(ws)) if us and len(ids_r) else _none()


def labels_below(n: int, a: np.ndarray, b: np.ndarray, w: np.ndarray, steps: np.ndarray) -> np.ndarray:
    """(step, place): the components of the places 0 .. n - 1 under the edges up to each of ascending steps."""
    label = np.empty((len(steps), n), dtype=np.int32)
    root = np.arange(n)
    for i, h in enumerate(steps):
        at = np.flatnonzero(w <= h if i == 0 else (w > steps[i - 1]) & (w <= h))
        x, y = root[a[at]], root[b[at]]
        up = np.arange(n)
        while True:  # label propagation with jumps
            low = np.minimum(up[x], up[y])
            new = up.copy()
            np.minimum.at(new, x, low)
            np.minimum.at(new, y, low)
            new = new[new]
            if (new == up).all():
                break
            up = new
        root = up[root]
        label[i] = root
    return label


class Forest:
    """Forest of edges that come in batches, under any ids: memory in its vertices and one batch.

    At some heights the components of the forest so far are kept; an edge that is heavier than such a height and lies
    within one component closes a cycle of lighter edges and goes as it comes.
    """

    def __init__(self, finish: Callable, most: int = 1 << 20, heights: int = 32, vertices: int | None = None):
        self.finish, self.most, self.heights, self.vertices = finish, most, heights, vertices
        self.top = np.inf  # above it all of the given number of vertices are one
        self.tree: Edges = _none()
        self.held: list[Edges] = []
        self.n = 0
        self.names = np.zeros(0, np.int64)
        self.steps = np.zeros(0)

    def add(self, u: np.ndarray, v: np.ndarray, w: np.ndarray) -> None:
        if self.top < np.inf:
            light = np.flatnonzero(w <= self.top)
            u, v, w = u[light], v[light], w[light]
        if len(self.steps):
            k = np.searchsorted(self.steps, w, side="left") - 1
            p, q = (np.minimum(np.searchsorted(self.names, x), len(self.names) - 1) for x in (u, v))
            known = (k >= 0) & (self.names[p] == u) & (self.names[q] == v)
            keep = ~(known & (self.label[k, p] == self.label[k, q]))
            u, v, w = u[keep], v[keep], w[keep]
        self.held.append((u, v, w))
        self.n += len(u)
        if self.n >= self.most:
            self.settle()

    def settle(self) -> Edges:
        if self.n:
            self.tree = u, v, w = self.finish(*(np.concatenate(x) for x in zip(self.tree, *self.held)))
            self.held, self.n = [], 0
            self.names, place = np.unique(np.concatenate([u, v]), return_inverse=True)
            a, b = place[: len(u)], place[len(u) :]
            self.steps = np.unique(np.quantile(w, np.linspace(0, 1, self.heights), method="lower")) if len(w) else np.zeros(0)
            self.label = labels_below(len(self.names), a, b, w, self.steps)
            if len(self.names) == self.vertices and len(w) == self.vertices - 1:
                self.top = float(w.max())
        return self.tree


def complete_forest(ids: np.ndarray, points: np.ndarray, dist: Callable, finish: Callable) -> Edges:
    """Forest of every edge of a complete graph, listed a vertex at a time."""
    rows = lambda: ((ids[i], ids[i + 1 :], points[:, i], points[:, i + 1 :]) for i in range(len(ids) - 1))
    return _listed(rows, len(ids), dist, finish)


def cross_forest(ids_l, left, ids_r, right, dist: Callable, finish: Callable) -> Edges:
    rows = lambda: ((ids_l[i], ids_r, left[:, i], right) for i in range(len(ids_l)))
    return _listed(rows, len(ids_l) + len(ids_r), dist, finish)


def _listed(rows: Callable, vertices: int, dist: Callable, finish: Callable, few: int = 8, batch: int = 1 << 16) -> Edges:
    """Forest of all edges of ``rows``: first of the lightest few of each row, so that nearly all others go as they come."""
    forest = Forest(finish, vertices=vertices)
    for first in (True, False):
        held, n = [], 0
        for one, others, x, many in rows():
            w = dist(x, many)
            at = slice(None)
            if first and len(w) > few:
                at = np.argpartition(w, few)[:few]
            elif not first:
                at = np.flatnonzero(w <= forest.top)
            held.append((np.minimum(one, others[at]), np.maximum(one, others[at]), w[at]))
            n += len(held[-1][0])
            if n >= batch:
                forest.add(*(np.concatenate(c) for c in zip(*held)))
                held, n = [], 0
        if held:
            forest.add(*(np.concatenate(c) for c in zip(*held)))
        tree = forest.settle()
    return tree


def _by_matrix(sides: tuple, dist: Callable) -> Edges | None:
    """The tree between two sides, else of both together, else nothing."""
    from linkage_engine.functions.matrixtree import matrix_tree

    ids, points = (np.concatenate(x, axis=-1) for x in zip(*sides))
    between = matrix_tree(ids, points, np.repeat([0, 1], [len(s[0]) for s in sides]), dist) if len(sides) > 1 else None
    return between or matrix_tree(ids, points, None, dist)


def solve_block(kind: str, sides: dict[int, tuple[np.ndarray, np.ndarray]], dist: Callable, local: str = "prim", height: float = np.inf) -> tuple[Edges, int]:
    """Tree of a bipartite block or forest of a pack of complete ones, and its distance evaluations.

    With ``local="box"`` a bipartite block gives the tree of both its sides together, up to ``height``: it holds whatever
    edge between them the whole tree has.  ``local="matrix"`` gives either
    tree, and leaves what it does not gain from to ``prim``.
    """
    if local == "box":
        from linkage_engine.functions.boxtree import box_tree

        if kind == "bipartite" and len(sides) == 2:
            sides = {0: tuple(np.concatenate(x, axis=-1) for x in zip(sides[0], sides[1]))}
        elif kind == "bipartite":
            return _none(), 0
        n = [len(s[0]) for s in sides.values()]
        return tuple(np.concatenate(x) for x in zip(_none(), *(box_tree(*s, dist, height) for s in sides.values()))), sum(k * (k - 1) // 2 for k in n)
    finish = {"kruskal": kruskal, "boruvka": boruvka}.get(local)
    empty = (np.zeros(0, np.int64), np.zeros((1, 0)))
    a, b = sides.get(0, empty), sides.get(1, empty)
    if kind == "bipartite":
        if not len(a[0]) or not len(b[0]):
            return _none(), 0
        if finish:
            return cross_forest(*a, *b, dist, finish), len(a[0]) * len(b[0])
        return (local == "matrix" and _by_matrix((a, b), dist)) or prim_bipartite(*a, *b, dist), len(a[0]) * len(b[0])
    parts = [complete_forest(*s, dist, finish) if finish else (local == "matrix" and _by_matrix((s,), dist)) or prim_complete(*s, dist) for s in (a, b) if len(s[0]) > 1]
    work = sum(len(s[0]) * (len(s[0]) - 1) // 2 for s in (a, b))
    if not parts:
        return _none(), work
    return tuple(np.concatenate(x) for x in zip(*parts)), work
