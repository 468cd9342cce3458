"""Distance functions: numpy forms for kernels, Column forms for expressions.

A metric is a function of one point (d values) and many points (d, n) that returns n weights.
Text and set metrics take one object and an object array in row 0.  Where a monotone form is
enough for the tree (squares instead of roots) the kernel form is that form, and
``finish`` turns a weight into the reported distance and ``weight`` a distance into the weight.

A kernel that is ``bounded`` also takes the weights that are known so far; where a cheap lower bound is
above one of them it returns infinity instead of the distance, which changes no tree.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def _sq(x, many):
    out = np.zeros(many.shape[1])
    for a, row in zip(x, many):  # one contiguous dimension at a time
        diff = row - a
        out += diff * diff
    return out


def _manhattan(x, many):
    out = np.zeros(many.shape[1])
    for a, row in zip(x, many):
        out += np.abs(row - a)
    return out


def _chebyshev(x, many):
    out = np.zeros(many.shape[1])
    for a, row in zip(x, many):
        np.maximum(out, np.abs(row - a), out=out)
    return out


def _canberra(x, many):
    out = np.zeros(many.shape[1])
    for a, row in zip(x, many):
        size = np.abs(row) + abs(a)
        out += np.divide(np.abs(row - a), size, out=np.zeros_like(out), where=size > 0)
    return out


def _minkowski(p):
    def f(x, many):
        out = np.zeros(many.shape[1])
        for a, row in zip(x, many):
            out += np.abs(row - a) ** p
        return out

    return f


def _cosine(x, many):
    dot = (many * np.asarray(x)[:, None]).sum(axis=0)
    size = np.sqrt((many * many).sum(axis=0)) * np.sqrt((np.asarray(x) ** 2).sum())
    return np.where(size > 0, 1 - dot / np.where(size > 0, size, 1), 1.0)


def _correlation(x, many):
    return _cosine(np.asarray(x) - np.mean(x), many - many.mean(axis=0))


def _angular(x, many):
    return np.arccos(np.clip(1 - _cosine(x, many), -1, 1)) / np.pi


#: Characters of the texts that one pass of ``edit_distances`` holds side by side.
SIDE_BY_SIDE = 1 << 20


def edit_distances(x: str, others: list[str]) -> np.ndarray:
    """Levenshtein distances in characters from one text to many.

    A row of every table is two sets of bits, steps up and steps down along the other text; the rows of all tables
    lie in one number, a free bit between them takes what an addition carries over.
    """
    out, at = np.empty(len(others), dtype=np.int64), 0
    while at < len(others):
        end, held = at, 0
        while end < len(others) and (end == at or held + len(others[end]) < SIDE_BY_SIDE):
            held += len(others[end]) + 1
            end += 1
        size = np.fromiter(map(len, others[at:end]), dtype=np.int64, count=end - at)
        stop = np.cumsum(size + 1) - 1  # the free bits
        codes = np.zeros(held, dtype=np.uint32)
        inside = np.ones(held, dtype=bool)
        inside[stop] = False
        codes[inside] = np.frombuffer("".join(others[at:end]).encode("utf-32-le"), dtype=np.uint32)
        number = lambda bits: int.from_bytes(np.packbits(bits, bitorder="little").tobytes(), "little")
        first = np.zeros(held, dtype=bool)
        first[(stop - size)[size > 0]] = True
        places = {c: number(inside & (codes == ord(c))) for c in set(x)}
        full, low = number(inside), number(first)
        up, down = full, 0
        for c in x:
            same = places[c]
            across = (((same & up) + up) ^ up) | same
            grow = down | (full ^ ((across | up) & full))
            fall = up & across
            same |= down
            grow = ((grow << 1) | low) & full
            up = ((fall << 1) & full) | (full ^ ((same | grow) & full))
            down = grow & same
        net = np.zeros(held + 1, dtype=np.int64)
        for value, sign in ((up, 1), (down, -1)):
            bits = np.unpackbits(np.frombuffer(value.to_bytes(-(-held // 8), "little"), dtype=np.uint8), bitorder="little")[:held]
            net[1:] += sign * np.cumsum(bits, dtype=np.int64)
        out[at:end] = len(x) + net[stop] - net[stop - size]
        at = end
    return out


def edit_distance(a: str, b: str) -> int:
    return int(edit_distances(a, [b])[0])


def _levenshtein(x, many, known=None):
    out = np.full(many.shape[1], np.inf)
    live = np.arange(many.shape[1])
    if known is not None:
        size = np.fromiter(map(len, many[0]), dtype=np.int64, count=many.shape[1])
        live = np.flatnonzero(np.abs(size - len(x[0])) <= known)
    out[live] = edit_distances(x[0], [many[0][k] for k in live])
    return out


_levenshtein.bounded = True


def _jaccard_ppm(x, many, known=None):
    """Million less the floor of a million times the Jaccard share: whole numbers, exact."""
    a = frozenset(x[0])
    sets = [frozenset(y) for y in many[0]]
    out = np.full(len(sets), np.inf)
    if known is None:
        live = range(len(sets))
    else:
        size = np.fromiter(map(len, sets), dtype=np.int64, count=len(sets))
        low, high = np.minimum(size, len(a)), np.maximum(size, len(a))
        least = np.where(high > 0, 1_000_000 - 1_000_000 * low // np.maximum(high, 1), 0)  # two empty sets are alike
        live = np.flatnonzero(least <= known).tolist()
    for k in live:
        both = len(a & sets[k])
        union = len(a) + len(sets[k]) - both
        out[k] = 1_000_000 - (1_000_000 * both // union if union else 1_000_000)
    return out


_jaccard_ppm.bounded = True


def _hamming(x, many):
    """Different bits of 64-bit words, or different places of equally long texts."""
    if isinstance(x[0], str):
        return np.array([sum(p != q for p, q in zip(x[0], y)) + abs(len(x[0]) - len(y)) for y in many[0]], dtype=np.float64)
    word = int(x[0]) & (1 << 64) - 1
    return np.array([(word ^ (int(y) & (1 << 64) - 1)).bit_count() for y in many[0]], dtype=np.float64)


@dataclass(frozen=True)
class Metric:
    name: str
    kernel: Callable
    finish: Callable[[Column], Column] | None = None
    kind: str = "vector"  # vector, or object
    box: bool = False  # distances to a box bound distances to its points
    power: float = 1.0  # a distance to this power is a kernel weight
    prepare: Callable | None = None  # applied once to each object

    def weight(self, distance: float) -> float:
        return float(distance) ** self.power


def _root(c: Column) -> Column:
    return F.sqrt(c)


METRICS: dict[str, Metric] = {
    m.name: m
    for m in (
        Metric("sqeuclidean", _sq, box=True),
        Metric("euclidean", _sq, _root, box=True, power=2.0),
        Metric("manhattan", _manhattan, box=True),
        Metric("chebyshev", _chebyshev, box=True),
        Metric("canberra", _canberra),
        Metric("cosine", _cosine),
        Metric("angular", _angular),
        Metric("correlation", _correlation),
        Metric("levenshtein", _levenshtein, kind="object"),
        Metric("jaccard_ppm", _jaccard_ppm, kind="object", prepare=frozenset),
        Metric("hamming", _hamming, kind="object"),
    )
}


def metric(spec: str | Callable | Metric, kind: str = "vector") -> Metric:
    """Metric by name, ``minkowski:<p>``, or a callable (one point, many points) -> weights."""
    if isinstance(spec, Metric):
        return spec
    if callable(spec):
        return Metric(getattr(spec, "__name__", "custom"), spec, kind=kind)
    if spec.startswith("minkowski:"):
        p = float(spec.split(":")[1])
        return Metric(spec, _minkowski(p), lambda c: F.pow(c, F.lit(1 / p)), box=True, power=p)
    if spec not in METRICS:
        raise ValueError(f"unknown metric {spec!r}; known: {', '.join(METRICS)}, minkowski:<p>, a callable, or sql:<expression of a and b>")
    return METRICS[spec]


def _sum(items: Column) -> Column:
    return F.aggregate(items, F.lit(0.0), lambda a, x: a + x)


def weight_expr(a: Column, b: Column, name: str) -> Column:
    """Column twin of the kernel weight: what ``finish`` is applied to."""
    if name == "euclidean":
        return dist_expr(a, b, "sqeuclidean")
    if name.startswith("minkowski:"):
        p = float(name.split(":")[1])
        return _sum(F.zip_with(a, b, lambda x, y: F.pow(F.abs(x.cast("double") - y.cast("double")), F.lit(p))))
    return dist_expr(a, b, name)


def dist_expr(a: Column, b: Column, name: str = "sqeuclidean") -> Column:
    """Column twin of the kernels, JVM side; whole numbers stay exact below 2^53."""
    d = lambda f: F.zip_with(a, b, lambda x, y: f(x.cast("double"), y.cast("double")))
    if name in ("sqeuclidean", "euclidean"):
        s = _sum(d(lambda x, y: (x - y) * (x - y)))
        return F.sqrt(s) if name == "euclidean" else s
    if name == "manhattan":
        return _sum(d(lambda x, y: F.abs(x - y)))
    if name == "chebyshev":
        return F.array_max(d(lambda x, y: F.abs(x - y)))
    if name == "canberra":
        return _sum(d(lambda x, y: F.when(F.abs(x) + F.abs(y) > 0, F.abs(x - y) / (F.abs(x) + F.abs(y))).otherwise(0.0)))
    if name.startswith("minkowski:"):
        p = float(name.split(":")[1])
        return F.pow(_sum(d(lambda x, y: F.pow(F.abs(x - y), F.lit(p)))), F.lit(1 / p))
    if name in ("cosine", "angular"):
        dot = _sum(d(lambda x, y: x * y))
        size = F.sqrt(_sum(F.transform(a, lambda x: x.cast("double") * x))) * F.sqrt(_sum(F.transform(b, lambda x: x.cast("double") * x)))
        cos = F.when(size > 0, dot / size).otherwise(0.0)
        return 1 - cos if name == "cosine" else F.acos(F.greatest(F.least(cos, F.lit(1.0)), F.lit(-1.0))) / F.pi()
    if name == "correlation":
        centred = lambda v: F.transform(v, lambda x: x.cast("double") - _sum(F.transform(v, lambda y: y.cast("double"))) / F.size(v))
        return dist_expr(centred(a), centred(b), "cosine")
    if name == "levenshtein":
        return F.levenshtein(a, b).cast("double")
    if name == "jaccard_ppm":
        both, union = F.size(F.array_intersect(a, b)), F.size(F.array_union(a, b))
        return (1_000_000 - F.when(union > 0, F.floor(1_000_000 * both / union)).otherwise(1_000_000)).cast("double")
    if name == "hamming":
        return F.bit_count(a.bitwiseXOR(b)).cast("double")
    raise ValueError(f"no expression for metric {name}")


def flat_dist_expr(a: Column, b: Column, name: str, dims: int) -> Column:
    """``dist_expr`` of vectors of ``dims`` components, written out: Spark compiles it, and sums run in the same order."""
    return _flat([a[i].cast("double") for i in range(dims)], [b[i].cast("double") for i in range(dims)], name)


def _flat(a: list[Column], b: list[Column], name: str) -> Column:
    total = lambda items: reduce(lambda s, x: s + x, items, F.lit(0.0))
    pairs = list(zip(a, b))
    if name in ("sqeuclidean", "euclidean"):
        s = total((x - y) * (x - y) for x, y in pairs)
        return F.sqrt(s) if name == "euclidean" else s
    if name == "manhattan":
        return total(F.abs(x - y) for x, y in pairs)
    if name == "chebyshev":
        return F.greatest(*(F.abs(x - y) for x, y in pairs)) if len(pairs) > 1 else F.abs(a[0] - b[0])
    if name == "canberra":
        return total(F.when(F.abs(x) + F.abs(y) > 0, F.abs(x - y) / (F.abs(x) + F.abs(y))).otherwise(0.0) for x, y in pairs)
    if name.startswith("minkowski:"):
        p = float(name.split(":")[1])
        return F.pow(total(F.pow(F.abs(x - y), F.lit(p)) for x, y in pairs), F.lit(1 / p))
    if name in ("cosine", "angular"):
        dot = total(x * y for x, y in pairs)
        size = F.sqrt(total(x * x for x in a)) * F.sqrt(total(y * y for y in b))
        cos = F.when(size > 0, dot / size).otherwise(0.0)
        return 1 - cos if name == "cosine" else F.acos(F.greatest(F.least(cos, F.lit(1.0)), F.lit(-1.0))) / F.pi()
    if name == "correlation":
        centred = lambda v: [x - total(v) / len(v) for x in v]
        return _flat(centred(a), centred(b), "cosine")
    raise ValueError(f"{name} has no components")
