"""Distances: numpy kernels for the one-pass methods and Column forms for plans.

Only metrics are offered, because every guarantee rests on the triangle inequality;
1 - cosine and squared L2 are refused by name.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Metric:
    """``block(points, centers)`` gives a matrix of distances; ``column(a, b)`` an expression.

    ``vector`` payloads are stacked into one numeric matrix, others stay objects. ``search``
    makes a list of centers that finds each point's nearest and its distance without the
    matrix, the first of equals as ``argmin`` takes it.
    """

    name: str
    block: Callable[[np.ndarray, np.ndarray], np.ndarray]
    column: Callable[[Column, Column], Column] | None
    vector: bool = True
    search: Callable[[], LineSearch] | None = None

    def __reduce__(self):
        """Registered metrics travel by name."""
        return (metric, (self.name,)) if METRICS.get(self.name) is self else super().__reduce__()

    def points(self, payloads: list) -> np.ndarray:
        if self.vector:
            out = np.asarray(payloads, dtype=np.float64)
            return out.reshape(len(payloads), -1)
        out = np.empty(len(payloads), dtype=object)
        out[:] = [frozenset(p) if self.name == "jaccard" else p for p in payloads]
        return out


def _l2(a, b):
    return np.sqrt(np.maximum(0.0, ((a[:, None, :] - b[None, :, :]) ** 2).sum(axis=2)))


def _l1(a, b):
    return np.abs(a[:, None, :] - b[None, :, :]).sum(axis=2)


def _linf(a, b):
    return np.abs(a[:, None, :] - b[None, :, :]).max(axis=2)


def _angular(a, b):
    a, b = (x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300) for x in (a, b))
    return np.arccos(np.clip(a @ b.T, -1.0, 1.0))


class LineSearch:
    """Nearest of a growing list of centers on the line, by a search of the sorted ones."""

    def __init__(self):
        self.size, self.v, self.place = 0, np.zeros(0), np.zeros(0, dtype=np.int64)

    def add(self, centers: np.ndarray) -> None:
        fresh, place = np.unique(centers[:, 0], return_index=True)  # the first of equal centers
        at = np.searchsorted(self.v, fresh)
        new = np.append(self.v, np.inf)[at] != fresh
        self.v, self.place = np.insert(self.v, at[new], fresh[new]), np.insert(self.place, at[new], place[new] + self.size)
        self.size += len(centers)

    def find(self, points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places and distances."""
        x, v, place = points[:, 0], self.v, self.place
        right = np.searchsorted(v, x)
        left = np.maximum(right - 1, 0)
        right = np.minimum(right, len(v) - 1)
        below, above = np.abs(x - v[left]), np.abs(x - v[right])
        take = (above < below) | ((above == below) & (place[right] < place[left]))
        return np.where(take, place[right], place[left]), np.where(take, above, below)


def _pairwise(of: Callable[[object, object], float]) -> Callable[[np.ndarray, np.ndarray], np.ndarray]:
    return lambda a, b: np.array([[of(x, y) for y in b] for x in a], dtype=np.float64).reshape(len(a), len(b))


def jaccard_distance(a: frozenset, b: frozenset) -> float:
    return 1 - len(a & b) / len(a | b) if a or b else 0.0


def hamming_distance(a: str, b: str) -> float:
    """Differing places; the longer text's rest counts as different."""
    return sum(x != y for x, y in zip(a, b)) + abs(len(a) - len(b))


def edit_distance(a: str, b: str) -> float:
    """Insertions, deletions and replacements, one row of the table at a time."""
    if len(a) < len(b):
        a, b = b, a
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        corner, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            corner, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, corner + (x != y))
    return row[-1]


def l2_sq(a: Column, b: Column) -> Column:
    """Squared L2 of numeric arrays, exact on integers; compare it with squared radii."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0).cast("long"), lambda s, v: s + v)


def _sum(values: Column) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda s, v: s + v)


def jaccard(a: Column, b: Column) -> Column:
    union = F.size(F.array_union(a, b))
    return F.when(union == 0, F.lit(0.0)).otherwise(1 - F.size(F.array_intersect(a, b)) / union)


def hamming(a: Column, b: Column) -> Column:
    """Differing places of two strings; the longer one's rest counts as different."""
    left, right = F.split(a, ""), F.split(b, "")
    unlike = F.zip_with(left, right, lambda x, y: F.when(x.eqNullSafe(y), 0).otherwise(1))
    return F.when((a == "") | (b == ""), F.greatest(F.length(a), F.length(b))).otherwise(F.aggregate(unlike, F.lit(0), lambda n, v: n + v)).cast("long")


METRICS = {
    m.name: m
    for m in (
        Metric("l2", _l2, lambda a, b: F.sqrt(_sum(F.zip_with(a, b, lambda x, y: ((x - y) * (x - y)).cast("double"))))),
        Metric("l1", _l1, lambda a, b: _sum(F.zip_with(a, b, lambda x, y: F.abs(x - y).cast("double")))),
        Metric("linf", _linf, lambda a, b: F.array_max(F.zip_with(a, b, lambda x, y: F.abs(x - y)))),
        Metric("absolute", lambda a, b: np.abs(a[:, :1] - b[:, 0][None, :]), lambda a, b: F.abs(a - b), search=LineSearch),
        Metric("angular", _angular, lambda a, b: F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), _sum(F.zip_with(a, b, lambda x, y: (x * y).cast("double"))))))),
        Metric("hamming", _pairwise(hamming_distance), hamming, False),
        Metric("levenshtein", _pairwise(edit_distance), lambda a, b: F.levenshtein(a, b), False),
        Metric("jaccard", _pairwise(jaccard_distance), jaccard, False),
        Metric("discrete", lambda a, b: (a[:, None, :] != b[None, :, :]).any(axis=2).astype(float), lambda a, b: F.when(a == b, 0.0).otherwise(1.0)),
    )
}


def metric(name: str) -> Metric:
    if name in ("cosine", "l2_sq", "squared_l2"):
        raise ValueError(f"{name} breaks the triangle inequality; use angular or l2")
    if name not in METRICS:
        raise ValueError(f"unknown metric {name}; one of {sorted(METRICS)}")
    return METRICS[name]


def table_metric(edges: dict[tuple[str, str], float], points: list[str]) -> Metric:
    """A finite metric: given distances closed by shortest paths over all points."""
    place = {p: i for i, p in enumerate(points)}
    d = np.full((len(points), len(points)), np.inf)
    np.fill_diagonal(d, 0)
    for (a, b), w in edges.items():
        d[place[a], place[b]] = d[place[b], place[a]] = min(w, d[place[a], place[b]])
    for k in range(len(points)):
        np.minimum(d, d[:, k : k + 1] + d[k : k + 1, :], out=d)
    return Metric("table", lambda a, b: d[np.ix_([place[x] for x in a], [place[x] for x in b])], None, False)
