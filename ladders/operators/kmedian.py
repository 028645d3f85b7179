"""K-median clustering by randomised online medians under a ladder of guesses.

Each guess E runs many independent copies of an online rule: a point opens a median with
a chance that grows with its distance to the nearest one, at a price set from L = eps*E.
A copy dies when it has too many medians or costs too much, a guess when all copies are
dead. The weighted medians of the answer are reduced to k by local search.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame

from ..functions.metrics import Metric, metric
from .engine import RUN_SCHEMA, per_series, table_of
from .kcenter import PointBatch, _one, _points
from .ladder import Ladder, LadderSpec, Problem, RunStats

MEDIAN_SCHEMA = "series string, center int, id string, weight double, cost_claim double, guess double, lower_bound double"


class Draws:
    """Numbers from [0, 1) that depend on id, copy and guess alone, so replays agree."""

    def __init__(self, ids: list):
        self.bases = np.array([xxhash.xxh64_intdigest(repr(i)) for i in ids], dtype=np.uint64)

    def of(self, *salt) -> np.ndarray:
        x = self.bases ^ np.uint64(xxhash.xxh64_intdigest(repr(salt)))
        for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
            x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
        return (x >> np.uint64(11)).astype(np.float64) / 2**53


@dataclass
class Online:
    """One copy: medians (id, payload), their weights, the cost so far and its caps."""

    price: float
    most: float
    dearest: float
    copy: int
    medians: list = field(default_factory=list)
    weights: np.ndarray = field(default_factory=lambda: np.zeros(0))
    cost: float = 0.0
    alive: bool = True
    window: int = 256
    found: object = field(default=None, compare=False)
    """The metric's search of the medians; it is made anew from them where it is missing."""

    def __getstate__(self) -> dict:
        return self.__dict__ | {"found": None}

    def _nearest(self, batch: MedianBatch, start: int, stop: int) -> tuple[np.ndarray, np.ndarray]:
        """Place and distance of each item's nearest median."""
        if batch.of.search is None:
            table = batch.table(self.medians)[:, start:stop]
            which = table.argmin(axis=0)
            return which, table[which, np.arange(stop - start)]
        if self.found is None:
            self.found = batch.of.search()
        fresh = self.medians[self.found.size :]
        if fresh:
            self.found.add(np.array([m[1] for m in fresh], dtype=float).reshape(len(fresh), -1))
        batch.stats.n_dist += 2 * (stop - start)
        return self.found.find(batch.payloads[start:stop])

    def run(self, batch: MedianBatch, start: int, stop: int, salt, capped: bool = True) -> int:
        """Takes items up to the one that would break a cap (or all); returns its place.

        A whole stretch between two openings is absorbed at once: only an opening changes
        distances, and each item's draw is known beforehand. Where nearest medians are
        searched for, items are taken in windows that shrink while medians open often.
        """
        draws, at = batch.draws.of(self.copy, salt) * self.price, start
        while at < stop:
            end = stop if batch.of.search is None else min(stop, at + self.window)
            before = len(self.medians)
            at = self._take(batch, at, end, draws[at:end], capped)
            if at < end:
                return at
            opened = len(self.medians) - before
            self.window = min(2 * self.window, 1 << 14) if opened < 2 else max(self.window // 2, 256) if opened > 8 else self.window
        return at

    def _take(self, batch: MedianBatch, start: int, stop: int, draws: np.ndarray, capped: bool) -> int:
        w = batch.weights[start:stop]
        near, which = np.full(stop - start, np.inf), np.full(stop - start, -1)
        if self.medians:
            which, near = self._nearest(batch, start, stop)
        at, end = 0, stop - start
        while at < end:
            opens = draws[at:] < w[at:] * near[at:]  # never at distance 0: no draw is negative
            first = int(opens.argmax())
            upto = at + first if opens[first] else end
            if upto > at:
                spent = self.cost + np.cumsum(w[at:upto] * near[at:upto])
                if capped and spent[-1] > self.dearest:
                    fits = int(np.searchsorted(spent, self.dearest, side="right"))
                    self.cost, self.alive, at = float(spent[fits - 1]) if fits else self.cost, False, at + fits
                    break
                self.cost = float(spent[-1])
            at = upto
            if at == end:
                break
            if capped and len(self.medians) + 1 > self.most:
                self.alive = False
                break
            id_, payload = batch.ids[start + at], batch.payloads[start + at]
            new = batch.gaps(id_, payload, start + at, stop)
            closer = new < near[at:]
            near[at:][closer], which[at:][closer] = new[closer], len(self.medians)
            self.medians.append((id_, payload))
            at += 1
        more = np.bincount(which[:at], w[:at], len(self.medians)).astype(float)
        more[: len(self.weights)] += self.weights
        self.weights = more
        return start + at

    def summary(self) -> list[list]:
        return [[*m, float(w)] for m, w in zip(self.medians, self.weights)]


class MedianBatch(PointBatch):
    """Points with weights and draws; distances to many medians are made in one call."""

    def __init__(self, ids: list, payloads: np.ndarray, of: Metric, stats: RunStats, weights: np.ndarray | None = None):
        super().__init__(ids, payloads, of, stats)
        self.weights, self.draws = np.ones(len(ids)) if weights is None else weights, Draws(ids)

    def gaps(self, id_, payload, start: int, stop: int) -> np.ndarray:
        """Distances of a stretch of items to one median; kept for the other copies only where
        nearest medians come from a table of them."""
        if self.of.search is None:
            return self.to(id_, payload)[start:stop]
        self.stats.n_dist += stop - start
        return self.of.block(self.payloads[start:stop], _one(payload))[:, 0]

    def table(self, medians: list) -> np.ndarray:
        """Distances, one row per median."""
        fresh = {m[0]: m[1] for m in medians if m[0] not in self.known}
        self.stats.n_dist += len(fresh) * len(self.ids)
        for part in itertools.batched(fresh.items(), 64):
            block = self.of.block(self.payloads, np.concatenate([_one(p) for _, p in part]))
            self.known.update(zip((i for i, _ in part), np.ascontiguousarray(block.T)))
        return np.array([self.known[m[0]] for m in medians])


def as_batch(medians: list, of: Metric, stats: RunStats) -> MedianBatch:
    """Weighted medians read like a batch of points."""
    payloads = np.array([m[1] for m in medians]) if of.vector else objects(medians)
    return MedianBatch([m[0] for m in medians], payloads, of, stats, np.array([m[2] for m in medians], dtype=float))


def objects(medians: list) -> np.ndarray:
    out = np.empty(len(medians), dtype=object)
    for i, m in enumerate(medians):
        out[i] = m[1]
    return out


class MedianRung:
    """Copies at one guess; refuses the item at which its last copy would die."""

    def __init__(self, guess: float, k: int, eps: float, n_hint: float, copies: int, of: Metric, stats: RunStats):
        self.guess, self.of, self.stats, self.drift = guess, of, stats, 0.0
        logn = math.log2(n_hint)
        price = eps * guess / (k * (1 + logn))
        most = (k / eps) * (1 + logn) * (1 + 4 / eps)
        self.copies = [Online(price, most, 4 * (1 + eps) * guess, c) for c in range(copies)]

    def seed(self, summary: tuple) -> None:
        medians, cost, drift = summary
        self.drift = drift + cost
        batch = as_batch(medians, self.of, self.stats)
        for c in self.copies:
            c.run(batch, 0, len(medians), self.guess, capped=False)
            c.alive = len(c.medians) <= c.most and c.cost <= c.dearest
        if not any(c.alive for c in self.copies):  # a seed alone never refutes: keep the cheapest
            min(self.copies, key=lambda c: c.cost).alive = True

    def absorb(self, batch: MedianBatch, start: int, stop: int) -> int:
        furthest = start
        for c in self.copies:
            if c.alive:
                at = c.run(batch, start, stop, self.guess)
                if not c.alive and at >= furthest:  # it stands as before the item that kills it
                    furthest, self.last = at, c
        return stop if any(c.alive for c in self.copies) else furthest

    def export(self) -> tuple:
        live = [c for c in self.copies if c.alive]
        best = min(live, key=lambda c: c.cost) if live else getattr(self, "last", self.copies[0])
        return best.summary(), best.cost, self.drift

    def size(self) -> int:
        return sum(len(c.medians) for c in self.copies if c.alive)


class KMedian(Problem):
    """Stores points exactly until k + 1 distinct ones are seen; the smallest pair
    distance is then a lower bound, as two points share a median."""

    alpha = 4.0

    def __init__(self, k: int, eps: float, of: Metric, n_hint: float, copies: int):
        self.k, self.eps, self.of, self.n_hint, self.copies, self.first = k, eps, of, n_hint, copies, []

    def rung(self, guess: float, stats: RunStats) -> MedianRung:
        return MedianRung(guess, self.k, self.eps, self.n_hint, self.copies, self.of, stats)

    def begin(self, batch, rungs) -> None:
        pass

    def prefix(self, batch: PointBatch, size: int) -> tuple[int, float | None]:
        for i in range(size):
            zero = next((m for m in self.first if batch.to(m[0], m[1])[i] == 0), None)
            if zero is not None:
                zero[2] += 1.0
                continue
            self.first.append([batch.ids[i], batch.payloads[i], 1.0])
            if len(self.first) > self.k:
                return i + 1, min(float(self.of.block(_one(a[1]), _one(b[1]))[0, 0]) for a, b in itertools.combinations(self.first, 2))
        return size, None

    def stored(self):
        points, self.first = self.first, []
        return as_batch(points, self.of, RunStats()), len(points)

    def exact(self) -> tuple:
        return [list(m) for m in self.first], 0.0, 0.0

    def held(self) -> int:
        return len(self.first)


def batch_size(of: Metric) -> int:
    """Points taken at once: a table of distances to all medians is kept small."""
    return 512 if of.search is None else 1 << 14


def copies_for(eps: float, n_hint: float, factor: float = 1.0) -> int:
    return max(1, math.ceil(factor * math.log(n_hint) / eps))


class KMedianRun:
    def __init__(self, k: int, eps: float, of: Metric, n_hint: float = 2**40, copies: int | None = None, grid: tuple[float, int] | None = None):
        self.k, self.of = k, of
        self.spec = LadderSpec(eps, 4.0)
        self.ladder = Ladder(KMedian(k, eps, of, n_hint, copies or copies_for(eps, n_hint)), self.spec, grid)

    def feed(self, ids: list, payloads: list) -> None:
        self.ladder.stats.passes = 1
        step = batch_size(self.of)
        for lo in range(0, len(ids), step):
            part = slice(lo, lo + step)
            self.ladder.absorb(MedianBatch(ids[part], self.of.points(payloads[part]), self.of, self.ladder.stats), len(ids[part]))

    def weighted(self) -> list[list]:
        """The r weighted medians of the lowest living guess."""
        return self.ladder.answer()["summary"][0]

    def medians(self) -> list[list]:
        """k of them, by local search."""
        return reduced(self.weighted(), self.k, self.of)


def local_search(points: np.ndarray, weights: np.ndarray, k: int, of: Metric, gain: float = 1e-4) -> list[int]:
    """k indices no single swap of which lowers the weighted cost by a share of ``gain``."""
    costs = (_table_costs if of.search is None else _line_costs)(points, weights, of)
    chosen = [int(costs([]).argmin())]
    while len(chosen) < min(k, len(points)):
        more = costs(chosen)
        more[chosen] = np.inf
        chosen.append(int(more.argmin()))
    cost = float(costs(chosen)[chosen[0]])
    while True:
        best = None
        for i in range(len(chosen)):
            less = costs(chosen[:i] + chosen[i + 1 :])
            at = int(less.argmin())
            if less[at] < cost * (1 - gain) and (best is None or less[at] < best[0]):
                best = (float(less[at]), i, at)
        if best is None:
            return sorted(chosen)
        cost, chosen[best[1]] = best[0], best[2]


def _table_costs(points: np.ndarray, weights: np.ndarray, of: Metric) -> Callable[[list[int]], np.ndarray]:
    """The weighted cost with some points as medians and one more, for each point as that one."""
    table = of.block(points, points)

    def costs(chosen: list[int]) -> np.ndarray:
        near = table[:, chosen].min(axis=1) if chosen else np.full(len(points), np.inf)
        return (weights[:, None] * np.minimum(near[:, None], table)).sum(axis=0)

    return costs


def _line_costs(points: np.ndarray, weights: np.ndarray, of: Metric) -> Callable[[list[int]], np.ndarray]:
    """The same on the line by running sums, without a table: what is nearer to the new median
    than to the others lies in one stretch of the sorted points."""
    order = np.argsort(points[:, 0], kind="stable")
    v, w = points[order, 0], weights[order]
    run = lambda x: np.concatenate(([0.0], np.cumsum(x)))
    cw, cv, place = run(w), run(w * v), np.searchsorted(v, v)

    def costs(chosen: list[int]) -> np.ndarray:
        a, b, spent = np.zeros(len(v), dtype=np.int64), np.full(len(v), len(v)), 0.0
        if chosen:
            c = np.sort(points[chosen, 0])
            left, right = np.searchsorted(c, v, side="right") - 1, np.searchsorted(c, v)
            below, above = np.append(c, -np.inf)[left], np.append(c, np.inf)[right]  # -1 is the last
            near = run(w * np.minimum(v - below, above - v))
            a, b = np.searchsorted(v, (below + v) / 2), np.searchsorted(v, (v + above) / 2, side="right")
            spent = near[-1] - (near[b] - near[a])
        at = np.clip(place, a, b)
        out = np.empty(len(v))
        out[order] = spent + v * (cw[at] - cw[a]) - (cv[at] - cv[a]) + (cv[b] - cv[at]) - v * (cw[b] - cw[at])
        return out

    return costs


def reduced(found: list[list], k: int, of: Metric) -> list[list]:
    """k of the weighted medians, by local search; each takes the weights of those nearest to it."""
    if len(found) <= k:
        return found
    points = np.array([m[1] for m in found]) if of.vector else objects(found)
    weights = np.array([m[2] for m in found], dtype=float)
    chosen = local_search(points, weights, k, of)
    which = of.block(points, points[chosen]).argmin(axis=1)
    return [[*found[c][:2], float(weights[which == i].sum())] for i, c in enumerate(chosen)]


def exact_1d_median(values: np.ndarray, k: int) -> int:
    """Optimal cost on the line: dynamic program over sorted distinct values."""
    v, w = np.unique(np.asarray(values, dtype=np.int64), return_counts=True)
    n = len(v)
    cw, cv = np.concatenate(([0], np.cumsum(w))), np.concatenate(([0], np.cumsum(w * v)))

    def interval(i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Costs of values i..j around their weighted median."""
        half = (cw[i] + cw[j + 1] + 1) // 2
        m = np.searchsorted(cw, half, side="left") - 1
        m = np.clip(m, i, j)
        left = v[m] * (cw[m + 1] - cw[i]) - (cv[m + 1] - cv[i])
        return left + (cv[j + 1] - cv[m + 1]) - v[m] * (cw[j + 1] - cw[m + 1])

    if not n:
        return 0
    best = interval(np.zeros(n, dtype=np.int64), np.arange(n))
    for _ in range(1, min(k, n)):
        best = _one_more(best, interval)
    return int(best[-1])


def _one_more(best: np.ndarray, interval: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> np.ndarray:
    """The program's next row: the last cluster of values 0..j begins at s, and its best s never
    falls as j rises. So the middle j of a range is solved first and splits the s of both
    halves; all ranges of one depth are solved together, O(n log n) costs in all."""
    new = best.copy()
    lo, hi, first, last = (np.array([x], dtype=np.int64) for x in (1, len(best) - 1, 1, len(best) - 1))
    while len(lo):
        j = (lo + hi) // 2
        count = np.minimum(last, j) - first + 1
        begin = np.cumsum(count) - count
        s = np.arange(int(count.sum())) + np.repeat(first - begin, count)
        cost = best[s - 1] + interval(s, np.repeat(j, count))
        least = np.minimum.reduceat(cost, begin)
        hits = np.flatnonzero(cost == np.repeat(least, count))
        at = s[hits[np.searchsorted(hits, begin)]]
        new[j] = np.minimum(best[j], least)
        lo, hi, first, last = np.concatenate((lo, j + 1)), np.concatenate((j - 1, hi)), np.concatenate((first, at)), np.concatenate((at, last))
        more = lo <= hi
        lo, hi, first, last = lo[more], hi[more], first[more], last[more]
    return new


def brute_median(points: np.ndarray, k: int, of: Metric) -> float:
    table = of.block(points, points)
    return min(float(table[:, c].min(axis=1).sum()) for c in itertools.combinations(range(len(points)), min(k, len(points))))


class Chunked:
    """Divide and conquer baseline: medians of chunks, then medians of those."""

    def __init__(self, k: int, of: Metric, chunk: int = 400):
        self.k, self.of, self.chunk, self.held = k, of, chunk, []

    def feed(self, ids: list, payloads: list) -> None:
        for i, p in zip(ids, self.of.points(payloads)):
            self.held.append([i, p, 1.0])
            if len(self.held) >= self.chunk:
                self._reduce()

    def _reduce(self) -> None:
        self.held = reduced(self.held, self.k, self.of)

    def medians(self) -> list[list]:
        if len(self.held) > self.k:
            self._reduce()
        return self.held


class DoublingMedian:
    """Randomised doubling baseline: one online copy whose lower bound doubles by beta
    whenever it breaks its caps; its medians are fed again."""

    def __init__(self, k: int, of: Metric, n_hint: float = 2**40, beta: float = 134.45, gamma: float = 18.35, seed: int = 0):
        self.k, self.of, self.logn, self.beta, self.gamma, self.seed = k, of, math.log2(n_hint), beta, gamma, seed
        self.low, self.copy, self.phases, self.pending, self.stats = None, None, 0, [], RunStats()

    def _start(self, seeds: list) -> None:
        self.copy = Online(self.low / (self.k * (1 + self.logn)), 4 * self.k * (1 + self.logn) * (1 + 4 * (1 + self.beta)), self.gamma * self.low * self.beta, self.seed + self.phases)
        self._take(as_batch(seeds, self.of, self.stats))

    def _take(self, batch: MedianBatch) -> None:
        at, n = 0, len(batch.ids)
        while at < n:
            at = self.copy.run(batch, at, n, self.phases)
            if not self.copy.alive:
                self.phases += 1
                self.low *= self.beta
                self._start(self.copy.summary())

    def feed(self, ids: list, payloads: list) -> None:
        points, at = self.of.points(payloads), 0
        while self.low is None and at < len(ids):
            self.pending.append([ids[at], points[at], 1.0])
            gaps = [float(self.of.block(_one(a[1]), _one(self.pending[-1][1]))[0, 0]) for a in self.pending[:-1]]
            at += 1
            if len(self.pending) > self.k and any(gaps):
                self.low = min(g for g in gaps if g > 0) / self.beta
                seeds, self.pending = self.pending, []
                self._start(seeds)
        step = batch_size(self.of)
        for lo in range(at, len(ids), step):
            self._take(MedianBatch(ids[lo : lo + step], points[lo : lo + step], self.of, self.stats))

    def medians(self) -> list[list]:
        found = self.pending if self.copy is None else self.copy.summary()
        return reduced(found, self.k, self.of)


def kmedian_stream(df: DataFrame, id_: str, payload: str, metric_name: str, k: int, eps: float, method: str = "ladder", key: str | None = None, order: list[str] | None = None, n_hint: float = 2**40, copies: int | None = None, grid: tuple[float, int] | None = None, report: bool = False) -> DataFrame:
    """k medians per series: 'ladder', its r 'weighted' medians, 'chunked', 'doubling' or 'local'.

    Null payloads are left out; at most k distinct points are their own medians.
    """
    of = metric(metric_name)
    rows, by = _points(df, id_, payload, key, order)

    def start():
        if method in ("ladder", "weighted"):
            return KMedianRun(k, eps, of, n_hint, copies, grid)
        if method == "chunked":
            return Chunked(k, of)
        if method == "doubling":
            return DoublingMedian(k, of, n_hint)
        return Chunked(k, of, chunk=1 << 60)

    def finish(series: str, run) -> Iterator[pa.RecordBatch]:
        if report:
            yield table_of([run.ladder.report() | {"series": series}], RUN_SCHEMA)
            return
        found = run.weighted() if method == "weighted" else run.medians()
        answer = run.ladder.answer() if isinstance(run, KMedianRun) else {"guess": 0.0, "lower_bound": 0.0, "summary": ([], 0.0, 0.0)}
        yield table_of([{"series": series, "center": i, "id": str(m[0]), "weight": m[2], "cost_claim": answer["summary"][1], "guess": answer["guess"], "lower_bound": answer["lower_bound"]} for i, m in enumerate(found)], MEDIAN_SCHEMA)

    return per_series(rows, "series", by, start, lambda run, b: run.feed(b["id"].to_pylist(), b["payload"].to_pylist()), finish, RUN_SCHEMA if report else MEDIAN_SCHEMA)
