"""Piecewise constant summaries under the maximum error.

A bucket's best constant is its midrange and its error half its range. For a known
error the greedy rule (extend while the range fits 2E) uses the fewest buckets, so it is
a threshold method with alpha = 1, and the ladder over it is 1 + eps.
"""

from __future__ import annotations

import numpy as np

from .ladder import Ladder, LadderSpec, Problem, RunStats, internal_eps

#: A piece: first and last position, items, substituted minimum and maximum (what the
#: rung saw), true minimum and maximum, sum and sum of squares.
PIECE = ("lo", "hi", "n", "smin", "smax", "vmin", "vmax", "total", "squares")


class Pyramid:
    """Minima and maxima of aligned runs of a batch: level i holds runs of 2**i values."""

    def __init__(self, x: np.ndarray):
        self.x, self.low, self.high = x, [x], [x]
        while len(self.low[-1]) > 1:
            low, high = self.low[-1], self.high[-1]
            if len(low) % 2:
                low, high = np.append(low, low[-1]), np.append(high, high[-1])
            self.low.append(np.minimum(low[::2], low[1::2]))
            self.high.append(np.maximum(high[::2], high[1::2]))

    def extend(self, at: int, stop: int, low: float, high: float, room: float) -> tuple[int, float, float]:
        """The farthest position up to which [low, high] and the values from ``at`` fit ``room``."""
        level = 0
        while at < stop:
            # climb while aligned and the doubled run still fits, then fall back
            while level + 1 < len(self.low) and not at & ((2 << level) - 1) and at + (2 << level) <= stop:
                a, b = min(low, self.low[level + 1][at >> (level + 1)]), max(high, self.high[level + 1][at >> (level + 1)])
                if b - a > room:
                    break
                level += 1
            while level and at + (1 << level) > stop:
                level -= 1
            a, b = min(low, self.low[level][at >> level]), max(high, self.high[level][at >> level])
            if b - a <= room:
                low, high, at = a, b, at + (1 << level)
            elif level == 0:
                break
            else:
                level -= 1
        return at, low, high


class Batch:
    """Values with their positions; the pyramid is built once and shared by all rungs."""

    def __init__(self, x: np.ndarray, pos: np.ndarray, batched: bool = True):
        self.x, self.pos = x.astype(np.float64), pos
        self.pyramid = Pyramid(self.x) if batched and len(x) else None

    def take(self, a: int, b: int, smin: float, smax: float) -> list:
        part = self.x[a:b]
        return [int(self.pos[a]), int(self.pos[b - 1]), b - a, smin, smax, float(part.min()), float(part.max()), float(part.sum()), float((part * part).sum())]


def _joined(a: list, b: list) -> list:
    return [a[0], b[1], a[2] + b[2], min(a[3], b[3]), max(a[4], b[4]), min(a[5], b[5]), max(a[6], b[6]), a[7] + b[7], a[8] + b[8]]


class GreedyRung:
    """The greedy rule at a fixed guess with at most ``buckets`` pieces (None: no limit)."""

    def __init__(self, guess: float, buckets: int | None, stats: RunStats):
        self.guess, self.buckets, self.stats, self.pieces, self.drift = guess, buckets, stats, [], 0.0

    def seed(self, pieces: list) -> None:
        """Pieces enter as their representatives, repeated; true ranges ride along."""
        for p in pieces:
            rep = (p[3] + p[4]) / 2
            self.drift = max(self.drift, p[6] - rep, rep - p[5])
            item = [p[0], p[1], p[2], rep, rep, *p[5:]]
            if self.pieces and max(self.pieces[-1][4], rep) - min(self.pieces[-1][3], rep) <= 2 * self.guess:
                self.pieces[-1] = _joined(self.pieces[-1], item)
            else:
                self.pieces.append(item)

    def absorb(self, batch: Batch, start: int, stop: int) -> int:
        at = start
        while at < stop:
            x = batch.x[at]
            low, high = (self.pieces[-1][3], self.pieces[-1][4]) if self.pieces else (x, x)
            if batch.pyramid is None:  # one item after another
                end, a, b = at, low, high
                while end < stop and max(b, batch.x[end]) - min(a, batch.x[end]) <= 2 * self.guess:
                    a, b, end = min(a, batch.x[end]), max(b, batch.x[end]), end + 1
            else:
                end, a, b = batch.pyramid.extend(at, stop, low, high, 2 * self.guess)
            if end > at:
                new = batch.take(at, end, float(a), float(b))
                self.pieces[-1:] = [_joined(self.pieces[-1], new)] if self.pieces else [new]
                at = end
            if at == stop:
                self.stats.n_nonterm += 1
                break
            self.stats.n_term += 1
            if self.buckets is not None and len(self.pieces) >= self.buckets:
                return at
            v = float(batch.x[at])
            self.pieces.append(batch.take(at, at + 1, v, v))
            at += 1
        return stop

    def export(self) -> list:
        return [list(p) for p in self.pieces]

    def size(self) -> int:
        return len(self.pieces)


class MaxError(Problem):
    """Histograms of ``buckets`` pieces. Until buckets + 1 runs of equal values are seen
    the input is stored exactly; half the smallest gap of neighbouring runs is then a
    lower bound of the optimum and the first guess."""

    alpha = 1.0

    def __init__(self, buckets: int):
        if buckets < 1:
            raise ValueError("at least one bucket")
        self.buckets, self.runs = buckets, []

    def rung(self, guess: float, stats: RunStats) -> GreedyRung:
        return GreedyRung(guess, self.buckets, stats)

    def begin(self, batch, rungs) -> None:
        pass

    def prefix(self, batch: Batch, size: int) -> tuple[int, float | None]:
        for i in range(size):
            v = float(batch.x[i])
            item = batch.take(i, i + 1, v, v)
            if self.runs and self.runs[-1][3] == v:
                self.runs[-1] = _joined(self.runs[-1], item)
            else:
                self.runs.append(item)
            if len(self.runs) > self.buckets:
                gaps = [abs(b[3] - a[3]) for a, b in zip(self.runs, self.runs[1:])]
                return i + 1, min(gaps) / 2
        return size, None

    def stored(self) -> tuple[RunBatch, int]:
        runs, self.runs = self.runs, []
        return RunBatch(runs), len(runs)

    def exact(self) -> list:
        return [list(r) for r in self.runs]

    def held(self) -> int:
        return len(self.runs)


class RunBatch:
    """Stored runs of the exact prefix, read like a batch of values."""

    pyramid = None

    def __init__(self, runs: list):
        self.runs, self.x = runs, np.array([r[3] for r in runs])

    def take(self, a: int, b: int, smin: float, smax: float) -> list:
        out = list(self.runs[a])
        for r in self.runs[a + 1 : b]:
            out = _joined(out, r)
        out[3], out[4] = smin, smax
        return out


class MaxErrorRun:
    """One series: feed batches in order of position, then ask for pieces and statistics."""

    def __init__(self, buckets: int, eps: float, policy: str = "tight", batched: bool = True, grid: tuple[float, int] | None = None):
        self.spec = LadderSpec(internal_eps(eps, 1.0, policy), 1.0)
        self.batched = batched
        self.ladder, self.upto = Ladder(MaxError(buckets), self.spec, grid), np.inf

    def feed(self, x: np.ndarray, pos: np.ndarray) -> None:
        if len(pos):  # a position at or before the last one begins a pass
            self.ladder.stats.passes += int(pos[0] <= self.upto)
            self.upto = int(pos[-1])
        self.ladder.absorb(Batch(x, pos, self.batched), len(x))

    def pieces(self) -> list[dict]:
        return describe(self.ladder.answer()["summary"])


def describe(pieces: list) -> list[dict]:
    """Pieces with representative, claimed error and true error (which mergeable true ranges give for free)."""
    out = []
    for i, p in enumerate(pieces):
        d = dict(zip(PIECE, p))
        d["piece"], d["rep"], d["err_claim"] = i, (d["smin"] + d["smax"]) / 2, (d["smax"] - d["smin"]) / 2
        d["err_true"] = max(d["vmax"] - d["rep"], d["rep"] - d["vmin"])
        out.append(d)
    return out


def greedy(x: np.ndarray, room: float, buckets: int | None = None) -> list[tuple[int, int]] | None:
    """Greedy pieces (first, last) with range at most ``room``; None if they exceed ``buckets``."""
    pyramid, at, out = Pyramid(np.asarray(x)), 0, []
    while at < len(x):
        if buckets is not None and len(out) >= buckets:
            return None
        end, _, _ = pyramid.extend(at, len(x), x[at], x[at], room)
        out.append((at, end - 1))
        at = end
    return out


def exact_range(x: np.ndarray, buckets: int) -> int:
    """The least integer range that ``buckets`` pieces can hold: twice the optimal error."""
    x = np.asarray(x)
    if not len(x):
        return 0
    lo, hi = 0, int(x.max() - x.min())
    while lo < hi:
        mid = (lo + hi) // 2
        if greedy(x, mid, buckets) is None:
            lo = mid + 1
        else:
            hi = mid
    return lo


def merge_pieces(pieces: list[list], buckets: int) -> list[list]:
    """Fewest-error merge of ordered pieces by their true ranges into ``buckets`` (tree mode)."""
    if len(pieces) <= buckets:
        return pieces

    def fit(room: float) -> list | None:
        out: list = []
        for p in pieces:
            if out and max(out[-1][6], p[6]) - min(out[-1][5], p[5]) <= room:
                out[-1] = _joined(out[-1], p)
            else:
                out.append(list(p))
                if len(out) > buckets:
                    return None
        return out

    # bisect over the doubles themselves, whose bits count in order: at most 63 merges
    bits = lambda room: int(np.float64(room).view(np.int64))
    room_of = lambda n: float(np.int64(n).view(np.float64))
    lo, hi = bits(max(p[6] - p[5] for p in pieces)), bits(max(p[6] for p in pieces) - min(p[5] for p in pieces))
    while lo < hi:
        mid = (lo + hi) // 2
        if fit(room_of(mid)) is None:
            lo = mid + 1
        else:
            hi = mid
    out = fit(room_of(lo))
    for p in out:
        p[3], p[4] = p[5], p[6]
    return out
