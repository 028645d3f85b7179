"""Piecewise constant summaries under the sum of squared errors.

The exact answer is a quadratic dynamic program. The one-pass method keeps, for every
number j of buckets below B, breakpoints between classes of nearly equal j-bucket error;
knowing a band the error lies in bounds their number. Two neighbouring bands run side by
side; when the lower one's error is exceeded, its histogram seeds the next band above.
Bands are spaced on the root of the SSE, which is the metric error.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .engine import HIST_SCHEMA, RUN_SCHEMA, clean_series, per_series, table_of, whole_series
from .ladder import RunStats


@dataclass
class Node:
    """A breakpoint: items before it, prefix sums there, error with j buckets, parent."""

    count: float
    total: float
    squares: float
    pos: int
    err: float
    parent: "Node | None"


def _sse(w, s, q):
    return np.maximum(0.0, q - s * s / np.where(w > 0, w, 1.0))


class BandedDP:
    """Approximate j-bucket errors for all j <= B while the error stays below ``top``.

    ``low`` is where geometric classes begin: below it classes are ``eps * low / B``
    wide, above it they grow by 1 + eps / B. ``top`` None means no band (the unbanded
    baseline, whose breakpoints grow with the error).
    """

    def __init__(self, buckets: int, eps: float, low: float, top: float | None, stats: RunStats):
        self.b, self.eps, self.low, self.top, self.stats = buckets, eps, max(low, 1e-300), top, stats
        self.delta = eps / buckets
        self.levels: list[dict] = [{"nodes": [], "w": np.empty(0), "s": np.empty(0), "q": np.empty(0), "e": np.empty(0), "ceiling": -1.0} for _ in range(buckets)]
        self.w = self.s = self.q = 0.0
        self.pos, self.shift, self.drift = -1, None, 0.0
        self.last: list[Node | None] = [None] * buckets
        self.answer_err = 0.0

    def ceiling(self, err: float) -> float:
        """Upper end of the class that ``err`` belongs to."""
        step = self.delta * self.low
        if err <= self.low:
            end = step * (np.floor(err / step) + 1)
        else:
            end = self.low * (1 + self.delta) ** (np.floor(np.log(err / self.low) / np.log1p(self.delta)) + 1)
        return end if end > err else err * (1 + self.delta)

    def take(self, x: np.ndarray, w: np.ndarray, pos: np.ndarray, start: int, stop: int) -> int:
        """Takes items up to the first whose B-bucket error exceeds the band; returns where."""
        if self.shift is None:
            self.shift = float(x[start])
        v = x[start:stop] - self.shift
        n = len(v)
        cw, cs, cq = self.w + np.cumsum(w[start:stop]), self.s + np.cumsum(w[start:stop] * v), self.q + np.cumsum(w[start:stop] * v * v)
        spans = [_sse(cw, cs, cq)]
        fresh: list[list[tuple[int, float]]] = []
        parents: list = [None]
        before = [self.last[j].err if self.last[j] is not None else 0.0 for j in range(self.b)]
        for j in range(self.b):
            level = self.levels[j]
            if j:
                below = self.levels[j - 1]
                best = np.full(n, np.inf)
                who = np.full(n, -1)
                if len(below["e"]):  # breakpoints of earlier batches
                    table = below["e"][:, None] + _sse(cw[None, :] - below["w"][:, None], cs[None, :] - below["s"][:, None], cq[None, :] - below["q"][:, None])
                    who = table.argmin(axis=0)
                    best = table[who, np.arange(n)]
                near = fresh[j - 1]
                for place, (i, e) in enumerate(near):  # and of this batch
                    if i + 1 < n:
                        w0, s0, q0 = (cw[i], cs[i], cq[i]) if i >= 0 else (self.w, self.s, self.q)
                        cand = e + _sse(cw[i + 1 :] - w0, cs[i + 1 :] - s0, cq[i + 1 :] - q0)
                        better = cand < best[i + 1 :]
                        best[i + 1 :] = np.where(better, cand, best[i + 1 :])
                        who[i + 1 :] = np.where(better, -2 - place, who[i + 1 :])
                moving = np.concatenate(([before[j - 1]], spans[j - 1][:-1]))  # the newest class's end
                better = moving < best
                best, who = np.where(better, moving, best), np.where(better, -1_000_000, who)
                if self.last[j - 1] is None:
                    best[0], who[0] = 0.0, -1_000_000
                spans.append(np.maximum.accumulate(np.maximum(best, before[j])))
                parents.append(who)
            # breakpoints: the last item of each class that ends inside this batch
            ends: list[tuple[int, float]] = []
            if j < self.b - 1:
                at, e = 0, spans[j]
                if level["ceiling"] < 0:
                    level["ceiling"] = self.ceiling(float(e[0]))
                while True:
                    to = int(np.searchsorted(e, level["ceiling"], side="left"))
                    if to >= n:
                        self.stats.n_nonterm += 1
                        break
                    self.stats.n_term += 1
                    if to > at or to > 0:
                        ends.append((to - 1, float(e[to - 1])))
                    elif self.last[j] is not None:
                        ends.append((-1, before[j]))
                    level["ceiling"], at = self.ceiling(float(e[to])), to
            fresh.append(ends)
        stop_at = n
        if self.top is not None:
            over = np.flatnonzero(spans[self.b - 1] > self.top)
            if len(over):
                stop_at = int(over[0])
        if stop_at < n:
            self._reset_ceilings(before)
            if stop_at:
                self.take(x, w, pos, start, start + stop_at)
            return start + stop_at
        self._keep(cw, cs, cq, pos[start:stop], spans, fresh, parents, before)
        return stop

    def _reset_ceilings(self, before: list[float]) -> None:
        for j, level in enumerate(self.levels):
            level["ceiling"] = self.ceiling(before[j]) if self.last[j] is not None else -1.0

    def _keep(self, cw, cs, cq, pos, spans, fresh, parents, before) -> None:
        n = len(cw)
        last_before = list(self.last)
        made: list[dict[int, Node]] = [{} for _ in range(self.b)]

        def node(j: int, i: int) -> Node | None:
            """The j-level node after item i of this batch (-1: before the batch)."""
            if i < 0:
                return last_before[j]
            found = made[j].get(i)
            if found is None:
                parent = None
                if j:
                    who = int(parents[j][i])
                    if who == -1_000_000:
                        parent = node(j - 1, i - 1)
                    elif who >= 0:
                        parent = self.levels[j - 1]["nodes"][who]
                    elif who <= -2:
                        parent = node(j - 1, fresh[j - 1][-2 - who][0])
                found = made[j][i] = Node(float(cw[i]), float(cs[i]), float(cq[i]), int(pos[i]), float(spans[j][i]), parent)
            return found

        last = [node(j, n - 1) for j in range(self.b)]
        grown = []
        for j in range(self.b - 1):
            grown.append([m for i, _ in fresh[j] if (m := node(j, i)) is not None])
        for j, nodes in enumerate(grown):
            level = self.levels[j]
            if nodes:
                level["nodes"] = level["nodes"] + nodes
                for key, of in (("w", "count"), ("s", "total"), ("q", "squares"), ("e", "err")):
                    level[key] = np.concatenate((level[key], [getattr(m, of) for m in nodes]))
        self.last = last
        self.w, self.s, self.q, self.pos = float(cw[-1]), float(cs[-1]), float(cq[-1]), int(pos[-1])
        self.answer_err = float(spans[self.b - 1][-1])

    def pieces(self) -> list[list]:
        """[last position, items, mean, SSE] of the approximate B-bucket histogram."""
        at, out = self.last[self.b - 1], []
        while at is not None:
            up = at.parent
            w, s, q = (at.count - up.count, at.total - up.total, at.squares - up.squares) if up is not None else (at.count, at.total, at.squares)
            if w > 0:
                out.append([at.pos, w, s / w + self.shift, float(_sse(w, s, q))])
            at = up
        return out[::-1]

    def size(self) -> int:
        return sum(len(level["nodes"]) for level in self.levels) + self.b


class VOptRun:
    """Two neighbouring bands; ``bands`` False gives the single unbanded baseline."""

    def __init__(self, buckets: int, eps: float, bands: bool = True, objective: str = "sse", chunk: int = 1024):
        if buckets < 1:
            raise ValueError("at least one bucket")
        if objective not in ("sse", "l2"):
            raise ValueError("objective is 'sse' or 'l2'")
        eps = eps if objective == "sse" else (1 + eps) ** 2 - 1  # 1 + eps on the root
        self.chunk = chunk
        self.b, self.eps, self.bands, self.stats = buckets, eps, bands, RunStats()
        self.runs: list[list] = []  # exact prefix: [last position, items, value]
        self.first: int | None = None
        self.dp: list[BandedDP] = []
        self.ratio = max(2.0, buckets / eps) ** 2  # of SSE, so buckets/eps on its root
        self.base, self.band, self.upto = None, 0, np.inf

    def feed(self, x: np.ndarray, pos: np.ndarray) -> None:
        x = x.astype(np.float64)
        self.stats.n += len(x)
        if len(pos):
            self.stats.passes += int(pos[0] <= self.upto)
            self.upto = int(pos[-1])
        if self.first is None and len(pos):
            self.first = int(pos[0])
        at = 0
        if self.base is None:
            at = self._prefix(x, pos)
            if self.base is None:
                return
        for lo in range(at, len(x), self.chunk):
            part = slice(lo, min(len(x), lo + self.chunk))
            self._advance(x[part], np.ones(part.stop - lo), pos[part])

    def _prefix(self, x: np.ndarray, pos: np.ndarray) -> int:
        for i in range(len(x)):
            if self.runs and self.runs[-1][2] == x[i]:
                self.runs[-1][0], self.runs[-1][1] = int(pos[i]), self.runs[-1][1] + 1
            else:
                self.runs.append([int(pos[i]), 1, float(x[i])])
            if len(self.runs) > self.b:
                # best merge of two neighbours: the optimum of B + 1 runs
                self.base = min(a[1] * b[1] / (a[1] + b[1]) * (a[2] - b[2]) ** 2 for a, b in zip(self.runs, self.runs[1:]))
                count = 2 if self.bands else 1
                for i_ in range(count):
                    self.dp.append(self._band(i_))
                    self.stats.n_init += 1
                self._advance(np.array([r[2] for r in self.runs]), np.array([float(r[1]) for r in self.runs]), np.array([r[0] for r in self.runs]))
                self.runs = []
                return i + 1
        return len(x)

    def _band(self, number: int) -> BandedDP:
        low = self.base * self.ratio**number
        return BandedDP(self.b, self.eps, low, low * self.ratio * (1 + self.eps) if self.bands else None, self.stats)

    def _advance(self, x: np.ndarray, w: np.ndarray, pos: np.ndarray) -> None:
        done, n = [0] * len(self.dp), len(x)
        while True:
            limit, failed = n, None
            for i in range(len(self.dp) - 1, -1, -1):
                if done[i] < limit:
                    done[i] = self.dp[i].take(x, w, pos, done[i], limit)
                    if done[i] < limit:
                        limit, failed = done[i], i
            self.stats.n_live = max(self.stats.n_live, len(self.dp))
            self.stats.peak_items = max(self.stats.peak_items, sum(d.size() for d in self.dp))
            if failed is None:
                return
            self.stats.n_fail += 1
            self.stats.n_climb += 1
            for _ in range(failed + 1):
                dead = self.dp.pop(0)
                done.pop(0)
                self.band += 1
                new = self._band(self.band + 1)
                pieces = dead.pieces()
                if pieces:
                    new.take(np.array([p[2] for p in pieces]), np.array([p[1] for p in pieces]), np.array([p[0] for p in pieces]), 0, len(pieces))
                new.drift = dead.drift + float(np.sqrt(dead.answer_err))
                self.stats.n_init += 1
                self.dp.append(new)
                done.append(limit)

    def pieces(self) -> list[dict]:
        found = [[r[0], float(r[1]), r[2], 0.0] for r in self.runs] if self.base is None else self.dp[0].pieces()
        out, lo = [], self.first
        for i, (hi, n, mean, sse) in enumerate(found):
            out.append({"piece": i, "lo": lo, "hi": hi, "n": int(round(n)), "rep": mean, "err_claim": sse, "err_true": None, "vmin": None, "vmax": None, "sum": mean * n, "sumsq": None})
            lo = hi + 1
        return out

    def report(self) -> dict:
        from dataclasses import asdict

        top = self.dp[0] if self.dp else None
        return asdict(self.stats) | {"e0": self.base or 0.0, "k_answer": self.band if top else None, "guess": top.low if top else 0.0, "lower_bound": 0.0, "state_bytes": 8 * 5 * self.stats.peak_items}


def exact_vopt(x: np.ndarray, buckets: int, w: np.ndarray | None = None) -> tuple[float, list[int]]:
    """Least SSE and the last index of each bucket, by the quadratic dynamic program."""
    x = np.asarray(x, dtype=np.float64)
    n = len(x)
    if not n:
        return 0.0, []
    w = np.ones(n) if w is None else np.asarray(w, dtype=np.float64)
    v = x - x.mean()
    cw, cs, cq = (np.concatenate(([0.0], np.cumsum(a))) for a in (w, w * v, w * v * v))
    best = _sse(cw[1:], cs[1:], cq[1:])
    backs = []
    for _ in range(1, min(buckets, n)):
        table = np.full(n, np.inf)
        back = np.zeros(n, dtype=np.int64)
        for i in range(n):  # last bucket starts after item b
            cand = np.concatenate(([best[i]], best[:i] + _sse(cw[i + 1] - cw[1 : i + 1], cs[i + 1] - cs[1 : i + 1], cq[i + 1] - cq[1 : i + 1])))
            at = int(cand.argmin())
            table[i], back[i] = cand[at], at - 1
        backs.append(back)
        best = table
    ends, at = [], n - 1
    for back in backs[::-1]:
        ends.append(at)
        if back[at] < 0:
            # fewer buckets do as well: this level took the level below at the same place
            ends.pop()
            continue
        at = int(back[at])
    ends.append(at)
    return float(best[-1]), ends[::-1]


def vopt_hist(df: DataFrame, pos: str, x: str, buckets: int, eps: float, key: str | None = None, bands: bool = True, report: bool = False, objective: str = "sse") -> DataFrame:
    """One-pass V-optimal histograms; ``bands`` False is the baseline.

    The factor 1 + eps is on the sum of squares ('sse') or on its root ('l2').

    err_claim is the bucket's SSE on the substituted data. Null and NaN values are left
    out; a series of at most ``buckets`` runs is exact.
    """

    def finish(series: str, run: VOptRun) -> Iterator[pa.RecordBatch]:
        yield table_of([run.report() | {"series": series}], RUN_SCHEMA) if report else table_of([p | {"series": series} for p in run.pieces()], HIST_SCHEMA)

    rows = clean_series(df, key, pos, x)
    return per_series(rows, "series", ["pos"], lambda: VOptRun(buckets, eps, bands, objective), lambda run, b: run.feed(b["x"].to_numpy(zero_copy_only=False), b["pos"].to_numpy(zero_copy_only=False)), finish, RUN_SCHEMA if report else HIST_SCHEMA)


def exact_vopt_df(df: DataFrame, pos: str, x: str, buckets: int, key: str | None = None) -> DataFrame:
    """(series, piece, hi, sse): the exact optimum of short series."""

    def of(v: np.ndarray, p: np.ndarray) -> list[dict]:
        sse, ends = exact_vopt(v, buckets)
        return [{"piece": i, "hi": int(p[e]), "sse": sse} for i, e in enumerate(ends)]

    return whole_series(df, pos, x, key, of, "series string, piece int, hi long, sse double")
