"""The climbing ladder: copies of a known-error method at geometric error guesses.

A rung is one copy with guess ``e0 * (1 + eps)**k``. When a rung refuses an item, every
rung with that guess or a smaller one is replaced by one ``rungs`` steps higher, which
starts from the dead rung's summary. The number of rungs depends on eps and alpha alone.
"""

from __future__ import annotations

import math
import pickle
from dataclasses import asdict, dataclass, field


@dataclass(frozen=True)
class LadderSpec:
    """eps and the method's factor alpha; ``rungs`` copies are alive at a time."""

    eps: float
    alpha: float = 1.0

    def __post_init__(self):
        if not 0 < self.eps <= 0.5:
            raise ValueError("eps must lie in (0, 0.5]")

    @property
    def steps(self) -> int:
        """Smallest j with (1 + eps)**j > alpha / eps."""
        j = max(0, math.floor(math.log(self.alpha / self.eps) / math.log1p(self.eps)))
        while (1 + self.eps) ** j <= self.alpha / self.eps:
            j += 1
        return j

    @property
    def rungs(self) -> int:
        """One more than ``steps``: a replacement must not meet the live top."""
        return self.steps + 1

    def guess(self, e0: float, k: int) -> float:
        return e0 * math.exp(k * math.log1p(self.eps))

    @property
    def factor(self) -> float:
        """The proven approximation, for eps up to 1/10."""
        return self.alpha / (1 - 3 * self.eps) ** 2


def proven_factor(eps: float, alpha: float) -> float:
    """Error over optimum as the proof bounds it: the answer errs by at most alpha * E plus
    the drift, and the optimum exceeds the guess below E minus the drift."""
    drift = eps / (1 - eps)
    below = 1 / (1 + eps) - drift
    return (alpha + drift) / below if below > 0 else math.inf


def internal_eps(eps: float, alpha: float = 1.0, policy: str = "tight") -> float:
    """The ladder's eps for a user's, who wants a factor of alpha + eps.

    'tight' solves the proof's own inequality, 'proof' takes a twentieth, which its last
    step allows for, and 'direct' takes eps as it is (factor alpha / (1 - 3 eps)^2).
    """
    if policy == "direct":
        return eps
    if policy == "proof":
        return eps / 20
    if policy != "tight":
        raise ValueError("policy is 'tight', 'proof' or 'direct'")
    low, high = 0.0, 0.3
    for _ in range(60):
        mid = (low + high) / 2
        low, high = (mid, high) if proven_factor(mid, alpha) <= alpha + eps else (low, mid)
    return low


@dataclass
class RunStats:
    """Counters every run reports."""

    n: int = 0
    n_skipped: int = 0
    n_init: int = 0
    n_climb: int = 0
    n_fail: int = 0
    n_live: int = 0
    n_dist: int = 0
    n_term: int = 0
    n_nonterm: int = 0
    peak_items: int = 0
    max_drift_ratio: float = 0.0
    passes: int = 0


class Problem:
    """What a summarisation problem gives to the ladder.

    ``prefix(batch, start)`` stores items exactly and returns how many it took and the
    first error once it is not zero. ``rung(guess)`` makes an empty copy. A rung has
    ``seed(summary)``, ``absorb(batch, start, stop)`` -> position of the first item it
    refuses (or stop), ``export()``, ``size()`` and ``drift``.
    """

    alpha = 1.0


@dataclass
class Ladder:
    problem: Problem
    spec: LadderSpec
    grid: tuple[float, int] | None = None
    """(e0, number of rungs): a fixed grid of guesses without climbing, for comparison."""
    jump: bool = False
    """Where an item refutes all rungs, find how often they must climb from the top one alone."""
    e0: float | None = None
    rungs: dict = field(default_factory=dict)
    stats: RunStats = field(default_factory=RunStats)
    lost: int | None = None
    lost_drift: float = 0.0

    def __post_init__(self):
        if self.grid is not None:
            self._start(self.grid[0], self.grid[1])

    def _start(self, e0: float, count: int) -> None:
        self.e0 = e0
        for k in range(count):
            self._create(k, None)

    def _create(self, k: int, seed) -> None:
        rung = self.problem.rung(self.spec.guess(self.e0, k), self.stats)
        if seed is not None:
            rung.seed(seed)
            self.stats.max_drift_ratio = max(self.stats.max_drift_ratio, rung.drift / rung.guess)
        self.rungs[k] = rung
        self.stats.n_init += 1

    def absorb(self, batch, size: int) -> None:
        """Every rung takes the whole batch, climbing wherever items demand it."""
        if not size:
            return
        self.stats.n += size
        start = 0
        if self.e0 is None:
            start, first = self.problem.prefix(batch, size)
            if first is None:
                self._measure()
                return
            stored, count = self.problem.stored()
            self._start(first, self.spec.rungs)
            self._advance(stored, dict.fromkeys(self.rungs, 0), count)
        self._advance(batch, dict.fromkeys(self.rungs, start), size)

    def _advance(self, batch, done: dict, stop: int) -> None:
        self.problem.begin(batch, self.rungs)
        while True:
            limit, failed = stop, None
            for k in sorted(self.rungs, reverse=True):
                if done[k] < limit:
                    at = self.rungs[k].absorb(batch, done[k], limit)
                    done[k] = at
                    if at < limit:
                        limit, failed = at, k
            self._measure()
            if failed is None:
                return
            self.stats.n_fail += 1
            self._climb(failed, limit, done, batch)
            if not self.rungs:
                raise RuntimeError("the fixed grid ends below the error")

    def _climb(self, failed: int, at: int, done: dict, batch) -> None:
        """Replaces all rungs up to ``failed`` by seeded ones above the top."""
        dead = sorted(k for k in self.rungs if k <= failed)
        times = self._flights(failed, batch, at) if self.jump and self.grid is None and len(dead) == len(self.rungs) else 1
        self.stats.n_climb += times
        self.stats.n_fail += times - 1
        for _ in range(times):
            for k in dead:
                rung = self.rungs.pop(k)
                if k == dead[-1] and (self.lost is None or k > self.lost):
                    self.lost, self.lost_drift = k, rung.drift
                del done[k]
                if self.grid is None:
                    self._create(k + self.spec.rungs, rung.export())
                    done[k + self.spec.rungs] = at
            dead = [k + self.spec.rungs for k in dead]

    def _flights(self, top: int, batch, at: int) -> int:
        """How often all rungs climb until the top one takes the item at ``at``."""
        rung, times = self.rungs[top], 0
        while True:
            times += 1
            seed = rung.export()
            rung = self.problem.rung(self.spec.guess(self.e0, top + times * self.spec.rungs), RunStats())
            rung.seed(seed)
            trial = self.problem.rung(rung.guess, RunStats())
            trial.seed(seed)
            if trial.absorb(batch, at, at + 1) > at:
                return times

    def _measure(self) -> None:
        self.stats.n_live = max(self.stats.n_live, len(self.rungs))
        self.stats.peak_items = max(self.stats.peak_items, sum(r.size() for r in self.rungs.values()) + self.problem.held())

    def answer(self) -> dict:
        """The lowest living rung's summary, its guess, and a lower bound of the optimum."""
        if self.e0 is None:
            return {"summary": self.problem.exact(), "k": None, "guess": 0.0, "e0": 0.0, "lower_bound": 0.0, "drift": 0.0}
        k = min(self.rungs)
        rung = self.rungs[k]
        lower = self.e0 if self.lost is None and self.grid is None else 0.0
        if self.lost is not None:
            lower = max(0.0, self.spec.guess(self.e0, self.lost) - self.lost_drift)
            if self.grid is None:
                lower = max(lower, self.e0)
        return {"summary": rung.export(), "k": k, "guess": rung.guess, "e0": self.e0, "lower_bound": lower, "drift": rung.drift}

    def to_bytes(self) -> bytes:
        """The state that survives between two halves of a stream."""
        return pickle.dumps(self, protocol=5)

    @staticmethod
    def from_bytes(raw: bytes) -> Ladder:
        return pickle.loads(raw)

    def report(self) -> dict:
        found = self.answer()
        return asdict(self.stats) | {"e0": found["e0"], "k_answer": found["k"], "guess": found["guess"], "lower_bound": found["lower_bound"], "state_bytes": len(self.to_bytes())}
