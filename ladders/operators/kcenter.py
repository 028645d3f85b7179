"""K-center clustering of points that only a distance oracle compares.

The threshold cover keeps members more than 2E apart; one more than K refutes E
(alpha = 2), so the ladder over it is 2 + eps. Centers are always input points.
"""

from __future__ import annotations

import itertools
import pickle
from collections.abc import Callable, Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import Metric, metric
from .engine import RUN_SCHEMA, need, per_series, table_of
from .ladder import Ladder, LadderSpec, Problem, RunStats, internal_eps

CENTER_SCHEMA = "series string, center int, id string, n long, radius_claim double, drift double, guess double, lower_bound double"
CENTER_RUN = CENTER_SCHEMA + ", n_live int, peak_items long, n_dist long"
MEMBER_SCHEMA = "series string, center int, center_id string, radius_claim double, id string"
#: Bytes of sets or texts that become Python objects at once.
PART_BYTES = 4 << 20


class PointBatch:
    """Ids and payloads; distances to a point are computed once for all rungs."""

    extras: list | None = None
    """What a variant of the rung keeps of each item, where the items are members themselves."""

    def __init__(self, ids: list, payloads: np.ndarray, of: Metric, stats: RunStats, costs: np.ndarray | None = None):
        self.ids, self.payloads, self.of, self.stats, self.costs = ids, payloads, of, stats, costs
        self.known: dict = {}

    def to(self, center_id, payload) -> np.ndarray:
        found = self.known.get(center_id)
        if found is None:
            self.stats.n_dist += len(self.ids)
            found = self.known[center_id] = self.of.block(self.payloads, _one(payload))[:, 0]
        return found

    @cached_property
    def names(self) -> np.ndarray:
        """The ids as an array."""
        out = np.empty(len(self.ids), dtype=object)
        out[:] = self.ids
        return np.array(self.ids) if all(type(i) is int for i in self.ids) else out

    def count(self, places: np.ndarray) -> int:
        return len(places)


def _one(payload) -> np.ndarray:
    if isinstance(payload, np.ndarray) and payload.dtype != object:
        return payload.reshape(1, -1)
    out = np.empty(1, dtype=object)
    out[0] = payload
    return out


class CoverRung:
    """Members [id, payload, n, radius, drift, extra] at a fixed guess, at most ``k`` of them.

    ``extra`` is what a variant keeps beside a member: ``of_item`` makes it for an item
    and ``joined`` puts two together.
    """

    def __init__(self, guess: float, k: int, of: Metric, stats: RunStats):
        self.guess, self.k, self.of, self.stats, self.members, self.drift = guess, k, of, stats, [], 0.0

    def of_item(self, batch: PointBatch, at: int):
        return None

    def joined(self, a, b):
        return None

    def of_items(self, batch: PointBatch, places: np.ndarray):
        """The extra of several items, none of which starts a member."""
        return None

    def seed(self, members: list) -> None:
        for m in members:
            self.drift = max(self.drift, m[3] + m[4])
            best, d = None, np.inf
            for c in self.members:
                self.stats.n_dist += 1
                to = float(self.of.block(_one(m[1]), _one(c[1]))[0, 0])
                if to < d:
                    best, d = c, to
            if best is not None and d <= 2 * self.guess:
                best[2], best[3], best[4], best[5] = best[2] + m[2], max(best[3], d), max(best[4], m[3] + m[4]), self.joined(best[5], m[5])
            else:
                self.members.append([m[0], m[1], m[2], 0.0, m[3] + m[4], m[5]])

    def absorb(self, batch: PointBatch, start: int, stop: int) -> int:
        room, at = 2 * self.guess, start
        table = [batch.to(m[0], m[1])[start:stop] for m in self.members]
        nearest = np.min(table, axis=0) if table else np.full(stop - start, np.inf)
        while at < stop:
            beyond = np.flatnonzero(nearest[at - start :] > room)
            end = at + int(beyond[0]) if len(beyond) else stop
            if end > at:
                part = np.array([t[at - start : end - start] for t in table])
                which = part.argmin(axis=0)
                near = part[which, np.arange(end - at)]
                for i in np.unique(which):
                    mine = np.flatnonzero(which == i)
                    m = self.members[i]
                    m[2], m[3] = m[2] + batch.count(mine + at), max(m[3], float(near[mine].max()))
                    m[5] = self.joined(m[5], self.of_items(batch, mine + at))
            if end == stop:
                break
            if len(self.members) >= self.k:
                return end
            self.members.append([batch.ids[end], batch.payloads[end], batch.count(np.array([end])), 0.0, 0.0, self.of_item(batch, end)])
            new = batch.to(batch.ids[end], batch.payloads[end])[start:stop]
            table.append(new)
            nearest = np.minimum(nearest, new)
            at = end + 1
        return stop

    def export(self) -> list:
        return [list(m) for m in self.members]

    def size(self) -> int:
        return len(self.members)


class TracedRung(CoverRung):
    """Keeps which items each member stands for, to check claims; memory follows the input."""

    def of_item(self, batch, at):
        return batch.extras[at] if batch.extras else (batch.ids[at],)

    def of_items(self, batch, places):
        if not batch.extras:
            return batch.names[places]
        found = ()
        for at in places.tolist():
            found = (found, self.of_item(batch, at))
        return found

    def joined(self, a, b):
        return a, b

    @staticmethod
    def ids(extra) -> list:
        out, rest = [], [extra]
        while rest:
            x = rest.pop()
            if isinstance(x, tuple):
                rest.extend(x)
            elif isinstance(x, np.ndarray):
                out.extend(x.tolist())
            else:
                out.append(x)
        return out


class BudgetRung(CoverRung):
    """Keeps the cheapest item (cost, id, payload) that each member absorbed since it exists."""

    def of_item(self, batch, at):
        return batch.extras[at] if batch.extras else (float(batch.costs[at]), str(batch.ids[at]), batch.payloads[at])

    def of_items(self, batch, places):
        if not batch.extras:
            places = places[batch.costs[places] == batch.costs[places].min()]
        return min((self.of_item(batch, at) for at in places.tolist()), key=lambda c: c[:2])

    def joined(self, a, b):
        return min(a, b, key=lambda c: c[:2])


class KCenter(Problem):
    """Until k + 1 distinct points are seen they are the answer; half their smallest
    distance then bounds any k centers from below and is the first guess."""

    alpha = 2.0

    def __init__(self, k: int, of: Metric, kind: type[CoverRung] = CoverRung):
        if k < 1:
            raise ValueError("at least one center")
        self.k, self.of, self.kind, self.first = k, of, kind, []

    def rung(self, guess: float, stats: RunStats) -> CoverRung:
        return self.kind(guess, self.k, self.of, stats)

    def begin(self, batch, rungs) -> None:
        pass

    def prefix(self, batch: PointBatch, size: int) -> tuple[int, float | None]:
        keeper = self.rung(0.0, batch.stats)
        for i in range(size):
            zero = next((m for m in self.first if batch.to(m[0], m[1])[i] == 0), None)
            if zero is not None:
                zero[2], zero[5] = zero[2] + 1, keeper.joined(zero[5], keeper.of_item(batch, i))
                continue
            self.first.append([batch.ids[i], batch.payloads[i], 1, 0.0, 0.0, keeper.of_item(batch, i)])
            if len(self.first) > self.k:
                gaps = [float(self.of.block(_one(a[1]), _one(b[1]))[0, 0]) for a, b in itertools.combinations(self.first, 2)]
                batch.stats.n_dist += len(gaps)
                return i + 1, min(gaps) / 2
        return size, None

    def stored(self) -> tuple[StoredPoints, int]:
        points, self.first = self.first, []
        return StoredPoints(points, self.of), len(points)

    def exact(self) -> list:
        return [list(m) for m in self.first]

    def held(self) -> int:
        return len(self.first)


class StoredPoints(PointBatch):
    """The exact prefix read like a batch; repeats of a point count with it."""

    def __init__(self, members: list, of: Metric):
        payloads = np.empty(len(members), dtype=object)
        payloads[:] = [None] * len(members)
        for i, m in enumerate(members):
            payloads[i] = m[1]
        super().__init__([m[0] for m in members], np.array([m[1] for m in members]) if of.vector else payloads, of, RunStats())
        self.repeats = np.array([m[2] for m in members])
        self.extras = [m[5] for m in members]

    def count(self, places: np.ndarray) -> int:
        return int(self.repeats[places].sum())


class KCenterRun:
    def __init__(self, k: int, eps: float, of: Metric, policy: str = "tight", grid: tuple[float, int] | None = None, kind: type[CoverRung] = CoverRung):
        self.of = of
        self.spec = LadderSpec(internal_eps(eps, 2.0, policy), 2.0)
        self.ladder = Ladder(KCenter(k, of, kind), self.spec, grid)

    def feed(self, ids: list, payloads: list, costs: list | None = None) -> None:
        self.ladder.stats.passes = 1
        self.ladder.absorb(PointBatch(ids, self.of.points(payloads), self.of, self.ladder.stats, None if costs is None else np.array(costs, dtype=float)), len(ids))

    def held(self) -> set:
        """Ids of all points that some rung still keeps."""
        rungs = self.ladder.rungs.values()
        return {m[0] for rung in rungs for m in rung.members} if self.ladder.e0 is not None else {m[0] for m in self.ladder.problem.exact()}

    def centers(self) -> list[dict]:
        found = self.ladder.answer()
        return [
            {"center": i, "id": str(m[0]), "n": m[2], "radius_claim": m[3] + m[4], "drift": m[4], "guess": found["guess"], "lower_bound": found["lower_bound"]}
            for i, m in enumerate(found["summary"])
        ]

    def pivots(self) -> dict[int, CoverRung]:
        """The living rungs, and above them guesses reached offline from the top one's members
        until one member is left."""
        ladder = self.ladder
        out, top = dict(ladder.rungs), max(ladder.rungs)
        j = 0
        while len(out[top + j].members) > 1:
            j += 1
            out[top + j] = ladder.problem.rung(ladder.spec.guess(ladder.e0, top + j), RunStats())
            out[top + j].seed(ladder.rungs[top].export())
        return out


class Doubling:
    """The one-pass baseline with O(k) points and factor 8: on overflow the scale doubles
    and centers within it merge."""

    def __init__(self, k: int, of: Metric):
        self.k, self.of, self.centers, self.scale, self.n_dist, self.merges = k, of, [], 0.0, 0, 0

    def feed(self, ids: list, payloads: list) -> None:
        points = self.of.points(payloads)
        at = 0
        while at < len(ids):
            if self.centers:
                table = self.of.block(points[at:], np.concatenate([_one(c[1]) for c in self.centers]))
                self.n_dist += table.size
                near = table.min(axis=1)
                far = np.flatnonzero(near > 2 * self.scale)
                end = at + int(far[0]) if len(far) else len(ids)
                for i, m in zip(*np.unique(table[: end - at].argmin(axis=1), return_counts=True)):
                    self.centers[i][2] += int(m)
                at = end
                if at == len(ids):
                    break
            self.centers.append([ids[at], points[at], 1])
            at += 1
            while len(self.centers) > self.k:
                self._merge()

    def _merge(self) -> None:
        self.merges += 1
        if self.scale == 0:
            every = np.concatenate([_one(c[1]) for c in self.centers])
            table = self.of.block(every, every)
            self.scale = float(table[np.triu_indices(len(every), 1)].min())
        else:
            self.scale *= 2
        kept: list = []
        for c in self.centers:
            near = next((m for m in kept if float(self.of.block(_one(c[1]), _one(m[1]))[0, 0]) <= self.scale), None)
            if near is None:
                kept.append(c)
            else:
                near[2] += c[2]
        self.centers = kept


def farthest_first(points: np.ndarray, k: int, of: Metric) -> list[int]:
    """Indices of k points, each the farthest from those before it: an offline 2-approximation."""
    chosen, near = [0], of.block(points, points[:1])[:, 0]
    while len(chosen) < min(k, len(points)):
        at = int(near.argmax())
        if near[at] == 0:
            break
        chosen.append(at)
        near = np.minimum(near, of.block(points, points[at : at + 1])[:, 0])
    return chosen


def cover(points: np.ndarray, room: float, of: Metric, k: int | None = None) -> list[int] | None:
    """Indices chosen by the threshold rule, in order; None if more than k."""
    chosen: list[int] = []
    near = np.full(len(points), np.inf)
    at = 0
    while True:
        beyond = np.flatnonzero(near[at:] > room)
        if not len(beyond):
            return chosen
        at += int(beyond[0])
        if k is not None and len(chosen) >= k:
            return None
        chosen.append(at)
        near = np.minimum(near, of.block(points, points[at : at + 1])[:, 0])
        at += 1


def offline_cover(points: np.ndarray, k: int, of: Metric) -> tuple[float, list[int]]:
    """The threshold rule with the smallest room found to work as 2E: factor 2.

    Bisects over the doubles themselves (their bits count in order), so it ends after at
    most 63 passes with a room that works just above one that does not; no pair table.
    """
    if not len(points):
        return 0.0, []
    bits = lambda room: int(np.float64(room).view(np.int64))
    lo, hi = 0, bits(of.block(points, points[:1]).max())
    while lo < hi:
        mid = (lo + hi) // 2
        if cover(points, np.int64(mid).view(np.float64), of, k) is None:
            lo = mid + 1
        else:
            hi = mid
    room = float(np.int64(lo).view(np.float64))
    return room, cover(points, room, of, k)


def exact_1d(values: np.ndarray, k: int) -> int:
    """Optimal discrete radius on the line: centers are points; bisection over integers."""
    v = np.unique(np.asarray(values, dtype=np.int64))

    def fits(r: int) -> bool:
        at = used = 0
        while at < len(v):
            center = int(np.searchsorted(v, v[at] + r, side="right")) - 1
            at, used = int(np.searchsorted(v, v[center] + r, side="right")), used + 1
            if used > k:
                return False
        return True

    lo, hi = 0, int(v[-1] - v[0]) if len(v) else 0
    while lo < hi:
        mid = (lo + hi) // 2
        lo, hi = (lo, mid) if fits(mid) else (mid + 1, hi)
    return lo


def brute_radius(points: np.ndarray, k: int, of: Metric, costs=None, budget=None) -> float:
    """Optimal radius by trying all sets of at most k centers; for small inputs."""
    table, best = of.block(points, points), np.inf
    for size in range(1, min(k, len(points)) + 1):
        for chosen in itertools.combinations(range(len(points)), size):
            if costs is None or sum(costs[i] for i in chosen) <= budget:
                best = min(best, float(table[:, chosen].min(axis=1).max()))
    return best


def _points(df: DataFrame, id_: str, payload: str, key: str | None, order: list[str] | None) -> tuple[DataFrame, list[str]]:
    need(df, id_, payload)
    rows = df.where(F.col(payload).isNotNull()).select((F.col(key).cast("string") if key else F.lit("all")).alias("series"), F.col(id_).alias("id"), F.col(payload).alias("payload"), *[F.col(o).alias(f"by{i}") for i, o in enumerate(order or [])])
    return rows, [f"by{i}" for i in range(len(order or []))] or ["id"]


def payload_parts(batch: pa.RecordBatch, of: Metric) -> Iterator[pa.RecordBatch]:
    """A batch in parts of at most PART_BYTES of payloads, or one row; vectors are left whole."""
    kind = batch["payload"].type
    if of.vector or not (pa.types.is_list(kind) or pa.types.is_string(kind)):
        yield batch
        return
    sizes = pc.multiply(pc.list_value_length(batch["payload"]), 8) if pa.types.is_list(kind) else pc.binary_length(batch["payload"])
    ends, at = np.cumsum(pc.fill_null(sizes, 0).to_numpy(zero_copy_only=False), dtype=np.int64), 0
    while at < batch.num_rows:
        stop = max(at + 1, int(np.searchsorted(ends, PART_BYTES + (ends[at - 1] if at else 0), side="right")))
        yield batch.slice(at, stop - at)
        at = stop


def payloads_of(column: pa.Array) -> list:
    """The payloads as Python objects; lists are cut from one flat list, which takes far less than one by one."""
    if not pa.types.is_list(column.type) or column.null_count or (flat := column.flatten()).null_count:
        return column.to_pylist()
    items, ends = flat.to_numpy(zero_copy_only=False).tolist(), np.cumsum(pc.list_value_length(column).to_numpy(zero_copy_only=False), dtype=np.int64).tolist()
    return [items[a:b] for a, b in zip([0, *ends], ends)]


def kcenter_stream(df: DataFrame, id_: str, payload: str, metric_name: str | Metric, k: int, eps: float, key: str | None = None, order: list[str] | None = None, policy: str = "tight", grid: tuple[float, int] | None = None, report: bool = False, make: Callable[[Column], Column] | None = None) -> DataFrame:
    """One-pass ladder K-center per series, in ``order`` (by id where none is given).

    Null payloads are left out; equal points count as one; fewer than k + 1 distinct
    points are returned exactly. ``make`` makes the points of what is in ``payload`` once the
    rows are in order, where that is less to shuffle and sort than the points.
    """
    of = metric_name if isinstance(metric_name, Metric) else metric(metric_name)
    rows, by = _points(df, id_, payload, key, order)

    def finish(series: str, run: KCenterRun) -> Iterator[pa.RecordBatch]:
        stats = run.ladder.stats
        told = {"series": series, "n_live": stats.n_live, "peak_items": stats.peak_items, "n_dist": stats.n_dist}
        yield table_of([run.ladder.report() | {"series": series}], RUN_SCHEMA) if report else table_of([c | told for c in run.centers()], CENTER_RUN)

    def feed(run: KCenterRun, batch: pa.RecordBatch) -> None:
        for b in payload_parts(batch, of):
            run.feed(b["id"].to_pylist(), payloads_of(b["payload"]))

    return per_series(rows, "series" if key else None, by, lambda: KCenterRun(k, eps, of, policy, grid), feed, finish, RUN_SCHEMA if report else CENTER_RUN, (lambda x: x.withColumn("payload", make(F.col("payload")))) if make else None)


def kcenter_clusters(df: DataFrame, id_: str, payload: str, metric_name: str | Metric, k: int, eps: float, key: str | None = None, order: list[str] | None = None) -> DataFrame:
    """(series, center, center_id, radius_claim, id): the ladder's own clusters, to check its claims.

    Every point is returned with the center that absorbed it; unlike the ladder itself,
    this keeps all ids.
    """
    of = metric_name if isinstance(metric_name, Metric) else metric(metric_name)
    rows, by = _points(df, id_, payload, key, order)

    def finish(series: str, run: KCenterRun) -> Iterator[pa.RecordBatch]:
        for i, m in enumerate(run.ladder.answer()["summary"]):
            for ids in itertools.batched(TracedRung.ids(m[5]), 1 << 14):
                yield table_of([{"series": series, "center": i, "center_id": str(m[0]), "radius_claim": m[3] + m[4], "id": str(x)} for x in ids], MEMBER_SCHEMA)

    return per_series(rows, "series", by, lambda: KCenterRun(k, eps, of, kind=TracedRung), lambda run, b: run.feed(b["id"].to_pylist(), b["payload"].to_pylist()), finish, MEMBER_SCHEMA)


def kcenter_doubling(df: DataFrame, id_: str, payload: str, metric_name: str, k: int, key: str | None = None, order: list[str] | None = None) -> DataFrame:
    of = metric(metric_name)
    rows, by = _points(df, id_, payload, key, order)

    def finish(series: str, run: Doubling) -> Iterator[pa.RecordBatch]:
        yield table_of([{"series": series, "center": i, "id": str(c[0]), "n": c[2], "radius_claim": 2 * run.scale, "drift": 0.0, "guess": run.scale, "lower_bound": run.scale / 2 if run.merges else 0.0} for i, c in enumerate(run.centers)], CENTER_SCHEMA)

    return per_series(rows, "series", by, lambda: Doubling(k, of), lambda run, b: run.feed(b["id"].to_pylist(), b["payload"].to_pylist()), finish, CENTER_SCHEMA)


def kcenter_offline(df: DataFrame, id_: str, payload: str, metric_name: str, k: int, method: str = "cover") -> DataFrame:
    """Offline references over one table held by one task: 'cover' or 'farthest'."""
    of = metric(metric_name)
    rows, by = _points(df, id_, payload, None, None)

    def finish(series: str, parts: list) -> Iterator[pa.RecordBatch]:
        ids, payloads = [i for p, _ in parts for i in p], [x for _, q in parts for x in q]
        points = of.points(payloads)
        chosen = offline_cover(points, k, of)[1] if method == "cover" else farthest_first(points, k, of)
        table = of.block(points, points[chosen])
        which = table.argmin(axis=1)
        yield table_of([{"series": series, "center": i, "id": str(ids[c]), "n": int((which == i).sum()), "radius_claim": float(table[which == i, i].max()) if (which == i).any() else 0.0, "drift": 0.0, "guess": 0.0, "lower_bound": 0.0} for i, c in enumerate(chosen)], CENTER_SCHEMA)

    return per_series(rows, "series", by, list, lambda parts, b: parts.append((b["id"].to_pylist(), b["payload"].to_pylist())), finish, CENTER_SCHEMA)


def kcenter_tree(df: DataFrame, id_: str, payload: str, metric_name: str, k: int, eps: float, parts: int) -> DataFrame:
    """Covers of ``parts`` hash parts side by side, then a cover of their centers: 4 + O(eps)."""
    of = metric(metric_name)
    split = df.withColumn("_part", F.pmod(F.xxhash64(id_), F.lit(parts)))
    local = kcenter_stream(split, id_, payload, of, k, eps, key="_part")
    kept = df.join(local.select(F.col("id").alias("_kept")), F.col(id_).cast("string") == F.col("_kept"), "left_semi")
    return kcenter_stream(kept, id_, payload, of, k, eps)


def kcenter_refine(df: DataFrame, id_: str, payload: str, metric_name: str, k: int, eps: float, parts: int = 16) -> DataFrame:
    """2 + eps over several passes: from the tree's lower bound, guesses rise until a cover fits.

    In a pass every part covers what the broadcast members leave, with at most k + 1 new
    rows of its own; the driver merges these few rows by the same rule. Passes over one
    guess end when nothing is uncovered or the members exceed k; the next guess starts
    from a cover of the members found so far. The passes over the rows are counted.
    """
    of, spark = metric(metric_name), df.sparkSession
    start = kcenter_tree(df, id_, payload, metric_name, k, eps, parts).collect()
    guess = max(max((r["lower_bound"] for r in start), default=0.0) / 2, 1e-12)
    rows = df.where(F.col(payload).isNotNull()).select(F.col(id_).cast("string").alias("id"), F.col(payload).alias("payload"))
    kind = rows.schema["payload"].dataType.simpleString().replace("bigint", "long")

    def apart(members: list[tuple], more: list[tuple]) -> list[tuple]:
        members = list(members)
        for i, p in more:
            points = of.points([p, *[m[1] for m in members]])
            if not members or of.block(points[:1], points[1:]).min() > 2 * guess:
                members.append((i, p))
        return members

    members: list[tuple] = []
    passes = 1
    while True:
        while len(members) <= k:
            held, passes = list(members), passes + 1

            def uncovered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
                rung = CoverRung(guess, 2 * k + 2, of, RunStats())
                if held:
                    rung.members = [[i, p, 0, 0.0, 0.0, None] for (i, _), p in zip(held, of.points([p for _, p in held]))]
                raw = {}
                for b in batches:
                    ids, payloads = b["id"].to_pylist(), b["payload"].to_pylist()
                    if ids and len(rung.members) <= len(held) + k:
                        rung.absorb(PointBatch(ids, of.points(payloads), of, rung.stats), 0, len(ids))
                        fresh = {m[0] for m in rung.members[len(held) :]}
                        raw |= {i: p for i, p in zip(ids, payloads) if i in fresh}
                new = [m[0] for m in rung.members[len(held) :]]
                yield pa.RecordBatch.from_arrays([pa.array(new, pa.string()), pa.array([raw[i] for i in new], batch_kind)], names=["id", "payload"])

            batch_kind = pa.list_(pa.int64()) if kind.startswith("array") else pa.string() if kind == "string" else pa.int64()
            found = sorted(map(tuple, rows.mapInArrow(uncovered, f"id string, payload {kind}").collect()))
            if not found:
                return spark.createDataFrame([("all", i, m[0], guess, passes) for i, m in enumerate(members)], "series string, center int, id string, guess double, passes int")
            members = apart(members, found)
        guess *= 1 + eps / 2
        members = apart([], members)


Steps = tuple[list[tuple], tuple]
"""Steps (distance, id, payload) of a farthest-first walk over some rows, and the (distance,
id) that none of the other rows is before; (0.0, None) where no other row is apart."""


def _before(a: tuple, b: tuple) -> bool:
    """Whether a (distance, id, ...) is taken before another: the farther one, then the smaller id."""
    return a[0] > b[0] or (a[0] == b[0] > 0 and a[1] < b[1])


def walk_steps(ids: list, points: np.ndarray, near: np.ndarray, most: int, of: Metric) -> Steps:
    """At most ``most`` steps over points that are ``near`` the members of the walk so far."""
    steps: list[tuple] = []
    while len(steps) < most:
        top = float(near.max(initial=0.0))
        if top == 0:
            return steps, (0.0, None)
        at = min(np.flatnonzero(near == top).tolist(), key=ids.__getitem__)
        steps.append((top, ids[at], points[at]))
        near = np.minimum(near, of.block(points, points[at : at + 1])[:, 0])
    return steps, steps[-1][:2]


def merge_steps(a: Steps, b: Steps, most: int, of: Metric) -> Steps:
    """The walk over the rows of both, as far as the two tell.

    A side's next step is its farthest row unless a step of the other side is nearer to it
    than the side knew; then how far the side still reaches is open, and the walk ends
    where that would be the next step. The very first step is always known.
    """
    sides, at, steps, owner = (a, b), [0, 0], [], []
    while len(steps) < most:
        offers = []
        for s, (own, limit) in enumerate(sides):
            if at[s] == len(own):
                offers.append((limit, False))
                continue
            d, _, payload = own[at[s]]
            others = [x[2] for x, o in zip(steps, owner) if o != s]
            offers.append((own[at[s]], all(float(of.block(_one(payload), _one(x))[0, 0]) >= d for x in others)))
        s = int(_before(offers[1][0], offers[0][0]))
        best, known = offers[s]
        if not known:
            return steps, best[:2]
        steps.append(best)
        owner.append(s)
        at[s] += 1
    return steps, steps[-1][:2]


def kcenter_walk(df: DataFrame, id_: str, payload: str, metric_name: str | Metric, k: int) -> DataFrame:
    """(center, id, reach, passes): the first k + 1 steps of the farthest-first walk, in no task's memory.

    The walk starts at the smallest id and takes the row farthest from those before it, of
    equally far ones the smallest id; ``reach`` is that distance, and fewer steps mean that
    all rows coincide with them. In a pass every task walks its rows part by part beside the
    broadcast members and keeps at most k steps, and what is certain of these for all rows
    together goes on the walk: one step at least, all of them where the steps lie apart.
    """
    of, spark = metric_name if isinstance(metric_name, Metric) else metric(metric_name), df.sparkSession
    rows, _ = _points(df, id_, payload, None, None)
    rows = rows.select("id", "payload")
    held: list[tuple] = []
    first, passes = rows.agg(F.min("id")).first()[0], 0
    if first is not None:
        held.append((None, first, of.points([rows.where(F.col("id") == F.lit(first)).first()["payload"]])[0]))
    over = first is None
    while not over and len(held) <= k:
        members, most, passes = np.concatenate([_one(m[2]) for m in held]), k + 1 - len(held), passes + 1

        def walked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            found: Steps = ([], (0.0, None))
            for b in (part for batch in batches for part in payload_parts(batch, of)):
                ids, points = b["id"].to_pylist(), of.points(payloads_of(b["payload"]))
                near = of.block(points, members).min(axis=1) if ids else np.zeros(0)
                # rows that come after the last step, or after where the walk is open, change nothing
                kept = [i for i in np.flatnonzero((near > 0) & (near >= found[1][0])).tolist() if _before((near[i], ids[i]), found[1])]
                if kept:
                    found = merge_steps(found, walk_steps([ids[i] for i in kept], points[kept], near[kept], most, of), most, of)
            yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(found, protocol=5)], pa.binary())], names=["found"])

        def merged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            found: Steps = ([], (0.0, None))
            for raw in (x for b in batches for x in b["found"]):
                found = merge_steps(found, pickle.loads(raw.as_py()), most, of)
            yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(found, protocol=5)], pa.binary())], names=["found"])

        steps, limit = pickle.loads(rows.mapInArrow(walked, "found binary").repartition(1).mapInArrow(merged, "found binary").first()["found"])
        held += steps
        over = limit[0] == 0
    return spark.createDataFrame([(i, str(m[1]), m[0], passes) for i, m in enumerate(held)], "center int, id string, reach double, passes int")


CHOSEN = "k int, guess double, pivot string, id string, cost double"


def kcenter_budget(df: DataFrame, id_: str, payload: str, cost: str, metric_name: str, k: int, budget: float, eps: float, passes: int = 2) -> DataFrame:
    """Centers of total cost at most ``budget``: (k, guess, pivot, id, cost) of the chosen ones.

    Two passes give factor 3 + eps: pass one is the plain ladder, whose rungs' members are
    pivots; pass two finds, for each pivot of each rung, the cheapest row within the guess
    (plus drift). One pass gives factor 7 + eps: each member keeps the cheapest row it
    absorbed, within twice the guess, and a pivot takes the cheapest of these within five
    times the guess, for the cheap center it wants may have come before it. The lowest
    rung whose choices fit the budget answers; above the top, guesses go on rising over
    the stored pivots. An infeasible budget gives no row; rows without a cost are left out.
    """
    need(df, id_, payload, cost)
    return _budget_once(df.where(F.col(cost).isNotNull()), id_, payload, cost, metric_name, k, budget, eps) if passes == 1 else _budget_twice(df.where(F.col(cost).isNotNull()), id_, payload, cost, metric_name, k, budget, eps)


def _budget_once(df: DataFrame, id_: str, payload: str, cost: str, metric_name: str, k: int, budget: float, eps: float) -> DataFrame:
    of = metric(metric_name)
    rows, by = _points(df.withColumn("_cost", F.col(cost).cast("double")), id_, payload, None, ["_cost", id_])

    def finish(series: str, run: KCenterRun) -> Iterator[pa.RecordBatch]:
        yield table_of(budget_choice(run, budget), CHOSEN)

    return per_series(rows, "series", ["id"], lambda: KCenterRun(k, eps, of, kind=BudgetRung), lambda run, b: run.feed(b["id"].to_pylist(), b["payload"].to_pylist(), b["by0"].to_pylist()), finish, CHOSEN)


def budget_choice(run: KCenterRun, budget: float) -> list[dict]:
    """The choice of the lowest rung of a budgeted run that fits; [] if none does."""
    if run.ladder.e0 is None:
        exact = [{"k": -1, "guess": 0.0, "pivot": str(m[0]), "id": m[5][1], "cost": m[5][0]} for m in run.ladder.problem.exact()]
        if sum(r["cost"] for r in exact) <= budget:
            return exact
        if len(exact) < 2:
            return []
        _rung_of_stored(run)
    for k, rung in sorted(run.pivots().items()):
        offers = sorted((m[5] for m in rung.members), key=lambda c: c[:2])
        table = run.of.block(run.of.points([c[2] for c in offers]), np.concatenate([_one(m[1]) for m in rung.members]))
        # the cheapest offer in reach of each pivot; its own is
        best = (table <= 5 * rung.guess + 2 * rung.drift).argmax(axis=0)
        if sum(offers[i][0] for i in best) <= budget:
            return [{"k": k, "guess": rung.guess, "pivot": str(m[0]), "id": offers[i][1], "cost": offers[i][0]} for m, i in zip(rung.members, best)]
    return []


def _rung_of_stored(run: KCenterRun) -> None:
    """Lets a run that still stores its points exactly go on from half their smallest distance."""
    ladder, members = run.ladder, run.ladder.problem.exact()
    every = np.concatenate([_one(m[1]) for m in members])
    ladder.e0 = float(run.of.block(every, every)[np.triu_indices(len(members), 1)].min()) / 2
    ladder.rungs[0] = ladder.problem.rung(ladder.e0, RunStats())
    ladder.rungs[0].seed(members)


def _budget_twice(df: DataFrame, id_: str, payload: str, cost: str, metric_name: str, k: int, budget: float, eps: float) -> DataFrame:
    of, spark = metric(metric_name), df.sparkSession
    rows, by = _points(df, id_, payload, None, None)
    schema = "series string, k int, guess double, drift double, id string"

    def finish(series: str, run: KCenterRun) -> Iterator[pa.RecordBatch]:
        if run.ladder.e0 is None:
            exact = run.ladder.problem.exact()
            yield table_of([{"series": series, "k": -1, "guess": 0.0, "drift": 0.0, "id": str(m[0])} for m in exact], schema)
            if len(exact) < 2:
                return
            _rung_of_stored(run)
        top = max(run.ladder.rungs)
        yield table_of([{"series": series, "k": k_, "guess": rung.guess, "drift": rung.drift + (m[4] if k_ > top else 0.0), "id": str(m[0])} for k_, rung in run.pivots().items() for m in rung.members], schema)

    pivots = per_series(rows, "series", by, lambda: KCenterRun(k, eps, of), lambda run, b: run.feed(b["id"].to_pylist(), b["payload"].to_pylist()), finish, schema)
    held = pivots.join(df.select(F.col(id_).cast("string").alias("id"), F.col(payload).alias("payload")), "id").collect()
    places = [(r["k"], r["guess"] + r["drift"], r["id"]) for r in held]
    centers = of.points([r["payload"] for r in held]) if held else None
    priced = df.where(F.col(payload).isNotNull()).select(F.col(id_).cast("string").alias("id"), F.col(payload).alias("payload"), F.col(cost).cast("double").alias("cost"))

    def cheapest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reach = np.array([r for _, r, _ in places])
        best: dict[int, tuple] = {}
        for b in batches:
            if not b.num_rows:
                continue
            ids, costs = b["id"].to_pylist(), b["cost"].to_numpy(zero_copy_only=False)
            by_price = np.lexsort((np.array(ids), costs))  # the first row in reach is then the cheapest
            near = of.block(of.points(b["payload"].to_pylist())[by_price], centers) <= reach
            first = near.argmax(axis=0)
            for j in np.flatnonzero(near[first, np.arange(len(reach))]).tolist():
                at = int(by_price[first[j]])
                best[j] = min(best.get(j, (np.inf, "")), (float(costs[at]), ids[at]))
        yield table_of([{"place": j, "cost": c, "id": i} for j, (c, i) in best.items()], "place int, cost double, id string")

    if not held:
        return spark.createDataFrame([], CHOSEN)
    chosen = priced.mapInArrow(cheapest, "place int, cost double, id string").groupBy("place").agg(F.min(F.struct("cost", "id")).alias("best")).collect()
    by_rung: dict[int, list] = {}
    for r in chosen:
        k_, _, pivot = places[r["place"]]
        by_rung.setdefault(k_, []).append((held[r["place"]]["guess"], pivot, r["best"]["id"], r["best"]["cost"]))
    for k_ in sorted(by_rung):
        if sum(c for *_, c in by_rung[k_]) <= budget:
            return spark.createDataFrame([(k_, *x) for x in sorted(by_rung[k_])], CHOSEN)
    return spark.createDataFrame([], CHOSEN)
