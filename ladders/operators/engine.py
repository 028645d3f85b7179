"""Running the one-pass methods over DataFrames.

``per_series`` is the paper's setting: every series is one ordered stream, read by one
task batch by batch and never held. Millions of series run side by side. For one giant
series ``tree`` summarises ranges of it in parallel and merges the summaries, and
``greedy_blocked`` keeps the exact greedy answer by walking over block minima and maxima
and reading only the blocks in which some guess ends a bucket.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .maxerr import Batch, MaxErrorRun, describe, exact_range, greedy, merge_pieces

HIST_SCHEMA = (
    "series string, piece int, lo long, hi long, n long, rep double, err_claim double, err_true double, vmin double, vmax double, sum double, sumsq double"
)
RUN_SCHEMA = (
    "series string, n long, e0 double, k_answer int, guess double, lower_bound double, n_live int, n_init long, n_climb long, n_fail long, n_dist long, "
    "n_term long, n_nonterm long, peak_items long, state_bytes long, n_skipped long, passes int, max_drift_ratio double"
)


def need(df: DataFrame, *names: str) -> None:
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ValueError(f"missing columns {missing}; got {df.columns}")


def names_of(schema: str) -> list[str]:
    return [c.split()[0] for c in schema.split(", ")]


_KINDS = {"string": pa.string(), "int": pa.int32(), "long": pa.int64(), "double": pa.float64(), "boolean": pa.bool_(), "binary": pa.binary(), "array<double>": pa.list_(pa.float64())}


def table_of(rows: list[dict], schema: str) -> pa.RecordBatch:
    columns = [c.split() for c in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array([r.get(n) for r in rows], _KINDS[k]) for n, k in columns], names=[n for n, _ in columns])


def ordered(df: DataFrame, key: str, order: list[str]) -> DataFrame:
    """Rows of a key together and in order: one exchange and one sort, kept by the grouping."""
    return df.repartition(key).sortWithinPartitions(key, *order)


def per_series(df: DataFrame, key: str | None, order: list[str], start: Callable[[], object], feed: Callable[[object, pa.RecordBatch], None], finish: Callable[[str, object], Iterator[pa.RecordBatch]], schema: str, then: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Runs one summary per key over its ordered rows, batch by batch.

    Without a key all rows are the series ``all``. They are not grouped: Spark drops a constant
    key from the sort and sorts for the grouping anew, on no more than the constant, which
    spills all rows twice and loses their order. ``then`` makes columns of rows already in order.
    """
    need(df, *([key] if key else []), *order)

    def run(group: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = start()
        for batch in batches:
            if batch.num_rows:
                feed(state, batch)
        yield from finish(str(group[0].as_py()), state)

    def alone(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = None
        for batch in batches:
            if batch.num_rows:
                state = start() if state is None else state
                feed(state, batch)
        if state is not None:
            yield from finish("all", state)

    rows = ordered(df, key, order) if key else df.repartition(1).sortWithinPartitions(*order)
    rows = then(rows) if then else rows
    return rows.groupBy(key).applyInArrow(run, schema) if key else rows.mapInArrow(alone, schema)


def clean_series(df: DataFrame, key: str | None, pos: str, x: str) -> DataFrame:
    """(series, pos, x): without rows whose value is null or NaN; infinities are refused."""
    value = F.col(x).cast("double")
    kept = df.where(F.col(x).isNotNull() & ~F.isnan(value))
    checked = F.when(F.abs(value) == float("inf"), F.raise_error(F.lit("infinite value in a series")).cast("double")).otherwise(value)
    return kept.select((F.col(key).cast("string") if key else F.lit("all")).alias("series"), F.col(pos).cast("long").alias("pos"), checked.alias("x"))


def _hist_rows(series: str, pieces: list[dict]) -> list[dict]:
    return [d | {"series": series, "sum": d["total"], "sumsq": d["squares"]} for d in pieces]


def maxerr_hist(df: DataFrame, pos: str, x: str, buckets: int, eps: float, key: str | None = None, policy: str = "tight", engine: str = "batched", grid: tuple[float, int] | None = None, report: bool = False) -> DataFrame:
    """Ladder histograms, or their run statistics with ``report``; one pass per series.

    Null and NaN values are left out, an empty series gives no row, a series of at most
    ``buckets`` runs of equal values is kept exactly.
    """

    def feed(run: MaxErrorRun, batch: pa.RecordBatch) -> None:
        run.feed(batch["x"].to_numpy(zero_copy_only=False), batch["pos"].to_numpy(zero_copy_only=False))

    def finish(series: str, run: MaxErrorRun) -> Iterator[pa.RecordBatch]:
        if report:
            yield table_of([run.ladder.report() | {"series": series}], RUN_SCHEMA)
        else:
            yield table_of(_hist_rows(series, run.pieces()), HIST_SCHEMA)

    rows = clean_series(df, key, pos, x)
    found = per_series(rows, "series", ["pos"], lambda: MaxErrorRun(buckets, eps, policy, engine == "batched", grid), feed, finish, RUN_SCHEMA if report else HIST_SCHEMA)
    if not report:
        return found
    bad = F.count_if(F.col(x).isNull() | F.isnan(F.col(x).cast("double"))).alias("n_skipped")
    skipped = df.groupBy((F.col(key).cast("string") if key else F.lit("all")).alias("series")).agg(bad)
    return found.drop("n_skipped").join(skipped, "series").select(*names_of(RUN_SCHEMA))


CASE_SCHEMA = HIST_SCHEMA + ", case int, lower_bound double, n_live int, peak_items long, passes int"


def maxerr_cases(df: DataFrame, pos: str, x: str, cases: tuple[int, ...], eps: float, key: str | None = None) -> DataFrame:
    """Ladder histograms for several numbers of buckets, side by side in one pass per series."""

    def feed(runs: dict[int, MaxErrorRun], batch: pa.RecordBatch) -> None:
        values, places = batch["x"].to_numpy(zero_copy_only=False), batch["pos"].to_numpy(zero_copy_only=False)
        for run in runs.values():
            run.feed(values, places)

    def finish(series: str, runs: dict[int, MaxErrorRun]) -> Iterator[pa.RecordBatch]:
        rows = []
        for b, run in runs.items():
            stats = run.ladder.stats
            told = {"case": b, "lower_bound": run.ladder.answer()["lower_bound"], "n_live": stats.n_live, "peak_items": stats.peak_items, "passes": stats.passes}
            rows += [r | told for r in _hist_rows(series, run.pieces())]
        yield table_of(rows, CASE_SCHEMA)

    return per_series(clean_series(df, key, pos, x), "series", ["pos"], lambda: {b: MaxErrorRun(b, eps) for b in cases}, feed, finish, CASE_SCHEMA)


def exact_ranges(df: DataFrame, pos: str, x: str, bounds: dict[int, tuple[int, int]], rooms: int = 32) -> dict[int, int]:
    """The least integer range for each number of buckets, of one series of integers.

    ``bounds`` are ranges between which the optimum lies, as a ladder's lower bound and
    error give them. Each pass runs the greedy rule for ``rooms`` ranges per case, reading
    the series as a stream, and narrows the bounds by that factor; nothing is held.
    """
    from .ladder import RunStats
    from .maxerr import GreedyRung

    rows, open_ = clean_series(df, None, pos, x), dict(bounds)
    while any(lo < hi for lo, hi in open_.values()):
        asked = {(b, lo + (hi - lo) * i // (rooms + 1)) for b, (lo, hi) in open_.items() if lo < hi for i in range(rooms + 1)}

        def start():
            return {(b, room): GreedyRung(room / 2, b, RunStats()) for b, room in asked}

        def feed(rungs: dict, batch: pa.RecordBatch) -> None:
            values = Batch(batch["x"].to_numpy(zero_copy_only=False), batch["pos"].to_numpy(zero_copy_only=False))
            for at in [a for a, rung in rungs.items() if rung.absorb(values, 0, len(values.x)) < len(values.x)]:
                del rungs[at]

        def finish(series: str, rungs: dict) -> Iterator[pa.RecordBatch]:
            yield table_of([{"case": b, "room": room} for b, room in rungs], "case int, room long")

        fits = {(r["case"], r["room"]) for r in per_series(rows, "series", ["pos"], start, feed, finish, "case int, room long").collect()}
        for b, (lo, hi) in open_.items():
            if lo < hi:
                mine = sorted(room for c, room in asked if c == b)
                good = [room for room in mine if (b, room) in fits]
                open_[b] = (max((room + 1 for room in mine if (b, room) not in fits), default=lo), min(good, default=hi))
    return {b: lo for b, (lo, _) in open_.items()}


def whole_series(df: DataFrame, pos: str, x: str, key: str | None, of: Callable[[np.ndarray], list[dict]], schema: str) -> DataFrame:
    """Offline references: a function of the whole ordered series (held by one task)."""
    rows = clean_series(df, key, pos, x)

    def finish(series: str, parts: list) -> Iterator[pa.RecordBatch]:
        found = of(np.concatenate([p for p, _ in parts]), np.concatenate([q for _, q in parts]))
        yield table_of([r | {"series": series} for r in found], schema)

    return per_series(rows, "series", ["pos"], list, lambda parts, b: parts.append((b["x"].to_numpy(zero_copy_only=False), b["pos"].to_numpy(zero_copy_only=False))), finish, schema)


def greedy_hist(df: DataFrame, pos: str, x: str, room: float, key: str | None = None) -> DataFrame:
    """(series, piece, lo, hi, n): fewest pieces whose range is at most ``room``, in one streaming pass."""
    from .ladder import RunStats
    from .maxerr import GreedyRung

    rows = clean_series(df, key, pos, x)

    def feed(rung, batch: pa.RecordBatch) -> None:
        values = batch["x"].to_numpy(zero_copy_only=False)
        rung.absorb(Batch(values, batch["pos"].to_numpy(zero_copy_only=False)), 0, len(values))

    def finish(series: str, rung) -> Iterator[pa.RecordBatch]:
        yield table_of(_hist_rows(series, describe(rung.pieces)), HIST_SCHEMA)

    return per_series(rows, "series", ["pos"], lambda: GreedyRung(room / 2, None, RunStats()), feed, finish, HIST_SCHEMA)


def window_hist(df: DataFrame, ts: str, pos: str, x: str, buckets: int, eps: float, length: str, slide: str | None = None, session: bool = False, key: str | None = None) -> DataFrame:
    """A ladder per time window: tumbling, sliding or, with ``session``, per gap of ``length`` and key.

    Windows are series of their own, named by key and start, so they run side by side; a
    row of a sliding window is read once for each window it lies in.
    """
    if session:
        starts = df.groupBy(*([key] if key else []), F.session_window(ts, length).alias("_span")).agg(F.collect_list(F.struct(F.col(pos).alias("_pos"), F.col(x).alias("_x"))).alias("_rows"))
        rows = starts.select(*([key] if key else []), "_span", F.explode("_rows").alias("_row")).select(*([key] if key else []), "_span", F.col("_row._pos").alias(pos), F.col("_row._x").alias(x))
    else:
        rows = df.withColumn("_span", F.window(ts, length, slide))
    begin = F.date_format(F.col("_span.start"), "yyyy-MM-dd HH:mm:ss")
    named = rows.withColumn("_window", F.concat_ws(" ", F.col(key).cast("string"), begin) if key else begin)
    return maxerr_hist(named.select("_window", pos, x), pos, x, buckets, eps, "_window")


def greedy_sizes(df: DataFrame, pos: str, x: str, rooms: tuple[int, ...], key: str | None = None) -> DataFrame:
    """(series, room, buckets): fewest pieces for several ranges, in one streaming pass."""
    from .ladder import RunStats
    from .maxerr import GreedyRung

    schema = "series string, room long, buckets long"

    def feed(rungs: dict, batch: pa.RecordBatch) -> None:
        values = Batch(batch["x"].to_numpy(zero_copy_only=False), batch["pos"].to_numpy(zero_copy_only=False))
        for rung in rungs.values():
            rung.absorb(values, 0, len(values.x))

    def finish(series: str, rungs: dict) -> Iterator[pa.RecordBatch]:
        yield table_of([{"series": series, "room": room, "buckets": rung.size()} for room, rung in rungs.items()], schema)

    return per_series(clean_series(df, key, pos, x), "series", ["pos"], lambda: {r: GreedyRung(r / 2, None, RunStats()) for r in rooms}, feed, finish, schema)


def exact_maxerr(df: DataFrame, pos: str, x: str, buckets: int, key: str | None = None) -> DataFrame:
    """(series, e_star): the optimal integer range, by bisection of greedy tests."""
    return whole_series(df, pos, x, key, lambda v, _: [{"e_star": exact_range(v, buckets)}], "series string, e_star long")


def maxerr_tree(df: DataFrame, pos: str, x: str, buckets: int, eps: float, parts: int) -> DataFrame:
    """One giant series in ``parts`` position ranges: ladders side by side, then one merge
    of at most parts * buckets pieces by their true ranges (error up to 2 + O(eps))."""
    rows = clean_series(df, None, pos, x)
    ranged = rows.repartitionByRange(parts, "pos").sortWithinPartitions("pos")

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        run = MaxErrorRun(buckets, eps)
        for b in batches:
            if b.num_rows:
                run.feed(b["x"].to_numpy(zero_copy_only=False), b["pos"].to_numpy(zero_copy_only=False))
        yield table_of(_hist_rows("all", run.pieces()), HIST_SCHEMA)

    def merge(group: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = []
        for b in batches:
            for r in b.to_pylist():
                pieces.append([r["lo"], r["hi"], r["n"], r["vmin"], r["vmax"], r["vmin"], r["vmax"], r["sum"], r["sumsq"]])
        pieces.sort()
        yield table_of(_hist_rows("all", describe(merge_pieces(pieces, buckets))), HIST_SCHEMA)

    return ranged.mapInArrow(local, HIST_SCHEMA).groupBy("series").applyInArrow(merge, HIST_SCHEMA)


#: Rows of a zone map, which the driver holds.
ZONES = 1 << 16


def zone_map(df: DataFrame, pos: str, x: str, block: int) -> DataFrame:
    """(block, first, last, n, low, high) of every ``block`` consecutive positions; map-side combined."""
    return df.groupBy(F.floor(F.col(pos) / block).cast("long").alias("block")).agg(
        F.min(pos).alias("first"), F.max(pos).alias("last"), F.count(F.lit(1)).alias("n"), F.min(x).alias("low"), F.max(x).alias("high")
    )


def block_size(df: DataFrame, pos: str, zones: int = ZONES) -> int:
    """Positions per block, so that a zone map has at most ``zones`` rows."""
    first, last = df.agg(F.min(pos), F.max(pos)).first()
    return 1 if first is None else max(1, -(-(last + 1 - first) // (zones - 1)))


_WALK = "room double, start long, stop long, low double, high double, closed boolean"


def greedy_blocked(df: DataFrame, pos: str, x: str, rooms: list[float], buckets: int, block: int | None = None) -> tuple[dict[float, list[tuple[int, int]] | None], int]:
    """The greedy rule for several errors at once over one giant series, exactly.

    One scan makes the zone map (at most ZONES rows where ``block`` is not given). All
    errors then walk over it in lockstep. Where one of them ends a bucket, a stretch of
    blocks from there on is read: its first and last positions are pushed to the scan, it
    is walked in a task of its own, and only the buckets closed in it come back. Stretches
    double from scan to scan, so however many buckets there are, the scans grow with the
    logarithm of the blocks and an error reads no row twice. Returns the pieces of each
    error (None beyond ``buckets``) and how many scans it took.
    """
    rows = clean_series(df, None, pos, x)
    zones = sorted((r["first"], r["low"], r["high"], r["last"]) for r in zone_map(rows, "pos", "x", block or block_size(rows, "pos")).collect())
    open_: dict[float, dict] = {r: {"zone": 0, "low": np.inf, "high": -np.inf, "start": None, "prev": None, "done": []} for r in rooms}
    out: dict[float, list | None] = {}
    scans = width = 1
    while open_:
        wanted: dict[int, dict[float, tuple]] = {}
        for room, s in list(open_.items()):
            while s["zone"] < len(zones):
                _, low, high, end = zones[s["zone"]]
                a, c = min(s["low"], low), max(s["high"], high)
                if c - a > room or s["start"] is None:
                    wanted.setdefault(s["zone"], {})[room] = (s["start"], s["prev"], s["low"], s["high"])
                    break
                s["low"], s["high"], s["zone"], s["prev"] = a, c, s["zone"] + 1, end
            else:
                out[room] = s["done"] + [(s["start"], s["prev"])] if s["start"] is not None else s["done"]
                del open_[room]
        if not wanted:
            break
        scans += 1
        last = {z: min(z + width, len(zones)) - 1 for z in wanted}
        for zone, room, found in _walk_blocks(rows, {(zones[z][0], zones[last[z]][3]): (z, states) for z, states in wanted.items()}):
            s = open_[room]
            s["done"] += [(r["start"], r["stop"]) for r in found if r["closed"]]
            s["start"], s["prev"], s["low"], s["high"] = next((r["start"], r["stop"], r["low"], r["high"]) for r in found if not r["closed"])
            s["zone"] = last[zone] + 1
            if len(s["done"]) >= buckets:
                out[room] = None
                del open_[room]
        width *= 2
    return out, scans


def _walk_blocks(rows: DataFrame, wanted: dict[tuple[int, int], tuple[int, dict[float, tuple]]]) -> list[tuple[int, float, list]]:
    """Walks each wanted stretch, given as its first and last position, for its errors: (zone, room, buckets)."""
    inside, zones = F.lit(False), []
    for (first, last), (z, _) in wanted.items():
        inside = inside | F.col("pos").between(first, last)
        zones.append(F.when(F.col("pos").between(first, last), z))
    zone = F.explode(F.array_compact(F.array(*zones)))  # stretches of two errors may share rows
    states = {z: of for z, of in wanted.values()}
    schema = f"zone int, {_WALK}"

    def walk(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        z, found = key[0].as_py(), []
        state = dict(states[z])
        for b in batches:
            values, places = b["x"].to_numpy(zero_copy_only=False), b["pos"].to_numpy(zero_copy_only=False)
            pyramid = Batch(values, places).pyramid
            for room, (start, prev, low, high) in state.items():
                at = 0
                while at < len(values):
                    if start is None:
                        start, low, high = int(places[at]), values[at], values[at]
                    end, low, high = pyramid.extend(at, len(values), low, high, room)
                    prev = int(places[end - 1]) if end > at else prev
                    at = end
                    if at < len(values):
                        found.append({"zone": z, "room": room, "start": start, "stop": prev, "closed": True})
                        start = None
                state[room] = (start, prev, low, high)
        found += [{"zone": z, "room": r, "start": s, "stop": p, "low": float(a), "high": float(c), "closed": False} for r, (s, p, a, c) in state.items()]
        yield table_of(found, schema)

    got: dict[tuple, list] = {}
    blocks = ordered(rows.where(inside).select(zone.alias("zone"), "pos", "x"), "zone", ["pos"])
    for r in blocks.groupBy("zone").applyInArrow(walk, schema).collect():
        got.setdefault((r["zone"], r["room"]), []).append(r)
    return [(z, room, sorted(of, key=lambda r: (not r["closed"], r["start"]))) for (z, room), of in got.items()]
