"""Cost and accuracy measures, as plans over rows and summaries.

Summaries are small (at most B pieces or K centers per series) and are broadcast; the
rows stay where they are and are combined before they are shuffled.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .engine import table_of
from .ladder import LadderSpec

#: A summary is broadcast only up to this many rows; beyond, the join is by series.
BROADCAST_ROWS = 100_000
#: Centers that are broadcast as one array, which every row searches.
MOST_CENTERS = 10_000


def small(df: DataFrame) -> DataFrame:
    """A summary computed once: up to BROADCAST_ROWS rows are kept by the driver and marked
    for broadcast, more are left to a join that shuffles."""
    rows = df.limit(BROADCAST_ROWS + 1).collect()
    return F.broadcast(df.sparkSession.createDataFrame(rows, df.schema)) if len(rows) <= BROADCAST_ROWS else df


def rows_to_pieces(rows: DataFrame, pieces: DataFrame) -> DataFrame:
    """Every row (series, pos, x) with its piece: join on series and range of positions."""
    p = small(pieces.select("series", "piece", "lo", "hi", "rep", "err_claim"))
    return rows.alias("r").join(p.alias("p"), (F.col("r.series") == F.col("p.series")) & F.col("r.pos").between(F.col("p.lo"), F.col("p.hi"))).select("r.series", "pos", "x", "piece", "rep", "err_claim")


def err_max(rows: DataFrame, pieces: DataFrame) -> DataFrame:
    """(series, err): largest distance of a value from its piece's representative."""
    return rows_to_pieces(rows, pieces).groupBy("series").agg(F.max(F.abs(F.col("x") - F.col("rep"))).alias("err"))


def err_sse(rows: DataFrame, pieces: DataFrame) -> DataFrame:
    """(series, sse, l2): sum of squared errors and its root."""
    gap = F.col("x") - F.col("rep")
    return rows_to_pieces(rows, pieces).groupBy("series").agg(F.sum(gap * gap).alias("sse")).withColumn("l2", F.sqrt("sse"))


def bucket_errors(rows: DataFrame, pieces: DataFrame) -> DataFrame:
    """(series, piece, err_claim, err_true, sse): true half-range and SSE of every piece."""
    return rows_to_pieces(rows, pieces).groupBy("series", "piece").agg(
        F.max("err_claim").alias("err_claim"), ((F.max("x") - F.min("x")) / 2).alias("err_true"), F.sum((F.col("x") - F.col("rep")) * (F.col("x") - F.col("rep"))).alias("sse")
    )


def case_errors(rows: DataFrame, pieces: DataFrame) -> DataFrame:
    """(series, case, err, gap, rows, pieces) of histograms with several cases per series:
    largest error, largest gap of a bucket's claimed and true error, and counts."""
    p = small(pieces.select("series", "case", "piece", "lo", "hi", "rep", "err_claim")).alias("p")
    met = rows.alias("r").join(p, (F.col("r.series") == F.col("p.series")) & F.col("r.pos").between(F.col("p.lo"), F.col("p.hi")))
    true = met.groupBy("p.series", "case", "piece").agg(F.max(F.abs(F.col("x") - F.col("rep"))).alias("err"), F.abs(F.max("err_claim") - (F.max("x") - F.min("x")) / 2).alias("gap"), F.count(F.lit(1)).alias("rows"))
    return true.groupBy("series", "case").agg(F.max("err").alias("err"), F.max("gap").alias("gap"), F.sum("rows").alias("rows"), F.count(F.lit(1)).alias("pieces"))


def claim_gap(rows: DataFrame, pieces: DataFrame) -> DataFrame:
    """(series, gap): largest difference of a bucket's claimed and true error."""
    return bucket_errors(rows, pieces).groupBy("series").agg(F.max(F.abs(F.col("err_claim") - F.col("err_true"))).alias("gap"))


def nearest(rows: DataFrame, centers: DataFrame, distance) -> DataFrame:
    """Rows (id, payload) with nearest center and distance; ``distance(a, b)`` is a Column.

    One pass: the centers, at most K, travel as one array and each row searches it.
    """
    centers = centers.select(F.struct(F.col("center"), F.col("payload")).alias("c"))
    if centers.limit(MOST_CENTERS + 1).count() > MOST_CENTERS:
        raise ValueError(f"more than {MOST_CENTERS} centers do not travel with every row")
    held = centers.agg(F.sort_array(F.collect_list("c")).alias("centers"))
    scored = F.transform("centers", lambda c: F.struct(distance(F.col("payload"), c["payload"]).alias("distance"), c["center"].alias("center")))
    return rows.crossJoin(F.broadcast(held)).select("id", F.array_min(scored).alias("best")).select("id", F.col("best.center").alias("center"), F.col("best.distance").alias("distance"))


def radius(rows: DataFrame, centers: DataFrame, distance) -> DataFrame:
    return nearest(rows, centers, distance).agg(F.max("distance").alias("radius"))


def cluster_radius(rows: DataFrame, centers: DataFrame, distance) -> DataFrame:
    """(center, n, radius) under nearest-center assignment."""
    return nearest(rows, centers, distance).groupBy("center").agg(F.count(F.lit(1)).alias("n"), F.max("distance").alias("radius"))


def median_cost(rows: DataFrame, centers: DataFrame, distance) -> DataFrame:
    return nearest(rows, centers, distance).agg(F.sum("distance").alias("cost"))


def with_payload(centers: DataFrame, rows: DataFrame) -> DataFrame:
    """Centers joined back to the input rows they are: (center, id, payload, ...)."""
    return rows.select(F.col("id").cast("string").alias("id"), "payload").join(small(centers), "id")


def ratio_report(err: DataFrame, exact: DataFrame, bound: float) -> DataFrame:
    """(series, err, e_star, ratio, within): measured factor against the proven one."""
    return err.join(exact, "series").withColumn("ratio", F.when(F.col("e_star") > 0, F.col("err") / F.col("e_star"))).withColumn("within", F.col("err") <= F.col("e_star") * bound + 1e-6)


def space_report(run: DataFrame) -> DataFrame:
    """Stored items, bits of state and live copies of each run."""
    return run.select("series", "n", "peak_items", (F.col("state_bytes") * 8).alias("state_bits"), "n_live", "passes")


def ladder_events(run: DataFrame, spec: LadderSpec) -> DataFrame:
    """Initialisations and climbs beside the proven order of initialisations."""
    span = F.log(F.greatest(F.lit(2.0), spec.alpha * F.col("guess") / F.greatest("e0", F.lit(1e-300)))) / F.log1p(F.lit(spec.eps)) + 2 * spec.rungs
    return run.select("series", "n_init", "n_climb", "n_fail", span.alias("init_bound"), (F.col("n_init") <= span).alias("within"))


def work_report(run: DataFrame) -> DataFrame:
    """Distance evaluations, terminating and non-terminating searches, passes."""
    return run.select("series", "n", "n_dist", "n_term", "n_nonterm", "passes")


def drift_report(run: DataFrame, spec: LadderSpec) -> DataFrame:
    """Largest drift over guess of any replacement against eps / (1 - eps)."""
    return run.select("series", "max_drift_ratio", (F.col("max_drift_ratio") <= spec.eps / (1 - spec.eps) + 1e-9).alias("within"))


def space_sweep(runs: DataFrame, axis: str) -> DataFrame:
    """Spread of peak items and live copies along an axis of a sweep."""
    return runs.groupBy(axis).agg(F.min("peak_items").alias("least_items"), F.max("peak_items").alias("most_items"), F.max("n_live").alias("most_live"))


def two_terms(items: list[int], starts: list[int], seconds: list[float]) -> tuple[float, float]:
    """Seconds per item read and per copy started that fit the measured times best, neither negative."""
    table, times = np.array([items, starts], dtype=float).T, np.array(seconds)
    found = np.linalg.lstsq(table, times, rcond=None)[0]
    if found.min() < 0:  # one term explains the times better than none of the other
        alone = table.T @ times / (table * table).sum(axis=0)
        gaps = ((table * alone - times[:, None]) ** 2).sum(axis=0)
        found = np.where(np.arange(2) == gaps.argmin(), alone, 0.0)
    return float(found[0]), float(found[1])


def center_cost(centers: DataFrame, costs: DataFrame) -> DataFrame:
    return small(centers.select("id")).join(costs, "id").agg(F.sum("cost").alias("cost"))


def summary_size(summary: DataFrame) -> DataFrame:
    return summary.groupBy("series").agg(F.count(F.lit(1)).alias("size"))


def success_rate(runs: DataFrame) -> DataFrame:
    """Share of seeded runs that met their bound."""
    return runs.agg(F.avg(F.col("within").cast("double")).alias("rate"), F.count(F.lit(1)).alias("runs"))


def center_errors(rows: DataFrame, centers: DataFrame, distance, objective: str) -> DataFrame:
    """(e): the largest distance of a row to its nearest center ('radius'), or their sum ('median')."""
    near = nearest(rows, centers, distance)
    return near.agg(F.coalesce((F.max if objective == "radius" else F.sum)("distance").cast("double"), F.lit(0.0)).alias("e"))


def check_center_error(xs: DataFrame, ys: DataFrame, h: DataFrame, other: DataFrame, distance, objective: str) -> DataFrame:
    """Both sides of the inequality between E(X(H)Y, H') and E(XY, H'), with E(X, H) as slack, for centers.

    ``xs`` and ``ys`` are points (id, payload) of a prefix and what follows it; X(H) is
    every point of the prefix moved to its nearest center of ``h``.
    """
    moved = nearest(xs, h, distance).join(small(h.select("center", "payload")), "center").select("id", "payload")
    mid = center_errors(xs.unionByName(ys), other, distance, objective).withColumnRenamed("e", "mid")
    slack = center_errors(xs, h, distance, objective).withColumnRenamed("e", "slack")
    return center_errors(moved.unionByName(ys), other, distance, objective).crossJoin(slack).crossJoin(mid).select(
        ((F.col("e") - F.col("slack") <= F.col("mid") + 1e-6) & (F.col("mid") <= F.col("e") + F.col("slack") + 1e-6)).alias("ok")
    )


def check_metric_error(xs: DataFrame, ys: DataFrame, h: DataFrame, other: DataFrame, objective: str = "max") -> DataFrame:
    """Both sides of the inequality between E(X(H)Y, H') and E(XY, H'), with E(X, H) as slack.

    ``xs`` and ``ys`` are rows (series, pos, x) of a prefix and what follows it.
    Objectives: 'max' and 'l2' are metric errors, 'sse' is not.
    """

    def err(rows: DataFrame, pieces: DataFrame) -> DataFrame:
        gap = F.col("x") - F.col("rep")
        of: dict[str, Column] = {"max": F.max(F.abs(gap)), "l2": F.sqrt(F.sum(gap * gap)), "sse": F.sum(gap * gap)}
        return rows_to_pieces(rows, pieces).agg(F.coalesce(of[objective], F.lit(0.0)).alias("e"))

    replaced = rows_to_pieces(xs, h).select("series", "pos", F.col("rep").alias("x")).unionByName(ys.select("series", "pos", "x"))
    mid = err(xs.unionByName(ys), other).withColumnRenamed("e", "mid")
    return err(replaced, other).crossJoin(err(xs, h).withColumnRenamed("e", "slack")).crossJoin(mid).select(
        (F.col("e") - F.col("slack")).alias("lhs"), "mid", (F.col("e") + F.col("slack")).alias("rhs"), ((F.col("e") - F.col("slack") <= F.col("mid") + 1e-9) & (F.col("mid") <= F.col("e") + F.col("slack") + 1e-9)).alias("ok")
    )


#: Vectors of a block that is compared with another, and rows of it at once.
PAIR_BLOCK, PAIR_ROWS = 8192, 1024


def _squares(u: list, v: list) -> np.ndarray:
    """Squared distances of integer vectors, exact; -1 where no place has a number in both.

    As in SQL, places that either vector lacks do not count.
    """
    wide = max((len(x) for x in (*u, *v) if x is not None), default=0)

    def table(rows: list) -> tuple[np.ndarray, np.ndarray]:
        if wide and all(x is not None and len(x) == wide and None not in x for x in rows):
            return np.array(rows, dtype=np.int64), np.ones((len(rows), wide))
        full = [[*(x or ()), *[None] * (wide - len(x or ()))] for x in rows]
        has = np.array([[y is not None for y in x] for x in full], dtype=float).reshape(len(rows), wide)
        return np.array([[y or 0 for y in x] for x in full], dtype=np.int64).reshape(len(rows), wide), has

    (a, in_a), (b, in_b) = table(u), table(v)
    most = max((abs(int(x)) for t in (a, b) if t.size for x in (t.min(), t.max())), default=0)
    if 4 * max(wide, 1) * most * most < 2**53:  # every sum is exact in doubles
        a, b = a.astype(float), b.astype(float)
    else:
        in_a, in_b = in_a.astype(np.int64), in_b.astype(np.int64)
    d = (a * a) @ in_b.T + in_a @ (b * b).T - 2 * (a @ b.T)
    return d if in_a.all() and in_b.all() and wide else np.where(in_a @ in_b.T > 0, d, -1)


def pair_range(points: DataFrame, block: int = PAIR_BLOCK) -> DataFrame:
    """(pairs, nearest, farthest): squared L2 of all pairs of rows (id, payload) with unlike ids.

    Rows are dealt into blocks by a hash of their id; each pair of blocks is one group, whose
    distances are made by matrix products of 1024 rows at a time and never kept.
    """
    rows = points.where(F.col("id").isNotNull())
    blocks = max(8, -(-rows.count() // block))
    mine = rows.withColumn("mine", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int"))
    dealt = mine.withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    dealt = dealt.withColumn("a", F.least("mine", "other")).withColumn("b", F.greatest("mine", "other")).select("a", "b", "mine", "id", "payload")
    schema = "pairs long, nearest long, farthest long"

    def compare(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sides: dict[int, tuple[list, list]] = {}
        for batch in batches:
            ids, payloads = batch["id"].to_pylist(), batch["payload"].to_pylist()
            for side, i, x in zip(batch["mine"].to_pylist(), ids, payloads):
                held = sides.setdefault(side, ([], []))
                held[0].append(i)
                held[1].append(x)
        a, b = (sides.get(k.as_py(), ([], [])) for k in key)
        pairs, low, high = 0, [], []
        for at in range(0, len(a[0]), PAIR_ROWS):
            part = slice(at, at + PAIR_ROWS)
            for to in range(at if a is b else 0, len(b[0]), PAIR_ROWS):
                d = _squares(a[1][part], b[1][to : to + PAIR_ROWS])
                if a is b:  # equal ids lie in one block
                    unlike = np.array(a[0][part])[:, None] != np.array(b[0][to : to + PAIR_ROWS])[None, :]
                    d = d[np.triu(unlike) if to == at else unlike]
                pairs += d.size
                if d.size and d.min() < 0:
                    d = d[d >= 0]
                if d.size:
                    low.append(int(d.min()))
                    high.append(int(d.max()))
        yield table_of([{"pairs": pairs, "nearest": min(low, default=None), "farthest": max(high, default=None)}], schema)

    found = dealt.groupBy("a", "b").applyInArrow(compare, schema)
    return found.agg(F.coalesce(F.sum("pairs"), F.lit(0)).cast("long").alias("pairs"), F.min("nearest").alias("nearest"), F.max("farthest").alias("farthest"))
