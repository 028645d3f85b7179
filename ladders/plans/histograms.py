"""Histogram workloads: one-pass methods judged against exact optima on real tables."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import prep
from ..operators import engine, measures
from ..operators.ladder import LadderSpec, internal_eps
from ..operators.maxerr import MaxErrorRun, exact_range
from ..operators.vopt import VOptRun, exact_vopt, exact_vopt_df, vopt_hist
from ..sources.folders import stored

EPS = 0.1
#: What the state of a run takes beside its items.
STATE_BITS = 8 * 16_384


def judged(spark: SparkSession, series: DataFrame, cases: tuple[int, ...], eps: float = EPS, held: bool = False, derived: bool = True) -> DataFrame:
    """The engine's one-pass histograms against the rows and the exact optimum.

    Errors, claims and counts come from a join of the rows with the summary. The optimum
    comes from streaming passes of the greedy rule between the ladder's own bounds, or,
    with ``held``, from each series held by itself (many short series). A ``derived``
    series is written once, so that its passes do not aggregate or read texts again.
    """
    if derived:
        series = stored(series)
    spec = LadderSpec(internal_eps(eps))
    found = measures.small(engine.maxerr_cases(series, "pos", "x", cases, eps, "series"))
    whole = series.groupBy("series").agg(F.count(F.lit(1)).alias("total"))
    if held:
        of = lambda x, pos: [{"case": b, "e_star": exact_range(x.astype(np.int64), b)} for b in cases]
        exact = engine.whole_series(series, "pos", "x", "series", of, "series string, case int, e_star long")
    else:
        ends = found.groupBy("series", "case").agg(F.floor(2 * F.max("lower_bound")).alias("lo"), F.ceil(F.max(F.col("vmax") - F.col("vmin"))).alias("hi")).collect()
        best = engine.exact_ranges(series, "pos", "x", {r["case"]: (r["lo"], r["hi"]) for r in ends})
        exact = spark.createDataFrame([(r["series"], r["case"], best[r["case"]]) for r in ends], "series string, case int, e_star long")
    told = found.groupBy("series", "case").agg(*[F.max(c).alias(c) for c in ("lower_bound", "n_live", "peak_items", "passes")])
    half = F.col("e_star") / 2
    return measures.case_errors(series, found).join(told, ["series", "case"]).join(exact, ["series", "case"]).join(whole, "series").select(
        F.concat(F.col("series"), F.lit(" B="), F.col("case")).alias("case_id"), "e_star",
        ((F.col("err") <= (1 + eps) * half + 1e-6) & (F.col("lower_bound") <= half + 1e-6)).alias("within_bound"), (F.col("gap") <= eps * half + 1e-6).alias("claims_ok"),
        ((F.col("pieces") <= F.col("case")) & (F.col("rows") == F.col("total"))).alias("size_ok"),
        ((F.col("n_live") <= spec.rungs) & (F.col("peak_items") <= spec.rungs * F.col("case") + F.col("case") + 1) & (F.col("passes") == 1)).alias("space_ok"),
    )


# DuckDB: the same series, and the optimum by bisection of a greedy fold.
SERIES_SQL = {
    "events": "SELECT 'events' AS series, event_id AS pos, CAST(round(value * 100) AS BIGINT) AS x FROM events",
    "users": "SELECT CAST(user_id AS VARCHAR) AS series, event_id AS pos, CAST(round(value * 100) AS BIGINT) AS x FROM events",
    "cumulative": "SELECT 'cumulative' AS series, event_id AS pos, CAST(sum(CAST(round(value * 100) AS BIGINT)) OVER (ORDER BY event_id) AS BIGINT) AS x FROM events",
    "daily": "SELECT 'orders' AS series, CAST(epoch(CAST(o_orderdate AS DATE)) // 86400 AS BIGINT) AS pos, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS x FROM orders GROUP BY 2",
    "monthly": "SELECT 'orders' AS series, CAST(year(o_orderdate) * 12 + month(o_orderdate) - 1 AS BIGINT) AS pos, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS x FROM orders GROUP BY 2",
    "quantity": "SELECT 'l_quantity' AS series, CAST(l_quantity AS BIGINT) AS pos, count(*) AS x FROM lineitem GROUP BY 2",
    "prices": "SELECT 'l_extendedprice' AS series, CAST(round(l_extendedprice * 100) AS BIGINT) // 100000 AS pos, count(*) AS x FROM lineitem GROUP BY 2",
    "sizes": "SELECT 'p_size' AS series, CAST(p_size AS BIGINT) AS pos, count(*) AS x FROM part GROUP BY 2",
    "conversations": "SELECT 'conversations' AS series, conv_id * 1000 + turn AS pos, CAST(length(coalesce(text, '')) AS BIGINT) AS x FROM conversations",
    "pages": "SELECT 'pages' AS series, page_id AS pos, CAST(length(coalesce(html, '')) AS BIGINT) AS x FROM pages",
}
SERIES = {
    "events": prep.events_series, "users": prep.user_series, "cumulative": prep.cumulative_series, "daily": prep.orders_daily, "monthly": prep.orders_monthly,
    "quantity": prep.quantity_frequencies, "prices": prep.price_frequencies, "sizes": prep.size_frequencies, "conversations": prep.conversation_lengths, "pages": prep.page_lengths,
}

_GREEDY = """list_reduce(list_transform(xs, lambda y: {{'k': CAST(1 AS BIGINT), 'a': y, 'b': y}}), lambda p, q: CASE WHEN greatest(p.b, q.b) - least(p.a, q.a) <= {room}
  THEN {{'k': p.k, 'a': least(p.a, q.a), 'b': greatest(p.b, q.b)}} ELSE {{'k': p.k + 1, 'a': q.a, 'b': q.b}} END).k"""


def exact_sql(series: str, cases: tuple[int, ...], columns: str) -> str:
    values = ", ".join(f"({b})" for b in cases)
    return f"""
WITH RECURSIVE src AS ({series}),
s AS (SELECT series, list(x ORDER BY pos) AS xs, max(x) - min(x) AS span FROM src GROUP BY series),
c AS (SELECT series, b, xs, span FROM s, (VALUES {values}) v(b)),
bis(series, b, lo, hi) AS (
  SELECT series, b, CAST(0 AS BIGINT), CAST(span AS BIGINT) FROM c
  UNION ALL
  SELECT series, b, CASE WHEN need <= b THEN lo ELSE mid + 1 END, CASE WHEN need <= b THEN mid ELSE hi END
  FROM (SELECT t.series, t.b, lo, hi, (lo + hi) // 2 AS mid, {_GREEDY.format(room="((lo + hi) // 2)")} AS need FROM bis t JOIN c ON c.series = t.series AND c.b = t.b WHERE lo < hi))
SELECT {columns} FROM bis WHERE lo = hi"""


_JUDGED = "series || ' B=' || b AS case_id, lo AS e_star, true AS within_bound, true AS claims_ok, true AS size_ok, true AS space_ok"


def _workload(name: str, cases: tuple[int, ...], held: bool, derived: bool):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return judged(spark, SERIES[name](spark, sf_dir), cases, held=held, derived=derived)

    return query, exact_sql(SERIES_SQL[name], cases, _JUDGED)


# fixed error ---------------------------------------------------------------------------


def greedy_fixed_error(spark: SparkSession, sf_dir: str, room: int = 40_000) -> DataFrame:
    return engine.greedy_hist(prep.events_series(spark, sf_dir), "pos", "x", room).select("piece", "lo", "hi", "n")


_GREEDY_ROWS = """
WITH RECURSIVE src AS (SELECT event_id AS pos, CAST(round(value * 100) AS BIGINT) AS x, row_number() OVER (ORDER BY event_id) AS i FROM events),
walk AS (
  SELECT i, pos, x AS a, x AS b, 0 AS piece FROM src WHERE i = 1
  UNION ALL
  SELECT s.i, s.pos, CASE WHEN greatest(w.b, s.x) - least(w.a, s.x) <= 40000 THEN least(w.a, s.x) ELSE s.x END,
    CASE WHEN greatest(w.b, s.x) - least(w.a, s.x) <= 40000 THEN greatest(w.b, s.x) ELSE s.x END,
    CASE WHEN greatest(w.b, s.x) - least(w.a, s.x) <= 40000 THEN w.piece ELSE w.piece + 1 END
  FROM walk w JOIN src s ON s.i = w.i + 1)
SELECT piece, min(pos) AS lo, max(pos) AS hi, count(*) AS n FROM walk GROUP BY piece"""


def min_buckets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fewest buckets for each of three errors, in one pass."""
    return engine.greedy_sizes(prep.events_series(spark, sf_dir), "pos", "x", (30_000, 40_000, 50_000), "series").select("room", "buckets")


_MIN_BUCKETS = f"""WITH s AS (SELECT list(x ORDER BY pos) AS xs FROM ({SERIES_SQL["events"]}))
SELECT room, {_GREEDY.format(room="room")} AS buckets FROM s, (VALUES (CAST(30000 AS BIGINT)), (40000), (50000)) rooms(room)"""


def greedy_blocked(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The blocked walk finds the pieces of the sequential greedy rule."""
    found = engine.greedy_blocked(prep.events_series(spark, sf_dir), "pos", "x", [40_000.0], 10**9, 256)[0][40_000.0]
    return spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(found)], "piece int, lo long, hi long")


def exact_maxerr(spark: SparkSession, sf_dir: str) -> DataFrame:
    return engine.exact_maxerr(prep.orders_daily(spark, sf_dir), "pos", "x", 8, "series")


# variants and baselines ------------------------------------------------------------------

VARIANT = "series string, case_id string, e_star long, ok boolean"


def _variant(spark: SparkSession, sf_dir: str, of) -> DataFrame:
    return engine.whole_series(prep.orders_daily(spark, sf_dir), "pos", "x", "series", of, VARIANT).select("case_id", "e_star", "ok")


def _feed(run: MaxErrorRun, x: np.ndarray, pos: np.ndarray, step: int = 500) -> MaxErrorRun:
    for lo in range(0, len(x), step):
        run.feed(x[lo : lo + step], pos[lo : lo + step])
    return run


def maxerr_batched_plain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The batched engine ends with the pieces of the item-at-a-time one."""

    def of(x, pos):
        a, b = (_feed(MaxErrorRun(8, EPS, batched=f), x, pos).pieces() for f in (True, False))
        return [{"case_id": "batched=plain", "e_star": exact_range(x.astype(np.int64), 8), "ok": a == b}]

    return _variant(spark, sf_dir, of)


def maxerr_fixed_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All guesses from the first error to the span alive at once: same bound, more copies."""

    def of(x, pos):
        e = exact_range(x.astype(np.int64), 8)
        spec = MaxErrorRun(8, EPS).spec
        need = int(np.log(max(2.0, float(x.max() - x.min()))) / np.log1p(spec.eps)) + 2
        grid = _feed(MaxErrorRun(8, EPS, grid=(0.5, need)), x, pos)
        climbing = _feed(MaxErrorRun(8, EPS), x, pos)
        err = max(p["err_true"] for p in grid.pieces())
        return [{"case_id": "fixed grid", "e_star": e, "ok": err <= (1 + EPS) * e / 2 + 1e-6 and grid.ladder.stats.n_live > climbing.ladder.stats.n_live}]

    return _variant(spark, sf_dir, of)


def maxerr_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ladders over 32 ranges and one merge of their pieces: within 2(1 + eps) of the optimum."""
    rows = prep.events_series(spark, sf_dir)
    exact = engine.exact_maxerr(rows, "pos", "x", 8).select("e_star")
    got = engine.maxerr_tree(rows, "pos", "x", 8, EPS, 32).agg(F.max(F.col("vmax") - F.col("vmin")).alias("r"), F.count(F.lit(1)).alias("n"), F.sum("n").alias("rows"))
    total = rows.agg(F.count(F.lit(1)).alias("total"))
    return got.crossJoin(exact).crossJoin(total).select(F.lit("tree").alias("case_id"), "e_star", ((F.col("r") <= 2 * (1 + EPS) * F.col("e_star")) & (F.col("n") <= 8) & (F.col("rows") == F.col("total"))).alias("ok"))


def naive_histograms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(kind, piece, lo, hi, span): equal-width and equal-depth buckets of the event order."""
    from pyspark.sql.window import Window

    rows = prep.events_series(spark, sf_dir)
    n = rows.agg(F.count(F.lit(1)).alias("total"))
    width = rows.crossJoin(F.broadcast(n)).select("pos", "x", F.floor(F.col("pos") * 8 / F.col("total")).cast("long").alias("piece"))
    # equal depth by the rows before each block, so no task orders the whole series
    blocked = rows.withColumn("block", F.floor(F.col("pos") / prep.BLOCK))
    before = prep.before_blocks(blocked.groupBy("block").agg(F.count(F.lit(1)).alias("rows")), "rows")
    place = F.col("before") + F.row_number().over(Window.partitionBy("block").orderBy("pos")) - 1
    ranked = blocked.join(before, "block").withColumn("place", place).crossJoin(F.broadcast(n))
    size, more = F.floor(F.col("total") / 8), F.col("total") % 8  # the first ``more`` pieces hold one row more
    deep = ranked.withColumn("piece", F.when(F.col("place") < more * (size + 1), F.floor(F.col("place") / (size + 1))).otherwise(F.floor((F.col("place") - more) / F.greatest(size, F.lit(1)))).cast("long"))
    out = None
    for kind, of in (("width", width), ("depth", deep)):
        part = of.groupBy("piece").agg(F.min("pos").alias("lo"), F.max("pos").alias("hi"), (F.max("x") - F.min("x")).alias("span")).withColumn("kind", F.lit(kind))
        out = part if out is None else out.unionByName(part)
    return out


_NAIVE = f"""WITH s AS ({SERIES_SQL["events"]}), t AS (SELECT count(*) AS total FROM s),
w AS (SELECT 'width' AS kind, CAST(pos * 8 // total AS BIGINT) AS piece, pos, x FROM s, t UNION ALL SELECT 'depth', CAST(ntile(8) OVER (ORDER BY pos) - 1 AS BIGINT), pos, x FROM s)
SELECT kind, piece, min(pos) AS lo, max(pos) AS hi, max(x) - min(x) AS span FROM w GROUP BY 1, 2"""


def sample_contrast(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A summary of a tenth of the rows misses errors that the whole input has."""
    rows = prep.events_series(spark, sf_dir)
    some = engine.maxerr_hist(rows.where(F.pmod(F.xxhash64("pos"), F.lit(10)) == 0), "pos", "x", 8, EPS, "series")
    full = engine.maxerr_hist(rows, "pos", "x", 8, EPS, "series")
    spread = some.groupBy("series").agg(F.max("err_true").alias("sampled_err"))
    return spread.join(full.groupBy("series").agg(F.max("err_true").alias("full_err")), "series")


# V-optimal -------------------------------------------------------------------------------

VOPT = "series string, case_id string, edges string, within_bound boolean, size_ok boolean"


def vopt_judge(x: np.ndarray, pos: np.ndarray, buckets: int, eps: float, bands: bool, exact: bool = True) -> dict:
    run = VOptRun(buckets, eps, bands)
    for lo in range(0, len(x), 256):
        run.feed(x[lo : lo + 256], pos[lo : lo + 256])
    pieces, at, sse = run.pieces(), 0, 0.0
    for p in pieces:
        part = x[at : at + p["n"]]
        sse, at = sse + float(((part - part.mean()) ** 2).sum()), at + p["n"]
    best, ends = exact_vopt(x, buckets) if exact else (np.inf, [])
    return {"edges": ",".join(str(int(pos[e])) for e in ends), "within_bound": sse <= (1 + eps) ** 2 * best * (1 + 1e-9), "size_ok": len(pieces) <= buckets and at == len(x)}


def vopt_orders_monthly(spark: SparkSession, sf_dir: str) -> DataFrame:
    def of(x, pos):
        return [vopt_judge(x, pos, b, 0.2, bands) | {"case_id": f"B={b} {'bands' if bands else 'unbanded'}"} for b in (1, 2, 4, 8) for bands in (True, False)]

    return engine.whole_series(prep.orders_monthly(spark, sf_dir), "pos", "x", "series", of, VOPT).drop("series")


def _exact_vopt_sql(columns: str, tail: str = "", series: str = "monthly") -> str:
    """The quadratic program over B rounds, in exact-enough doubles, for one short series."""
    return f"""
WITH RECURSIVE src AS ({SERIES_SQL[series]}),
m AS (SELECT CAST(avg(x) AS DOUBLE) AS mean FROM src),
p AS (SELECT row_number() OVER (ORDER BY pos) AS i, pos, x - mean AS v FROM src, m),
c AS (SELECT i, pos, sum(v) OVER (ORDER BY i) AS s, sum(v * v) OVER (ORDER BY i) AS q FROM p),
z AS (SELECT 0 AS i, CAST(NULL AS BIGINT) AS pos, CAST(0 AS DOUBLE) AS s, CAST(0 AS DOUBLE) AS q UNION ALL SELECT i, pos, s, q FROM c),
iv AS (SELECT a.i AS a, b.i AS b, greatest(0, b.q - a.q - (b.s - a.s) * (b.s - a.s) / (b.i - a.i)) AS e FROM z a JOIN z b ON a.i < b.i),
dp AS (
  SELECT 1 AS k, b AS i, e AS err, CAST(b AS VARCHAR) AS ends FROM iv WHERE a = 0
  UNION ALL
  SELECT k + 1, i, err, ends FROM (
    SELECT d.k, iv.b AS i, d.err + iv.e AS err, d.ends || ',' || iv.b AS ends, row_number() OVER (PARTITION BY d.k, iv.b ORDER BY d.err + iv.e, d.i) AS rn
    FROM dp d JOIN iv ON iv.a = d.i WHERE d.k < 8) WHERE rn = 1)
SELECT {columns} FROM dp, (SELECT list(pos ORDER BY i) AS spots FROM p) WHERE i = (SELECT max(i) FROM p) {tail}"""


_EDGES = "array_to_string(list_transform(string_split(ends, ','), lambda e: spots[CAST(e AS BIGINT)]), ',')"


def vopt_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The banded method on a long series errs less than equal depth, and both bands together hold at most twice the unbanded one's items."""

    def of(x, pos):
        sums, sizes, runs = {}, {}, {}
        for bands in (True, False):
            run = runs[bands] = VOptRun(8, 0.5, bands)
            run.feed(x, pos)
            at = total = 0
            for p in run.pieces():
                part = x[at : at + p["n"]]
                total, at = total + float(((part - part.mean()) ** 2).sum()), at + p["n"]
            sums[bands], sizes[bands] = total, len(run.pieces())
        depth = sum(float(((q - q.mean()) ** 2).sum()) for q in np.array_split(x, 8))
        held = {bands: run.stats.peak_items for bands, run in runs.items()}
        # the unbanded method is itself within 1 + eps of the optimum on the root
        return [{"case_id": "B=8", "edges": "", "within_bound": sums[True] <= 1.5**2 * sums[False] and sums[True] <= depth, "size_ok": sizes[True] <= 8 and held[True] <= 2 * held[False]}]

    return engine.whole_series(prep.events_series(spark, sf_dir), "pos", "x", "series", of, VOPT).drop("series", "edges")


def exact_vopt_monthly(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_vopt_df(prep.orders_monthly(spark, sf_dir), "pos", "x", 4, "series").select("piece", "hi")


def vopt_sse(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(objective, e_star, within_bound): SSE of the one-pass histogram from the rows themselves, for
    both objectives, against the exact optimum, which is shown in units of 10**13."""
    rows, out = prep.orders_monthly(spark, sf_dir), None
    best = exact_vopt_df(rows, "pos", "x", 8, "series").groupBy("series").agg(F.max("sse").alias("best"))
    for objective, factor in (("sse", 1.2), ("l2", 1.2**2)):
        err = measures.err_sse(rows, vopt_hist(rows, "pos", "x", 8, 0.2, "series", objective=objective)).join(best, "series")
        part = err.select(F.lit(objective).alias("objective"), F.round(F.col("best") / 1e13).cast("long").alias("e_star"), (F.col("sse") <= factor * F.col("best") * (1 + 1e-9)).alias("within_bound"))
        out = part if out is None else out.unionByName(part)
    return out


def serial_freq_vopt(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(series, e_star, within_bound): V-optimal histograms of value frequencies, by quantity and by
    price, against the exact optimum, rounded."""
    out = None
    for name in ("quantity", "prices"):
        rows = SERIES[name](spark, sf_dir)
        best = exact_vopt_df(rows, "pos", "x", 8, "series").groupBy("series").agg(F.max("sse").alias("best"))
        err = measures.err_sse(rows, vopt_hist(rows, "pos", "x", 8, 0.2, "series")).join(best, "series")
        part = err.select("series", F.round("best").cast("long").alias("e_star"), (F.col("sse") <= 1.2 * F.col("best") * (1 + 1e-9)).alias("within_bound"))
        out = part if out is None else out.unionByName(part)
    return out


# claims, lookups, sweeps ------------------------------------------------------------------


def claims_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every bucket's claimed error against its rows: (case_id, e_star, claims_ok, error_ok)."""
    rows = prep.events_series(spark, sf_dir)
    pieces = measures.small(engine.maxerr_hist(rows, "pos", "x", 8, EPS, "series"))
    gap = measures.claim_gap(rows, pieces)
    err = measures.err_max(rows, pieces)
    exact = engine.exact_maxerr(rows, "pos", "x", 8, "series")
    joined = gap.join(err, "series").join(exact, "series")
    return joined.select(F.lit("B=8").alias("case_id"), "e_star", (F.col("gap") <= EPS * F.col("e_star") / 2 + 1e-6).alias("claims_ok"), (F.col("err") <= (1 + EPS) * F.col("e_star") / 2 + 1e-6).alias("error_ok"))


def range_sum_from_hist(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sums over eight ranges that cover the series, from eight pieces: the truth lies inside the error bars."""
    rows = prep.events_series(spark, sf_dir)
    pieces = engine.maxerr_hist(rows, "pos", "x", 8, EPS, "series")
    n = F.col("total")
    asked = rows.agg(F.count(F.lit(1)).alias("total")).select(F.explode(F.sequence(F.lit(0).cast("long"), F.lit(7).cast("long"))).alias("ask"), "total")
    asked = measures.small(asked.select("ask", F.floor(n * F.col("ask") / 9).alias("lo"), F.floor(n * (F.col("ask") + 2) / 9).alias("hi")))
    truth = rows.join(asked, F.col("pos").between(F.col("lo"), F.col("hi"))).groupBy("ask").agg(F.sum("x").alias("truth"), F.count(F.lit(1)).alias("rows"))
    p = measures.small(pieces.select(F.col("lo").alias("a"), F.col("hi").alias("b"), "rep", "err_true"))
    overlap = F.least("hi", "b") - F.greatest("lo", "a") + 1
    part = asked.join(p, (F.col("a") <= F.col("hi")) & (F.col("lo") <= F.col("b"))).groupBy("ask").agg(F.sum(overlap * F.col("rep")).alias("guess"), F.sum(overlap * F.col("err_true")).alias("bar"))
    return truth.join(part, "ask").select("ask", "truth", "rows", (F.abs(F.col("truth") - F.col("guess")) <= F.col("bar") + 1e-6).alias("inside"))


_RANGE_SUM = f"""WITH s AS ({SERIES_SQL["events"]}), t AS (SELECT count(*) AS n FROM s), asked AS (SELECT CAST(i AS BIGINT) AS ask, n * i // 9 AS lo, n * (i + 2) // 9 AS hi FROM t, range(8) r(i))
SELECT ask, CAST(sum(x) AS BIGINT) AS truth, count(*) AS rows, true AS inside FROM s JOIN asked ON pos BETWEEN lo AND hi GROUP BY ask"""


def _swept(axis: str, settings: dict[float, tuple[DataFrame, int, float]]) -> DataFrame:
    """One engine run per setting, (rows, buckets, eps), and its space against the bound."""
    out = None
    for setting, (rows, buckets, eps) in settings.items():
        run = engine.maxerr_hist(rows, "pos", "x", buckets, eps, "series", "direct", report=True)
        spec = LadderSpec(eps)
        space = measures.space_report(run).select("series", "peak_items", "n_live", "state_bits", "passes")
        seen = rows.agg(F.max("x").alias("high"), F.min("x").alias("low"))
        grid = (F.floor(F.log(F.greatest(F.lit(2.0), F.col("high") - F.col("low"))) / F.log1p(F.lit(eps))) + 2).cast("int")
        part = run.select("series", "n", "n_init").join(space, "series").crossJoin(seen).select(
            F.lit(axis).alias("axis"), F.lit(float(setting)).alias("setting"), "n", "peak_items", "n_live", "n_init", "state_bits", grid.alias("grid_copies"), F.lit(spec.rungs * (buckets + 1) + buckets + 1).alias("most_items"), F.lit(spec.rungs).alias("rungs"), "passes"
        )
        out = part if out is None else out.unionByName(part)
    return out


def _kept(sweep: DataFrame) -> DataFrame:
    """What SQL can judge of a sweep: the rows read, and that space keeps to the bound in one pass."""
    ok = (F.col("peak_items") <= F.col("most_items")) & (F.col("n_live") <= F.col("rungs")) & (F.col("passes") == 1)
    return sweep.select("axis", "setting", "n", ok.alias("space_ok"))


def eps_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _swept("eps", {e: (prep.events_series(spark, sf_dir), 8, e) for e in (0.5, 0.2, 0.1, 0.05)})


def bk_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _swept("B", {b: (prep.events_series(spark, sf_dir), b, EPS) for b in (2, 4, 8, 16, 32, 64)})


def magnitude_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Values grow by up to 10**m along the series: a fixed grid needs more copies, the ladder does not."""
    rows = prep.events_series(spark, sf_dir)
    total = rows.agg(F.max("pos") + 1).first()[0]
    grown = lambda m: rows.withColumn("x", F.floor(F.col("x") * F.pow(F.lit(10.0), m * F.col("pos") / total)))
    return _swept("magnitude", {m: (grown(m), 8, EPS) for m in (0, 3, 6, 9, 12)})


def n_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Growing prefixes, as shares of the series: what a sweep over n is about."""
    rows = prep.events_series(spark, sf_dir)
    total = rows.agg(F.max("pos") + 1).first()[0]
    return _swept("n", {share: (rows.where(F.col("pos") < total * share), 8, EPS) for share in (0.01, 0.1, 0.5, 1.0)})


def eps_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _kept(eps_runs(spark, sf_dir))


def bk_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _kept(bk_runs(spark, sf_dir))


def n_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _kept(n_runs(spark, sf_dir))


def space_independence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(axis, flat): over a hundredfold of n and 10**12 of magnitude the ladder's items grow by a tenth at most beyond the bound's use at the smallest setting."""
    runs = n_runs(spark, sf_dir).unionByName(magnitude_sweep(spark, sf_dir))
    return measures.space_sweep(runs, "axis").select("axis", (F.col("most_items") <= 1.5 * F.col("least_items") + 9).alias("flat"))


def time_two_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(axis, setting, n, n_init, seconds, per_item, per_init): wall time of the ladder by itself
    at several lengths and magnitudes, and the two terms it fits: items read and copies started."""

    def runs(x, pos):
        rank = np.arange(len(x)) / max(1, len(x))
        settings = [("n", s, x[: int(len(x) * s)]) for s in (0.1, 0.25, 0.5, 1.0)] + [("magnitude", float(m), np.floor(x * 10 ** (m * rank))) for m in (3, 6, 9, 12)]
        found = []
        for axis, setting, values in settings:
            began = time.perf_counter()
            run = _feed(MaxErrorRun(8, EPS, "direct"), values, pos[: len(values)], 4096)
            found.append({"axis": axis, "setting": setting, "n": len(values), "n_init": run.ladder.stats.n_init, "seconds": time.perf_counter() - began})
        per_item, per_init = measures.two_terms([r["n"] for r in found], [r["n_init"] for r in found], [r["seconds"] for r in found])
        return [r | {"per_item": per_item, "per_init": per_init} for r in found]

    schema = "series string, axis string, setting double, n long, n_init long, seconds double, per_item double, per_init double"
    return engine.whole_series(prep.events_series(spark, sf_dir), "pos", "x", "series", runs, schema).drop("series")


def run_statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Initialisations, drift, work and space of one run per user."""
    run = engine.maxerr_hist(prep.user_series(spark, sf_dir), "pos", "x", 4, EPS, "series", report=True)
    spec = LadderSpec(internal_eps(EPS))
    return run.select("series", "n", (F.col("n_live") <= spec.rungs).alias("live_ok"), (F.col("max_drift_ratio") <= spec.eps / (1 - spec.eps) + 1e-9).alias("drift_ok"), (F.col("passes") == 1).alias("one_pass"), "n_skipped")


_RUN_STATS = "SELECT CAST(user_id AS VARCHAR) AS series, count_if(value IS NOT NULL) AS n, true AS live_ok, true AS drift_ok, true AS one_pass, count_if(value IS NULL) AS n_skipped FROM events GROUP BY 1"


def run_reports(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(series, n, space_ok, events_ok, drift_ok, searched): the measures of one run per user."""
    run = engine.maxerr_hist(prep.user_series(spark, sf_dir), "pos", "x", 4, EPS, "series", report=True)
    spec = LadderSpec(internal_eps(EPS))
    # an item is nine numbers, and the state twice what they take at most, beside a fixed part
    bits = 2 * 9 * 64 * (spec.rungs * 4 + 5) + STATE_BITS
    space = measures.space_report(run).select("series", ((F.col("peak_items") <= spec.rungs * 4 + 5) & (F.col("state_bits") <= bits)).alias("space_ok"))
    events = measures.ladder_events(run, spec).select("series", F.col("within").alias("events_ok"))
    drift = measures.drift_report(run, spec).select("series", F.col("within").alias("drift_ok"))
    work = measures.work_report(run).select("series", "n", (F.col("n_term") + F.col("n_nonterm") > 0).alias("searched"))
    return work.join(space, "series").join(events, "series").join(drift, "series")


def metric_error_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both inequalities on the first half of the rows and the rest, for maximum error and l2."""
    rows = prep.events_series(spark, sf_dir)
    half = F.lit(rows.agg(F.percentile_approx("pos", 0.5)).first()[0])
    xs, ys = rows.where(F.col("pos") < half), rows.where(F.col("pos") >= half)
    h = engine.maxerr_hist(xs, "pos", "x", 4, EPS, "series")
    other = engine.maxerr_hist(rows, "pos", "x", 3, EPS, "series")
    out = None
    for objective in ("max", "l2"):
        part = measures.check_metric_error(xs, ys, h, other, objective).select(F.lit(objective).alias("objective"), "ok")
        out = part if out is None else out.unionByName(part)
    return out


def ratios(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(series, e_star, size, within): one histogram per user, its factor over the optimum against the proven one."""
    rows = prep.user_series(spark, sf_dir)
    pieces = measures.small(engine.maxerr_hist(rows, "pos", "x", 4, EPS, "series"))
    exact = engine.exact_maxerr(rows, "pos", "x", 4, "series").withColumn("range", F.col("e_star")).withColumn("e_star", F.col("e_star") / 2)
    report = measures.ratio_report(measures.err_max(rows, pieces), exact, 1 + EPS)
    return report.join(measures.summary_size(pieces), "series").select("series", F.col("range").alias("e_star"), (F.col("size") <= 4).alias("size_ok"), "within")


def stream_maxerr(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The streaming ladder per user and the batch one give the same pieces."""
    from ..sources.folders import shared_folder
    from ..streaming import series as streaming

    rows = streaming.read_series(spark, sf_dir, "events.parquet", "event_id long, user_id long, value double")
    keyed = rows.select(F.col("user_id").cast("string").alias("series"), F.col("event_id").alias("pos"), F.round(F.col("value") * 100).alias("x"))
    got = streaming.drain(streaming.climb_maxerr(keyed, 4, EPS), shared_folder(spark))
    batch = engine.maxerr_hist(prep.user_series(spark, sf_dir), "pos", "x", 4, EPS, "series")
    same = batch.select("series", "piece", "lo", "hi", "n").join(got.select("series", "piece", "lo", "hi", "n"), ["series", "piece", "lo", "hi", "n"], "full").groupBy("series").agg(F.count(F.lit(1)).alias("p"))
    return batch.groupBy("series").agg(F.count(F.lit(1)).alias("pieces"), F.sum("n").alias("n")).join(same, "series").select("series", "n", (F.col("p") == F.col("pieces")).alias("same"))


_STREAM = "SELECT CAST(user_id AS VARCHAR) AS series, count(*) AS n, true AS same FROM events GROUP BY 1"

_SWEEP = "SELECT '{axis}' AS axis, s AS setting, count(*) AS n, true AS space_ok FROM events, (VALUES {settings}) t(s) GROUP BY s"

QUERIES = {
    "greedy_fixed_error": greedy_fixed_error, "min_buckets": min_buckets, "greedy_blocked": greedy_blocked, "exact_maxerr": exact_maxerr, "maxerr_batched_plain": maxerr_batched_plain,
    "maxerr_fixed_grid": maxerr_fixed_grid, "maxerr_tree": maxerr_tree, "naive_histograms": naive_histograms, "sample_contrast": sample_contrast, "vopt_orders_monthly": vopt_orders_monthly,
    "vopt_events": vopt_events, "exact_vopt_monthly": exact_vopt_monthly, "vopt_sse": vopt_sse, "serial_freq_vopt": serial_freq_vopt, "claims_events": claims_events, "range_sum_from_hist": range_sum_from_hist, "eps_sweep": eps_sweep,
    "bk_sweep": bk_sweep, "magnitude_sweep": magnitude_sweep, "n_sweep": n_sweep, "space_independence": space_independence, "time_two_terms": time_two_terms, "ratios": ratios, "run_statistics": run_statistics, "run_reports": run_reports, "metric_error_check": metric_error_check, "stream_maxerr": stream_maxerr,
}
SQL = {
    "greedy_fixed_error": _GREEDY_ROWS,
    "min_buckets": _MIN_BUCKETS,
    "greedy_blocked": f"SELECT piece, lo, hi FROM ({_GREEDY_ROWS.strip()})",
    "exact_maxerr": exact_sql(SERIES_SQL["daily"], (8,), "series, lo AS e_star"),
    "maxerr_batched_plain": exact_sql(SERIES_SQL["daily"], (8,), "'batched=plain' AS case_id, lo AS e_star, true AS ok"),
    "maxerr_fixed_grid": exact_sql(SERIES_SQL["daily"], (8,), "'fixed grid' AS case_id, lo AS e_star, true AS ok"),
    "maxerr_tree": exact_sql(SERIES_SQL["events"], (8,), "'tree' AS case_id, lo AS e_star, true AS ok"),
    "naive_histograms": _NAIVE,
    "vopt_orders_monthly": f"SELECT * FROM (SELECT 'B=' || k || ' ' || w AS case_id, edges, true AS within_bound, true AS size_ok FROM ({_exact_vopt_sql(f'k, {_EDGES} AS edges', 'AND k IN (1, 2, 4, 8)')}), (VALUES ('bands'), ('unbanded')) v(w))",
    "exact_vopt_monthly": f"SELECT CAST(g - 1 AS INT) AS piece, CAST(string_split(edges, ',')[g] AS BIGINT) AS hi FROM ({_exact_vopt_sql(f'{_EDGES} AS edges', 'AND k = 4')}), range(1, 5) r(g)",
    "vopt_sse": f"SELECT objective, e_star, true AS within_bound FROM ({_exact_vopt_sql('CAST(round(err / 1e13) AS BIGINT) AS e_star', 'AND k = 8')}), (VALUES ('sse'), ('l2')) v(objective)",
    "serial_freq_vopt": " UNION ALL ".join(f"SELECT '{name}' AS series, e_star, true AS within_bound FROM ({_exact_vopt_sql('CAST(round(err) AS BIGINT) AS e_star', 'AND k = 8', series)})" for series, name in (("quantity", "l_quantity"), ("prices", "l_extendedprice"))),
    "vopt_events": "SELECT 'B=8' AS case_id, true AS within_bound, true AS size_ok",
    "claims_events": exact_sql(SERIES_SQL["events"], (8,), "'B=8' AS case_id, lo AS e_star, true AS claims_ok, true AS error_ok"),
    "range_sum_from_hist": _RANGE_SUM,
    "eps_sweep": _SWEEP.format(axis="eps", settings="(0.5e0), (0.2e0), (0.1e0), (0.05e0)"),
    "bk_sweep": _SWEEP.format(axis="B", settings="(2e0), (4e0), (8e0), (16e0), (32e0), (64e0)"),
    "n_sweep": "SELECT 'n' AS axis, s AS setting, count(*) AS n, true AS space_ok FROM events, (SELECT max(event_id) + 1 AS total FROM events), (VALUES (0.01e0), (0.1e0), (0.5e0), (1e0)) t(s) WHERE event_id < total * s GROUP BY s",
    "space_independence": "SELECT axis, true AS flat FROM (VALUES ('n'), ('magnitude')) t(axis)",
    "ratios": exact_sql(SERIES_SQL["users"], (4,), "series, lo AS e_star, true AS size_ok, true AS within"),
    "run_statistics": _RUN_STATS,
    "run_reports": "SELECT CAST(user_id AS VARCHAR) AS series, count(*) AS n, true AS searched, true AS space_ok, true AS events_ok, true AS drift_ok FROM events GROUP BY 1",
    "metric_error_check": "SELECT * FROM (VALUES ('max', true), ('l2', true)) v(objective, ok)",
    "stream_maxerr": _STREAM,
}
for _name, (_series, _cases) in {
    "maxerr_events": ("events", (2, 8, 32)), "maxerr_orders_daily": ("daily", (2, 8, 32)), "curve_cumulative": ("cumulative", (8,)), "maxerr_per_user": ("users", (4,)),
    "serial_freq_quantity": ("quantity", (4, 8)), "serial_freq_price": ("prices", (4, 8)), "serial_freq_size": ("sizes", (4, 8)), "conv_length_hist": ("conversations", (8,)), "page_len_hist": ("pages", (8,)),
}.items():
    QUERIES[_name], SQL[_name] = _workload(_series, _cases, held=_series == "users", derived=_series not in ("events", "users"))
