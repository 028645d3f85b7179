"""Operators around the methods: scans, joins, groupings, windows and functions a user needs."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import prep
from ..functions.metrics import jaccard, l2_sq
from ..operators import engine, measures
from ..sources.folders import shared_folder
from ..sources.summaries import load_summary, save_summary
from . import sqlsurface
from .histograms import SERIES_SQL, exact_sql

EV = SERIES_SQL["events"]
Q, S = {}, {}


def query(sql: str | None = None):
    def add(f):
        Q[f.__name__] = f
        if sql is not None:
            S[f.__name__] = sql
        return f

    return add


def events(spark, sf):
    return prep.events_series(spark, sf)


def by_block(rows: DataFrame, width: int = 1000) -> DataFrame:
    return rows.withColumn("block", F.floor(F.col("pos") / width))


# projection, predicates ------------------------------------------------------------------


@query("SELECT event_id AS pos, CAST(round(value * 100) AS BIGINT) AS x FROM events")
def series_cents(spark, sf):
    return events(spark, sf).select("pos", "x")


@query("SELECT count(*) AS kept, CAST(0 AS BIGINT) AS skipped FROM events")
def clean_series(spark, sf):
    rows = prep.load(spark, sf, "events", ["event_id", "value"])
    bad = F.col("value").isNull() | F.isnan("value")
    return rows.agg(F.count_if(~bad).alias("kept"), F.count_if(bad).alias("skipped"))


@query(f"SELECT pos, x FROM ({EV}) WHERE pos < (SELECT (max(event_id) + 1) // 2 FROM events)")
def prefix_of_stream(spark, sf):
    """The first half of the stream; its end is a constant of the plan, which the scan prunes by."""
    rows = events(spark, sf)
    return rows.where(F.col("pos") < length_of(rows) // 2).select("pos", "x")


@query(f"SELECT pos // 1000 AS block, max(x) - min(x) <= 50000 AS fits FROM ({EV}) GROUP BY 1")
def fits_error(spark, sf):
    return by_block(events(spark, sf)).groupBy("block").agg((F.max("x") - F.min("x") <= 50_000).alias("fits"))


# joins -------------------------------------------------------------------------------------

_PIECES = "SELECT CAST(i AS INT) AS piece, n * i // 8 AS lo, n * (i + 1) // 8 - 1 AS hi, n FROM range(8) t(i), (SELECT max(event_id) + 1 AS n FROM events)"


def length_of(rows: DataFrame) -> int:
    return (rows.agg(F.max("pos")).first()[0] or 0) + 1


def pieces(spark, sf) -> DataFrame:
    """Eight equal pieces of the whole series, which the SQL of the queries has too."""
    n = length_of(events(spark, sf))
    return spark.createDataFrame([("events", i, n * i // 8, n * (i + 1) // 8 - 1, 5000.0, 0.0, n) for i in range(8)], "series string, piece int, lo long, hi long, rep double, err_claim double, n long")


def histogram(spark, sf, eps: float = 0.1) -> DataFrame:
    """Pieces of the whole series of events: every row lies in one."""
    return engine.maxerr_hist(events(spark, sf), "pos", "x", 8, eps, "series").select("series", "piece", "lo", "hi", "rep", "err_claim")


def piece_totals(rows: DataFrame, held: DataFrame) -> DataFrame:
    return measures.rows_to_pieces(rows, held).groupBy("piece").agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("total"))


@query(f"SELECT piece, count(*) AS n, CAST(sum(x) AS BIGINT) AS total FROM ({EV}) JOIN ({_PIECES}) ON pos BETWEEN lo AND hi GROUP BY piece")
def rows_to_pieces(spark, sf):
    return piece_totals(events(spark, sf), pieces(spark, sf))


@query()
def rows_to_pieces_whole(spark, sf):
    return piece_totals(events(spark, sf), histogram(spark, sf))


def latest_start(rows: DataFrame, held: DataFrame, width: int = 4096) -> DataFrame:
    """The latest piece start at or before each row, by union and a running last in blocks.

    Every block also gets the start in force where it begins, so blocks are independent
    and no task orders a whole series.
    """
    block = F.floor(F.col("pos") / width).alias("block")
    held = measures.small(held.select("series", F.col("lo").alias("start")))
    rows = rows.select("series", "pos", F.lit(None).cast("long").alias("lo"), F.lit(1).alias("is_row"), block)
    begun = rows.select("series", "block").distinct().join(held, "series").where(F.col("start") <= F.col("block") * width)
    begun = begun.groupBy("series", "block").agg(F.max("start").alias("lo")).select("series", (F.col("block") * width).alias("pos"), "lo", F.lit(0).alias("is_row"), "block")
    starts = held.select("series", F.col("start").alias("pos"), F.col("start").alias("lo"), F.lit(0).alias("is_row"), F.floor(F.col("start") / width).alias("block"))
    order = Window.partitionBy("series", "block").orderBy("pos", "is_row").rowsBetween(Window.unboundedPreceding, 0)
    return rows.unionByName(begun).unionByName(starts).withColumn("lo", F.last("lo", ignorenulls=True).over(order)).where("is_row = 1").select("pos", "lo")


@query(f"SELECT pos, lo FROM ({EV}) JOIN ({_PIECES}) ON pos BETWEEN lo AND hi")
def asof_piece(spark, sf):
    return latest_start(events(spark, sf), pieces(spark, sf))


@query()
def asof_piece_whole(spark, sf):
    return latest_start(events(spark, sf), histogram(spark, sf))


def overlay(h: DataFrame, g: DataFrame) -> DataFrame:
    """Pieces of two histograms that share positions, and how many they share."""
    h = h.alias("h")
    return h.join(measures.small(g).alias("g"), (F.col("h.lo") <= F.col("g.hi")) & (F.col("g.lo") <= F.col("h.hi"))).select(F.col("h.piece").alias("a"), F.col("g.piece").alias("b"), (F.least("h.hi", "g.hi") - F.greatest("h.lo", "g.lo") + 1).alias("shared"))


@query(f"WITH h AS ({_PIECES}), g AS (SELECT piece, lo + n // 16 AS lo, hi + n // 16 AS hi FROM h) SELECT h.piece AS a, g.piece AS b, least(h.hi, g.hi) - greatest(h.lo, g.lo) + 1 AS shared FROM h JOIN g ON h.lo <= g.hi AND g.lo <= h.hi")
def hist_overlay(spark, sf):
    shift = F.floor(F.col("n") / 16)
    return overlay(pieces(spark, sf), pieces(spark, sf).select("piece", (F.col("lo") + shift).alias("lo"), (F.col("hi") + shift).alias("hi")))


@query()
def hist_overlay_whole(spark, sf):
    """Two histograms of the whole series, at two eps."""
    return overlay(histogram(spark, sf), histogram(spark, sf, 0.5))


@query("SELECT CAST(o_orderdate AS DATE) AS day, CAST(sum(CAST(round(l_quantity) AS BIGINT)) AS BIGINT) AS x FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def orders_lines_series(spark, sf):
    """Daily shipped quantities: lines are summed by order before the sort-merge join."""
    lines = prep.load(spark, sf, "lineitem", ["l_orderkey", "l_quantity"]).groupBy("l_orderkey").agg(F.sum(F.round("l_quantity").cast("long")).alias("q"))
    orders = prep.load(spark, sf, "orders", ["o_orderkey", "o_orderdate"])
    return orders.hint("merge").join(lines, orders.o_orderkey == lines.l_orderkey).groupBy(F.to_date("o_orderdate").alias("day")).agg(F.sum("q").alias("x"))


_ACCT = "SELECT c_mktsegment, n_name, r_name, CAST(round(c_acctbal * 100) AS BIGINT) AS v FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def accounts(spark, sf):
    nation = prep.load(spark, sf, "nation").join(F.broadcast(prep.load(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return prep.load(spark, sf, "customer", ["c_mktsegment", "c_nationkey", "c_acctbal"]).join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey")).select("c_mktsegment", "n_name", "r_name", prep.cents("c_acctbal").alias("v"))


@query(f"SELECT r_name, n_name, count(*) AS n, max(v) - min(v) AS span FROM ({_ACCT}) GROUP BY ROLLUP (r_name, n_name)")
def segment_rollup(spark, sf):
    return accounts(spark, sf).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"), (F.max("v") - F.min("v")).alias("span"))


@query(f"SELECT r_name, c_mktsegment, max(v) - min(v) AS span FROM ({_ACCT}) GROUP BY CUBE (r_name, c_mktsegment)")
def error_cube(spark, sf):
    return accounts(spark, sf).cube("r_name", "c_mktsegment").agg((F.max("v") - F.min("v")).alias("span"))


#: DuckDB measures bytes and Spark characters, so one character stands for each that is not ASCII.
_PLAIN = "regexp_replace({}, '[^ -~]', '?', 'g')"


@query(f"WITH t AS (SELECT item_id, {_PLAIN.format('text')} AS t FROM benchmark), d AS (SELECT levenshtein(a.t, b.t) AS d FROM t a JOIN t b ON a.item_id < b.item_id) SELECT count(*) AS pairs, min(d) AS nearest, max(d) AS farthest FROM d")
def pair_distances(spark, sf):
    """Edit distances of all pairs of whole texts, characters beyond ASCII as one sign."""
    b = prep.load(spark, sf, "benchmark", ["item_id", "text"])
    return distance_range(b.select("item_id", F.regexp_replace("text", "[^ -~]", "?").alias("t")))


@query("WITH e AS (SELECT vec_id, list_transform(embedding, lambda y: CAST(floor(CAST(y AS DOUBLE) * 1000) AS BIGINT)) AS v FROM embeddings) SELECT count(*) AS pairs, CAST(min(d) AS BIGINT) AS nearest, CAST(max(d) AS BIGINT) AS farthest FROM (SELECT list_sum(list_transform(list_zip(a.v, b.v), lambda z: (z[1] - z[2]) * (z[1] - z[2]))) AS d FROM e a JOIN e b ON a.vec_id < b.vec_id)")
def pair_distances_embeddings(spark, sf):
    """Squared distances of all pairs of vectors."""
    return measures.pair_range(prep.embedding_points(spark, sf))


@query()
def pair_distances_whole(spark, sf):
    """Edit distances of whole texts, accents and all."""
    return distance_range(prep.load(spark, sf, "benchmark", ["item_id", "text"]).select("item_id", F.col("text").alias("t")))


def distance_range(b: DataFrame) -> DataFrame:
    a = b.select(F.col("item_id").alias("i"), F.col("t").alias("u"))
    d = a.join(measures.small(b), F.col("i") < F.col("item_id")).select(F.levenshtein("u", "t").cast("long").alias("d"))
    return d.agg(F.count(F.lit(1)).alias("pairs"), F.min("d").alias("nearest"), F.max("d").alias("farthest"))


@query("SELECT user_id, day, span FROM (SELECT user_id, CAST(ts AS DATE) AS day, max(CAST(round(value * 100) AS BIGINT)) - min(CAST(round(value * 100) AS BIGINT)) AS span, row_number() OVER (PARTITION BY user_id ORDER BY max(CAST(round(value * 100) AS BIGINT)) - min(CAST(round(value * 100) AS BIGINT)) DESC, CAST(ts AS DATE)) AS rn FROM events GROUP BY 1, 2) WHERE rn <= 2")
def widest_pieces(spark, sf):
    """The two widest day buckets of each user."""
    days = prep.load(spark, sf, "events", ["user_id", "ts", "value"]).groupBy("user_id", F.to_date("ts").alias("day")).agg((F.max(prep.cents("value")) - F.min(prep.cents("value"))).alias("span"))
    return days.withColumn("rn", F.row_number().over(Window.partitionBy("user_id").orderBy(F.desc("span"), "day"))).where("rn <= 2").drop("rn")


# aggregates ------------------------------------------------------------------------------


@query("SELECT CAST(ts AS DATE) AS day, min(CAST(round(value * 100) AS BIGINT)) AS low, max(CAST(round(value * 100) AS BIGINT)) AS high, count(*) AS n FROM events GROUP BY 1")
def bucket_minmax(spark, sf):
    x = prep.cents("value")
    return prep.load(spark, sf, "events", ["ts", "value"]).groupBy(F.to_date("ts").alias("day")).agg(F.min(x).alias("low"), F.max(x).alias("high"), F.count(F.lit(1)).alias("n"))


@query(f"SELECT pos // 1000 AS block, count(*) AS n, CAST(sum(x) AS BIGINT) AS s, CAST(sum(x * x) AS BIGINT) AS q FROM ({EV}) GROUP BY 1")
def bucket_sse(spark, sf):
    """Count, sum and sum of squares per bucket: its SSE is q - s * s / n."""
    return by_block(events(spark, sf)).groupBy("block").agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("s"), F.sum(F.col("x") * F.col("x")).alias("q"))


@query("SELECT CAST(l_quantity AS BIGINT) AS value, count(*) AS n FROM lineitem GROUP BY 1")
def value_frequencies(spark, sf):
    return prep.quantity_frequencies(spark, sf).select(F.col("pos").alias("value"), F.col("x").alias("n"))


@query("SELECT count(DISTINCT CAST(round(c_acctbal * 100) AS BIGINT)) AS points, count(*) AS n FROM customer")
def distinct_points(spark, sf):
    return prep.balance_points(spark, sf).agg(F.countDistinct("payload").alias("points"), F.count(F.lit(1)).alias("n"))


@query()
def approx_contrast(spark, sf):
    """Built-in sketches beside exact values: they bound nothing about the maximum error."""
    return events(spark, sf).agg(F.approx_count_distinct("x").alias("distinct_about"), F.percentile_approx("x", [0.1, 0.5, 0.9]).alias("quantiles_about"), F.max("x").alias("high"))


@query("SELECT CAST(o_orderdate AS DATE) AS day, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS x FROM orders GROUP BY 1")
def orders_daily(spark, sf):
    return prep.load(spark, sf, "orders", ["o_orderdate", "o_totalprice"]).groupBy(F.to_date("o_orderdate").alias("day")).agg(F.sum(prep.cents("o_totalprice")).alias("x"))


@query(f"SELECT pos AS month, x FROM ({SERIES_SQL['monthly']})")
def orders_monthly(spark, sf):
    return prep.orders_monthly(spark, sf).select(F.col("pos").alias("month"), "x")


# windows ---------------------------------------------------------------------------------


@query("WITH s AS (SELECT l_returnflag AS f, l_linestatus AS g, l_quantity, count(*) AS n FROM lineitem GROUP BY ALL), r AS (SELECT *, CASE WHEN n % 2 = lag(n % 2) OVER (PARTITION BY f, g ORDER BY l_quantity) THEN 0 ELSE 1 END AS fresh FROM s) SELECT f, g, CAST(sum(fresh) AS BIGINT) AS runs FROM r GROUP BY f, g")
def value_runs(spark, sf):
    """Runs of equal neighbours (parity of frequencies along quantities), by lag and sum."""
    n = prep.load(spark, sf, "lineitem", ["l_returnflag", "l_linestatus", "l_quantity"]).groupBy(F.col("l_returnflag").alias("f"), F.col("l_linestatus").alias("g"), "l_quantity").agg(F.count(F.lit(1)).alias("n"))
    before = F.lag(F.col("n") % 2).over(Window.partitionBy("f", "g").orderBy("l_quantity"))
    return n.withColumn("fresh", F.when(F.col("n") % 2 == before, 0).otherwise(1)).groupBy("f", "g").agg(F.sum("fresh").alias("runs"))


@query("SELECT user_id, event_id, max(CAST(round(value * 100) AS BIGINT)) OVER w - min(CAST(round(value * 100) AS BIGINT)) OVER w AS span FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)")
def running_range(spark, sf):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    return prep.load(spark, sf, "events", ["user_id", "event_id", "value"]).withColumn("x", prep.cents("value")).select("user_id", "event_id", (F.max("x").over(w) - F.min("x").over(w)).alias("span"))


@query(f"SELECT pos, CAST(sum(x) OVER (ORDER BY pos) AS BIGINT) AS s FROM ({EV})")
def prefix_sums(spark, sf):
    """Running totals by block sums first: no global window over rows."""
    return prep.cumulative_series(spark, sf).select("pos", F.col("x").alias("s"))


@query("SELECT user_id, event_id, row_number() OVER w AS place, rank() OVER (PARTITION BY user_id ORDER BY CAST(round(value * 100) AS BIGINT)) AS by_value, ntile(4) OVER w AS quarter FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def positions(spark, sf):
    w = Window.partitionBy("user_id").orderBy("event_id")
    rows = prep.load(spark, sf, "events", ["user_id", "event_id", "value"])
    return rows.select("user_id", "event_id", F.row_number().over(w).cast("long").alias("place"), F.rank().over(Window.partitionBy("user_id").orderBy(prep.cents("value"))).cast("long").alias("by_value"), F.ntile(4).over(w).cast("long").alias("quarter"))


@query(f"WITH h AS ({_PIECES}) SELECT piece, lo, lead(lo) OVER (ORDER BY piece) - 1 AS before_next, first_value(lo) OVER (ORDER BY piece) AS start FROM h")
def piece_edges(spark, sf):
    return edges(pieces(spark, sf))


@query()
def piece_edges_whole(spark, sf):
    return edges(histogram(spark, sf))


def edges(held: DataFrame) -> DataFrame:
    w = Window.partitionBy("series").orderBy("piece")
    return held.select("piece", "lo", (F.lead("lo").over(w) - 1).alias("before_next"), F.first("lo").over(w).alias("start"))


@query("SELECT user_id, event_id, max(CAST(round(value * 100) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW) AS near_rows, max(CAST(round(value * 100) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 6 HOURS PRECEDING AND CURRENT ROW) AS near_hours FROM events")
def sliding_range(spark, sf):
    rows = prep.load(spark, sf, "events", ["user_id", "event_id", "ts", "value"]).withColumn("x", prep.cents("value")).withColumn("at", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id")
    return rows.select("user_id", "event_id", F.max("x").over(w.orderBy("event_id").rowsBetween(-9, 0)).alias("near_rows"), F.max("x").over(w.orderBy("at").rangeBetween(-6 * 3600 * 1_000_000, 0)).alias("near_hours"))


# order, sets -----------------------------------------------------------------------------


@query("SELECT c_custkey AS id, abs(CAST(round(c_acctbal * 100) AS BIGINT) - 450000) AS d FROM customer ORDER BY d DESC, id LIMIT 10")
def topk_far(spark, sf):
    """The ten points farthest from a center."""
    return prep.balance_points(spark, sf).select("id", F.abs(F.col("payload") - 450_000).alias("d")).orderBy(F.desc("d"), "id").limit(10)


@query("SELECT CAST(round(c_acctbal * 100) AS BIGINT) AS payload, min(c_custkey) AS id FROM customer GROUP BY 1 ORDER BY id LIMIT 11")
def first_distinct(spark, sf):
    """The first eleven distinct points by id."""
    return prep.balance_points(spark, sf).groupBy("payload").agg(F.min("id").alias("id")).orderBy("id").limit(11)


@query(f"SELECT count(*) AS n, CAST(sum(x) AS BIGINT) AS s FROM ({EV})")
def concat_streams(spark, sf):
    rows = events(spark, sf)
    return rows.where("pos % 2 = 0").unionByName(rows.where("pos % 2 = 1")).agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("s"))


@query("WITH a AS (SELECT DISTINCT c_nationkey AS k FROM customer), b AS (SELECT DISTINCT s_nationkey AS k FROM supplier) SELECT 'both' AS kind, count(*) AS n FROM (SELECT k FROM a INTERSECT SELECT k FROM b) UNION ALL SELECT 'first only', count(*) FROM (SELECT k FROM a EXCEPT SELECT k FROM b)")
def set_overlap(spark, sf):
    a = prep.load(spark, sf, "customer", ["c_nationkey"]).select(F.col("c_nationkey").alias("k")).distinct()
    b = prep.load(spark, sf, "supplier", ["s_nationkey"]).select(F.col("s_nationkey").alias("k")).distinct()
    count = lambda df, kind: df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(kind).alias("kind"), "n")
    return count(a.intersect(b), "both").unionByName(count(a.exceptAll(b), "first only"))


# functions -------------------------------------------------------------------------------


#: The same doubles on both sides, so that no library's powers decide a floor.
_POWERS = [1.1**k for k in range(26)]


@query(f"WITH e AS (SELECT user_id, max(CAST(round(value * 100) AS BIGINT)) - min(CAST(round(value * 100) AS BIGINT)) AS span FROM events GROUP BY 1) SELECT user_id, CAST(k AS BIGINT) AS k, CAST(floor(span * p) AS BIGINT) AS guess FROM e, (VALUES {', '.join(f'({k}, {p!r}e0)' for k, p in enumerate(_POWERS))}) t(k, p) WHERE span > 0")
def guess_ladder(spark, sf):
    """(user_id, k, guess): the guesses of a ladder for eps = 0.1 and alpha = 1 over each user's events,
    from the error of one bucket, which is their range."""
    spans = prep.load(spark, sf, "events", ["user_id", "value"]).groupBy("user_id").agg((F.max(prep.cents("value")) - F.min(prep.cents("value"))).alias("span"))
    powers = F.posexplode(F.array(*map(F.lit, _POWERS))).alias("k", "p")
    return spans.where("span > 0").select("user_id", "span", powers).select("user_id", F.col("k").cast("long").alias("k"), F.floor(F.col("span") * F.col("p")).cast("long").alias("guess"))


@query("SELECT p_partkey AS id, levenshtein(p_name, 'part') AS d, length(p_name) AS n FROM part")
def name_distances(spark, sf):
    return prep.load(spark, sf, "part", ["p_partkey", "p_name"]).select(F.col("p_partkey").alias("id"), F.levenshtein("p_name", F.lit("part")).cast("long").alias("d"), F.length("p_name").cast("long").alias("n"))


@query("SELECT CAST(ts AS DATE) AS day, date_trunc('month', ts)::DATE AS month, count(*) AS n FROM events GROUP BY 1, 2")
def event_days(spark, sf):
    return prep.load(spark, sf, "events", ["ts"]).groupBy(F.to_date("ts").alias("day"), F.to_date(F.date_trunc("month", "ts")).alias("month")).agg(F.count(F.lit(1)).alias("n"))


@query("WITH e AS (SELECT vec_id, list_transform(embedding, lambda y: CAST(floor(CAST(y AS DOUBLE) * 1000) AS BIGINT)) AS v FROM embeddings), f AS (SELECT v AS w FROM e ORDER BY vec_id LIMIT 1) SELECT vec_id, CAST(list_sum(list_transform(list_zip(v, w), lambda z: (z[1] - z[2]) * (z[1] - z[2]))) AS BIGINT) AS d FROM e, f")
def l2_squared(spark, sf):
    points = prep.embedding_points(spark, sf)
    first = points.orderBy("id").limit(1).select(F.col("payload").alias("w"))
    return points.crossJoin(F.broadcast(first)).select(F.col("id").alias("vec_id"), l2_sq(F.col("payload"), F.col("w")).alias("d"))


@query("WITH b AS (SELECT item_id, list_distinct(string_split(lower(text), ' ')) AS w FROM benchmark), f AS (SELECT w AS v FROM b ORDER BY item_id LIMIT 1) SELECT item_id, CAST(len(list_intersect(w, v)) AS BIGINT) AS both, CAST(len(list_distinct(list_concat(w, v))) AS BIGINT) AS either FROM b, f")
def jaccard_parts(spark, sf):
    b = prep.load(spark, sf, "benchmark", ["item_id", "text"]).select("item_id", F.array_distinct(F.split(F.lower("text"), " ")).alias("w"))
    first = b.orderBy("item_id").limit(1).select(F.col("w").alias("v"))
    both = b.crossJoin(F.broadcast(first)).where(jaccard(F.col("w"), F.col("v")) >= 0)
    return both.select("item_id", F.size(F.array_intersect("w", "v")).cast("long").alias("both"), F.size(F.array_union("w", "v")).cast("long").alias("either"))


@query("SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def events_k(spark, sf):
    return prep.load(spark, sf, "events", ["props"]).groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT user_id, count(*) AS pieces FROM (SELECT DISTINCT user_id, CAST(ts AS DATE) FROM events) GROUP BY 1")
def summary_map(spark, sf):
    """A user's day buckets as one map, its entries counted; and as json and back."""
    days = prep.load(spark, sf, "events", ["user_id", "ts", "value"]).groupBy("user_id", F.to_date("ts").cast("string").alias("day")).agg(F.max(prep.cents("value")).alias("high"))
    maps = days.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("day", "high"))).alias("m"))
    back = maps.withColumn("m", F.from_json(F.to_json("m"), "map<string,bigint>"))
    return back.select("user_id", F.size("m").cast("long").alias("pieces"))


@query(f"WITH h AS ({_PIECES}) SELECT event_id AS pos, piece FROM events JOIN h ON event_id BETWEEN lo AND hi")
def hist_lookup(spark, sf):
    return lookup(events(spark, sf), pieces(spark, sf))


@query()
def hist_lookup_whole(spark, sf):
    return lookup(events(spark, sf), histogram(spark, sf))


def lookup(rows: DataFrame, held: DataFrame) -> DataFrame:
    """Pieces by position through the summary held as one array per series."""
    held = held.groupBy("series").agg(F.sort_array(F.collect_list(F.struct("lo", "hi", "piece"))).alias("h"))
    rows = rows.join(measures.small(held), "series")
    found = F.filter("h", lambda p: F.col("pos").between(p.lo, p.hi))
    return rows.select("pos", F.get(found, F.lit(0)).piece.alias("piece")).where("piece is not null")


# sources, sinks, streams, SQL surface ------------------------------------------------------


@query("SELECT n_nationkey, n_name, n_regionkey FROM nation")
def format_round_trip(spark, sf):
    """A table through ORC, JSON and CSV and back."""
    folder = f"{shared_folder(spark).rstrip('/')}/formats-{uuid.uuid4().hex}"
    rows = prep.load(spark, sf, "nation", ["n_nationkey", "n_name", "n_regionkey"])
    for fmt in ("orc", "json", "csv"):
        rows.write.format(fmt).save(f"{folder}/{fmt}")
        rows = spark.read.schema(rows.schema).format(fmt).load(f"{folder}/{fmt}")
    return rows


@query("SELECT CAST(user_id AS VARCHAR) AS series, count(*) AS n FROM events GROUP BY 1")
def summary_round_trip(spark, sf):
    """Histograms per user, saved and loaded; their counts add up to the rows."""
    path = f"{shared_folder(spark).rstrip('/')}/summary-{uuid.uuid4().hex}"
    save_summary(engine.maxerr_hist(prep.user_series(spark, sf), "pos", "x", 4, 0.1, "series"), path)
    return load_summary(spark, path).groupBy("series").agg(F.sum("n").alias("n"))


@query("SELECT time_bucket(INTERVAL 6 HOURS, ts) AS start, count(*) AS n, max(CAST(round(value * 100) AS BIGINT)) - min(CAST(round(value * 100) AS BIGINT)) AS span FROM events GROUP BY 1")
def window_summaries(spark, sf):
    """Tumbling windows of six hours."""
    rows = prep.load(spark, sf, "events", ["ts", "value"])
    x = prep.cents("value")
    return rows.groupBy(F.window("ts", "6 hours").start.alias("start")).agg(F.count(F.lit(1)).alias("n"), (F.max(x) - F.min(x)).alias("span")).select(F.col("start").cast("timestamp_ntz").alias("start"), "n", "span")


_SESSIONS = """WITH e AS (SELECT user_id, ts, value, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 HOURS THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS number FROM e)
SELECT user_id, min(ts) AS start, count(*) AS n, max(CAST(round(value * 100) AS BIGINT)) - min(CAST(round(value * 100) AS BIGINT)) AS span FROM s GROUP BY user_id, number"""


@query(_SESSIONS)
def session_summaries(spark, sf):
    rows = prep.load(spark, sf, "events", ["user_id", "ts", "value"])
    x = prep.cents("value")
    spans = rows.groupBy("user_id", F.session_window("ts", "2 hours").alias("session")).agg(F.count(F.lit(1)).alias("n"), (F.max(x) - F.min(x)).alias("span"))
    return spans.select("user_id", F.col("session.start").cast("timestamp_ntz").alias("start"), "n", "span")


def _ladders(pieces: DataFrame) -> DataFrame:
    return pieces.groupBy("series").agg(F.sum("n").alias("n"), (F.count(F.lit(1)) <= 3).alias("size_ok"), F.max(F.abs(F.col("err_true") - F.col("err_claim"))).alias("gap"), F.max("err_true").alias("err"))


def _timed(spark, sf):
    return prep.load(spark, sf, "events", ["event_id", "user_id", "ts", "value"]).select("event_id", "user_id", "ts", prep.cents("value").alias("x"))


_WINDOWED = "strftime(time_bucket(INTERVAL {0}, ts{1}){2}, '%Y-%m-%d %H:%M:%S')"


@query(exact_sql(f"SELECT {_WINDOWED.format('24 HOURS', '', '')} AS series, event_id AS pos, CAST(round(value * 100) AS BIGINT) AS x FROM events", (3,), "series, lo AS e_star, true AS size_ok, true AS within_bound"))
def window_ladders(spark, sf):
    """A ladder per day of events, each against its own optimum."""
    rows = _timed(spark, sf)
    found = _ladders(engine.window_hist(rows, "ts", "event_id", "x", 3, 0.1, "24 hours"))
    days = rows.select(F.date_format(F.window("ts", "24 hours").start, "yyyy-MM-dd HH:mm:ss").alias("day"), "event_id", "x")
    exact = engine.exact_maxerr(days, "event_id", "x", 3, "day")
    return found.join(exact, "series").select("series", "e_star", "size_ok", (F.col("err") <= 1.1 * F.col("e_star") / 2 + 1e-6).alias("within_bound"))


@query(f"SELECT series, count(*) AS n, true AS size_ok FROM (SELECT {_WINDOWED.format('24 HOURS', '', '')} AS series FROM events UNION ALL SELECT {_WINDOWED.format('24 HOURS', ' - INTERVAL 12 HOURS', ' + INTERVAL 12 HOURS')} FROM events) GROUP BY series")
def sliding_ladders(spark, sf):
    """A ladder per day that begins at midnight or at noon."""
    return _ladders(engine.window_hist(_timed(spark, sf), "ts", "event_id", "x", 3, 0.1, "24 hours", "12 hours")).select("series", "n", "size_ok")


@query(f"SELECT user_id || ' ' || strftime(start, '%Y-%m-%d %H:%M:%S') AS series, n, true AS size_ok FROM ({_SESSIONS})")
def session_ladders(spark, sf):
    """A ladder per session of a user: gaps of two hours part them."""
    return _ladders(engine.window_hist(_timed(spark, sf), "ts", "event_id", "x", 3, 0.1, "2 hours", session=True, key="user_id")).select("series", "n", "size_ok")


@query("SELECT CAST(user_id AS VARCHAR) AS series, count(*) AS n FROM events GROUP BY 1")
def summary_json(spark, sf):
    """Histograms per user as one JSON text each, and back; their counts add up to the rows."""
    held = engine.maxerr_hist(prep.user_series(spark, sf), "pos", "x", 4, 0.1, "series")
    text = held.groupBy("series").agg(F.to_json(F.sort_array(F.collect_list(F.struct("piece", "lo", "hi", "n", "rep", "err_claim")))).alias("summary"))
    back = text.select("series", F.explode(F.from_json("summary", "array<struct<piece:int,lo:bigint,hi:bigint,n:bigint,rep:double,err_claim:double>>")).alias("p"))
    return back.groupBy("series").agg(F.sum("p.n").alias("n"))


@query("SELECT CAST(user_id AS VARCHAR) AS series, count(*) AS n, true AS size_ok FROM events GROUP BY 1")
def sql_maxerr_hist(spark, sf):
    """The table function over partitioned, ordered input."""
    sqlsurface.register(spark)
    prep.user_series(spark, sf).createOrReplaceTempView("ladder_users")
    return spark.sql("SELECT series, CAST(sum(n) AS BIGINT) AS n, count(*) <= 4 AS size_ok FROM maxerr_hist(TABLE(SELECT series, pos, x FROM ladder_users) PARTITION BY series ORDER BY (pos), 4, 0.1D) GROUP BY series")


@query("SELECT CAST(user_id AS VARCHAR) AS series, count(*) AS n, true AS size_ok FROM events GROUP BY 1")
def sql_vopt_hist(spark, sf):
    sqlsurface.register(spark)
    prep.user_series(spark, sf).createOrReplaceTempView("ladder_users")
    return spark.sql("SELECT series, CAST(sum(n) AS BIGINT) AS n, count(*) <= 4 AS size_ok FROM vopt_hist(TABLE(SELECT series, pos, x FROM ladder_users) PARTITION BY series ORDER BY (pos), 4, 0.5D) GROUP BY series")


@query("SELECT count(*) AS n, true AS size_ok FROM customer")
def sql_kcenter(spark, sf):
    sqlsurface.register(spark)
    prep.balance_points(spark, sf).select(F.lit("all").alias("series"), "id", "payload").createOrReplaceTempView("ladder_points")
    return spark.sql("SELECT CAST(sum(n) AS BIGINT) AS n, count(*) <= 10 AS size_ok FROM kcenter(TABLE(SELECT series, id, payload FROM ladder_points) PARTITION BY series ORDER BY (id), 10, 0.2D, 'absolute')")


@query("SELECT count(*) AS n, true AS size_ok FROM embeddings")
def sql_kcenter_vectors(spark, sf):
    """The table function over vectors."""
    sqlsurface.register(spark)
    prep.embedding_points(spark, sf).select(F.lit("all").alias("series"), "id", "payload").createOrReplaceTempView("ladder_vectors")
    return spark.sql("SELECT CAST(sum(n) AS BIGINT) AS n, count(*) <= 10 AS size_ok FROM kcenter(TABLE(SELECT series, id, payload FROM ladder_vectors) PARTITION BY series ORDER BY (id), 10, 0.2D, 'l2')")


@query("SELECT true AS size_ok, true AS budget_ok")
def sql_kcenter_budget(spark, sf):
    sqlsurface.register(spark)
    prep.part_points(spark, sf).select(F.lit("all").alias("series"), "id", "payload", "cost").createOrReplaceTempView("ladder_costs")
    return spark.sql("SELECT count(*) BETWEEN 1 AND 5 AS size_ok, sum(cost) <= 1000000 AS budget_ok FROM kcenter_budget(TABLE(SELECT series, id, payload, cost FROM ladder_costs) PARTITION BY series ORDER BY (id), 5, 0.2D, 'absolute', 1000000D)")


@query("SELECT count(*) AS n, true AS size_ok FROM customer")
def sql_kmedian(spark, sf):
    sqlsurface.register(spark)
    prep.balance_points(spark, sf).select(F.lit("all").alias("series"), "id", "payload").createOrReplaceTempView("ladder_points")
    return spark.sql("SELECT CAST(sum(n) AS BIGINT) AS n, count(*) <= 5 AS size_ok FROM kmedian(TABLE(SELECT series, id, payload FROM ladder_points) PARTITION BY series ORDER BY (id), 5, 0.5D, 'absolute', 65536)")


@query("WITH e AS (SELECT event_id, CAST(round(value * 100) AS BIGINT) AS v FROM events), c AS (SELECT i AS center, i * 10000 AS p FROM range(4) t(i)) SELECT event_id, CAST(center AS INT) AS center FROM (SELECT event_id, center, row_number() OVER (PARTITION BY event_id ORDER BY abs(v - p), center) AS rn FROM e, c) WHERE rn = 1")
def sql_nearest_center(spark, sf):
    sqlsurface.register(spark)
    prep.load(spark, sf, "events", ["event_id", "value"]).select("event_id", prep.cents("value").alias("x")).createOrReplaceTempView("ladder_events")
    return spark.sql("SELECT event_id, nearest_center(x, array(0D, 10000D, 20000D, 30000D)) AS center FROM ladder_events")


@query("WITH e AS (SELECT vec_id, list_transform(embedding, lambda y: CAST(floor(CAST(y AS DOUBLE) * 1000) AS BIGINT)) AS v FROM embeddings), f AS (SELECT v AS w FROM e ORDER BY vec_id LIMIT 1) SELECT vec_id, CAST(list_sum(list_transform(list_zip(v, w), lambda z: abs(z[1] - z[2]))) AS BIGINT) AS l1, CAST(list_max(list_transform(list_zip(v, w), lambda z: abs(z[1] - z[2]))) AS BIGINT) AS linf FROM e, f")
def sql_metric_distance(spark, sf):
    """L1 and L-infinity to the first vector."""
    sqlsurface.register(spark)
    points = prep.embedding_points(spark, sf).select(F.col("id").alias("vec_id"), F.col("payload").cast("array<double>").alias("v"))
    points.createOrReplaceTempView("ladder_doubles")
    return spark.sql("WITH f AS (SELECT v AS w FROM ladder_doubles ORDER BY vec_id LIMIT 1) SELECT vec_id, CAST(metric_distance('l1', v, w) AS BIGINT) AS l1, CAST(metric_distance('linf', v, w) AS BIGINT) AS linf FROM ladder_doubles CROSS JOIN f")


@query("SELECT user_id, count(*) AS n, true AS same FROM events GROUP BY 1")
def sql_sse(spark, sf):
    """The SSE of each user's values from combined aggregates, against the one from the rows."""
    sqlsurface.register(spark)
    prep.load(spark, sf, "events", ["user_id", "value"]).select("user_id", prep.cents("value").cast("double").alias("x")).createOrReplaceTempView("ladder_values")
    return spark.sql("SELECT user_id, count(*) AS n, abs(sse(count(x), sum(x), sum(x * x)) - var_pop(x) * count(x)) <= 1e-9 * sum(x * x) AS same FROM ladder_values GROUP BY user_id")


@query("SELECT user_id, CAST(max(CAST(round(value * 100) AS BIGINT)) - min(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS span FROM events GROUP BY 1")
def sql_hist_error(spark, sf):
    """Half the range, doubled to an integer, from aggregates that combine before the shuffle."""
    sqlsurface.register(spark)
    prep.load(spark, sf, "events", ["user_id", "value"]).select("user_id", prep.cents("value").alias("x")).createOrReplaceTempView("ladder_values")
    return spark.sql("SELECT user_id, CAST(2 * half_range(min(x), max(x)) AS BIGINT) AS span FROM ladder_values GROUP BY user_id")


@query(f"SELECT item_id, levenshtein({_PLAIN.format('text')}, 'reference text') AS d FROM benchmark")
def sql_edit_distance(spark, sf):
    sqlsurface.register(spark)
    prep.load(spark, sf, "benchmark", ["item_id", "text"]).createOrReplaceTempView("ladder_items")
    return spark.sql("SELECT item_id, CAST(edit_distance(regexp_replace(text, '[^ -~]', '?'), 'reference text') AS BIGINT) AS d FROM ladder_items")


@query()
def sql_edit_distance_whole(spark, sf):
    """As above, on whole texts."""
    sqlsurface.register(spark)
    prep.load(spark, sf, "benchmark", ["item_id", "text"]).createOrReplaceTempView("ladder_items")
    return spark.sql("SELECT item_id, CAST(edit_distance(text, 'reference text') AS BIGINT) AS d FROM ladder_items")


QUERIES, SQL = Q, S
