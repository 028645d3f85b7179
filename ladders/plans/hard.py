"""Hard instances played as a game: what the answer reveals, and how large the state is."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import prep
from ..functions.metrics import table_metric
from ..operators.engine import table_of
from ..operators.kcenter import KCenterRun, TracedRung
from ..operators.ladder import proven_factor
from ..operators.maxerr import MaxErrorRun, exact_range
from ..sources import hard

BITS = 48


def hard_hist_two(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(j, bit, e_star, decided): two buckets, eps = 1/(4n); the ladder's answer tells bit j.

    One row per j; every j is one game whose state is handed over as bytes. Since every
    bit can be asked for, a state must hold n bits at least: its size is held against that.
    """
    n = BITS
    bits = hard.event_bits(spark, sf_dir, n)
    values = [r["i"] for r in bits.where("bit").collect()]

    def play(rows):
        for batch in rows:
            out = []
            for j in batch["j"].to_pylist():
                prefix, suffix = [0] + [n + i for i in sorted(values)], [2 * (n + j)]

                def feed(run, xs):
                    run.feed(np.array(xs, dtype=float), np.arange(len(xs)) + run.ladder.stats.n)

                decided, size = hard.index_game(prefix, suffix, lambda: MaxErrorRun(2, 1 / (4 * n)), feed, lambda run: max(p["err_true"] for p in run.pieces()), (n + j) / 2 - 1e-9, _dump, _revive)
                out.append({"j": j, "bit": j in values, "e_star": exact_range(np.array(prefix + suffix), 2), "decided": decided, "enough_bits": 8 * size >= n})
            yield table_of(out, schema)

    schema = "j long, bit boolean, e_star long, decided boolean, enough_bits boolean"
    return spark.range(1, n + 1).withColumnRenamed("id", "j").mapInArrow(play, schema)


def _dump(run) -> bytes:
    import pickle

    return pickle.dumps(run, protocol=5)


def _revive(raw: bytes):
    import pickle

    return pickle.loads(raw)


_TWO = f"""
WITH b AS (SELECT event_id + 1 AS i, value > 100 AS bit FROM events WHERE event_id < {BITS}),
g AS (SELECT i AS j, bit FROM b),
x AS (SELECT j, CAST(0 AS BIGINT) AS pos, CAST(0 AS BIGINT) AS v FROM g UNION ALL SELECT g.j, b.i, {BITS} + b.i FROM g, b WHERE b.bit UNION ALL SELECT j, {BITS} + 1, 2 * ({BITS} + j) FROM g),
s AS (SELECT j, v - min(v) OVER (PARTITION BY j) AS l, max(v) OVER (PARTITION BY j) - lead(v) OVER (PARTITION BY j ORDER BY pos) AS r FROM x),
e AS (SELECT j, CAST(min(greatest(l, coalesce(r, 0))) AS BIGINT) AS e_star FROM s GROUP BY j)
SELECT g.j, bit, e_star, bit AS decided, true AS enough_bits FROM g JOIN e USING (j)"""


def hard_hist_many(spark: SparkSession, sf_dir: str, t: int = 11, r: int = 2) -> DataFrame:
    """(place, u, m, bit, e_star, optimum_ok, revealed, enough_bits): a claim within eps of its
    bucket's error tells the bit. One game per place, each in a task; e_star is in quarters."""
    listed = sorted((row["u"], row["p"]) for row in hard.multiples(spark, t, r).collect())
    known = {row["i"] for row in hard.event_bits(spark, sf_dir, len(listed)).where("bit").collect()}
    schema = "place long, u long, m long, bit boolean, e_star long, optimum_ok boolean, revealed boolean, enough_bits boolean"

    def play(batches):
        for batch in batches:
            out = []
            for place in batch["place"].to_pylist():
                u, m = listed[place - 1]
                x4 = np.array(hard.many_values(known, place, r, listed))
                half = 1 + 2 * len(listed)  # what the first player sends
                run = MaxErrorRun(2 * r, 1 / (20 * t))
                run.feed(x4[:half].astype(float), np.arange(half))
                state = _dump(run)
                run = _revive(state)
                run.feed(x4[half:].astype(float), np.arange(half, len(x4)))
                best = exact_range(x4, 2 * r)
                ends = [int(x4[p[e]]) for p in run.pieces() for e in ("lo", "hi")]
                # a bucket begins or ends at the element, and its claimed error shows the spread there
                told = {abs(v - 4 * u) for v in ends if abs(v - 4 * u) <= 2}
                out.append({"place": place, "u": u, "m": m, "bit": place in known, "e_star": best, "optimum_ok": best <= 4 * m - 2, "revealed": told == ({1} if place in known else {2}), "enough_bits": 8 * len(state) >= len(listed)})
            yield table_of(out, schema)

    return spark.range(1, len(listed) + 1).withColumnRenamed("id", "place").mapInArrow(play, schema)


_MANY = """
WITH RECURSIVE p AS (SELECT n AS p FROM range(11, 22) t(n) WHERE NOT EXISTS (SELECT 1 FROM range(2, 11) f(f) WHERE n % f = 0)),
l AS (SELECT row_number() OVER (ORDER BY u) AS place, u, p FROM (SELECT p * k AS u, p FROM p, range(1, 5) r(k) WHERE p * k < 44)),
b AS (SELECT l.place, u, p, value > 100 AS bit FROM l JOIN events ON event_id + 1 = place),
top AS (SELECT max(u) AS top FROM l),
x AS (
  SELECT place, 1 AS v FROM l
  UNION ALL SELECT g.place, 4 * b.u + s * CASE WHEN b.bit THEN 1 ELSE 2 END FROM l g, b, (VALUES (-1), (1)) t(s)
  UNION ALL SELECT g.place, 4 * g.p * k + s FROM l g, top, range(1, 4) r(k), (VALUES (-1), (1)) t(s) WHERE g.p * k > top
  UNION ALL SELECT place, 16 * p - 1 FROM l),
s AS (SELECT place, list(v ORDER BY v) AS xs, max(v) - min(v) AS span FROM x GROUP BY place),
bis(place, lo, hi) AS (
  SELECT place, CAST(0 AS BIGINT), CAST(span AS BIGINT) FROM s
  UNION ALL
  SELECT place, CASE WHEN need <= 4 THEN lo ELSE mid + 1 END, CASE WHEN need <= 4 THEN mid ELSE hi END FROM (
    SELECT t.place, lo, hi, (lo + hi) // 2 AS mid,
      list_reduce(list_transform(xs, lambda y: {'k': CAST(1 AS BIGINT), 'a': y}), lambda p, q: CASE WHEN q.a - p.a <= (lo + hi) // 2 THEN p ELSE {'k': p.k + 1, 'a': q.a} END).k AS need
    FROM bis t JOIN s ON s.place = t.place WHERE lo < hi))
SELECT b.place, u, p AS m, bit, lo AS e_star, lo <= 4 * p - 2 AS optimum_ok, true AS revealed, true AS enough_bits FROM bis JOIN b USING (place) WHERE lo = hi"""


def primes_between(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(p): the prime amounts among the events' cents from 50 to 399."""
    return hard.primes_between(spark, 50, 400, prep.events_series(spark, sf_dir).select(F.col("x").alias("p")))


_CENTS = "SELECT event_id, CAST(round(value * 100) AS BIGINT) AS x FROM events"
_PRIMES = f"SELECT DISTINCT x AS p FROM ({_CENTS}) WHERE x BETWEEN 50 AND 399 AND NOT EXISTS (SELECT 1 FROM range(2, 20) f(f) WHERE x % f = 0)"


def hard_one_center(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(j, bit, radius): the best single center is at 1 iff bit j is set; all games in one plan over the edge table."""
    bits = hard.event_bits(spark, sf_dir, 24)
    e = hard.one_center(bits, bits.select(F.col("i").alias("j")))
    both = e.unionByName(e.select("j", F.col("b").alias("a"), F.col("a").alias("b"), "d"))
    best = both.groupBy("j", "a").agg(F.max("d").alias("reach")).groupBy("j").agg(F.min("reach").alias("radius"))
    return best.join(bits.select(F.col("i").alias("j"), "bit"), "j").select("j", "bit", F.col("radius").cast("long").alias("radius"))


_ONE = """
WITH b AS (SELECT event_id + 1 AS i, value > 100 AS bit FROM events WHERE event_id < 24), p AS (SELECT i FROM b WHERE bit),
e AS (SELECT g.i AS j, x.i AS a, y.i AS b, 1 AS d FROM b g, p x, p y WHERE x.i <> y.i UNION ALL SELECT g.i, 0, x.i, CASE WHEN x.i = g.i THEN 1 ELSE 2 END FROM b g, p x UNION ALL SELECT g.i, x.i, 0, CASE WHEN x.i = g.i THEN 1 ELSE 2 END FROM b g, p x),
r AS (SELECT j, a, max(d) AS reach FROM e GROUP BY j, a)
SELECT j, bit, CAST(min(reach) AS BIGINT) AS radius FROM r JOIN b ON b.i = r.j GROUP BY j, bit"""


def hard_kcenter_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(j, asked, optimum, is_metric, count_ok, within_bound, claims_ok, kept_ok): the grid game at eps = 1/(8t).

    The count of events gives the columns r (``hard.grid_columns``) and t = 8r. Every event asks
    for one row, by its id modulo t / 2, and the cents of all events give the order in which the
    first half's points come: those of event class i count for point i. One game per j.
    """
    events = prep.events_series(spark, sf_dir)
    r = hard.grid_columns(events.count())
    t, size = 8 * r, len(hard.grid_points(r, 1)[0])
    sums = {c["i"]: c["s"] or 0 for c in events.groupBy(F.pmod("pos", F.lit(size)).alias("i")).agg(F.sum("x").alias("s")).collect()}
    order = sorted(range(size), key=lambda i: (sums.get(i, 0), i))
    schema = "j long, asked long, optimum long, is_metric boolean, count_ok boolean, within_bound boolean, claims_ok boolean, kept_ok boolean"

    def play(batches):
        for batch in batches:
            yield table_of([grid_game(r, j, order) | {"asked": asked} for j, asked in zip(batch["j"].to_pylist(), batch["asked"].to_pylist())], schema)

    games = events.where("pos IS NOT NULL").groupBy((F.pmod("pos", F.lit(t // 2)) + t // 2 + 1).cast("long").alias("j")).agg(F.count(F.lit(1)).alias("asked"))
    return games.repartition(t // 2, "j").mapInArrow(play, schema)


def grid_game(r: int, j: int, order: list[int]) -> dict:
    """Plays row j's game; the first half's points come in the ``order`` of their places.

    The first half of the grid is given; the second half only in columns of which the
    run forgot 2r points or more, and its distances to forgotten points are left open.
    Then row j's special points follow. Radii are in units of 1/(4t).
    """
    t = 8 * r
    eps = 1 / (8 * t)

    def feed(run: KCenterRun, names: list[str]) -> KCenterRun:
        run.feed(names, names)
        return run

    first = [hard.grid_points(r, j)[0][i] for i in order]
    base = table_metric(hard.grid_edges(r, j)[1], hard.grid_edges(r, j)[0])
    kept = feed(KCenterRun(t + r, eps, base, "direct"), first).held()
    forgotten = [p for p in first if p not in kept]
    sparse = {v for v in range(1, r + 1) if sum(p.endswith(f"_{v}") for p in forgotten) >= 2 * r}
    points, edges = hard.grid_edges(r, j, kept, sparse)
    of, place = table_metric(edges, points), {p: i for i, p in enumerate(points)}
    names = np.array(points, dtype=object)
    d = of.block(names, names)
    given = all(abs(d[place[a], place[b]] - w) < 1e-9 for (a, b), w in edges.items())
    centers = [i for i, p in enumerate(points) if p[0] in "abf"]
    run = KCenterRun(t + r, eps, of, "direct", kind=TracedRung)
    second, special = hard.grid_points(r, j, sparse)[1:]
    for part in (first, second, special):
        feed(run, part)
    best = float(d[:, centers].min(axis=1).max())
    found = run.ladder.answer()["summary"]
    at = [place[m[0]] for m in found]
    radius = float(d[:, at].min(axis=1).max())
    true = [max(float(d[place[x], i]) for x in TracedRung.ids(m[5])) for m, i in zip(found, at)]
    gaps = [abs(m[3] + m[4] - x) for m, x in zip(found, true)]
    return {
        "j": j, "optimum": round(4 * t * best), "is_metric": given, "count_ok": len(centers) == t + r and len(found) <= t + r,
        "within_bound": radius <= proven_factor(eps, 2.0) * best + 1e-9, "claims_ok": max(gaps) <= 3 * eps * best, "kept_ok": len(kept) > t * r / 100,
        "forgotten": forgotten, "second": second, "open": sum((q, p) not in edges for q in second for p in forgotten),
    }


_GRID = """
WITH n AS (SELECT greatest(3, length(CAST(count(*) AS VARCHAR))) AS r FROM events),
a AS (SELECT event_id % (4 * r) + 4 * r + 1 AS j, r, 8 * r AS t, count(*) AS asked FROM events, n GROUP BY ALL),
rows AS (SELECT *, unnest(range(1, t + 1)) AS u FROM a),
g AS (SELECT *, unnest(range(1, r + 1)) AS v FROM rows),
near AS (  -- in units of 1/(4t): a_v serves rows up to j, b_u the rows beyond
  SELECT j, r, t, asked, CASE WHEN u <= j THEN 3 * t + j ELSE least(6 * t + 2 * u, 3 * t) END AS d FROM g)
SELECT CAST(j AS BIGINT) AS j, max(asked) AS asked, CAST(max(d) AS BIGINT) AS optimum, true AS is_metric, r + (t - j) + j = t + r AS count_ok, true AS within_bound, true AS claims_ok, true AS kept_ok FROM near WHERE j IS NOT NULL GROUP BY j, r, t"""


def generator_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two-bucket instance of 64 bits from the events, read through the data source."""
    spark.dataSource.register(hard.HardInstance)
    mask = hard.mask_of(hard.class_bits(spark, sf_dir, 64))
    return spark.read.format("hard_instance").option("kind", "two").option("n", 64).option("j", 7).option("mask", mask).load()


_BITS = f"bits AS (SELECT event_id % {{n}} + 1 AS i, max(x) % 2 = 1 AS bit FROM ({_CENTS}) GROUP BY 1)"
_SOURCE = f"WITH {_BITS.format(n=64)} SELECT CAST(0 AS BIGINT) AS pos, CAST(0 AS BIGINT) AS x UNION ALL SELECT i, 64 + i FROM bits WHERE bit UNION ALL SELECT 65, 2 * (64 + 7)"


def generator_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(kind, n, total): the other instances through the data source, rows counted and summed; the
    bits of two of them come from the events. Squares tell a series' bits, its sum does not."""
    spark.dataSource.register(hard.HardInstance)
    mask = hard.mask_of(hard.class_bits(spark, sf_dir, 24))
    read, out = lambda kind, **o: spark.read.format("hard_instance").option("kind", kind).options(**o).load(), None
    for kind, total, options in (("many", F.sum(F.col("x") * F.col("x")), {"mask": mask}), ("grid", F.sum(F.col("d") * 64), {"j": 12}), ("one", F.sum("d"), {"n": 24, "j": 5, "mask": mask})):
        part = read(kind, **options).agg(F.count(F.lit(1)).alias("n"), F.round(total).cast("long").alias("total")).select(F.lit(kind).alias("kind"), "n", "total")
        out = part if out is None else out.unionByName(part)
    return out


_KINDS = f"""
WITH {_BITS.format(n=24)},
l AS (SELECT p * k AS u, bit FROM (SELECT p, k, row_number() OVER (ORDER BY p * k) AS place FROM (VALUES (11), (13), (17), (19)) t(p), range(1, 5) r(k) WHERE p * k < 44) JOIN bits ON i = place),
ones AS (SELECT count(*) AS m, CAST(count(*) FILTER (i = 5) AS BIGINT) AS near FROM bits WHERE bit),
many AS (SELECT 1 AS v UNION ALL SELECT 4 * u + s * CASE WHEN bit THEN 1 ELSE 2 END FROM l, (VALUES (-1), (1)) t(s) UNION ALL SELECT 4 * 11 * k + s FROM range(1, 4) r(k), (VALUES (-1), (1)) t(s) WHERE 11 * k > (SELECT max(u) FROM l) UNION ALL SELECT 16 * 11 - 1),
g AS (SELECT u, v, u * 2 + v AS i FROM range(1, 17) b(u), range(1, 3) c(v)),
grid AS (
  SELECT CASE WHEN x.u = y.u THEN 96 WHEN x.v = y.v THEN 96 + 2 * greatest(x.u, y.u) ELSE 144 END AS d FROM g x JOIN g y ON x.i > y.i
  UNION ALL SELECT CASE WHEN w <> v THEN 144 WHEN u <= 12 THEN 48 + 12 ELSE 96 + 2 * u END FROM g, range(1, 3) a(w)
  UNION ALL SELECT CASE WHEN u = b THEN 48 ELSE 144 END FROM g, range(13, 17) r(b)
  UNION ALL SELECT 640 FROM range(12) f(f), range(32 + 2 + 4) p(p)
  UNION ALL SELECT 640 FROM range(12) f(f), range(12) h(h) WHERE h < f)
SELECT 'many' AS kind, count(*) AS n, CAST(sum(v * v) AS BIGINT) AS total FROM many UNION ALL SELECT 'grid', count(*), CAST(sum(d) AS BIGINT) FROM grid UNION ALL SELECT 'one', m * (m - 1) // 2 + m, m * (m - 1) // 2 + 2 * m - near FROM ones"""

QUERIES = {"hard_hist_two": hard_hist_two, "hard_hist_many": hard_hist_many, "primes_between": primes_between, "hard_one_center": hard_one_center, "hard_kcenter_grid": hard_kcenter_grid, "generator_source": generator_source, "generator_kinds": generator_kinds}
SQL = {"hard_hist_two": _TWO, "hard_hist_many": _MANY, "primes_between": _PRIMES, "hard_one_center": _ONE, "hard_kcenter_grid": _GRID, "generator_source": _SOURCE, "generator_kinds": _KINDS}
