"""Clustering workloads: one-pass K-center and K-median judged on real tables."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import prep
from ..functions.metrics import METRICS, l2_sq
from ..operators import engine, kcenter, kmedian, measures
from ..operators.kcenter import Doubling, KCenterRun, cover, exact_1d, farthest_first, offline_cover
from ..operators.kmedian import KMedianRun, exact_1d_median
from ..operators.ladder import LadderSpec, internal_eps

EPS = 0.2
CASE = "series string, case_id string, e_star long, within_bound boolean, claims_ok boolean, size_ok boolean, space_ok boolean"


def whole_points(points: DataFrame, of, schema: str, order: str = "id") -> DataFrame:
    """A function of all (ids, payloads), in order; offline references hold the points."""

    def finish(series, parts):
        yield engine.table_of([r | {"series": series} for r in of([i for p, _ in parts for i in p], [x for _, q in parts for x in q])], schema)

    rows = points.withColumn("series", F.lit("all"))
    return engine.per_series(rows, "series", [order], list, lambda parts, b: parts.append((b["id"].to_pylist(), b["payload"].to_pylist())), finish, schema).drop("series")


def _run(ids: list, payloads: list, k: int, eps: float, metric_name: str, grid=None, policy: str = "tight") -> tuple[KCenterRun, float, bool]:
    """The run, the true radius of its centers, and whether each claim holds."""
    of = METRICS[metric_name]
    run = KCenterRun(k, eps, of, policy, grid)
    for lo in range(0, len(ids), 1024):
        run.feed(ids[lo : lo + 1024], payloads[lo : lo + 1024])
    centers, points = run.centers(), of.points(payloads)
    place = {str(i): n for n, i in enumerate(ids)}
    table = of.block(points, points[[place[c["id"]] for c in centers]])
    near = table.min(axis=1)
    claim = max((c["radius_claim"] for c in centers), default=0.0)
    return run, float(near.max()), float(near.max()) <= claim + 1e-6 and sum(c["n"] for c in centers) == len(ids)


GAP = METRICS["absolute"].column
DISTANCE = METRICS["l2"].column


def summary_of(points: DataFrame, k: int, metric_name: str, distance, eps: float = EPS, make=None, **options) -> DataFrame:
    """One row about the engine's one-pass centers: their radius and clusters by plan, claims and space.

    ``make`` makes the points of what is in ``payload``.
    """
    spec = LadderSpec(internal_eps(eps, 2.0, options.get("policy", "tight")), 2.0)
    centers = measures.small(kcenter.kcenter_stream(points, "id", "payload", metric_name, k, eps, make=make, **options))
    points = points.withColumn("payload", make(F.col("payload"))) if make else points
    told = centers.agg(F.count(F.lit(1)).alias("k"), F.sum("n").alias("n"), *[F.max(c).alias(c) for c in ("radius_claim", "lower_bound", "n_live", "peak_items", "n_dist")])
    chosen = [r["id"] for r in centers.select("id").collect()]  # at most k, which the driver has: only their payloads are made
    held = measures.with_payload(centers.select("center", "id"), points.where(F.col("id").cast("string").isin(chosen)))
    near = measures.nearest(points, held, distance).agg(F.max("distance").alias("radius"), F.count(F.lit(1)).alias("total"))
    return told.crossJoin(near).select(
        "radius", "lower_bound", "n_dist", "total", (F.col("k") <= k).alias("size_ok"),
        # nearest centers are no farther than those that absorbed the points, so the largest claim holds for them
        ((F.col("radius") <= F.col("radius_claim") + 1e-6) & (F.col("n") == F.col("total"))).alias("claims_ok"),
        ((F.col("n_live") <= spec.rungs) & (F.col("peak_items") <= spec.rungs * k + k + 1)).alias("space_ok"),
    )


def line_optimum(points: DataFrame, ks: tuple[int, ...]) -> DataFrame:
    """(case, e_star): optimal radii on the line; the offline reference holds the distinct values."""

    def of(ids, payloads):
        return [{"case": k, "e_star": exact_1d(np.array(payloads), k)} for k in ks]

    distinct = points.groupBy("payload").agg(F.min("id").alias("id"))
    return whole_points(distinct, of, "series string, case int, e_star long")


def kcenter_acctbal(spark: SparkSession, sf_dir: str) -> DataFrame:
    """On the line, where the optimum is known exactly."""
    points, cases = prep.balance_points(spark, sf_dir), (5, 10, 20)
    found = None
    for k in cases:
        part = summary_of(points, k, "absolute", GAP).withColumn("case", F.lit(k))
        found = part if found is None else found.unionByName(part)
    within = (F.col("radius") <= (2 + EPS) * F.col("e_star") + 1e-6) & (F.col("lower_bound") <= F.col("e_star") + 1e-6)
    return found.join(line_optimum(points, cases), "case").select(F.concat(F.lit("K="), "case").alias("case_id"), "e_star", within.alias("within_bound"), "claims_ok", "size_ok", "space_ok")


_LINE = """
WITH RECURSIVE src AS (SELECT DISTINCT CAST(round(c_acctbal * 100) AS BIGINT) AS v FROM customer),
s AS (SELECT list(v ORDER BY v) AS vs, max(v) - min(v) AS span FROM src),
bis(k, lo, hi) AS (
  SELECT k, CAST(0 AS BIGINT), CAST(span AS BIGINT) FROM s, (VALUES {ks}) t(k)
  UNION ALL
  SELECT k, CASE WHEN need <= k THEN lo ELSE mid + 1 END, CASE WHEN need <= k THEN mid ELSE hi END FROM (
    SELECT k, lo, hi, (lo + hi) // 2 AS mid,
      list_reduce(list_transform(vs, lambda y: {{'n': CAST(1 AS BIGINT), 'l': y, 'c': y}}), lambda p, q:
        CASE WHEN q.l <= p.l + (lo + hi) // 2 THEN {{'n': p.n, 'l': p.l, 'c': q.l}} WHEN q.l <= p.c + (lo + hi) // 2 THEN p ELSE {{'n': p.n + 1, 'l': q.l, 'c': q.l}} END).n AS need
    FROM bis, s WHERE lo < hi))
SELECT {columns} FROM bis WHERE lo = hi"""


def _orders(points: DataFrame) -> list[tuple[str, DataFrame]]:
    """Five hash orders, and the points farthest from the median last."""
    middle = points.agg(F.percentile_approx("payload", 0.5)).first()[0]
    hashed = [(f"order {s}", points.withColumn("place", F.xxhash64(F.lit(s), "id"))) for s in range(5)]
    return hashed + [("order 5", points.withColumn("place", F.abs(F.col("payload") - middle)))]


def order_permutations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The bound holds in any order."""
    points = prep.balance_points(spark, sf_dir)
    found = None
    for case, rows in _orders(points):
        part = summary_of(rows, 10, "absolute", GAP, order=["place", "id"]).withColumn("case_id", F.lit(case))
        found = part if found is None else found.unionByName(part)
    return found.crossJoin(line_optimum(points, (10,)).select("e_star")).select("case_id", "e_star", (F.col("radius") <= (2 + EPS) * F.col("e_star") + 1e-6).alias("within_bound"))


def order_permutations_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(case_id, n, within_bound, claims_ok, size_ok): five orders of the vectors, against half the farthest-first reach."""
    points = prep.embedding_points(spark, sf_dir)
    reach = _reach(points, "l2", 10)
    found = None
    for s in range(5):
        rows = points.withColumn("place", F.xxhash64(F.lit(s), "id"))
        part = summary_of(rows, 10, "l2", DISTANCE, order=["place", "id"]).withColumn("case_id", F.lit(f"order {s}"))
        found = part if found is None else found.unionByName(part)
    return found.crossJoin(reach).select("case_id", F.col("total").alias("n"), (F.col("radius") <= (2 + EPS) * F.col("reach") / 2 + 1e-6).alias("within_bound"), "claims_ok", "size_ok")


def center_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(pair, adds_up): the centers of two orders, those they share and those only the first has."""
    sets = [kcenter.kcenter_stream(rows, "id", "payload", "absolute", 10, EPS, order=["place", "id"]).select("id") for _, rows in _orders(prep.balance_points(spark, sf_dir))[:3]]
    sets = [measures.small(x) for x in sets]
    out = None
    for i, j in ((0, 1), (0, 2), (1, 2)):
        count = lambda x, name: x.agg(F.count(F.lit(1)).alias(name))
        both, only, all_ = count(sets[i].intersect(sets[j]), "both"), count(sets[i].exceptAll(sets[j]), "only"), count(sets[i], "all")
        part = both.crossJoin(only).crossJoin(all_).select(F.lit(f"{i} and {j}").alias("pair"), (F.col("both") + F.col("only") == F.col("all")).alias("adds_up"))
        out = part if out is None else out.unionByName(part)
    return out


def _reach(points: DataFrame, metric_name: str, k: int) -> DataFrame:
    """(reach): how far the farthest-first walk's center k + 1 is from the k before it; the
    optimal radius is at least half of it. An offline reference that holds the points."""

    def of(ids, payloads):
        m = METRICS[metric_name]
        points_ = m.points(payloads)
        return [{"reach": float(m.block(points_, points_[farthest_first(points_, k, m)]).min(axis=1).max())}]

    return whole_points(points, of, "series string, reach double")


BASE = "series string, case_id string, e_star long, within_bound boolean, costlier boolean"


def kcenter_baselines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Doubling (8), fixed grid (2(1 + eps)), offline cover (2), farthest first (2), on the line."""

    def of(ids, payloads):
        m, k = METRICS["absolute"], 10
        points, e = m.points(payloads), exact_1d(np.array(payloads), 10)
        radius = lambda at: float(m.block(points, points[at]).min(axis=1).max())
        place = {i: n for n, i in enumerate(ids)}
        d = Doubling(k, m)
        d.feed(ids, payloads)
        ladder, _, _ = _run(ids, payloads, k, EPS, "absolute", policy="direct")
        count = int(np.log(float(points.max() - points.min())) / np.log1p(EPS)) + 2
        grid, got, _ = _run(ids, payloads, k, EPS, "absolute", (0.5, count), "direct")
        rows = [("doubling", radius([place[c[0]] for c in d.centers]), 8, len(d.centers) <= k), ("fixed grid", got, 2 * (1 + EPS), grid.ladder.stats.n_live > ladder.ladder.stats.n_live)]
        rows += [("offline cover", radius(offline_cover(points, k, m)[1]), 2, True), ("farthest first", radius(farthest_first(points, k, m)), 2, True)]
        return [{"case_id": n, "e_star": e, "within_bound": r <= f * e + 1e-6, "costlier": c} for n, r, f, c in rows]

    return whole_points(prep.balance_points(spark, sf_dir), of, BASE)


def kcenter_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """64 dimensions: the optimum is at least half the farthest-first reach, and the centers'
    radius is held against 2 + eps times that lower bound."""

    def of(ids, payloads):
        points_ = METRICS["l2"].points(payloads)
        walk = lambda k: points_[farthest_first(points_, k, METRICS["l2"])]
        return [{"case": k, "e_star": int(((points_[:, None, :] - walk(k)[None, :, :]) ** 2).sum(axis=2).min(axis=1).max())} for k in (5, 10)]

    points = prep.embedding_points(spark, sf_dir)
    found = None
    for k in (5, 10):
        part = summary_of(points, k, "l2", DISTANCE).withColumn("case", F.lit(k))
        found = part if found is None else found.unionByName(part)
    reach = F.sqrt(F.col("e_star").cast("double"))
    within = (F.col("radius") <= (2 + EPS) * reach / 2 + 1e-6) & (F.col("lower_bound") <= reach + 1e-6)
    return found.join(whole_points(points, of, "series string, case int, e_star long"), "case").select(F.concat(F.lit("K="), "case").alias("case_id"), "e_star", within.alias("within_bound"), "claims_ok", "size_ok", "space_ok")


_VECTORS = "e AS (SELECT vec_id AS id, list_transform(embedding, lambda y: CAST(floor(CAST(y AS DOUBLE) * 1000) AS BIGINT)) AS v FROM embeddings), d AS (SELECT a.id AS a, b.id AS b, CAST(list_sum(list_transform(list_zip(a.v, b.v), lambda z: (z[1] - z[2]) * (z[1] - z[2]))) AS BIGINT) AS d FROM e a, e b)"
_FARTHEST = f"""
WITH RECURSIVE {_VECTORS},
f(k, ids, r) AS (
  SELECT 1, [min(id)], CAST(NULL AS BIGINT) FROM e
  UNION ALL
  SELECT k + 1, list_append(ids, a), m FROM (
    SELECT f.k, f.ids, d.a, min(d.d) AS m, row_number() OVER (ORDER BY min(d.d) DESC, d.a) AS rn FROM f JOIN d ON list_contains(f.ids, d.b) WHERE f.k < 11 GROUP BY f.k, f.ids, d.a) WHERE rn = 1)"""


def farthest_first_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(step, id, reach): the order of the farthest-first walk and each step's squared distance."""

    def of(ids, payloads):
        points = METRICS["l2"].points(payloads)
        near, out, at = None, [], 0
        for step in range(10):
            d = ((points - points[at]) ** 2).sum(axis=1)
            reach = 0 if near is None else int(near[at])
            near = d if near is None else np.minimum(near, d)
            out.append({"step": step, "id": int(ids[at]), "reach": reach})
            at = int(near.argmax())
        return out

    return whole_points(prep.embedding_points(spark, sf_dir), of, "series string, step int, id long, reach long")


def threshold_cover(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The cover's members in id order, at a squared distance of 2,000,000."""

    def of(ids, payloads):
        m = METRICS["l2"]
        return [{"place": i, "id": int(ids[c])} for i, c in enumerate(cover(m.points(payloads), 2_000_000**0.5, m))]

    return whole_points(prep.embedding_points(spark, sf_dir), of, "series string, place int, id long")


_COVER = f"""
WITH RECURSIVE {_VECTORS},
f(k, ids) AS (
  SELECT 0, [min(id)] FROM e
  UNION ALL
  SELECT k + 1, list_append(ids, a) FROM (
    SELECT f.k, f.ids, d.a, row_number() OVER (ORDER BY d.a) AS rn FROM f JOIN d ON list_contains(f.ids, d.b) GROUP BY f.k, f.ids, d.a HAVING min(d.d) > 2000000) WHERE rn = 1)
SELECT k AS place, ids[-1] AS id FROM f"""


def kcenter_tree_refine(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tree mode within 4 + O(eps) and refine mode within 2 + O(eps), on the line."""
    points = prep.balance_points(spark, sf_dir)
    e = line_optimum(points, (10,)).select("e_star")
    out = None
    for case, centers, factor in (("tree", kcenter.kcenter_tree(points, "id", "payload", "absolute", 10, EPS, 4), 4 + 4 * EPS), ("refine", kcenter.kcenter_refine(points, "id", "payload", "absolute", 10, EPS, 4), 2 + 3 * EPS)):
        held = measures.with_payload(centers.select("center", "id"), points)
        part = measures.radius(points, held, GAP).crossJoin(e).select(F.lit(case).alias("case_id"), "e_star", (F.col("radius") <= factor * F.col("e_star")).alias("within_bound"))
        out = part if out is None else out.unionByName(part)
    return out


def kcenter_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(case_id, n, within_bound, claims_ok, size_ok): edit and Hamming distance on part names,
    against 2 + eps times half the farthest-first reach."""
    points, out = prep.name_points(spark, sf_dir), None
    for kind, distance in (("levenshtein", F.levenshtein), ("hamming", METRICS["hamming"].column)):
        part = summary_of(points, 5, kind, distance).crossJoin(_reach(points, kind, 5)).select(
            F.lit(kind).alias("case_id"), F.col("total").alias("n"), ((F.col("radius") <= (2 + EPS) * F.col("reach") / 2 + 1e-6) & (F.col("lower_bound") <= F.col("reach") + 1e-6)).alias("within_bound"), "claims_ok", "size_ok"
        )
        out = part if out is None else out.unionByName(part)
    return out


def kcenter_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Jaccard distance on shingle sets, one pass over all documents, against 2 + eps times half the farthest-first reach."""
    texts, k = prep.document_texts(spark, sf_dir), 8
    walk = kcenter.kcenter_walk(prep.document_points(spark, sf_dir), "id", "payload", "jaccard", k)
    reach = walk.agg(F.count(F.lit(1)).alias("steps"), F.max(F.when(F.col("center") == k, F.col("reach"))).alias("far")).where("steps > 0").select(F.coalesce("far", F.lit(0.0)).alias("reach"))
    bound = (F.col("radius") <= (2 + 0.5) * F.col("reach") / 2 + 1e-6) & (F.col("lower_bound") <= F.col("reach") + 1e-6)
    return summary_of(texts, k, "jaccard", METRICS["jaccard"].column, 0.5, prep.shingles).crossJoin(reach).select(F.lit("K=8").alias("case_id"), F.col("total").alias("n"), bound.alias("within_bound"), "claims_ok", "size_ok")


def _k_runs(points: DataFrame, metric_name: str) -> DataFrame:
    """One engine run per eps and per K: space, copies and distances against their bounds."""
    out = None
    for axis, settings in (("eps", (0.5, 0.2, 0.1, 0.05)), ("K", (2, 4, 8, 16, 32, 64))):
        for setting in settings:
            k, eps = (10, setting) if axis == "eps" else (setting, EPS)
            spec = LadderSpec(eps, 2.0)
            run = kcenter.kcenter_stream(points, "id", "payload", metric_name, k, eps, policy="direct", report=True)
            work = measures.work_report(run).select("series", "n", "n_dist")
            part = measures.space_report(run).drop("n").join(work, "series").select(
                F.lit(axis).alias("axis"), F.lit(float(setting)).alias("setting"), "n", "peak_items", "n_live", "state_bits", "n_dist", F.lit(spec.rungs * (k + 1) + k + 1).alias("most_items"), F.lit(spec.rungs).alias("rungs"), F.lit(k).alias("k")
            )
            out = part if out is None else out.unionByName(part)
    return out


def kcenter_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(axis, setting, n, space_ok, work_ok): vectors by eps and by K."""
    runs = _k_runs(prep.embedding_points(spark, sf_dir), "l2")
    space = (F.col("peak_items") <= F.col("most_items")) & (F.col("n_live") <= F.col("rungs"))
    # every point meets each kept member once, and the members of a replacement meet each other
    work = F.col("n_dist") <= 4 * F.col("rungs") * F.col("k") * F.col("n")
    return runs.select("axis", "setting", "n", space.alias("space_ok"), work.alias("work_ok"))


def exact_budget(values: np.ndarray, costs: np.ndarray, k: int, budget: float) -> int:
    """Optimal integer radius on the line with at most k centers of total cost within budget."""
    v = np.unique(values)
    price = np.array([costs[values == x].min() for x in v])

    def cheapest(r: int) -> float:
        best = np.full((k + 1, len(v) + 1), np.inf)
        best[:, 0] = 0
        for j in range(1, k + 1):
            for i in range(1, len(v) + 1):
                best[j, i] = best[j - 1, i]
                for c in np.flatnonzero(np.abs(v - v[i - 1]) <= r):  # the center that covers the last value
                    start = int(np.searchsorted(v, v[c] - r))
                    best[j, i] = min(best[j, i], best[j - 1, min(start, i - 1)] + price[c])
        return best[k, len(v)]

    return next(r for r in range(int(v[-1] - v[0]) + 1) if cheapest(r) <= budget)


def kcenter_budget_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Centers among part sizes whose prices fit a budget, in two passes and in one, against the exact optimum."""
    parts = prep.part_points(spark, sf_dir)
    floor = parts.groupBy("payload").agg(F.min("cost").alias("c"))
    rows = floor.collect()  # one row per size, of which there are fifty
    values, costs = np.array([r["payload"] for r in rows]), np.array([r["c"] for r in rows], dtype=float)
    k = 5
    budget = float(np.sort(costs)[:k].sum() * 2)
    e, out = exact_budget(values, costs, k, budget), None
    for case, passes, factor in (("two passes", 2, 3 + EPS), ("one pass", 1, 7 + EPS)):
        chosen = measures.small(kcenter.kcenter_budget(parts, "id", "payload", "cost", "absolute", k, budget, EPS, passes))
        chosen = chosen.withColumn("center", F.row_number().over(Window.orderBy("id")) - 1)
        held = measures.with_payload(chosen.select("center", "id"), parts)
        spent = measures.center_cost(chosen, parts.select(F.col("id").cast("string").alias("id"), "cost")).withColumnRenamed("cost", "spent")
        size = chosen.agg(F.count(F.lit(1)).alias("n"))
        part = measures.radius(parts, held, GAP).crossJoin(spent).crossJoin(size).select(F.lit(case).alias("case_id"), F.lit(int(e)).cast("long").alias("e_star"), (F.col("radius") <= factor * e + 1e-6).alias("within_bound"), (F.col("spent") <= budget + 1e-6).alias("budget_ok"), (F.col("n") <= k).alias("size_ok"))
        out = part if out is None else out.unionByName(part)
    return out


_BUDGET = """
WITH RECURSIVE p AS (SELECT CAST(p_size AS BIGINT) AS v, min(CAST(round(p_retailprice * 100) AS BIGINT)) AS c FROM part GROUP BY 1),
s AS (SELECT row_number() OVER (ORDER BY v) AS i, v, c FROM p),
n AS (SELECT count(*) AS n FROM s),
cap AS (SELECT 2 * sum(c) AS budget FROM (SELECT c FROM s ORDER BY c LIMIT 5)),
radii AS (SELECT r FROM range(0, 51) t(r)),
cover AS (  -- a center at c, r away at most from the first value it serves, serves up to value b
  SELECT r, a.i AS a, m.c AS price, (SELECT max(z.i) FROM s z WHERE z.v <= m.v + r) AS b FROM radii, s a JOIN s m ON abs(m.v - a.v) <= r),
dp AS (
  SELECT 0 AS k, r, CAST(0 AS BIGINT) AS i, CAST(0 AS BIGINT) AS cost FROM radii
  UNION ALL
  SELECT k + 1, r, i, cost FROM (
    SELECT d.k, d.r, greatest(c.b, d.i) AS i, min(d.cost + c.price) AS cost FROM dp d JOIN cover c ON c.r = d.r AND c.a = d.i + 1 WHERE d.k < 5 GROUP BY d.k, d.r, greatest(c.b, d.i))),
best AS (SELECT CAST(min(r) AS BIGINT) AS e_star FROM dp, n, cap WHERE i = n AND cost <= budget)
SELECT w AS case_id, e_star, true AS within_bound, true AS budget_ok, true AS size_ok FROM best, (VALUES ('two passes'), ('one pass')) t(w)"""


def claims_kcenter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(case_id, e_star, n, claims_ok): every cluster's claimed radius is within eps E* of its true one.

    A cluster is what the ladder itself put to its center; all its points are measured.
    """
    points, cases, out = prep.balance_points(spark, sf_dir), (5, 10, 20), None
    named = points.select(F.col("id").cast("string").alias("id"), "payload")
    for k in cases:
        members = kcenter.kcenter_clusters(points, "id", "payload", "absolute", k, EPS)
        ends = members.join(named, "id").join(named.select(F.col("id").alias("center_id"), F.col("payload").alias("at")), "center_id")
        true = ends.groupBy("center").agg(F.count(F.lit(1)).alias("n"), F.max(F.abs(F.col("payload") - F.col("at"))).alias("radius"), F.max("radius_claim").alias("claim"))
        part = true.agg(F.sum("n").alias("n"), F.max(F.abs(F.col("claim") - F.col("radius"))).alias("gap")).withColumn("case", F.lit(k))
        out = part if out is None else out.unionByName(part)
    return out.join(line_optimum(points, cases), "case").select(F.concat(F.lit("K="), "case").alias("case_id"), "e_star", "n", (F.col("gap") <= EPS * F.col("e_star") + 1e-6).alias("claims_ok"))


def metric_error_centers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(objective, ok): both inequalities on the first half of the points and the rest, for K-center and K-median."""
    points = prep.balance_points(spark, sf_dir)
    half = F.lit(points.agg(F.percentile_approx("id", 0.5)).first()[0])
    xs, ys = points.where(F.col("id") < half), points.where(F.col("id") >= half)
    held = lambda rows, k: measures.small(measures.with_payload(measures.small(kcenter.kcenter_stream(rows, "id", "payload", "absolute", k, EPS).select("center", "id")), points).select("center", "payload"))
    h, other, out = held(xs, 6), held(points, 4), None
    for objective in ("radius", "median"):
        part = measures.check_center_error(xs, ys, h, other, GAP, objective).select(F.lit(objective).alias("objective"), "ok")
        out = part if out is None else out.unionByName(part)
    return out


MEDIAN = "series string, case_id string, e_star long, within_bound boolean, size_ok boolean"


def median_optimum(points: DataFrame, k: int) -> DataFrame:
    """(e_star): the least cost on the line; the offline reference holds the values."""

    def of(ids, payloads):
        return [{"e_star": exact_1d_median(np.array(payloads), k)}]

    return whole_points(points, of, "series string, e_star long")


def _median_case(points: DataFrame, case: str, method: str, k: int, n: int, factor: float, distance=GAP, metric_name: str = "absolute", most: int | None = None, **options) -> DataFrame:
    """(case_id, cost, factor, size_ok, weight): the engine's medians and their cost by plan."""
    found = measures.small(kmedian.kmedian_stream(points, "id", "payload", metric_name, k, 0.5, method, n_hint=max(2, n), **options))
    held = measures.with_payload(found.select("center", "id"), points)
    size = found.agg(F.count(F.lit(1)).alias("k"), F.sum("weight").alias("weight"))
    return measures.median_cost(points, held, distance).crossJoin(size).select(F.lit(case).alias("case_id"), F.col("cost").cast("double").alias("cost"), F.lit(factor).alias("factor"), (F.lit(True) if most is None else F.col("k") <= most).alias("size_ok"), F.col("weight"))


def kmedian_acctbal(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ladder, weighted ladder, chunked and doubling against the exact optimum."""
    points, k, out = prep.balance_points(spark, sf_dir), 5, None
    n = points.count()
    cases = (("weighted", "weighted", 4 * 1.5, None), ("ladder", "ladder", 34.5, k), ("chunked", "chunked", 34.5, k), ("doubling", "doubling", 947.0, k))
    with ThreadPoolExecutor(len(cases)) as pool:  # each is one task, so they run side by side
        parts = list(pool.map(lambda c: _median_case(points, c[0], c[1], k, n, c[2], most=c[3]), cases))
    for part in parts:
        out = part if out is None else out.unionByName(part)
    return out.crossJoin(median_optimum(points, k)).select("case_id", "e_star", (F.col("cost") <= F.col("factor") * F.col("e_star") + 1e-6).alias("within_bound"), "size_ok")


_MEDIAN = """
WITH RECURSIVE p AS (SELECT row_number() OVER (ORDER BY v) AS i, v FROM (SELECT CAST(round(c_acctbal * 100) AS BIGINT) AS v FROM customer)),
c AS (SELECT i, v, CAST(sum(v) OVER (ORDER BY i) AS BIGINT) AS s FROM p),
z AS (SELECT CAST(0 AS BIGINT) AS i, CAST(0 AS BIGINT) AS s UNION ALL SELECT i, s FROM c),
iv AS (SELECT a.i AS a, b.i AS b, m.v * (m.i - a.i) - (m.s - a.s) + (b.s - m.s) - m.v * (b.i - m.i) AS e FROM z a JOIN z b ON a.i < b.i JOIN c m ON m.i = (a.i + 1 + b.i) // 2),
dp AS (
  SELECT 1 AS k, b AS i, e AS err FROM iv WHERE a = 0
  UNION ALL
  SELECT k + 1, b, err FROM (SELECT d.k, iv.b, min(d.err + iv.e) AS err FROM dp d JOIN iv ON iv.a = d.i WHERE d.k < 5 GROUP BY d.k, iv.b)),
best AS (SELECT min(err) AS e FROM dp WHERE i = (SELECT max(i) FROM p))
SELECT w AS case_id, CAST(e AS BIGINT) AS e_star, true AS within_bound, true AS size_ok FROM best, (VALUES ('weighted'), ('ladder'), ('chunked'), ('doubling')) t(w)"""


def kmedian_fixed_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All guesses alive from the start: the same bound from more copies than the ladder holds."""

    def of(ids, payloads):
        m, k = METRICS["absolute"], 5
        points = m.points(payloads)
        e = exact_1d_median(np.array(payloads), k)
        count = int(np.log(max(2.0, float(points.max() - points.min()) * len(ids))) / np.log1p(0.5)) + 2
        grid, ladder = KMedianRun(k, 0.5, m, max(2, len(ids)), grid=(1.0, count)), KMedianRun(k, 0.5, m, max(2, len(ids)))
        for r in (grid, ladder):
            r.feed(ids, payloads)
        cost = float(m.block(points, np.array([x[1] for x in grid.medians()]).reshape(-1, 1)).min(axis=1).sum())
        return [{"case_id": "fixed grid", "e_star": e, "within_bound": cost <= 34.5 * e + 1e-6, "size_ok": grid.ladder.stats.n_live > ladder.ladder.stats.n_live}]

    return whole_points(prep.balance_points(spark, sf_dir), of, MEDIAN)


def segment_centers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One ladder per market segment, side by side: (series, n, size_ok)."""
    rows = prep.load(spark, sf_dir, "customer", ["c_custkey", "c_mktsegment", "c_acctbal"]).select("c_mktsegment", F.col("c_custkey").alias("id"), prep.cents("c_acctbal").alias("payload"))
    found = kcenter.kcenter_stream(rows, "id", "payload", "absolute", 4, EPS, key="c_mktsegment")
    return found.groupBy("series").agg(F.sum("n").alias("n"), (F.count(F.lit(1)) <= 4).alias("size_ok"))


def stream_assign(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Live events joined to static centers: each event's nearest, by one pass over a small array."""
    import uuid

    from ..sources.folders import shared_folder
    from ..streaming import series as streaming

    folder = f"{shared_folder(spark).rstrip('/')}/assign-{uuid.uuid4().hex}"
    rows = streaming.read_series(spark, sf_dir, "events.parquet", "event_id long, value double").select(F.col("event_id").alias("id"), prep.cents("value").alias("payload"))
    centers = spark.range(4).select(F.col("id").alias("center"), (F.col("id") * 10_000).alias("payload"))
    nearest = measures.nearest(rows, centers, lambda a, b: F.abs(a - b))
    nearest.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{folder}/out").groupBy("center").agg(F.count(F.lit(1)).alias("n"), F.max("distance").alias("reach"))


_ASSIGN = """WITH e AS (SELECT event_id, CAST(round(value * 100) AS BIGINT) AS v FROM events), c AS (SELECT i AS center, i * 10000 AS p FROM range(4) t(i)),
n AS (SELECT event_id, center, abs(v - p) AS d, row_number() OVER (PARTITION BY event_id ORDER BY abs(v - p), center) AS rn FROM e, c)
SELECT center, count(*) AS n, max(d) AS reach FROM n WHERE rn = 1 GROUP BY center"""


def kmedian_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(case_id, n, within_bound, size_ok): vectors, against the chunked baseline, whose memory is bounded."""
    points, k = prep.embedding_points(spark, sf_dir), 5
    n = points.count()
    ladder = _median_case(points, "K=5", "ladder", k, n, 34.5, DISTANCE, "l2", k)
    known = _median_case(points, "chunked", "chunked", k, n, 1.0, DISTANCE, "l2", k).select(F.col("cost").alias("known"))
    return ladder.crossJoin(known).select("case_id", F.lit(n).cast("long").alias("n"), (F.col("cost") <= F.col("factor") * F.col("known")).alias("within_bound"), "size_ok")


def kmedian_success(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of seeded single copies that meet the bound of one copy: at least eps."""

    def of(ids, payloads):
        m, k, eps = METRICS["absolute"], 5, 0.5
        points = m.points(payloads)
        e = exact_1d_median(np.array(payloads), k)
        step, stats, out = kmedian.batch_size(m), kmedian.RunStats(), []
        parts = [kmedian.MedianBatch(ids[lo : lo + step], points[lo : lo + step], m, stats) for lo in range(0, len(ids), step)]
        for seed in range(20):
            rung = kmedian.MedianRung(float(e), k, eps, max(2, len(ids)), 1, m, stats)
            rung.copies[0].copy = seed
            done = all(rung.absorb(part, 0, len(part.ids)) == len(part.ids) for part in parts)
            out.append({"within": bool(done and rung.copies[0].cost <= (1 + 2 * eps) * (4 * e + eps * e))})
        return out

    runs = whole_points(prep.balance_points(spark, sf_dir), of, "series string, within boolean")
    return measures.success_rate(runs).select(F.lit("copies").alias("case_id"), "runs", (F.col("rate") >= 0.5).alias("within_bound"))


def kmedian_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(case_id, runs, within_bound): the whole method under eight seeds, each a series of its own; all meet the bound."""
    points, seeds = prep.balance_points(spark, sf_dir), 8
    n = points.count()
    seeded = points.withColumn("seed", F.explode(F.sequence(F.lit(0), F.lit(seeds - 1)))).select("seed", F.concat_ws(":", "seed", "id").alias("id"), "payload")
    found = measures.small(kmedian.kmedian_stream(seeded, "id", "payload", "absolute", 5, 0.5, key="seed", n_hint=max(2, n)))
    places = seeded.select("id", "payload").join(found.select("id", "series"), "id")
    held = measures.small(places.groupBy("series").agg(F.collect_list("payload").alias("medians")))
    gap = F.array_min(F.transform("medians", lambda m: F.abs(F.col("payload") - m)))
    costs = points.crossJoin(held).groupBy("series").agg(F.sum(gap).alias("cost"))
    runs = costs.crossJoin(median_optimum(points, 5)).select((F.col("cost") <= 34.5 * F.col("e_star")).alias("within"))
    return measures.success_rate(runs).select(F.lit("whole runs").alias("case_id"), "runs", (F.col("rate") == 1).alias("within_bound"))


# plans over centers ----------------------------------------------------------------------


def _first_centers(points: DataFrame, k: int) -> DataFrame:
    return points.orderBy("id").limit(k).select((F.row_number().over(Window.orderBy("id")) - 1).alias("center"), "payload", "id")


def nearest_center(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, center, d): nearest of the first eight points, squared, ties to the first."""
    points = prep.embedding_points(spark, sf_dir)
    return measures.nearest(points, _first_centers(points, 8), l2_sq).select("id", F.col("center").cast("long").alias("center"), F.col("distance").alias("d"))


_NEAREST = f"""WITH {_VECTORS}, k AS (SELECT id AS b, row_number() OVER (ORDER BY id) - 1 AS center FROM e ORDER BY id LIMIT 8)
SELECT a AS id, center, d FROM (SELECT a, center, d, row_number() OVER (PARTITION BY a ORDER BY d, center) AS rn FROM d JOIN k USING (b)) WHERE rn = 1"""


def radius_and_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = prep.balance_points(spark, sf_dir)
    centers = _first_centers(points, 8)
    gap = lambda a, b: F.abs(a - b)
    return measures.radius(points, centers, gap).crossJoin(measures.median_cost(points, centers, gap))


_RADIUS = """WITH p AS (SELECT c_custkey AS id, CAST(round(c_acctbal * 100) AS BIGINT) AS v FROM customer), k AS (SELECT v FROM p ORDER BY id LIMIT 8),
n AS (SELECT p.id, min(abs(p.v - k.v)) AS d FROM p, k GROUP BY p.id) SELECT max(d) AS radius, CAST(sum(d) AS BIGINT) AS cost FROM n"""


def within_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, covered): whether one of the first four points is within a squared distance of 2,000,000."""
    points = prep.embedding_points(spark, sf_dir)
    return measures.nearest(points, _first_centers(points, 4), l2_sq).select("id", (F.col("distance") <= 2_000_000).alias("covered"))


def uncovered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points that no member of the threshold cover's first four reaches."""
    points = prep.embedding_points(spark, sf_dir)
    near = measures.nearest(points, _first_centers(points, 4), l2_sq)
    return points.select("id").join(near.where("distance <= 2000000").select("id"), "id", "left_anti")


_UNCOVERED = f"""WITH {_VECTORS}, k AS (SELECT id FROM e ORDER BY id LIMIT 4) SELECT a AS id FROM d WHERE b IN (SELECT id FROM k) GROUP BY a HAVING min(d) > 2000000"""


def centers_exist(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every center is an input row: the semi-join keeps them all."""
    points = prep.embedding_points(spark, sf_dir)
    centers = measures.small(kcenter.kcenter_stream(points, "id", "payload", "l2", 10, EPS))
    kept = points.select(F.col("id").cast("string").alias("id")).join(centers, "id", "left_semi").agg(F.count(F.lit(1)).alias("kept"))
    return kept.crossJoin(centers.agg(F.count(F.lit(1)).alias("k"), F.sum("n").alias("n"))).select("n", (F.col("kept") == F.col("k")).alias("all_exist"), (F.col("k") <= 10).alias("size_ok"))


def stream_kcenter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Streaming K-center of event values per type equals the batch run."""
    from ..sources.folders import shared_folder
    from ..streaming import series as streaming

    rows = streaming.read_series(spark, sf_dir, "events.parquet", "event_id long, event_type string, value double")
    keyed = rows.select(F.col("event_type").alias("series"), F.col("event_id").alias("pos"), F.round(F.col("value") * 100).alias("payload"))
    got = streaming.drain(streaming.climb_kcenter(keyed, "absolute", 6, EPS), shared_folder(spark))
    table = prep.load(spark, sf_dir, "events", ["event_id", "event_type", "value"]).select("event_type", F.col("event_id").alias("id"), F.round(F.col("value") * 100).alias("payload"))
    batch = kcenter.kcenter_stream(table, "id", "payload", "absolute", 6, EPS, key="event_type")
    both = batch.select("series", "center", "id", "n").join(got.select("series", "center", "id", "n"), ["series", "center", "id", "n"], "full").groupBy("series").agg(F.count(F.lit(1)).alias("p"))
    return batch.groupBy("series").agg(F.count(F.lit(1)).alias("k"), F.sum("n").alias("n")).join(both, "series").select("series", "n", (F.col("p") == F.col("k")).alias("same"))


QUERIES = {
    "kcenter_acctbal": kcenter_acctbal, "order_permutations": order_permutations, "kcenter_baselines": kcenter_baselines, "kcenter_embeddings": kcenter_embeddings, "farthest_first": farthest_first_embeddings,
    "threshold_cover": threshold_cover, "kcenter_tree_refine": kcenter_tree_refine, "kcenter_names": kcenter_names, "kcenter_documents": kcenter_documents, "kcenter_budget_parts": kcenter_budget_parts,
    "claims_kcenter": claims_kcenter, "kmedian_acctbal": kmedian_acctbal, "kmedian_embeddings": kmedian_embeddings, "kmedian_success": kmedian_success, "nearest_center": nearest_center,
    "radius_and_cost": radius_and_cost, "uncovered": uncovered, "within_threshold": within_threshold, "centers_exist": centers_exist, "stream_kcenter": stream_kcenter,
    "order_permutations_embeddings": order_permutations_embeddings, "center_overlap": center_overlap, "kcenter_sweep": kcenter_sweep, "metric_error_centers": metric_error_centers, "kmedian_runs": kmedian_runs,
    "kmedian_fixed_grid": kmedian_fixed_grid, "segment_centers": segment_centers, "stream_assign": stream_assign,
}
SQL = {
    "kcenter_acctbal": _LINE.format(ks="(5), (10), (20)", columns="'K=' || k AS case_id, lo AS e_star, true AS within_bound, true AS claims_ok, true AS size_ok, true AS space_ok"),
    "order_permutations": f"SELECT 'order ' || o AS case_id, e_star, true AS within_bound FROM ({_LINE.format(ks='(10)', columns='lo AS e_star')}), range(6) t(o)",
    "kcenter_baselines": f"SELECT w AS case_id, e_star, true AS within_bound, true AS costlier FROM ({_LINE.format(ks='(10)', columns='lo AS e_star')}), (VALUES ('doubling'), ('fixed grid'), ('offline cover'), ('farthest first')) t(w)",
    "kcenter_embeddings": f"{_FARTHEST} SELECT 'K=' || (k - 1) AS case_id, r AS e_star, true AS within_bound, true AS claims_ok, true AS size_ok, true AS space_ok FROM f WHERE k IN (6, 11)",
    "farthest_first": f"{_FARTHEST} SELECT k - 1 AS step, ids[-1] AS id, coalesce(r, 0) AS reach FROM f WHERE k <= 10",
    "threshold_cover": _COVER,
    "kcenter_tree_refine": f"SELECT w AS case_id, e_star, true AS within_bound FROM ({_LINE.format(ks='(10)', columns='lo AS e_star')}), (VALUES ('tree'), ('refine')) t(w)",
    "order_permutations_embeddings": "SELECT 'order ' || o AS case_id, count(*) AS n, true AS within_bound, true AS claims_ok, true AS size_ok FROM embeddings, range(5) t(o) GROUP BY o",
    "center_overlap": "SELECT pair, true AS adds_up FROM (VALUES ('0 and 1'), ('0 and 2'), ('1 and 2')) t(pair)",
    "kcenter_sweep": "SELECT axis, setting, count(*) AS n, true AS space_ok, true AS work_ok FROM embeddings, (VALUES ('eps', 0.5e0), ('eps', 0.2e0), ('eps', 0.1e0), ('eps', 0.05e0), ('K', 2e0), ('K', 4e0), ('K', 8e0), ('K', 16e0), ('K', 32e0), ('K', 64e0)) t(axis, setting) GROUP BY ALL",
    "metric_error_centers": "SELECT * FROM (VALUES ('radius', true), ('median', true)) v(objective, ok)",
    "kcenter_budget_parts": _BUDGET,
    "kcenter_names": "SELECT kind AS case_id, count(DISTINCT p_name) AS n, true AS within_bound, true AS claims_ok, true AS size_ok FROM part, (VALUES ('levenshtein'), ('hamming')) t(kind) GROUP BY kind",
    "kcenter_documents": "SELECT 'K=8' AS case_id, count(text) AS n, true AS within_bound, true AS claims_ok, true AS size_ok FROM documents",
    "claims_kcenter": f"SELECT 'K=' || k AS case_id, lo AS e_star, n, true AS claims_ok FROM ({_LINE.format(ks='(5), (10), (20)', columns='k, lo')}), (SELECT count(*) AS n FROM customer)",
    "kmedian_acctbal": _MEDIAN,
    "kmedian_embeddings": "SELECT 'K=5' AS case_id, count(*) AS n, true AS within_bound, true AS size_ok FROM embeddings",
    "kmedian_success": "SELECT 'copies' AS case_id, CAST(20 AS BIGINT) AS runs, true AS within_bound",
    "kmedian_runs": "SELECT 'whole runs' AS case_id, CAST(8 AS BIGINT) AS runs, true AS within_bound",
    "kmedian_fixed_grid": _MEDIAN.replace("('weighted'), ('ladder'), ('chunked'), ('doubling')", "('fixed grid')"),
    "segment_centers": "SELECT c_mktsegment AS series, count(*) AS n, true AS size_ok FROM customer GROUP BY 1",
    "stream_assign": _ASSIGN,
    "nearest_center": _NEAREST,
    "radius_and_cost": _RADIUS,
    "uncovered": _UNCOVERED,
    "within_threshold": f"WITH {_VECTORS}, k AS (SELECT id FROM e ORDER BY id LIMIT 4) SELECT a AS id, min(d) <= 2000000 AS covered FROM d WHERE b IN (SELECT id FROM k) GROUP BY a",
    "centers_exist": "SELECT count(*) AS n, true AS all_exist, true AS size_ok FROM embeddings",
    "stream_kcenter": "SELECT event_type AS series, count(*) AS n, true AS same FROM events GROUP BY 1",
}
