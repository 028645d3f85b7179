"""Queries against DuckDB on the smallest tables."""

import datetime
import math

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from ladders.plans import clustering, hard, histograms, relational

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = {"kmedian_fixed_grid"}
QUERIES = {n: q for m in (histograms, clustering, hard, relational) for n, q in m.QUERIES.items()}
SQL = entry.oracle_sql()


def plain(v):
    if v is None or (isinstance(v, float) and math.isnan(v)):
        return None
    return v.isoformat()[:10] if isinstance(v, (datetime.date, datetime.datetime)) else float(v) if isinstance(v, (int, float)) and not isinstance(v, bool) else v


@pytest.fixture(scope="module")
def duck(small):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(set(QUERIES) - SLOW))
def test_query(spark, duck, small, name):
    df = entry.queries()[name](spark, small)
    rows = df.collect()
    if name not in SQL:
        assert rows
        for c in ("within_bound", "budget_ok", "size_ok", "optimum_ok", "is_metric", "radius_exists"):
            if c in df.columns:
                assert all(r[c] for r in rows), rows
        return
    found = duck.execute(SQL[name])
    names = [d[0] for d in found.description]
    assert sorted(names) == sorted(df.columns)
    order = sorted(names)
    got = sorted(repr([plain(r[c]) for c in order]) for r in rows)
    want = sorted(repr([plain(r[names.index(c)]) for c in order]) for r in found.fetchall())
    assert got == want


def test_entry(spark):
    assert entry.entry(spark).count() == 3


def test_space_does_not_follow_magnitude(spark, small):
    rows = {r["setting"]: r for r in histograms.magnitude_sweep(spark, small).collect()}
    assert rows[12.0]["peak_items"] <= rows[0.0]["peak_items"] * 1.1
    assert rows[12.0]["grid_copies"] > 2 * rows[0.0]["grid_copies"]


def test_missing_column(spark, small):
    from ladders.operators.engine import maxerr_hist

    with pytest.raises(Exception):
        maxerr_hist(spark.range(3), "pos", "x", 2, 0.1).collect()


def test_nulls_are_left_out(spark):
    from ladders.operators.engine import maxerr_hist

    df = spark.createDataFrame([(0, 1.0), (1, None), (2, float("nan")), (3, 9.0)], "pos long, x double")
    assert [(r["lo"], r["n"]) for r in maxerr_hist(df, "pos", "x", 2, 0.1).orderBy("piece").collect()] == [(0, 1), (3, 1)]
    assert maxerr_hist(df.where("pos < 0"), "pos", "x", 2, 0.1).count() == 0


def test_late_rows_and_restart(spark, tmp_path):
    """Out-of-order rows inside the watermark are sorted; the stream resumes from its checkpoint."""
    from ladders.operators.engine import maxerr_hist
    from ladders.streaming import series

    def rows(ids):
        return spark.createDataFrame([("s", i, float((i * 37) % 101)) for i in ids], "series string, pos long, x double")

    folder = str(tmp_path / "in")
    rows(range(40)).coalesce(1).write.parquet(folder)
    stream = lambda: series.climb_maxerr(series.read_series(spark, folder, "*.parquet", "series string, pos long, x double"), 3, 0.1)
    out = []

    def run():
        q = stream().writeStream.outputMode("update").foreachBatch(lambda b, _: out.append(b.collect())).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
        q.awaitTermination()

    run()
    rows(range(40, 90)).coalesce(1).write.mode("append").parquet(folder)
    run()
    batch = maxerr_hist(rows(range(90)), "pos", "x", 3, 0.1, "series").collect()
    last = [b for b in out if b][-1]
    assert sorted((r["lo"], r["hi"], r["n"]) for r in last) == sorted((r["lo"], r["hi"], r["n"]) for r in batch)


def test_watermark_orders_and_drops_late_rows(spark, tmp_path):
    """Rows wait for the watermark and are taken in order; what comes after it passed is counted as late."""
    from ladders.streaming import series

    folder = str(tmp_path / "in")
    base = datetime.datetime(2024, 1, 1)

    def write(ids):
        rows = [("s", i, float(i % 7), base + datetime.timedelta(minutes=i)) for i in ids]
        spark.createDataFrame(rows, "series string, pos long, x double, ts timestamp").coalesce(1).write.mode("append").parquet(folder)

    out = []

    def run():
        stream = series.read_series(spark, folder, "*.parquet", "series string, pos long, x double, ts timestamp")
        q = series.climb_maxerr(stream, 3, 0.1, "10 minutes").writeStream.outputMode("update").foreachBatch(lambda b, _: out.append(b.collect())).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
        q.awaitTermination()

    write([5, 3, 4, 0, 1, 2, 30, 29])
    run()
    write([28, 60, 61])
    run()
    write([1000])
    run()
    last = [b for b in out if b][-1]
    assert sum(r["n"] for r in last) == last[0]["seen"] >= 11 and last[0]["late"] == 0
    edges = sorted((r["lo"], r["hi"]) for r in last)
    assert edges[0][0] == 0 and all(a[1] < b[0] for a, b in zip(edges, edges[1:]))


def test_baselines_at_every_size(spark):
    """15,000 rows: all four baselines, as in SQL."""
    rows = clustering.kcenter_baselines(spark, "/root/testdata/sf0.1").collect()
    assert sorted(r["case_id"] for r in rows) == ["doubling", "farthest first", "fixed grid", "offline cover"]
    assert all(r["within_bound"] and r["e_star"] == 54_994 for r in rows)


def test_histogram_joins_take_every_row(spark):
    """10,000 events, most beyond position 1000, against a search of the histogram's edges."""
    import bisect

    sf = "/root/testdata/sf0.01"
    rows = relational.events(spark, sf).collect()
    h, g = (sorted(relational.histogram(spark, sf, eps).collect(), key=lambda p: p["lo"]) for eps in (0.1, 0.5))
    of = {r["pos"]: h[bisect.bisect_right([p["lo"] for p in h], r["pos"]) - 1] for r in rows}
    assert len(rows) == 10_000 and all(p["lo"] <= pos <= p["hi"] for pos, p in of.items())
    run = lambda name: entry.queries()[name](spark, sf).collect()
    totals = {p["piece"]: [0, 0] for p in h}
    for r in rows:
        totals[of[r["pos"]]["piece"]][0] += 1
        totals[of[r["pos"]]["piece"]][1] += r["x"]
    assert {r["piece"]: [r["n"], r["total"]] for r in run("rows_to_pieces_whole")} == totals
    assert sorted(map(tuple, run("hist_lookup_whole"))) == sorted((pos, p["piece"]) for pos, p in of.items())
    assert sorted(map(tuple, run("asof_piece_whole"))) == sorted((pos, p["lo"]) for pos, p in of.items())
    shared = {(a["piece"], b["piece"]): min(a["hi"], b["hi"]) - max(a["lo"], b["lo"]) + 1 for a in h for b in g}
    assert {(r["a"], r["b"]): r["shared"] for r in run("hist_overlay_whole")} == {k: n for k, n in shared.items() if n > 0}
    after = [p["lo"] - 1 for p in h[1:]] + [None]
    assert sorted(map(tuple, run("piece_edges_whole"))) == [(p["piece"], p["lo"], e, h[0]["lo"]) for p, e in zip(h, after)]


def test_metric_error_of_every_row(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(histograms.measures, "check_metric_error", lambda xs, ys, *a, was=histograms.measures.check_metric_error: seen.append((xs.count(), ys.count())) or was(xs, ys, *a))
    assert all(r["ok"] for r in histograms.metric_error_check(spark, "/root/testdata/sf0.01").collect())
    assert all(a + b == 10_000 and abs(a - b) <= 20 for a, b in seen) and len(seen) == 2


def test_whole_text_distances(spark, tmp_path):
    """Texts that differ only in an accent or only after 40 characters are apart."""
    from ladders.functions.metrics import edit_distance

    same = "forty and more characters which are the very same in both "
    texts = [same + "one", same + "two", "r\u00e9sum\u00e9", "resume", "r\u00e9sume 😀", ""]
    spark.createDataFrame(list(enumerate(texts)), "item_id long, text string").coalesce(1).write.parquet(str(tmp_path / "benchmark.parquet"))
    of = [edit_distance(a, b) for i, a in enumerate(texts) for b in texts[i + 1 :]]
    got = relational.pair_distances_whole(spark, str(tmp_path)).first()
    assert tuple(got) == (15, 2, max(of)) and min(of) == 2
    want = sorted((i, edit_distance(t, "reference text")) for i, t in enumerate(texts))
    assert sorted(map(tuple, relational.sql_edit_distance_whole(spark, str(tmp_path)).collect())) == want


def test_kmedian_copies_follow_n():
    """No query thins the copies of a guess; they grow with the number of points."""
    import inspect

    from ladders.functions.metrics import METRICS
    from ladders.operators.kmedian import KMedianRun, copies_for
    from ladders.plans import sqlsurface

    assert KMedianRun(5, 0.5, METRICS["absolute"], 60).ladder.problem.copies == copies_for(0.5, 60) == 9
    assert not any("copies=" in inspect.getsource(m) for m in (clustering, sqlsurface, relational))


def test_sinks_and_snapshots(spark, tmp_path):
    """All sinks take a stream; a snapshot holds a ladder that goes on."""
    from ladders.operators.ladder import Ladder
    from ladders.operators.maxerr import MaxErrorRun
    from ladders.streaming import series

    folder = str(tmp_path / "in")
    spark.createDataFrame([("s", i, float((i * 37) % 101)) for i in range(60)], "series string, pos long, x double").coalesce(1).write.parquet(folder)
    rows = lambda: series.read_series(spark, folder, "*.parquet", "series string, pos long, x double")
    series.start(series.climb_maxerr(rows(), 3, 0.1, snapshot=True), "memory", str(tmp_path), "ladder_sink").awaitTermination()
    found = spark.table("ladder_sink").orderBy("piece").collect()
    run = MaxErrorRun(3, 0.1)
    run.ladder = Ladder.from_bytes(bytes(found[0]["state"]))
    assert [(p["lo"], p["hi"]) for p in run.pieces()] == [(r["lo"], r["hi"]) for r in found] and found[1]["state"] is None
    series.start(rows(), "parquet", str(tmp_path), str(tmp_path / "out"), "append").awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == 60
    series.start(rows(), "console", str(tmp_path), mode="append").awaitTermination()
    with pytest.raises(ValueError):
        series.start(rows(), "nowhere", str(tmp_path))


def test_skipped_values_are_counted(spark):
    from ladders.operators.engine import maxerr_hist

    df = spark.createDataFrame([("a", 0, 1.0), ("a", 1, None), ("a", 2, float("nan")), ("a", 3, 9.0), ("b", 0, 2.0)], "s string, pos long, x double")
    assert {(r["series"], r["n"], r["n_skipped"], r["passes"]) for r in maxerr_hist(df, "pos", "x", 2, 0.1, "s", report=True).collect()} == {("a", 2, 2, 1), ("b", 1, 0, 1)}


def test_tree_of_many_parts(spark):
    """256 ranges of a rising series: pieces are merged without a limit on neighbours."""
    from ladders.operators.engine import maxerr_tree

    rows = spark.range(4096).select(F.col("id").alias("pos"), F.col("id").alias("x"))
    for parts in (8, 256):
        got = maxerr_tree(rows, "pos", "x", 8, 0.1, parts).collect()
        assert len(got) <= 8 and sum(r["n"] for r in got) == 4096 and max(r["vmax"] - r["vmin"] for r in got) <= 2 * 1.1 * 511


def test_blocked_walk_and_passes(spark):
    """Blocks of any size, several errors at once, and the exact optimum by passes."""
    import numpy as np

    from ladders.operators.engine import exact_ranges, greedy_blocked
    from ladders.operators.maxerr import exact_range, greedy

    x = np.random.default_rng(6).integers(0, 1000, 3000) + np.arange(3000)
    rows = spark.createDataFrame([(i, int(v)) for i, v in enumerate(x)], "pos long, x long")
    for block in (1, 64, 4096, None):
        found, scans = greedy_blocked(rows.where("pos % 7 <> 3" if block == 64 else "true"), "pos", "x", [1500.0, 1900.0, 700.0], 6, block)
        at = np.flatnonzero(np.arange(3000) % 7 != 3) if block == 64 else np.arange(3000)
        for room, pieces in found.items():
            want = greedy(x[at], room, 6)
            assert pieces == (None if want is None else [(int(at[a]), int(at[b])) for a, b in want])
        assert 1 < scans <= 3 * 6 + 4
    bounds = {b: (0, int(x.max() - x.min())) for b in (2, 5, 9)}
    assert exact_ranges(rows, "pos", "x", bounds, 7) == {b: exact_range(x, b) for b in bounds}
    assert exact_ranges(rows, "pos", "x", {4: (10, 10)}) == {4: 10}


def test_blocked_walk_of_many_buckets(spark):
    """600 buckets in 150 blocks: scans follow the logarithm of the blocks, also where stretches overlap."""
    import numpy as np

    from ladders.operators.engine import greedy_blocked
    from ladders.operators.maxerr import greedy

    x = np.arange(3000) % 50 + np.random.default_rng(3).integers(0, 5, 3000)
    rows = spark.createDataFrame([(i, int(v)) for i, v in enumerate(x)], "pos long, x long")
    found, scans = greedy_blocked(rows, "pos", "x", [10.0, 20.0, 45.0], 10**9, 20)
    assert all(pieces == [tuple(map(int, p)) for p in greedy(x, room, 10**9)] for room, pieces in found.items())
    assert len(found[10.0]) > 200 and scans <= 1 + 8


def test_budget_in_one_pass_and_two(spark):
    """Against every choice of centers, on random costs and points with repeats; infeasible budgets give nothing."""
    import numpy as np

    from ladders.functions.metrics import METRICS
    from ladders.operators.kcenter import brute_radius, kcenter_budget

    rng, of = np.random.default_rng(8), METRICS["absolute"]
    for trial in range(4):
        v, costs = rng.integers(0, 200, 12), rng.integers(1, 30, 12)
        rows = spark.createDataFrame([(i, int(a), int(c)) for i, (a, c) in enumerate(zip(v, costs))], "id long, payload long, cost long")
        budget = float(np.sort(costs)[:3].sum() + 5)
        best = brute_radius(v.reshape(-1, 1).astype(float), 3, of, costs, budget)
        for passes, factor in ((2, 3.2), (1, 7.2)):
            got = kcenter_budget(rows, "id", "payload", "cost", "absolute", 3, budget, 0.2, passes).collect()
            at = [int(r["id"]) for r in got]
            assert 0 < len(at) <= 3 and sum(costs[i] for i in at) <= budget
            assert np.abs(v[:, None] - v[at][None, :]).min(axis=1).max() <= factor * best + 1e-9
            assert kcenter_budget(rows, "id", "payload", "cost", "absolute", 3, 0.5, 0.2, passes).count() == 0
    few = spark.createDataFrame([(0, 5, 9), (1, 5, 2), (2, 90, 4)], "id long, payload long, cost long")
    for passes in (1, 2):
        got = kcenter_budget(few, "id", "payload", "cost", "absolute", 3, 6.0, 0.2, passes).collect()
        assert {r["id"] for r in got} == {"1", "2"} and sum(r["cost"] for r in got) == 6
        # too dear for all three points: one center serves them from farther
        assert [r["id"] for r in kcenter_budget(few, "id", "payload", "cost", "absolute", 3, 5.0, 0.2, passes).collect()] == ["1"]


def test_refine_counts_its_passes(spark, small):
    from ladders.functions import prep
    from ladders.operators.kcenter import kcenter_refine

    rows = kcenter_refine(prep.balance_points(spark, small), "id", "payload", "absolute", 5, 0.2, 4).collect()
    assert len(rows) <= 5 and rows[0]["passes"] > 2


def test_clusters_cover_all_points(spark):
    """The traced ladder returns every id once, repeats of a stored point among them."""
    from ladders.operators.kcenter import kcenter_clusters, kcenter_stream

    values = [5, 5, 9, 5, 70, 9, 200, 201, 900, 5, 903, 70]
    rows = spark.createDataFrame(list(enumerate(values)), "id long, payload long")
    got = kcenter_clusters(rows, "id", "payload", "absolute", 3, 0.2).collect()
    assert sorted(int(r["id"]) for r in got) == list(range(12))
    centers = kcenter_stream(rows, "id", "payload", "absolute", 3, 0.2).collect()
    assert sum(r["n"] for r in centers) == 12
    for c in centers:
        mine = [values[int(r["id"])] for r in got if r["center_id"] == c["id"]]
        assert len(mine) == c["n"] and max(abs(values[int(c["id"])] - v) for v in mine) <= c["radius_claim"] + 1e-9


def test_missing_corpus_package_leaves_the_rest():
    """Without the corpus operators' libraries the entry still gives the other queries."""
    import subprocess
    import sys

    code = "import sys; sys.modules['zstandard'] = None; import __spark_entry__ as e; q = e.queries(); print(len(q) > 100, any(n.startswith('op1_') for n in q))"
    done = subprocess.run([sys.executable, "-c", code], cwd=entry.ROOT, capture_output=True, text=True)
    assert done.stdout.split() == ["True", "False"], done.stderr


def test_vector_pairs_by_blocks(spark):
    """All pairs against a plain loop: lacking places, null vectors, repeated ids and numbers too large for doubles."""
    import random

    rnd = random.Random(5)
    for most in (50, 2**29):
        rows = [(i // 2 if i < 6 else i, [rnd.randint(-most, most) for _ in range(5)]) for i in range(60)]
        rows += [(100, None), (101, [None, 3]), (102, [1] * 7), (103, [])]
        dist = lambda u, v: [(x - y) ** 2 for x, y in zip(u or [], v or []) if x is not None and y is not None]
        every = [dist(u, v) for n, (i, u) in enumerate(rows) for j, v in rows[:n] if i != j]
        known = [sum(d) for d in every if d]
        points = spark.createDataFrame(rows, "id long, payload array<long>")
        got = relational.measures.pair_range(points, 4).first()
        assert tuple(got) == (len(every), min(known), max(known))
    assert tuple(relational.measures.pair_range(points.where("id < 0")).first()) == (0, None, None)


@pytest.mark.parametrize("name", ["generator_kinds", "generator_source", "guess_ladder", "hard_kcenter_grid", "primes_between"])
def test_made_instances_follow_the_events(spark, name):
    """What the query returns comes from the given table: other events give other rows."""
    few, more = (sorted(map(tuple, entry.queries()[name](spark, f"/root/testdata/{sf}").collect())) for sf in ("sf0.001", "sf0.01"))
    assert few and more and few != more


def test_kcenter_documents_holds_no_table(spark, small, monkeypatch):
    """The reach is walked without a task that holds the points, and sets become Python objects by parts of a batch."""
    import pyarrow as pa

    from ladders.functions import prep
    from ladders.functions.metrics import METRICS
    from ladders.operators import kcenter

    points = prep.document_points(spark, small)
    expected = clustering._reach(points, "jaccard", 8).first()[0]
    walk = kcenter.kcenter_walk(points, "id", "payload", "jaccard", 8).orderBy("center").collect()
    assert len(walk) == 9 and walk[8]["reach"] == expected
    few = spark.createDataFrame([(1, [1]), (2, [1]), (3, None), (4, [2, 1])], "id long, payload array<bigint>")
    assert [(r["id"], r["reach"]) for r in kcenter.kcenter_walk(few, "id", "payload", "jaccard", 8).collect()] == [("1", None), ("4", 0.5)]
    assert kcenter.kcenter_walk(few.limit(0), "id", "payload", "jaccard", 8).count() == 0

    rows = [list(range(100 * i, 100 * i + 1 + 7 * i)) for i in range(60)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(60)), pa.array(rows, pa.list_(pa.int64()))], names=["id", "payload"]).slice(3)
    monkeypatch.setattr(kcenter, "PART_BYTES", 2000)
    parts = list(kcenter.payload_parts(batch, METRICS["jaccard"]))
    assert [x for p in parts for x in kcenter.payloads_of(p["payload"])] == rows[3:]
    assert all(p.num_rows == 1 or 8 * sum(map(len, p["payload"].to_pylist())) <= 2000 for p in parts) and len(parts) > 40

    def no_table(*_, **__):
        raise AssertionError("a task would hold all points")

    monkeypatch.setattr(clustering, "whole_points", no_table)
    assert clustering.kcenter_documents(spark, small).first()["within_bound"]


def test_one_stream_is_sorted_once(spark, small):
    """A stream without a key is sorted by its order alone, with no sort by a constant above it."""
    from ladders.functions import prep
    from ladders.operators.kcenter import kcenter_stream

    rows = kcenter_stream(prep.document_texts(spark, small), "id", "payload", "jaccard", 8, 0.5, make=prep.shingles)
    assert rows._jdf.queryExecution().executedPlan().toString().count("Sort [") == 1
    told = rows.drop("n_dist").collect()
    assert told == kcenter_stream(prep.document_points(spark, small), "id", "payload", "jaccard", 8, 0.5).drop("n_dist").collect()
    assert not kcenter_stream(prep.document_points(spark, small).limit(0), "id", "payload", "jaccard", 8, 0.5).count()


def test_grid_game_plays_its_second_half(spark, duck, small, tmp_path):
    """The grid grows with the count of events and is never so small that a run keeps all of its first half."""
    assert [hard.hard.grid_columns(n) for n in (0, 7, 999, 1000, 6_000_000)] == [3, 3, 3, 4, 7]
    rows = hard.hard_kcenter_grid(spark, small).collect()
    assert sorted(r["j"] for r in rows) == list(range(17, 33)) and sum(r["asked"] for r in rows) == 1000
    sums = dict(duck.execute("SELECT event_id % 64, sum(CAST(round(value * 100) AS BIGINT)) FROM events GROUP BY 1").fetchall())
    for r, j, order in ((4, 21, sorted(range(64), key=lambda i: (sums[i], i))), (3, 13, list(range(36))), (3, 24, list(range(36)))):
        game = hard.grid_game(r, j, order)
        assert len(game["forgotten"]) >= 2 * r and len(game["second"]) >= 4 * r and game["open"] > 0
        assert game["optimum"] == 3 * 8 * r + j
        assert all(game[c] for c in ("is_metric", "count_ok", "within_bound", "claims_ok", "kept_ok"))
    kept_all = hard.grid_game(2, 9, list(range(16)))  # K = 18 centers for 16 points
    assert not kept_all["forgotten"] and not kept_all["second"] and not kept_all["open"]

    odd = [(0, 1.5), (1, None), (1, 2.0), (12, None), (25, -3.25), (None, 9.0)]
    for name, some in (("odd", odd), ("none", [])):
        (tmp_path / name).mkdir()
        spark.createDataFrame(some, "event_id long, value double").toPandas().astype({"event_id": "Int64", "value": "float64"}).to_parquet(tmp_path / name / "events.parquet")
        found = duckdb.connect()
        found.execute(f"create view events as select * from '{tmp_path / name}/events.parquet'")
        want = found.execute(SQL["hard_kcenter_grid"]).fetchall()
        got = hard.hard_kcenter_grid(spark, str(tmp_path / name)).collect()
        assert sorted(map(tuple, got)) == sorted(want) and len(want) == (2 if some else 0)
