import itertools

import numpy as np
import pytest

from ladders.functions.metrics import METRICS, metric, table_metric
from ladders.operators.kcenter import Doubling, KCenterRun, brute_radius, cover, exact_1d, farthest_first, offline_cover
from ladders.operators.kmedian import Chunked, DoublingMedian, KMedianRun, brute_median, copies_for, exact_1d_median, local_search
from ladders.operators.vopt import VOptRun, exact_vopt
from ladders.sources.hard import grid_edges

L2 = METRICS["l2"]


def brute_vopt(x, buckets):
    best = np.inf
    for cuts in itertools.combinations(range(1, len(x)), min(buckets, len(x)) - 1):
        parts = np.split(x, cuts)
        best = min(best, sum(((p - p.mean()) ** 2).sum() for p in parts))
    return best


def test_exact_vopt_and_bands():
    rng = np.random.default_rng(0)
    for n in (1, 2, 7, 10):
        x = rng.integers(0, 30, n).astype(float)
        for b in (1, 2, 3):
            sse, ends = exact_vopt(x, b)
            assert abs(sse - brute_vopt(x, b)) < 1e-6 and ends[-1] == n - 1
    for n in (30, 200):
        for x in (rng.integers(0, 1000, n).astype(float), np.cumsum(rng.integers(0, 9, n)).astype(float), np.floor(rng.uniform(1, 9, n) * 10.0 ** (6 * np.arange(n) / n))):
            # the batched engine ends with the errors of the item-at-a-time one
            errors = []
            for chunk in (1, 7, 1024):
                run = VOptRun(4, 0.2, chunk=chunk)
                run.feed(x, np.arange(n))
                errors.append(sum(p["err_claim"] for p in run.pieces()))
            assert max(errors) <= 1.2 * min(errors) + 1e-9
            for objective, factor in (("sse", 1.2), ("l2", 1.2**2)):
                run = VOptRun(4, 0.2, objective=objective)
                run.feed(x, np.arange(n))
                got = sum(((x[p["lo"] : p["hi"] + 1] - x[p["lo"] : p["hi"] + 1].mean()) ** 2).sum() for p in run.pieces())
                assert got <= factor * exact_vopt(x, 4)[0] * 1.2 + 1e-6
            for bands in (True, False):
                run = VOptRun(4, 0.2, bands)
                for lo in range(0, n, 33):
                    run.feed(x[lo : lo + 33], np.arange(lo, min(n, lo + 33)))
                pieces = run.pieces()
                got = sum(((x[p["lo"] : p["hi"] + 1] - x[p["lo"] : p["hi"] + 1].mean()) ** 2).sum() for p in pieces)
                assert len(pieces) <= 4 and sum(p["n"] for p in pieces) == n
                assert got <= 1.2**2 * exact_vopt(x, 4)[0] + 1e-6


def test_kcenter_factors():
    rng = np.random.default_rng(1)
    for _ in range(15):
        n = int(rng.integers(2, 12))
        pts = rng.integers(0, 40, (n, 2)).astype(float)
        for k in (1, 2, 3):
            e = brute_radius(pts, k, L2)
            radius = lambda at: L2.block(pts, pts[at]).min(axis=1).max()
            run = KCenterRun(k, 0.2, L2)
            run.feed(list(range(n)), pts.tolist())
            centers = run.centers()
            assert len(centers) <= k and sum(c["n"] for c in centers) == n
            assert radius([int(c["id"]) for c in centers]) <= 2.2 * e + 1e-9
            assert run.ladder.answer()["lower_bound"] <= e + 1e-9
            d = Doubling(k, L2)
            d.feed(list(range(n)), pts.tolist())
            assert radius([c[0] for c in d.centers]) <= 8 * e + 1e-9
            assert radius(farthest_first(pts, k, L2)) <= 2 * e + 1e-9
            assert radius(offline_cover(pts, k, L2)[1]) <= 2 * e + 1e-9
            assert exact_1d(pts[:, 0], k) == brute_radius(pts[:, :1], k, METRICS["absolute"])


def test_kcenter_witness_and_edges():
    pts = np.array([[0.0], [10], [20], [30]])
    assert cover(pts, 5, METRICS["absolute"], 3) is None and cover(pts, 10, METRICS["absolute"], 3) == [0, 2]
    run = KCenterRun(3, 0.2, METRICS["absolute"])
    run.feed([1, 2, 3], [5, 5, 5])
    assert [(c["n"], c["radius_claim"]) for c in run.centers()] == [(3, 0.0)]
    assert KCenterRun(3, 0.2, L2).centers() == []


def test_metrics():
    with pytest.raises(ValueError):
        metric("cosine")
    rng = np.random.default_rng(2)
    words = ["", "part", "parts", "trap", "abcd"]
    for name, payloads in [("l1", rng.normal(size=(6, 3))), ("l2", rng.normal(size=(6, 3))), ("linf", rng.normal(size=(6, 3))), ("angular", rng.normal(size=(6, 3))), ("levenshtein", words), ("hamming", words), ("jaccard", [[1, 2], [2, 3], [], [1, 2, 3]])]:
        m = METRICS[name]
        p = m.points(list(payloads))
        d = m.block(p, p)
        assert np.allclose(d, d.T, atol=1e-9) and np.allclose(np.diag(d), 0, atol=1e-6)
        for i, j, k in itertools.product(range(len(p)), repeat=3):
            assert d[i, j] <= d[i, k] + d[k, j] + 1e-9


@pytest.mark.parametrize("j", [9, 12, 15])
def test_hard_grid(j):
    points, edges = grid_edges(2, j)
    of = table_metric(edges, points)
    arr = np.array(points, dtype=object)
    d = of.block(arr, arr)
    for (a, b), w in edges.items():
        assert d[points.index(a), points.index(b)] == pytest.approx(w)
    centers = [i for i, p in enumerate(points) if p[0] in "abf"]
    assert len(centers) == 18 and d[:, centers].min(axis=1).max() == pytest.approx(0.75 + j / 64)


def test_kmedian():
    rng = np.random.default_rng(4)
    A = METRICS["absolute"]
    for n in (3, 9):
        v = rng.integers(0, 50, n)
        for k in (1, 2, 3):
            assert exact_1d_median(v, k) == brute_median(v.reshape(-1, 1).astype(float), k, A)
    v = rng.integers(0, 10_000, 400)
    p = v.reshape(-1, 1).astype(float)
    e = exact_1d_median(v, 3)
    cost = lambda meds: A.block(p, np.array([m[1] for m in meds]).reshape(-1, 1)).min(axis=1).sum()
    run = KMedianRun(3, 0.5, A, n_hint=400, copies=6)
    run.feed(list(range(400)), v.tolist())
    assert sum(m[2] for m in run.weighted()) <= 400 and len(run.medians()) == 3
    assert cost(run.weighted()) <= 6 * e and cost(run.medians()) <= 34.5 * e
    assert A.block(p, p[local_search(p, np.ones(400), 3, A)]).min(axis=1).sum() <= 3.5 * e
    for other, factor in ((Chunked(3, A, 50), 34), (DoublingMedian(3, A, 400), 947)):
        other.feed(list(range(400)), v.tolist())
        assert len(other.medians()) <= 3 and cost(other.medians()) <= factor * e
    assert copies_for(0.5, 100) == 10
    assert sum(m[2] for m in run.medians()) == pytest.approx(sum(m[2] for m in run.weighted()))


def test_online_copy_is_item_at_a_time():
    """Stretches absorbed at once leave a copy as single items do, caps and refused items among them."""
    from ladders.functions.metrics import METRICS
    from ladders.operators.kmedian import MedianBatch, Online
    from ladders.operators.ladder import RunStats

    rng, A = np.random.default_rng(11), METRICS["absolute"]
    v = rng.integers(0, 1000, 300).astype(float)
    for price, most, dearest in ((500.0, 1e9, 1e9), (5000.0, 1e9, 4000.0), (50.0, 12, 1e9), (1e12, 1e9, 30.0)):
        ends = []
        for step in (300, 64, 1):
            c, at = Online(price, most, dearest, 3), 0
            while at < 300 and c.alive:
                upto = min(300, at + step)
                batch = MedianBatch(list(range(at, upto)), v[at:upto].reshape(-1, 1), A, RunStats())
                at += c.run(batch, 0, upto - at, "salt")
            ends.append((at, c.alive, [i for i, _ in c.medians], np.round(c.weights, 6).tolist(), round(c.cost, 6)))
        assert ends[0] == ends[1] == ends[2] and sum(ends[0][3]) == ends[0][0]


def test_two_terms_of_time():
    from ladders.operators.measures import two_terms

    a, b = two_terms([100, 1000, 5000, 5000], [10, 10, 10, 90], [0.001 * n + 0.05 * s for n, s in ((100, 10), (1000, 10), (5000, 10), (5000, 90))])
    assert a == pytest.approx(0.001) and b == pytest.approx(0.05)
    assert min(two_terms([100, 200], [5, 1], [1.0, 2.5])) >= 0


def test_offline_cover_without_pair_table():
    """Rooms equal those of a search over all pair distances, and large inputs need no pair table."""
    rng = np.random.default_rng(5)
    for name, pts in (("l2", rng.normal(size=(60, 3))), ("absolute", rng.integers(0, 900, (60, 1)).astype(float))):
        m = METRICS[name]
        room, chosen = offline_cover(pts, 5, m)
        pairs = np.unique(m.block(pts, pts))
        assert room in pairs and len(chosen) <= 5 and cover(pts, float(pairs[pairs < room].max()), m, 5) is None
    asked = []
    counted = type(L2)("counted", lambda a, b: asked.append(len(a) * len(b)) or np.abs(a[:, :1] - b[:, 0][None, :]), None)
    many = rng.integers(0, 10**6, (15_000, 1)).astype(float)
    assert len(offline_cover(many, 10, counted)[1]) <= 10 and max(asked) <= len(many)


def test_line_search_and_costs_are_those_of_tables():
    """Nearest medians, the costs of one median more and the exact program on the line, against full tables."""
    from ladders.functions.metrics import LineSearch
    from ladders.operators.kmedian import _line_costs, _table_costs

    rng = np.random.default_rng(1)
    for _ in range(60):
        n = int(rng.integers(1, 40))
        points, weights = rng.integers(-20, 60, n).reshape(-1, 1).astype(float), rng.integers(1, 9, n).astype(float)
        line, table = _line_costs(points, weights, METRICS["absolute"]), _table_costs(points, weights, METRICS["absolute"])
        for k in range(4):
            chosen = rng.integers(0, n, k).tolist()
            assert (line(chosen) == table(chosen)).all()
        found, asked = LineSearch(), rng.integers(-40, 90, 30).reshape(-1, 1).astype(float)
        for lo in range(0, n, 7):
            found.add(points[lo : lo + 7])
        which, near = found.find(asked)
        distances = METRICS["absolute"].block(asked, points)
        assert (which == distances.argmin(axis=1)).all() and (near == distances.min(axis=1)).all()


def test_kmedian_on_the_line_keeps_no_table():
    """30,000 distinct values: the program, the doubling baseline and the local search over all of
    them end in seconds and without a table of all pairs (7 GB)."""
    import time
    import tracemalloc

    v = np.random.default_rng(2).permutation(30_000)
    tracemalloc.start()
    began = time.time()
    assert exact_1d_median(v, 3) == 3 * 5_000 * 5_000
    run = DoublingMedian(3, METRICS["absolute"], 30_000)
    run.feed(list(range(len(v))), v.tolist())
    found = run.medians()
    assert len(found) == 3 and sum(m[2] for m in found) == 30_000
    chosen = local_search(v.reshape(-1, 1).astype(float), np.ones(len(v)), 3, METRICS["absolute"])
    assert np.abs(v[:, None] - v[chosen][None, :]).min(axis=1).sum() <= 5 * 3 * 5_000 * 5_000
    assert tracemalloc.get_traced_memory()[1] < 1 << 28 and time.time() - began < 60
    tracemalloc.stop()


def test_traced_items_are_kept_as_arrays():
    """Every item is named once, and what a rung keeps of a batch is an array for each member, not an object for each item."""
    from ladders.operators.kcenter import TracedRung

    for ids in (list(range(20_000)), [f"n{i}" for i in range(20_000)]):
        run = KCenterRun(5, 0.2, METRICS["absolute"], kind=TracedRung)
        v = np.random.default_rng(4).integers(0, 10**6, len(ids)).tolist()
        for lo in range(0, len(ids), 5_000):
            run.feed(ids[lo : lo + 5_000], v[lo : lo + 5_000])
        found = run.ladder.answer()["summary"]
        assert sorted(x for m in found for x in TracedRung.ids(m[5])) == sorted(ids)
        assert [len(TracedRung.ids(m[5])) for m in found] == [m[2] for m in found]
        parts, rest = 0, [m[5] for m in found]
        while rest:
            x = rest.pop()
            parts += 1
            rest.extend(x if isinstance(x, tuple) else ())
        assert parts < 4_000


def test_walk_of_parts_is_farthest_first():
    """Steps over parts of the rows, merged in any order, are those of the walk over all rows, ties included."""
    from ladders.operators.kcenter import _before, _one, merge_steps, walk_steps

    rng = np.random.default_rng(5)
    for trial in range(300):
        of, n, k = METRICS[("jaccard", "absolute")[trial % 2]], int(rng.integers(1, 40)), int(rng.integers(1, 9))
        payloads = [set(rng.integers(0, 12, int(rng.integers(1, 6))).tolist()) for _ in range(n)] if trial % 2 == 0 else rng.integers(0, 30, n).tolist()
        points, held, open_ = of.points(payloads), [(None, 0)], True
        while open_ and len(held) <= k:
            near, found = of.block(points, np.concatenate([_one(points[h[1]]) for h in held])).min(axis=1), []
            for part in np.array_split(rng.permutation(n), 3):
                state = ([], (0.0, None))
                for piece in np.array_split(part, 2):
                    kept = [int(i) for i in piece if near[i] > 0 and _before((near[i], int(i)), state[1])]
                    state = merge_steps(state, walk_steps(kept, points[kept], near[kept], k + 1 - len(held), of), k + 1 - len(held), of)
                found.append(state)
            state = ([], (0.0, None))
            for x in found:
                state = merge_steps(state, x, k + 1 - len(held), of)
            open_ = state[1][0] > 0
            assert state[0] or not open_
            held += [s[:2] for s in state[0]]
        chosen = farthest_first(points, k, of)
        assert [h[1] for h in held][:k] == chosen
        assert (held[k][0] if len(held) > k else 0.0) == of.block(points, points[chosen]).min(axis=1).max()
