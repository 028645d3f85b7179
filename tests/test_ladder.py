import numpy as np
import pytest

from ladders.operators.ladder import Ladder, LadderSpec, internal_eps, proven_factor
from ladders.operators.maxerr import MaxErrorRun, exact_range, greedy, merge_pieces


@pytest.mark.parametrize("alpha,eps,steps", [(1, 0.1, 25), (1, 0.05, 62), (1, 0.01, 463), (2, 0.1, 32), (3, 0.1, 36), (4, 0.1, 39)])
def test_ladder_size(alpha, eps, steps):
    spec = LadderSpec(eps, alpha)
    assert spec.steps == steps and spec.rungs == steps + 1


@pytest.mark.parametrize("alpha", [1, 2, 3, 4])
def test_internal_eps_gives_the_asked_factor(alpha):
    for eps in (0.01, 0.1, 0.5, 1.0):
        tight = internal_eps(eps, alpha)
        assert proven_factor(tight, alpha) <= alpha + eps < proven_factor(tight * 1.01, alpha)
        if alpha <= 2:
            assert alpha / (1 - 3 * internal_eps(eps, alpha, "proof")) ** 2 <= alpha + eps
            assert internal_eps(eps, alpha, "proof") < tight


def run(x, buckets, eps, step=37, **options):
    r = MaxErrorRun(buckets, eps, **options)
    for lo in range(0, len(x), step):
        r.feed(np.asarray(x[lo : lo + step], dtype=float), np.arange(lo, min(len(x), lo + step)))
    return r


def check(x, buckets, eps):
    r = run(x, buckets, eps)
    pieces, half = r.pieces(), exact_range(np.asarray(x, dtype=np.int64), buckets) / 2
    assert len(pieces) <= buckets and sum(p["n"] for p in pieces) == len(x)
    assert [p["lo"] for p in pieces[1:]] == [p["hi"] + 1 for p in pieces[:-1]]
    assert max((p["err_true"] for p in pieces), default=0) <= (1 + eps) * half + 1e-9
    assert all(abs(p["err_claim"] - (p["vmax"] - p["vmin"]) / 2) <= eps * half + 1e-9 for p in pieces)
    assert r.ladder.answer()["lower_bound"] <= half + 1e-9
    assert r.ladder.stats.n_live <= r.spec.rungs
    assert r.ladder.stats.max_drift_ratio <= r.spec.eps / (1 - r.spec.eps) + 1e-9
    assert pieces == run(x, buckets, eps, batched=False).pieces()
    assert pieces == run(x, buckets, eps, step=5).pieces()


@pytest.mark.parametrize("x", [[], [7], [3] * 50, [1, 2], [0, 9] * 30, [1, 1, 2, 2, 3], [-5, 4, -3, 2, -1], [0] * 10 + [10**12] + [1] * 10, list(range(100))])
def test_edges(x):
    for buckets in (1, 2, 5):
        check(x, buckets, 0.1)


def test_random_series():
    rng = np.random.default_rng(5)
    for n in (3, 40, 300):
        check(rng.integers(0, 1000, n), 4, 0.2)
        check(np.cumsum(rng.integers(0, 50, n)), 4, 0.1)


def test_repeated_climbs_and_space():
    base = np.floor(np.random.default_rng(1).uniform(1, 100, 600))
    peaks = []
    for m in (0, 4, 8):
        x = np.floor(base * 10.0 ** (m * np.arange(600) / 600))
        r = run(x, 4, 0.1)
        peaks.append(r.ladder.stats.peak_items)
        assert max(p["err_true"] for p in r.pieces()) <= 1.1 * exact_range(x.astype(np.int64), 4) / 2 + 1e-6
    assert max(peaks) <= r.spec.rungs * 4 + 5  # whatever the magnitude


def test_jump_is_the_looped_climb():
    """Finding the climb from the top rung alone leaves the state that single steps leave."""
    x = np.floor(np.random.default_rng(7).uniform(1, 50, 300))
    x[100] = 10.0**7
    x[200:] *= 10.0**9
    ends = []
    for jump in (False, True):
        r = MaxErrorRun(4, 0.1)
        r.ladder.jump = jump
        for lo in range(0, 300, 37):
            r.feed(x[lo : lo + 37], np.arange(lo, min(300, lo + 37)))
        ends.append((r.pieces(), r.ladder.answer()["lower_bound"], {k: rung.export() for k, rung in r.ladder.rungs.items()}, r.ladder.stats.n_init, r.ladder.stats.n_climb, r.ladder.stats.n_fail))
    assert ends[0] == ends[1] and ends[0][4] > 5


def test_passes_are_counted():
    r = run(list(range(50)), 3, 0.1)
    assert r.ladder.stats.passes == 1
    r.feed(np.arange(5.0), np.arange(5))
    assert r.ladder.stats.passes == 2


def test_merge_of_many_pieces():
    """1000 pieces, far more than any number of buckets: the merge is exact."""
    rng = np.random.default_rng(9)
    for values in (np.arange(1000), rng.integers(0, 10**6, 1000), rng.normal(size=1000)):
        pieces = [[i, i, 1, float(v), float(v), float(v), float(v), float(v), float(v * v)] for i, v in enumerate(values)]
        for buckets in (2, 4, 8):
            got = max(p[6] - p[5] for p in merge_pieces([list(p) for p in pieces], buckets))
            assert greedy(values, got, buckets) is not None and greedy(values, np.nextafter(got, 0), buckets) is None


def test_state_is_enough():
    x = np.random.default_rng(2).integers(0, 500, 400)
    whole = run(x, 3, 0.1).pieces()
    r = run(x[:250], 3, 0.1)
    r.ladder = Ladder.from_bytes(r.ladder.to_bytes())
    r.feed(x[250:].astype(float), np.arange(250, 400))
    assert r.pieces() == whole


def test_greedy_uses_fewest_pieces():
    rng = np.random.default_rng(3)
    for _ in range(20):
        x = rng.integers(0, 20, 12)
        room = int(rng.integers(0, 20))
        least = len(greedy(x, room))
        best = {0: 0}
        for i in range(1, len(x) + 1):
            best[i] = min(best[j] + 1 for j in range(i) if x[j:i].max() - x[j:i].min() <= room)
        assert least == best[len(x)]


def test_sse_is_no_metric_error_but_its_root_is():
    # X = (0), H = 1, H' = 2
    assert not (2 - 0) ** 2 <= (2 - 1) ** 2 + (1 - 0) ** 2
    assert abs(2 - 0) <= abs(2 - 1) + abs(1 - 0)
