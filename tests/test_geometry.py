"""The geometry kernels against brute force: half-edge plane, rank runs, pruning, placements, skyband."""

import random
from fractions import Fraction as Fr

import numpy as np
import pytest

from arrank.operators import borders, kernel, skyband
from arrank.operators.arrangement import closed_form
from arrank.operators.halfedge import build
from arrank.plans.measures import predicted_cost, skyband_estimate


def top(lines, x, k):
    return sorted(lines, key=lambda i: (lines[i][0] * x + lines[i][1], i))[:k]


def random_lines(rng, n, m):
    return {i: (rng.randint(0, m), rng.randint(0, m)) for i in range(n)}


@pytest.mark.parametrize("seed", range(25))
def test_plane_answers_and_survives_updates(seed):
    rng = random.Random(seed)
    m = rng.choice([4, 12, 60])  # few values: ties, parallels, points of many lines
    lines = random_lines(rng, rng.randint(1, 14), m)
    lo, hi = Fr(1, 2 * m), Fr(2 * m)
    plane = build(lines, lo, hi)
    plane.check()
    full = plane.counts()
    abscissas = [x for x in (Fr(rng.randint(1, 3 * m), rng.randint(1, m)) for _ in range(25)) if lo <= x <= hi]
    for x in abscissas:
        assert plane.shoot(x, 5)[0] == top(lines, x, 5)
    gone = rng.sample(sorted(lines), len(lines) // 2)
    for i in gone:
        plane.remove(i)
        plane.check()
    rest = {i: t for i, t in lines.items() if i not in gone}
    assert plane.counts() == build(rest, lo, hi).counts()
    for x in abscissas:
        assert plane.shoot(x, 5)[0] == top(rest, x, 5)
    for i in gone:
        plane.insert(i, *lines[i])
    plane.check()
    assert plane.counts() == full


def test_counts_follow_the_closed_form():
    rng = random.Random(7)
    lines = {i: (a, b) for i, (a, b) in enumerate(zip(rng.sample(range(1000), 12), rng.sample(range(1000), 12)))}
    crossing = sum((lines[j][1] - lines[i][1]) * (lines[i][0] - lines[j][0]) > 0 for i in lines for j in range(i))
    assert build(lines, Fr(1, 5000), Fr(5000)).counts() == closed_form(12, crossing)
    # Three lines that cross each other: three crossings, seven faces once the frame is open.
    three = build({0: (0, 4), 1: (1, 2), 2: (2, 1)}, Fr(1, 100), Fr(100))
    assert three.counts() == closed_form(3, 3) == (13, 19, 7)


def test_order_of_a_walk_and_its_steps():
    lines = {1: (0, 9), 2: (1, 3), 3: (3, 5), 4: (2, 0)}
    found, steps = build(lines, Fr(1, 10), Fr(10)).shoot(Fr(2), 4)
    assert found == [4, 2, 1, 3] and steps >= 4


def test_zone_is_linear_in_the_lines():
    rng = random.Random(3)
    for n in (10, 20, 40):
        lines = random_lines(rng, n, 10_000)
        faces, size = build(lines, Fr(1, 20_000), Fr(20_000)).zone(5000, 5000)
        assert faces <= n + 1 and size <= 2 * (10 * n + 30)


@pytest.mark.parametrize("seed", range(40))
def test_rank_runs_hold_every_answer(seed):
    rng = random.Random(seed)
    n, m, cap = rng.randint(1, 12), rng.choice([3, 8, 30]), rng.randint(1, 6)
    points = [(rng.randint(0, m), rng.randint(0, m)) for _ in range(n)]
    members = {}
    for i, t in enumerate(points):
        members.setdefault(t, []).append(i)
    keys = list(members)
    a, b = np.array([t[0] for t in keys]), np.array([t[1] for t in keys])
    lo = Fr(rng.randint(1, 9), rng.randint(1, 9))
    hi = lo + Fr(rng.randint(1, 19), rng.randint(1, 9))
    runs, _ = kernel.rank_runs(a, b, np.array([len(members[t]) for t in keys]), (lo.numerator, lo.denominator), (hi.numerator, hi.denominator), cap)
    xs = [lo, hi] + [lo + (hi - lo) * Fr(rng.randint(0, 100), 100) for _ in range(6)]
    xs += [x for i in range(len(a)) for j in range(i) if a[i] != a[j] and lo <= (x := Fr(int(b[j] - b[i]), int(a[i] - a[j]))) <= hi]
    for x in xs:
        for k in range(1, cap + 1):
            want = sorted(range(n), key=lambda i: (points[i][0] * x + points[i][1], i))[:k]
            found = {i for line, r, s, e in zip(runs.line, runs.rank, runs.start, runs.end) if r <= k and s * (1 - 1e-9) <= float(x) <= e * (1 + 1e-9) for i in members[keys[line]]}
            assert set(want) <= found


@pytest.mark.parametrize("cap_slope", [False, True])
def test_pruning_loses_no_answer(cap_slope):
    rng = np.random.default_rng(5)
    for trial in range(60):
        n, m, k = int(rng.integers(1, 200)), int(rng.choice([3, 20, 1000])), int(rng.integers(1, 8))
        a, b = rng.integers(0, m, n), rng.integers(0, m, n)
        lo, hi = (int(rng.integers(1, 10)), int(rng.integers(10, 30))), (int(rng.integers(20, 90)), int(rng.integers(1, 20)))
        _, kept = kernel.survivors_between(a, b, np.arange(n), np.arange(n), lo, hi, k, cap_slope, float(m))
        for _ in range(20):
            w1, w2 = int(rng.integers(1, 500)), int(rng.integers(1, 500))
            if lo[0] * w1 <= w2 * lo[1] and w2 * hi[1] <= hi[0] * w1:
                best = kernel.lowest(a, b, np.arange(n), (w2, w1), k)
                assert set(best) <= set(kept)


def test_primal_halfspace_equals_the_dual_test():
    rng = random.Random(1)
    for _ in range(5000):
        t1, t2, x, y = rng.random(), rng.random(), rng.random() * 3, rng.random() * 2
        dual = (1 - t2) * x + (1 - t1) <= y
        if x > 1e-6 and abs((1 - t2) * x + (1 - t1) - y) > 1e-9:
            assert dual == (t2 >= -t1 / x + 1 + (1 - y) / x)


def test_survivors_need_not_hold_the_skyband():
    """A tuple in a dent of the hull is undominated, yet first for no weights; with enough borders it is pruned."""
    x1, x2 = np.array([0, 100, 45]), np.array([100, 0, 45])
    assert set(skyband.of_arrays(x1, x2, 1)) == {0, 1, 2}
    strips = kernel.split_until(100 - x2, 100 - x1, np.arange(3), (1, 200), (200, 1), 1, 0, 30)
    assert all(2 not in s.rows for s in strips)


def test_splitting_bounds_vertices_and_never_prunes_less():
    rng = np.random.default_rng(2)
    a, b = rng.integers(0, 10**6, 4000), rng.integers(0, 10**6, 4000)
    ids, lo, hi = np.arange(4000), (1, 10**6), (10**6, 1)
    whole = kernel.survivors_between(a, b, ids, ids, lo, hi, 10, False, 0)[1]
    strips = kernel.split_until(a, b, ids, lo, hi, 10, 200, 30)
    assert len(strips) > 1 and all(s.vertices <= 200 and set(s.rows) <= set(whole) for s in strips)
    assert sum(s.vertices for s in strips) <= kernel.count_vertices(a, b, ids, np.unique(np.concatenate([s.rows for s in strips])), lo, hi)[0]


def test_placements():
    rng = random.Random(4)
    for _ in range(30):
        counts = [rng.randint(0, 20) for _ in range(9)]

        def strips(cut):
            out, first = [], 0
            for last in cut:
                out.append(counts[first : last + 1])
                first = last + 1
            return out

        import itertools

        options = [[*c, 8] for n in range(3) for c in itertools.combinations(range(8), n)]
        got = borders.min_max(counts, 3)
        assert max(sum(s) for s in strips(got)) == min(max(sum(s) for s in strips(o)) for o in options)
        spread = lambda o: sum(((np.array(s) - np.mean(s)) ** 2).sum() for s in strips(o))
        assert abs(spread(borders.v_optimal(counts, 3)) - min(spread(o) for o in options if len(o) == 3)) < 1e-6


def test_recommended_and_predicted():
    assert borders.recommended_vmax(100_000) == 500 and borders.recommended_vmax(10_000_000, "plane") == 1000
    assert 270 < skyband_estimate(10**6, 20) < 280 and predicted_cost(10**6, 20)["space"] > predicted_cost(10**6, 20)["query"]


@pytest.mark.parametrize("k", [1, 2, 5])
def test_skyband_kernel(k):
    rng = np.random.default_rng(k)
    for _ in range(50):
        x1, x2 = rng.integers(0, 8, 30), rng.integers(0, 8, 30)
        want = [i for i in range(30) if sum((x1[j] >= x1[i]) & (x2[j] >= x2[i]) & ((x1[j] > x1[i]) | (x2[j] > x2[i])) for j in range(30)) < k]
        assert sorted(skyband.of_arrays(x1, x2, k)) == want
