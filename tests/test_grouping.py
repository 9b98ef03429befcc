"""Line, curve and greedy grouping against brute force and hand-made instances."""

import math

import numpy as np
import pytest
from brute import best_partition, best_runs, box_loss, partitions, ring

from boxdigest import curve, digest, greedy, line, planes
from boxdigest.baselines import minskew_splits


def rng(seed=0):
    return np.random.default_rng(seed)


def test_line_equals_brute_force_over_runs():
    r = rng(1)
    for _ in range(150):
        n = int(r.integers(1, 9))
        xs = np.sort(r.integers(0, 12, n)).astype(float)
        ws = r.integers(1, 5, n).astype(float)
        for k in range(1, 5):
            want = best_runs(xs, ws, k)
            for method in ("quadratic", "monotone"):
                group, cost = line.line_grouping(xs, ws, k, method)
                assert cost == pytest.approx(want)
                assert group.max() < k and (np.diff(group) >= 0).all()
                made = sum(ws[group == g].sum() * np.ptp(xs[group == g]) for g in np.unique(group))
                assert made == pytest.approx(want)


def test_methods_agree_on_larger_lines():
    r = rng(2)
    for _ in range(20):
        xs, ws = np.sort(r.random(200)), r.random(200) + 0.1
        a, b = (line.Layers(xs, ws, 9, m, keep=True) for m in ("quadratic", "monotone"))
        assert np.allclose(a.values[-1][8:], b.values[-1][8:])
        losses = [a.loss(j) for j in range(1, 10)]
        assert all(x >= y - 1e-12 for x, y in zip(losses, losses[1:], strict=False))


def test_nested_groups_can_beat_runs():
    xs = [0, 5, 5, 5, 5, 10]
    assert line.line_grouping(xs, None, 2)[1] == 25
    assert best_partition([(x,) for x in xs], 2) == 20
    assert [line.line_grouping(xs, None, k)[1] for k in (1, 2, 3)] == [60, 25, 0]
    distinct = [0, 4.7, 4.9, 5.1, 5.3, 5.5, 10]
    assert line.line_grouping(distinct, None, 2)[1] == pytest.approx(31.8)
    assert best_partition([(x,) for x in distinct], 2) == pytest.approx(24.0)


def test_line_edges():
    assert line.line_grouping([], None, 3)[1] == 0
    assert line.line_grouping([1, 2, 3], None, 7)[1] == 0
    assert line.line_grouping([2, 2, 2], None, 1)[1] == 0
    with pytest.raises(ValueError):
        line.line_grouping([2, 1], None, 1)
    with pytest.raises(ValueError):
        line.line_grouping([1], None, 0)


def test_weights_equal_repetition():
    r = rng(3)
    for _ in range(30):
        xs = np.unique(r.integers(0, 20, 6)).astype(float)
        ws = r.integers(1, 4, len(xs))
        assert line.line_grouping(xs, ws, 3)[1] == pytest.approx(line.line_grouping(np.repeat(xs, ws), None, 3)[1])


def test_least_group_size():
    r = rng(4)
    for _ in range(60):
        n = int(r.integers(3, 9))
        xs = np.sort(r.random(n))
        group, cost = line.line_grouping(xs, None, 3, min_size=2)
        assert cost == pytest.approx(best_runs(xs, np.ones(n), 3, 2))
        assert min(np.bincount(group)) >= 2


def test_line_as_dataframe(spark):
    xs = [0.0, 5.0, 5.0, 5.0, 5.0, 10.0, 12.0, 13.0]
    rows = line.line_grouping_df(spark.createDataFrame([(x,) for x in xs], "x double"), 3).collect()
    u, n = np.unique(xs, return_counts=True)
    made = line.Layers(u, n, 3, keep=True)
    for r in rows:
        assert r.loss == pytest.approx(made.values[r.j - 1][r.i - 1])
        assert r.j == 1 or r.start - 1 == made.back[r.j - 1][r.i - 1]


def test_box_cost_runs():
    r = rng(5)
    for _ in range(40):
        n = int(r.integers(2, 8))
        lo = r.random((n, 2))
        hi = lo + r.random((n, 2)) * 0.1
        w = r.integers(1, 4, n).astype(float)
        for k in (1, 2, 3):
            _, cost = line.box_cost_grouping(lo, hi, w, k)
            import itertools

            best = math.inf
            for cuts in itertools.combinations(range(1, n), min(k, n) - 1):
                runs = itertools.pairwise([0, *cuts, n])
                best = min(best, sum(w[a:b].sum() * (hi[a:b].max(0) - lo[a:b].min(0)).sum() for a, b in runs))
            assert cost == pytest.approx(best)
    with pytest.raises(ValueError):
        line.box_cost_grouping(np.zeros((9, 2)), np.zeros((9, 2)), np.ones(9), 2, limit=8)


def test_hilbert_is_a_walk():
    for order in (1, 2, 3, 4):
        side = 1 << order
        cells = np.array([(x, y) for x in range(side) for y in range(side)])
        key = digest.hilbert_2d(cells, order)
        assert sorted(key) == list(range(side * side))
        walk = cells[np.argsort(key)]
        assert (np.abs(np.diff(walk, axis=0)).sum(axis=1) == 1).all()
        if order > 1:
            coarse = digest.hilbert_2d(cells >> 1, order - 1)
            assert (coarse == key >> 2).all() or len(np.unique(coarse[np.argsort(key)].reshape(-1, 4), axis=0)) == side * side // 4


def test_hilbert_in_more_dimensions():
    for d, order in ((2, 3), (3, 2), (4, 2)):
        side = 1 << order
        cells = np.stack(np.meshgrid(*[np.arange(side)] * d, indexing="ij"), -1).reshape(-1, d)
        key = curve.hilbert_nd(cells, order)
        assert sorted(key) == list(range(side**d))
        assert (np.abs(np.diff(cells[np.argsort(key)], axis=0)).sum(axis=1) == 1).all()
    with pytest.raises(ValueError):
        curve.hilbert_nd(np.zeros((1, 8), int), 8)


def test_column_keys_equal_arrays(spark):
    from pyspark.sql import functions as F

    r = rng(6)
    pts = [(float(a), float(b)) for a, b in r.random((300, 2))] + [(0.0, 0.0), (1.0, 1.0), (-1.0, 2.0)]
    df = spark.createDataFrame(pts, "x double, y double")
    for order in (1, 5, 16):
        rows = curve.with_hilbert(df, order).withColumn("z", curve.zorder_key(F.col("x"), F.col("y"), order)).collect()
        cells = np.clip((np.array(pts) * (1 << order)).astype(int), 0, (1 << order) - 1)
        assert [x.key for x in rows] == digest.hilbert_2d(cells, order).tolist()
        z = [sum((((int(a) >> b) & 1) << (2 * b + 1)) | (((int(c) >> b) & 1) << (2 * b)) for b in range(order)) for a, c in cells]
        assert [x.z for x in rows] == z


def test_greedy_trace():
    """Estimates fall from 12.0 over 9.6868 to 1.4 and then no more."""
    pts = np.array([(0, 0), (0.1, 0), (0, 0.1), (0.9, 0.9), (1, 0.9), (0.9, 1), (0.95, 0.95)])
    grown = greedy._Growth(pts, pts, np.ones(7), np.arange(7), 0, 1)
    assert grown.estimate == pytest.approx(12.0)
    group = greedy.greedy_grouping(pts, k=2, seeds=1, seed_policy="first")
    assert group.tolist() == [0, 0, 0, 1, 1, 1, 1]
    grown.grow()
    assert grown.estimate == pytest.approx(1.4)


def naive_greedy(pts, w, k):
    """First seeds only; every score from its definition."""
    rest, out = list(range(len(pts))), [0] * len(pts)
    ext = lambda ids: sum(np.ptp(pts[ids], axis=0)) if ids else 0.0
    area = lambda ids: np.prod(np.ptp(pts[ids], axis=0)) if ids else 0.0
    for i in range(k - 1):
        if not rest:
            break
        own, left = [rest[0]], rest[1:]
        score = lambda own, left, i=i: ext(own) * w[own].sum() + (2 * math.sqrt(area(left) / (k - i - 1)) * w[left].sum() if left else 0.0)
        now = score(own, left)
        while left:
            tried = [score([*own, p], [q for q in left if q != p]) for p in left]
            at = int(np.argmin(tried))
            if not tried[at] < now - 1e-12:
                break
            now = tried[at]
            own.append(left.pop(at))
        for p in own:
            out[p] = i
        rest = left
    for p in rest:
        out[p] = min(k - 1, max(out) + 1)
    return out


def test_greedy_equals_definition():
    r = rng(7)
    for _ in range(25):
        n = int(r.integers(3, 14))
        pts, w = r.random((n, 2)), r.integers(1, 5, n).astype(float)
        got = greedy.greedy_grouping(pts, None, w, 3, 1, seed_policy="first")
        want = naive_greedy(pts, w, 3)
        loss = lambda g: sum(np.ptp(pts[np.array(g) == v], axis=0).sum() * w[np.array(g) == v].sum() for v in set(g))
        assert loss(got.tolist()) == pytest.approx(loss(want))


def test_greedy_is_repeatable_and_complete():
    r = rng(8)
    pts = r.random((80, 2))
    a = greedy.greedy_grouping(pts, k=6, seeds=4, rng=5)
    assert (a == greedy.greedy_grouping(pts, k=6, seeds=4, rng=5)).all()
    assert set(a) <= set(range(6))
    for _ in range(20):
        few = [tuple(p) for p in r.integers(0, 9, (6, 2)) / 9]
        group = greedy.greedy_grouping(few, k=3, seeds=3)
        made = [[p for p, g in zip(few, group, strict=True) if g == v] for v in set(group)]
        assert box_loss(made) >= best_partition(few, 3) - 1e-12
    with pytest.raises(ValueError):
        greedy.greedy_grouping(np.zeros((greedy.MAX_ITEMS + 1, 2)), k=2)
    assert greedy.greedy_grouping(np.zeros((0, 2)), k=3).tolist() == []
    for policy in ("first", "heaviest", "random"):
        assert len(greedy.greedy_grouping(pts, k=3, seeds=2, seed_policy=policy)) == 80


def test_greedy_takes_large_queries():
    """More than 100,000 items, which were refused once."""
    pts = rng(9).random((120_000, 2))
    group = greedy.greedy_grouping(pts, k=3, seeds=1)
    assert len(group) == len(pts) and set(group) == {0, 1, 2}


def test_greedy_candidates_do_not_change_groups(monkeypatch):
    r = rng(10)
    cases = []
    for kind in range(4):
        lo = r.random((300, 2))
        lo = np.floor(lo * 12) / 12 if kind % 2 else lo**4
        hi = lo + r.random((300, 2)) * 0.05 if kind > 1 else lo
        cases.append((lo, hi, r.integers(1, 4, 300).astype(float), 7, 2))
    whole = [greedy.greedy_grouping(*c) for c in cases]
    monkeypatch.setattr(greedy, "CANDIDATES", 8)
    monkeypatch.setattr(greedy, "CROWD", 3)
    for c, want in zip(cases, whole, strict=True):
        assert (greedy.greedy_grouping(*c) == want).all()


def test_gadgets():
    points = ring()
    losses = [box_loss(p) for p in partitions(points) if len(p) == 4]
    assert min(losses) == pytest.approx(0.8)
    assert sum(abs(x - 0.8) < 1e-9 for x in losses) == 2
    triple = [(0, 0), (0.05, 0.05), (-0.045, 0.095)]
    extent = sum(max(p[i] for p in triple) - min(p[i] for p in triple) for i in (0, 1))
    assert extent == pytest.approx(0.19)
    assert box_loss([triple]) - box_loss([triple[:2]]) == pytest.approx(0.37)


def test_minskew_falls_at_every_split():
    r = rng(9)
    density = r.poisson(2, (8, 8)).astype(float)
    density[:3, :3] += 20

    def skew(buckets):
        return sum(((density[a:b, c:d] - density[a:b, c:d].mean()) ** 2).sum() for a, b, c, d in buckets)

    last = math.inf
    for k in range(1, 10):
        buckets = minskew_splits(density, k)
        cover = np.zeros((8, 8))
        for a, b, c, d in buckets:
            cover[a:b, c:d] += 1
        assert (cover == 1).all() and skew(buckets) <= last + 1e-9
        last = skew(buckets)
    best = min(
        skew([(0, t, 0, 8), (t, 8, 0, 8)] if axis == 0 else [(0, 8, 0, t), (0, 8, t, 8)]) for axis in (0, 1) for t in range(1, 8)
    )
    assert skew(minskew_splits(density, 2)) == pytest.approx(best)
    assert minskew_splits(np.ones((4, 4)), 5) == [(0, 4, 0, 4)]


def test_planes_drop_unusable_points(spark):
    from pyspark.sql import functions as F

    rows = [(0.1, 0.2), (None, 0.1), (float("nan"), 0.1), (0.1, float("inf"))]
    df = spark.createDataFrame(rows, "a double, b double")
    assert planes.points(df, F.col("a"), F.col("b")).count() == 1


def test_line_program_solves_all_halves_of_a_depth_at_once():
    import time

    r = rng(5)
    for n, k in ((1, 1), (7, 7), (60, 9), (301, 12)):
        x, w = np.sort(r.integers(0, 90, n)).astype(float), r.integers(1, 4, n).astype(float)
        fast, slow = line.Layers(x, w, k), line.Layers(x, w, k, "quadratic")
        assert np.allclose(fast.losses, slow.losses)
        starts = fast.starts(fast.k)
        ends = [*starts[1:], n]
        assert np.isclose(sum(w[a:b].sum() * (x[b - 1] - x[a]) for a, b in zip(starts, ends, strict=True)), slow.losses[-1])
    x = np.sort(r.random(27_000))
    whole = line.Layers(x, None, 40)
    began = time.process_time()
    line.Layers(x, None, 40)
    assert time.process_time() - began < 8  # 20 s or more with one prefix at a time
    pieces, line.PIECE = line.PIECE, 1000
    try:
        assert line.Layers(x, None, 40).losses == whole.losses
    finally:
        line.PIECE = pieces


def test_centres_near_to_a_box_hold_the_nearest_of_each_of_its_points():
    from boxdigest import baselines

    r = rng(6)
    for trial in range(40):
        side = 2.0 ** -(trial % 8)
        held = np.column_stack([np.arange(30), r.integers(0, 9, (30, 2)) / 8])  # equal and equally near centres
        x, y = (r.integers(0, 17, 200) / 16 * side for _ in range(2))
        whole = np.argmin((x[:, None] - held[:, 1]) ** 2 + (y[:, None] - held[:, 2]) ** 2, axis=1)
        assert (baselines._joined(held, x, y) == whole).all()
    assert len(baselines.near_box(held, (0.0, 0.0), (0.01, 0.01))) < 30


def test_queries_of_many_items_are_grouped_by_tasks_of_their_own(spark):
    rows = [(q, i / 500, (i * 7 % 500) / 500, i / 500, (i * 7 % 500) / 500, 1.0) for q in range(8) for i in range(500)]
    items = spark.createDataFrame(rows, "query_id long, xlo double, ylo double, xhi double, yhi double, weight double")
    made = digest.group_items(items, 3, "curve")
    of = made.rdd.mapPartitions(lambda part: [{r.query_id for r in part}]).collect()
    assert sorted(q for own in of for q in own) == list(range(8)) and max(map(len, of)) == 1
