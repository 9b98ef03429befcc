"""Workloads as batches of settings, refusals instead of silent coarsening, costs of methods."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from boxdigest import baselines, catalog, descent, digest, greedy, line, measures, planes, pyramid, regions, workloads
from boxdigest.curve import with_hilbert
from test_grouping import naive_greedy


@pytest.fixture(scope="module")
def tree(spark, sf_dir):
    return pyramid.build_pyramid(planes.load(spark, sf_dir, "ship"), 16, 8)


def test_a_batch_of_settings_equals_single_runs(spark, sf_dir, tree):
    points = planes.load(spark, sf_dir, "ship")
    grid = workloads.settings(ks=(3, 9), alphas=(2.0, 4.0), sides=(0.2, 0.3))
    rows = workloads.run_workload("t", "ship", tree, points, grid=grid, n_queries=2, seeds=2, rounds=2).collect()
    assert len(rows) == 2 * 8 * 4 + 2 * 4 * 2
    got = {(r.descent, r.grouping, r.k, r.alpha, r.side, r.query_id): (r.pages, r.kprime, r.loss) for r in rows}
    for k, alpha, side in (grid[0], grid[-1]):
        batch = workloads.centred_batch(tree, [(k, alpha, side)], 2).select(*descent.QUERY_COLUMNS)
        held = regions.filter_points(points.select("x", "y"), batch).select("query_id", "x", "y")
        for kind in ("level", "budget"):
            went = descent.DESCENTS[kind](tree, batch, k, alpha)
            pages = {r.query_id: r.pages for r in measures.pages(went.trace).collect()}
            fan = {r.query_id: r.kprime for r in measures.fanin(went.items).collect()}
            for r in measures.loss(digest.group_items(went.items, k, "curve")).collect():
                assert got[kind, "curve", k, alpha, side, r.query_id] == (pages[r.query_id], fan[r.query_id], pytest.approx(r.loss, abs=1e-5))
        if alpha == 2.0:
            for name, boxes in (("kmeans", baselines.kmeans_digest(held, k, 2)), ("minskew", baselines.minskew_digest(held, batch, k))):
                for r in measures.loss(boxes).collect():
                    assert got["exact", name, k, alpha, side, r.query_id][2] == pytest.approx(r.loss, abs=1e-5)
    # more boxes lose less with the curve, and the exact range opens the most pages
    assert all(got[d, "curve", 9, a, s, q][2] <= got[d, "curve", 3, a, s, q][2] for d in ("level", "budget") for a in (4.0,) for s in (0.2, 0.3) for q in (0, 1))
    assert all(v[0] <= got["exact", "kmeans", 3, 2.0, key[4], key[5]][0] for key, v in got.items())


@pytest.mark.parametrize("kind", ["level", "budget"])
def test_greedy_digests_equal_the_definition(spark, tree, kind):
    window = regions.queries(spark, [(0.3, 0.3, 0.45, 0.45)])
    went = descent.DESCENTS[kind](tree, window, 4, 4.0)
    items = went.items.where("weight > 0").toPandas().sort_values([*pyramid.CORNERS, "weight"])
    assert len(items) > 10
    centres = (items[["xlo", "ylo"]].to_numpy() + items[["xhi", "yhi"]].to_numpy()) / 2
    group = np.array(naive_greedy(centres, items["weight"].to_numpy(), 4))
    want = sorted((*own[["xlo", "ylo"]].min(), *own[["xhi", "yhi"]].max(), round(own["weight"].sum(), 6)) for own in (items[group == g] for g in set(group)))
    made = digest.digest(window, tree, 4, 4.0, kind, "greedy", seeds=1, seed_policy="first")[0].toPandas()
    got = sorted((r.xlo, r.ylo, r.xhi, r.yhi, round(r.cnt, 6)) for r in made.itertuples())
    assert np.allclose(got, want)


def test_boxes_and_attributes_agree(spark, sf_dir, tree):
    points = planes.load(spark, sf_dir, "ship")
    window = regions.queries(spark, [(0.2, 0.2, 0.5, 0.6), (0.0, 0.0, 1.0, 1.0), (0.5, 0.5, 0.51, 0.51)])
    items = descent.budget_descent(tree, window, 5, 3.0).items
    boxed = digest.boxed_items(items, 5, "greedy")
    found = digest.box_attributes(boxed, tree, pyramid.attribute_counts(tree, points), points)
    sums = {(r.query_id, r.box_no): r.n for r in found.groupBy("query_id", "box_no").agg(F.sum("n").alias("n")).collect()}
    boxes = {(r.query_id, r.box_no): r.cnt for r in digest.group_items(items, 5, "greedy").collect()}
    assert sums == pytest.approx(boxes)


def test_too_much_is_refused_and_nothing_is_coarsened(spark, monkeypatch):
    rng = np.random.default_rng(1)
    points = spark.createDataFrame([(0, float(x), float(y)) for x, y in rng.random((300, 2))], "query_id long, x double, y double")
    monkeypatch.setitem(digest.MAX_CELLS, "curve", 100)
    with pytest.raises(ValueError, match="order"):
        digest.digest_points(points, 5)
    assert digest.digest_points(points, 5, order=3).count() == 5
    with pytest.raises(ValueError, match="max_items"):
        greedy.greedy_grouping(rng.random((50, 2)), k=3, max_items=40)
    greedy.greedy_grouping(rng.random((50, 2)), k=3, max_items=50)
    monkeypatch.setattr(line, "MAX_POINTERS", 100)
    with pytest.raises(ValueError, match="too many"):
        line.line_grouping(np.arange(60.0), None, 2)


def test_descents_read_what_they_open(spark, sf_dir):
    rows = {r.method: r for r in catalog.queries()["c_spark_io"](spark, sf_dir.replace("0.001", "0.01")).collect()}
    assert rows["budget"].rows_read <= rows["exact"].rows_read < rows["scan"].rows_read / 5
    assert rows["level"].rows_read <= rows["exact"].rows_read


def test_cpu_of_kernels_is_counted(spark, sf_dir, tree):
    window = regions.queries(spark, [(0.2, 0.2, 0.6, 0.6)])
    found = measures.spent(spark, lambda: digest.digest(window, tree, 10, 8.0, "budget", "greedy")[0])
    assert found["python_ms"] > 0 and found["jvm_ms"] > 0 and found["rows_read"] > 0
    assert measures.spent(spark, lambda: tree.items)["python_ms"] == 0


def test_centres_from_ranks_of_many_queries(spark):
    rng = np.random.default_rng(2)
    rows = [(int(q), float(x), float(y)) for q in range(4) for x, y in rng.random((10 * q + 1, 2)).round(1)]
    points = spark.createDataFrame(rows, "query_id long, x double, y double")
    ks = spark.createDataFrame([(0, 3), (1, 5), (2, 1), (3, 40)], "query_id long, k int")
    counts = {r.query_id: r["count"] for r in baselines.initial_centres(points, ks).groupBy("query_id").count().collect()}
    assert counts == {0: 1, 1: 5, 2: 1, 3: 31}
    one = baselines.kmeans_digest(points.where("query_id = 1"), 5, 3)
    all_of = baselines.kmeans_digest(points, ks, 3).where("query_id = 1")
    assert sorted(map(tuple, one.collect())) == sorted(map(tuple, all_of.collect()))


def test_baselines_take_weights_for_copies(spark):
    rng = np.random.default_rng(5)
    rows = [(int(q), float(x), float(y), int(w)) for q in range(3) for (x, y), w in zip(rng.random((30, 2)).round(2), rng.integers(1, 40, 30))]
    single = baselines.weighted(spark.createDataFrame(rows, "query_id long, x double, y double, weight long"))
    every = single.selectExpr("query_id", "x", "y", "explode(sequence(1L, weight))").drop("col")
    assert sorted(map(tuple, baselines.weighted(every).collect())) == sorted(map(tuple, single.collect()))
    got = sorted((r.query_id, r.c, r.cx, r.cy) for r in baselines.initial_centres(single, 7).collect())
    want = []
    placed = with_hilbert(every, 16).toPandas().sort_values(["query_id", "key", "x", "y"])
    for query, own in placed.groupby("query_id"):
        want += [(query, c, *own[["x", "y"]].to_numpy()[(2 * c + 1) * len(own) // 14]) for c in range(7)]
    assert got == want
    batch = regions.queries(spark, [(0.0, 0.0, 1.0, 1.0)] * 3)
    for one, other in ((baselines.kmeans_digest(single, 7, 3), baselines.kmeans_digest(every, 7, 3)), (baselines.minskew_digest(single, batch, 7, 8), baselines.minskew_digest(every, batch, 7, 8))):
        assert sorted(map(tuple, one.collect())) == sorted(map(tuple, other.collect()))
        assert one.agg({"cnt": "sum"}).first()[0] == sum(r[3] for r in rows)
