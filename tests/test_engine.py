"""Regions, pyramids, descents and digests on small sets, and invariants of the methods."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from boxdigest import baselines, descent, digest, measures, model, objects, planes, pyramid, regions


@pytest.fixture(scope="module")
def points(spark):
    r = np.random.default_rng(3)
    pts = np.vstack([r.random((400, 2)), r.normal(0.3, 0.03, (400, 2)), np.repeat([[0.5, 0.5]], 40, axis=0)]).clip(0, 1)
    return spark.createDataFrame([(float(a), float(b), "uv"[int(a > 0.4)]) for a, b in pts], "x double, y double, attr string").cache()


@pytest.fixture(scope="module")
def trees(points):
    return {p: pyramid.build_pyramid(points, 8, 4, p) for p in ("curve", "tile", "prefix")}


@pytest.fixture(scope="module")
def batch(spark):
    return regions.queries(spark, [(0.2, 0.2, 0.45, 0.4), (0, 0, 1, 1), (2, 2, 3, 3), (0.5, 0.5, 0.5, 0.5)])


def test_count_rules(spark):
    boxes = spark.createDataFrame(
        [(0.0, 0.0, 2.0, 2.0, 0.5, 0.5, 1.5, 1.5), (0.45, 0.4, 0.55, 0.5, 0.5, 0.0, 1.5, 1.0), (0.0, 0.5, 2.0, 0.5, 1.0, 0.0, 3.0, 1.0)],
        "xlo double, ylo double, xhi double, yhi double, qxlo double, qylo double, qxhi double, qyhi double",
    )
    node = [r[0] for r in boxes.select(regions.covered_share("node_area")).collect()]
    query = [r[0] for r in boxes.select(regions.covered_share("query_area")).collect()]
    assert node == pytest.approx([0.25, 0.5, 0.5])
    assert query == pytest.approx([1.0, 0.005, 0.0])
    with pytest.raises(ValueError):
        regions.covered_share("other")


def test_touching_boxes_meet(spark):
    one = spark.createDataFrame([(0.0, 0.0, 1.0, 1.0, 1.0, 1.0, 2.0, 2.0)], "xlo double, ylo double, xhi double, yhi double, qxlo double, qylo double, qxhi double, qyhi double")
    assert one.where(regions.meets()).count() == 1


@pytest.mark.parametrize("packing", ["curve", "tile", "prefix"])
def test_pyramid_invariants(trees, packing):
    tree = trees[packing]
    nodes = tree.nodes.toPandas()
    assert (nodes.groupby("level")["n"].sum() == 840).all()
    assert (nodes.level == nodes.level.max()).sum() == 1
    for level in range(1, tree.height + 1):
        kids = nodes[nodes.level == level - 1].groupby("parent_id").agg({"xlo": "min", "ylo": "min", "xhi": "max", "yhi": "max", "n": "sum", "node_id": "count"})
        up = nodes[nodes.level == level].set_index("node_id").sort_index()
        for c in ("xlo", "ylo", "xhi", "yhi", "n"):
            assert (kids.sort_index()[c].to_numpy() == up[c].to_numpy()).all()
        assert (kids.sort_index()["node_id"].to_numpy() == up["child_count"].to_numpy()).all()
        if packing != "prefix":
            assert up["child_count"].max() <= 4
    if packing != "prefix":
        assert nodes[nodes.level == 0]["child_count"].max() <= 8


@pytest.mark.parametrize("packing", ["curve", "tile", "prefix"])
def test_exact_range_and_descents(trees, points, batch, packing):
    tree, rows = trees[packing], points.select("x", "y").toPandas()
    exact = {r.query_id: r.n for r in descent.exact_range(tree, batch).items.groupBy("query_id").agg(F.sum("weight").alias("n")).collect()}
    want = {0: int(((rows.x.between(0.2, 0.45)) & (rows.y.between(0.2, 0.4))).sum()), 1: 840, 3: 40}
    assert exact == want
    full = {r.query_id: r.pages for r in measures.pages(descent.exact_range(tree, batch).trace).collect()}
    for kind, make in descent.DESCENTS.items():
        went = make(tree, batch, 5, 3.0)
        items = went.items.toPandas()
        whole = items[items.query_id == 1]
        assert whole["weight"].sum() == pytest.approx(840) and whole["is_exact"].all()
        assert not (items.query_id == 2).any()
        pages = {r.query_id: r.pages for r in measures.pages(went.trace).collect()}
        assert all(pages[q] <= full[q] for q in pages)
        if kind == "level":
            counts = items.groupby("query_id").size()
            assert (items.groupby("query_id")["level"].nunique() == 1).all()
            assert counts[1] >= 15 or items["level"].min() == -1
        inside = items.merge(batch.toPandas(), on="query_id")
        assert ((inside.xlo >= inside.qxlo) & (inside.xhi <= inside.qxhi) & (inside.ylo >= inside.qylo) & (inside.yhi <= inside.qyhi)).all()


@pytest.mark.parametrize("kind", ["level", "budget"])
@pytest.mark.parametrize("grouping", ["curve", "greedy"])
def test_four_methods(trees, batch, kind, grouping):
    boxes, _ = digest.digest(batch, trees["curve"], 5, 3.0, kind, grouping, seeds=3)
    model.require(boxes, model.DIGEST)
    found = boxes.toPandas()
    assert found.groupby("query_id").size().max() <= 5
    assert found[found.query_id == 1]["cnt"].sum() == pytest.approx(840)
    again = digest.digest(batch, trees["curve"], 5, 3.0, kind, grouping, seeds=3)[0].toPandas()
    order = ["query_id", "box_no"]
    assert found.sort_values(order).reset_index(drop=True).equals(again.sort_values(order).reset_index(drop=True))


def test_exact_counts(trees, batch):
    boxes, _ = digest.digest(batch, trees["curve"], 5, 2.0, "budget", "greedy", seeds=2, counts="exact")
    exact = {r.query_id: r.n for r in descent.exact_range(trees["curve"], batch).items.groupBy("query_id").agg(F.sum("weight").alias("n")).collect()}
    assert {r.query_id: r.c for r in boxes.groupBy("query_id").agg(F.sum("cnt").alias("c")).collect()} == pytest.approx(exact)


def test_budget_split(spark):
    kids = spark.createDataFrame([(0, 1, 1000.0, 0.01, 10), (0, 2, 1000.0, 0.08, 10), (0, 3, 8000.0, 0.01, 10), (1, 1, 5.0, 0.0, 6), (1, 2, 10.0, 0.0, 6)], "q int, c int, weight double, area double, kappa int")
    got = {(r.q, r.c): r.share for r in descent.allocate_budget(kids, ["q"]).collect()}
    assert [got[0, c] for c in (1, 2, 3)] == [2, 3, 6] and [got[1, c] for c in (1, 2)] == [2, 4]


def test_real_budgets_are_best():
    r = np.random.default_rng(0)
    for _ in range(50):
        n, area, kappa = r.random(5) * 1000 + 1, r.random(5) + 0.01, 20
        share = n ** (2 / 3) * area ** (1 / 3)
        best = (2 * n * np.sqrt(area / (kappa * share / share.sum()))).sum()
        for _ in range(100):
            other = r.random(5) + 1e-3
            assert (2 * n * np.sqrt(area / (kappa * other / other.sum()))).sum() >= best - 1e-9


def node_rows(tree):
    return sorted(map(tuple, tree.nodes.select("level", "node_id", "parent_id", *pyramid.CORNERS, "n", "child_count").collect()), key=str)


def test_append_equals_rebuild(points):
    whole = pyramid.build_pyramid(points, packing="prefix")
    part = pyramid.build_pyramid(points.where("x < 0.5"), packing="prefix")
    grown = pyramid.append_points(part, points.where("x >= 0.5"))
    assert node_rows(grown) == node_rows(whole)
    with pytest.raises(ValueError):
        pyramid.append_points(pyramid.build_pyramid(points, 8, 4, "curve"), points)


@pytest.mark.parametrize("delta", [[], [(0.999, 0.001)], [(0.3, 0.3)] * 3, [(0.0, 1.0), (1.0, 0.0), (0.31, 0.29)], [(i / 50, (i * 7 % 50) / 50) for i in range(50)]])
def test_append_of_any_delta(spark, points, delta):
    more = spark.createDataFrame([(float(a), float(b)) for a, b in delta], "x double, y double")
    old = points.where("x between 0.25 and 0.35 and y between 0.25 and 0.35").select("x", "y")
    whole = pyramid.build_pyramid(old.unionByName(more), packing="prefix")
    grown = pyramid.append_points(pyramid.build_pyramid(old, packing="prefix"), more)
    assert node_rows(grown) == node_rows(whole) and grown.height == whole.height
    assert sorted(map(tuple, grown.items.collect())) == sorted(map(tuple, whole.items.collect()))


def test_empty_and_single(spark, batch):
    none = spark.createDataFrame([], "x double, y double")
    tree = pyramid.build_pyramid(none, 8, 4)
    assert descent.budget_descent(tree, batch, 3).items.count() == 0
    one = pyramid.build_pyramid(spark.createDataFrame([(0.3, 0.3)], "x double, y double"), 8, 4)
    assert digest.digest(batch, one, 3)[0].where("query_id = 0").first().cnt == 1
    with pytest.raises(ValueError):
        pyramid.build_pyramid(none, 0, 4)


def test_page_capacity():
    assert pyramid.page_capacity(4096) == (170, 102)


def test_attribute_counts(trees, points):
    counts = pyramid.attribute_counts(trees["curve"], points)
    by = {(r.level, r.attr): r.n for r in counts.groupBy("level", "attr").agg(F.sum("n").alias("n")).collect()}
    want = {r.attr: r["count"] for r in points.groupBy("attr").count().collect()}
    assert all(by[level, a] == n for a, n in want.items() for level in range(trees["curve"].height + 1))


def test_loss_cap(trees, batch):
    items = descent.budget_descent(trees["curve"], batch, 8, 2.0).items.where("query_id in (0, 1)")
    cap = max(r.loss for r in measures.loss(digest.group_items(items, 10, "curve")).collect())
    for strategy in ("scan", "dp"):
        made = digest.digest_for_loss(items, cap, "curve", strategy).toPandas()
        assert made["met"].all() and (made["loss"] <= cap).all()
    kept = digest.digest_for_loss(items, cap, "curve", "scan").groupBy("query_id").agg(F.max("k").alias("k")).collect()
    for r in kept:
        if r.k > 1:
            less = digest.group_items(items.where(f"query_id = {r.query_id}"), r.k - 1, "curve")
            assert measures.loss(less).first().loss > cap
    never = digest.digest_for_loss(items, -1.0, "curve", "binary").toPandas()
    assert not never["met"].any()


def test_progressive_merges_items_of_one_cell(spark):
    """At most k items, two of them in one curve cell: runs of cells, as in the query's SQL."""
    rows = [(1, x, x, x, x, 1.0, True) for x in (0.5, 0.5000001, 0.9)]
    items = spark.createDataFrame(rows, "query_id long, xlo double, ylo double, xhi double, yhi double, weight double, is_exact boolean")
    (_, _, made), *_ = digest.progressive(items, 10, 2, 1, "curve")
    assert sorted(r.cnt for r in made.collect()) == [1.0, 2.0]
    assert digest.group_items(items, 10, "curve").count() == 3


def test_progressive_and_explore(points, trees, batch):
    items = descent.budget_descent(trees["curve"], batch, 40, 2.0).items
    steps = [(k, b.where("query_id = 1").count()) for _, k, b in digest.progressive(items, 5, 2, 3, "curve")]
    assert [k for k, _ in steps] == [5, 10, 20] and all(n <= k for k, n in steps)
    kind, rows = digest.explore(points, (0.2, 0.2, 0.4, 0.4), 400, "curve")
    assert kind == "digest" and rows.count() <= 20
    kind, rows = digest.explore(points, (0.9, 0.9, 0.95, 0.95), 400)
    assert kind == "points" and rows.count() <= 50


def test_measures(spark):
    pts = spark.range(4147).select(F.lit(0).cast("long").alias("query_id"))
    boxes = spark.range(20).select(F.lit(0).cast("long").alias("query_id"))
    size = measures.size_bytes(pts, boxes).first()
    assert (size.exact_bytes, size.digest_bytes) == (33176, 400) and round(size.reduction, 1) == 82.9
    two = spark.createDataFrame([(0, 0, 0.0, 0.0, 2.0, 1.0, 3.0, True), (0, 1, 1.0, 0.5, 3.0, 1.5, 1.0, True)], model.DIGEST)
    assert measures.loss(two).first().loss == 12.0 and measures.avg_loss(two).first().avg_loss == 3.0
    assert measures.overlap(two).first().area == 0.5
    held = spark.createDataFrame([(0, 0.1, 0.1), (0, 2.9, 1.4)], "query_id long, x double, y double")
    assert measures.audited_loss(held, two).first().audited_loss == 6.0
    assert measures.density(two).first().density == 1.5


def test_shapes():
    r = regions.Region
    circle, square = r.circle(0.5, 0.5, 0.2), r.rotated(0.5, 0.5, 0.2, 0.2, math.pi / 4)
    assert regions.clip_area(circle.vertices(), (0, 0, 1, 1)) == pytest.approx(math.pi * 0.04, rel=1e-9)
    assert regions.clip_area(circle.vertices(), (0.5, 0, 1, 1)) == pytest.approx(math.pi * 0.02, rel=1e-3)
    assert regions.clip_area(square.vertices(), (0, 0, 1, 1)) == pytest.approx(0.04)
    assert regions.clip_area(square.vertices(), (0.5, 0.5, 1, 1)) == pytest.approx(0.01)
    assert regions.clip_area(square.vertices(), (0.8, 0.8, 1, 1)) == 0
    triangle = r.of_polygon([(0, 0), (1, 0), (0, 1)])
    assert regions.clip_area(triangle.vertices(), (0.25, 0.25, 1, 1)) == pytest.approx(0.125)
    grid = (np.stack(np.meshgrid(np.arange(400), np.arange(400)), -1).reshape(-1, 2) + 0.5) / 400
    for shape in (circle, square, triangle):
        box = (0.3, 0.2, 0.7, 0.6)
        inside = regions._within(shape.vertices(), grid * (box[2] - box[0], box[3] - box[1]) + box[:2])
        assert regions.clip_area(shape.vertices(), box) == pytest.approx(inside.mean() * 0.16, abs=1e-3)


def test_shape_columns(spark):
    box = spark.createDataFrame([(0.3, 0.2, 0.7, 0.6)], "xlo double, ylo double, xhi double, yhi double")
    c = [F.col(n) for n in box.columns]
    for shape in (regions.Region.circle(0.5, 0.5, 0.2), regions.Region.rotated(0.5, 0.4, 0.3, 0.1, 0.4)):
        values = [box.select(regions.overlap_area(shape, how, 48)(*c)).first()[0] for how in ("exact", "sample", "grid")]
        assert max(values) - min(values) < 0.006
    assert box.select(regions.overlap_area(regions.Region.box(0.5, 0.5, 1, 1))(*c)).first()[0] == pytest.approx(0.02)


@pytest.mark.parametrize("kind", ["level", "budget"])
def test_regions_in_descents(spark, trees, points, kind):
    for region in (regions.Region.circle(0.4, 0.4, 0.3), regions.Region.rotated(0.4, 0.4, 0.5, 0.2, 0.5), regions.Region.of_polygon([(0.1, 0.1), (0.9, 0.2), (0.4, 0.8)])):
        exact = points.where(region.contains(F.col("x"), F.col("y"))).count()
        batch = descent.region_query(spark, region)
        fine = descent.DESCENTS[kind](trees["curve"], batch, 1000, 8.0, region=region).items.agg(F.sum("weight")).first()[0]
        assert fine == exact
        coarse = descent.DESCENTS[kind](trees["curve"], batch, 3, 4.0, region=region).items.agg(F.sum("weight")).first()[0]
        assert abs(coarse - exact) < 0.3 * exact


def test_spark_io(spark, sf_dir):
    found = measures.spark_io(spark.read.parquet(f"{sf_dir}/orders.parquet").groupBy("o_orderstatus").count())
    assert found["rows_read"] == 1500 and found["shuffle_bytes"] > 0 and found["stages"] >= 2


def test_objects(spark, batch):
    df = spark.createDataFrame([(0.3, 0.3, 0.1, 0.2), (None, 0.0, 1.0, 1.0)], "a double, b double, c double, d double")
    boxes = objects.objects_to_items(df, *(F.col(n) for n in "abcd"))
    assert [tuple(r) for r in boxes.collect()] == [(0.1, 0.2, 0.3, 0.3)]
    tree = pyramid.build_pyramid(boxes, 4, 4)
    found = descent.level_descent(tree, batch, 1, 100.0).items.where("query_id = 0").first()
    assert (found.xlo, found.ylo, found.xhi, found.yhi, found.weight) == (0.2, 0.2, 0.3, 0.3, 1.0)


def test_baselines_cover_all_points(points, batch):
    held = regions.filter_points(points.select("x", "y"), batch)
    n = {r.query_id: r["count"] for r in held.groupBy("query_id").count().collect()}
    for boxes in (
        baselines.kmeans_digest(held, 4, 2), baselines.minskew_digest(held, batch, 4, 8), baselines.sample_digest(held, 4), baselines.grid_digest(held, batch, 2),
        digest.digest_points(held.select("query_id", "x", "y"), 4),
    ):
        got = {r.query_id: r.c for r in boxes.groupBy("query_id").agg(F.sum("cnt").alias("c")).collect() if r.query_id != 3}
        assert got == {q: float(c) for q, c in n.items() if q != 3}


def test_require(spark):
    with pytest.raises(ValueError):
        model.require(spark.range(1), "id string")
    assert model.require(spark.range(1), "id bigint").count() == 1


def test_observed_counts(spark):
    from pyspark.sql import Observation

    seen = Observation("plane")
    df = spark.createDataFrame([(0.1, 0.2), (None, 0.3)], "x double, y double")
    df.observe(seen, F.count_if(F.col("x").isNull()).alias("unusable")).collect()
    assert seen.get["unusable"] == 1
    assert planes.observed(df).count() == 2


def test_append_reaches_empty_regions_and_more_levels(spark):
    few = [(0.99, 0.98), (0.9901, 0.9801)]
    many = [(0.001 + 0.24 * (i % 20) / 20, 0.001 + 0.24 * (i // 20) / 20) for i in range(400)]
    frame = lambda rows: spark.createDataFrame(rows, "x double, y double")
    columns = ["level", "node_id", "parent_id", "xlo", "ylo", "xhi", "yhi", "n", "child_count"]
    rows = lambda p: sorted(map(tuple, p.nodes.select(columns).collect()), key=str)
    whole = pyramid.build_pyramid(frame(few + many), packing="prefix")
    for old, new in ((many, few), (few, many)):
        grown = pyramid.append_points(pyramid.build_pyramid(frame(old), packing="prefix"), frame(new))
        assert grown.height == whole.height and rows(grown) == rows(whole)
        found = descent.exact_range(grown, regions.queries(spark, [(0.98, 0.97, 1.0, 1.0)])).items
        assert found.agg(F.sum("weight")).first()[0] == 2
    with pytest.raises(ValueError, match="fan-out"):
        pyramid.append_points(pyramid.build_pyramid(frame(many), fanout=4, packing="prefix"), frame(few))
