"""Experiment workloads: methods compared over the published grid of parameters, a row for each window, setting and method.

Windows and settings form one batch of queries, so a workload is one descent of each kind, one grouping of
each kind and one run of each baseline, however many settings it has. CPU time is not part of the rows
(``c_cpu`` and ``w_cpu`` have it), so results are the same at every run.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boxdigest import baselines, descent, digest, measures, objects, planes, pyramid, regions
from boxdigest.curve import hilbert_key_nd
from boxdigest.greedy import greedy_grouping
from boxdigest.line import line_grouping
from boxdigest.model import QUERY
from boxdigest.operators.registry import query
from boxdigest.plans import sql as S
from boxdigest.plans.methods import built
from boxdigest.session import checkpointed

METHODS = ("level+curve", "level+greedy", "budget+curve", "budget+greedy", "kmeans", "minskew")
FOUR, CURVES = METHODS[:4], ("level+curve", "budget+curve")
#: The published defaults and ranges; pages of 4 KB.
K, ALPHA, SIDE, SEEDS = 60, 8.0, 0.1, 10
KS, ALPHAS, SIDES = (20, 40, 60, 80, 100), (2.0, 4.0, 8.0, 16.0, 32.0), (0.05, 0.1, 0.15, 0.2)
#: Not published: rounds of k-means, windows of a comparison, and of rectangles and each setting of a sweep.
ROUNDS, QUERIES, SWEEP_QUERIES = 20, 10, 3
#: Ablations and extensions use small pages, so that pyramids of small tables have several levels.
SMALL = {"leaf_cap": 16, "fanout": 8, "k": 12, "alpha": 4.0, "seeds": 3}
ROW = ("workload", "plane", "descent", "grouping", "k", "alpha", "side", "query_id", "pages", "kprime", "loss", "avg_loss")
BATCH = QUERY + ", j int, k int, alpha double, side double"
Setting = tuple[int, float, float]


def settings(ks=(K,), alphas=(ALPHA,), sides=(SIDE,)) -> list[Setting]:
    return [(k, float(a), float(s)) for s in sides for k in ks for a in alphas]


def centred_batch(tree: pyramid.Pyramid, grid: list[Setting], n: int = QUERIES) -> DataFrame:
    """n windows for each setting, around leaf pages at evenly spread ranks of the page order, so dense zones are hit."""
    leaves = tree.level(0)
    ranked = pyramid.ranked(leaves.select("node_id", "xlo", "ylo", "xhi", "yhi"), "node_id")
    total = leaves.count()
    at: dict[int, list[int]] = {}
    for j in range(n):
        at.setdefault((2 * j + 1) * total // (2 * n), []).append(j)  # few leaves may be taken several times
    rows = ranked.where(F.col("rank").isin(list(at))).collect()  # n rows at most
    found = []
    for k, alpha, side in sorted(grid, key=lambda g: (g[2], g[0], g[1])):
        for j, r in sorted((j, r) for r in rows for j in at[r["rank"]]):
            box = ((r.xlo + r.xhi - side) / 2, (r.ylo + r.yhi - side) / 2, (r.xlo + r.xhi + side) / 2, (r.ylo + r.yhi + side) / 2)
            found.append((len(found), *map(float, box), j, k, alpha, side))
    return leaves.sparkSession.createDataFrame(found, BATCH)


def centred_windows(tree: pyramid.Pyramid, side: float, n: int = QUERIES) -> DataFrame:
    return centred_batch(tree, settings(sides=(side,)), n).select(*descent.QUERY_COLUMNS)


def _measured(workload: str, plane: str, batch: DataFrame, boxes: DataFrame, pages: DataFrame, kprime: DataFrame, kind: str, grouping: str) -> DataFrame:
    extent = F.expr(f"cnt * {measures.EXTENT}")
    losses = boxes.groupBy("query_id").agg(F.round(F.sum(extent), 6).alias("loss"), F.round(F.sum(extent) / F.sum("cnt"), 9).alias("avg_loss"))
    rows = batch.select("query_id", "j", "k", "alpha", "side").join(pages, "query_id").join(kprime, "query_id", "left").join(losses, "query_id", "left")
    rows = rows.drop("query_id").withColumnsRenamed({"j": "query_id"})
    for name, value in {"workload": workload, "plane": plane, "descent": kind, "grouping": grouping}.items():
        rows = rows.withColumn(name, F.lit(value))
    return rows.select(*ROW)


def run_workload(
    workload: str, plane: str, tree: pyramid.Pyramid, points: DataFrame | None, methods=METHODS, grid: list[Setting] | None = None,
    n_queries: int = QUERIES, seeds: int = SEEDS, rounds: int = ROUNDS,
) -> DataFrame:
    """Rows of all methods over a grid of settings; a descent serves both groupings, the exact range both baselines."""
    batch = checkpointed(centred_batch(tree, grid or settings(), n_queries))
    wanted, parts = {m.split("+")[0] for m in methods}, []
    ks = F.broadcast(batch.select("query_id", "k"))  # a row for each query of the batch
    for kind in ("level", "budget"):
        if kind in wanted:
            went = descent.DESCENTS[kind](tree, batch, K, ALPHA)
            pages, kprime = measures.pages(went.trace), measures.fanin(went.items)
            for grouping in ("curve", "greedy"):
                if f"{kind}+{grouping}" in methods:
                    boxes = digest.group_items(went.items.join(ks, "query_id"), K, grouping, **({"seeds": seeds} if grouping == "greedy" else {}))
                    parts.append(_measured(workload, plane, batch, boxes, pages, kprime, kind, grouping))
    if wanted & {"kmeans", "minskew"}:
        # the baselines do not depend on alpha
        first = checkpointed(batch.where(F.col("alpha") == min(a for _, a, _ in grid or settings())))
        held = checkpointed(baselines.weighted(regions.filter_points(points.select("x", "y"), first.select(*descent.QUERY_COLUMNS))))
        pages, kprime = checkpointed(measures.pages(descent.exact_range(tree, first).trace)), held.groupBy("query_id").agg(F.sum("weight").alias("kprime"))
        if "kmeans" in methods:
            parts.append(_measured(workload, plane, first, baselines.kmeans_digest(held, first.select("query_id", "k"), rounds), pages, kprime, "exact", "kmeans"))
        if "minskew" in methods:
            queries = first.select(*descent.QUERY_COLUMNS, "k")
            parts.append(_measured(workload, plane, first, baselines.minskew_digest(held, queries, K), pages, kprime, "exact", "minskew"))
    return reduce(DataFrame.unionByName, parts)


def _plane(spark: SparkSession, sf_dir: str, plane: str, small: bool = False) -> tuple[pyramid.Pyramid, DataFrame]:
    size = (SMALL["leaf_cap"], SMALL["fanout"]) if small else pyramid.page_capacity()
    return built(spark, sf_dir, plane, "curve", *size), planes.load(spark, sf_dir, plane)


def workload_sql(workload: str, plane: str, grid: list[Setting], n: int = QUERIES, losses: bool = True) -> str:
    """SQL of both curve methods' rows; without losses only what the descents cost."""
    parts = []
    for kind, make in (("level", S.level_descent), ("budget", S.budget_descent)):
        body = f"WITH RECURSIVE {S.pyramid(plane, *pyramid.page_capacity())},\n{S.centred(n, grid)},\n{make(0, 0, want='want')},\n"
        body += "cost AS (SELECT query_id, CAST(sum(pages) AS BIGINT) AS pages FROM opened GROUP BY 1), fan AS (SELECT query_id, count(*) AS kprime FROM emitted GROUP BY 1)"
        labels = f"'{workload}' AS workload, '{plane}' AS plane, '{kind}' AS descent, CAST(k AS INTEGER) AS k, alpha, side, CAST(j AS INTEGER) AS query_id, pages, kprime"
        if losses:
            body += (
                f",\nasked AS (SELECT e.*, w.k FROM emitted e JOIN wins w USING (query_id)),\n{S.curve_lines('asked', 'k')},\n{S.line_program('line', 'k')},\n"
                f"boxes AS ({S.run_boxes().replace('round(sum(m), 6)', 'sum(m)')}),\nsizes AS (SELECT query_id, count(*) AS n, max(k) AS most FROM heavy GROUP BY 1),\n"
                "shown AS (SELECT b.query_id, b.cnt, b.xhi - b.xlo + b.yhi - b.ylo AS extent FROM boxes b JOIN sizes USING (query_id) WHERE n > most UNION ALL "
                "SELECT query_id, weight, xhi - xlo + yhi - ylo FROM heavy JOIN sizes USING (query_id) WHERE n <= most),\n"
                "lost AS (SELECT query_id, round(sum(cnt * extent), 6) AS loss, round(sum(cnt * extent) / sum(cnt), 9) AS avg_loss FROM shown GROUP BY 1)"
            )
            labels += ", 'curve' AS grouping, loss, avg_loss"
        joined = "wins JOIN cost USING (query_id) LEFT JOIN fan USING (query_id)" + (" LEFT JOIN lost USING (query_id)" if losses else "")
        parts.append(f"SELECT * FROM ({body}\nSELECT {labels} FROM {joined})")
    return "\nUNION ALL\n".join(parts)


COSTS = ("workload", "plane", "descent", "k", "alpha", "side", "query_id", "pages", "kprime")


def _registered(name: str, plane: str, methods, grid: list[Setting], checked: str) -> None:
    """A workload, and beside it what SQL can express of it: rows of the curve methods, or only their descents' costs."""
    workload, n = name.split("_", 1)[1], QUERIES if len(grid) == 1 else SWEEP_QUERIES

    @query(name)
    def _run(spark, sf_dir):
        return run_workload(workload, plane, *_plane(spark, sf_dir, plane), methods=methods, grid=grid, n_queries=n)

    if checked:

        @query(f"{name}_{checked}", workload_sql(workload, plane, grid, n, losses=checked == "curve"))
        def _check(spark, sf_dir):
            rows = run_workload(workload, plane, *_plane(spark, sf_dir, plane), methods=CURVES, grid=grid, n_queries=n)
            return rows if checked == "curve" else rows.select(*COSTS)


_registered("w_compare", "order", METHODS, settings(), "curve")
for _p in ("ship", "part", "skew"):
    _registered(f"w_compare_{_p}", _p, METHODS, settings(), "costs" if _p != "part" else "curve")
for _p in ("skew", "order", "event"):
    _checked = "curve" if _p == "order" else "costs"  # dense windows have too many items for the program in SQL
    _registered(f"w_vary_k_{_p}", _p, METHODS if _p == "skew" else FOUR, settings(ks=KS), _checked)
    _registered(f"w_vary_alpha_{_p}", _p, FOUR, settings(alphas=ALPHAS), _checked)
    _registered(f"w_vary_window_{_p}", _p, FOUR, settings(sides=SIDES), _checked)


@query("w_cpu")
def cpu(spark: SparkSession, sf_dir: str) -> DataFrame:
    """CPU of JVMs and Python kernels of each method, by window of the default setting, on a real and a skewed plane."""
    rows = []
    for plane in ("order", "skew"):
        tree, points = _plane(spark, sf_dir, plane)
        for method in METHODS:
            found = measures.spent(spark, lambda t=tree, p=points, m=method, n=plane: run_workload("cpu", n, t, p, methods=(m,), n_queries=SWEEP_QUERIES))
            rows.append((plane, method, SWEEP_QUERIES, *(float(round(found[c] / SWEEP_QUERIES, 1)) for c in ("jvm_ms", "python_ms", "wall_ms"))))
    return spark.createDataFrame(rows, "plane string, method string, windows int, jvm_ms double, python_ms double, wall_ms double")


@query("w_zoom")
def zoom(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A window answered by 20 boxes of the index (budget descent, greedy grouping), then twice its densest box, until points fit 400 bytes."""
    (tree, points), parts = _plane(spark, sf_dir, "event"), []
    window = (0.0, 0.0, 0.1, 0.1)
    for step in range(3):
        kind, answer = digest.explore(points.select("x", "y"), window, 400, "greedy", tree, ALPHA, seeds=SEEDS)
        if kind == "points":
            parts.append(answer.select(F.lit(step).alias("step"), F.lit(kind).alias("kind"), "x", "y", F.col("x").alias("xhi"), F.col("y").alias("yhi"), F.lit(1.0).alias("cnt")))
            break
        answer = checkpointed(answer)
        parts.append(answer.select(F.lit(step).alias("step"), F.lit(kind).alias("kind"), F.col("xlo").alias("x"), F.col("ylo").alias("y"), "xhi", "yhi", "cnt"))
        densest = digest.render_order(answer).where("density < double('inf')").orderBy(F.desc("layer")).first()
        if densest is None:
            break
        window = (densest.xlo, densest.ylo, densest.xhi, densest.yhi)
    return reduce(DataFrame.unionByName, parts)


@query("w_rectangles")
def rectangles(spark, sf_dir):
    """Rectangles around skewed points, and lines, through the four methods."""
    parts = []
    for name, boxes in (("rect", objects.rectangles(spark, sf_dir)), ("span", objects.spans(spark, sf_dir))):
        parts.append(run_workload("rectangles", name, pyramid.build_pyramid(boxes), None, methods=FOUR, n_queries=SWEEP_QUERIES))
    return reduce(DataFrame.unionByName, parts)


@query("w_attr")
def attributes(spark, sf_dir):
    """Events of each type in each box of the windows' digests."""
    tree, points = _plane(spark, sf_dir, "event")
    counts, parts = pyramid.attribute_counts(tree, points), []
    for kind in ("level", "budget"):
        items = descent.DESCENTS[kind](tree, centred_windows(tree, SIDE), 20, ALPHA).items
        found = digest.box_attributes(digest.boxed_items(items, 20, "greedy"), tree, counts, points)
        parts.append(found.select(F.lit(kind).alias("descent"), "query_id", "box_no", "attr", F.round("n", 6).alias("n")))
    return reduce(DataFrame.unionByName, parts)


@query("w_loss_cap")
def loss_cap(spark, sf_dir):
    """Least k for caps on the loss, by halving, by scanning and from one dynamic program."""
    tree, _ = _plane(spark, sf_dir, "order", small=True)
    items = descent.budget_descent(tree, centred_windows(tree, SIDE), 10, SMALL["alpha"]).items
    parts = []
    for strategy, grouping in (("binary", "curve"), ("scan", "curve"), ("dp", "curve"), ("binary", "greedy")):
        for cap in (20.0, 5.0):
            made = digest.digest_for_loss(items, cap, grouping, strategy, seeds=2)
            one = made.groupBy("query_id").agg(F.max("k").alias("k"), F.round(F.max("loss"), 6).alias("loss"), F.bool_and("met").alias("met"))
            parts.append(one.withColumns({"cap": F.lit(cap), "strategy": F.lit(strategy), "grouping": F.lit(grouping)}))
    return reduce(DataFrame.unionByName, parts)


@query("w_progressive")
def progressive(spark, sf_dir):
    tree, _ = _plane(spark, sf_dir, "order")
    items = descent.budget_descent(tree, centred_windows(tree, SIDE), 80, ALPHA).items
    parts = []
    for step, k, made in digest.progressive(items, 10, 2, 4, "curve"):
        extent = F.sum(F.expr(f"cnt * {measures.EXTENT}")) / F.sum("cnt")
        one = made.groupBy("query_id").agg(F.count("*").alias("boxes"), F.round(extent, 9).alias("avg_loss"))
        parts.append(one.withColumns({"step": F.lit(step), "k": F.lit(k)}))
    return reduce(DataFrame.unionByName, parts)


@query("w_shapes")
def shapes(spark, sf_dir):
    """Digests of a circle, a rotated box and a triangle: their points, grouped by the curve."""
    points = planes.load(spark, sf_dir, "order").select("x", "y")
    kinds = [regions.Region.circle(0.5, 0.4, 0.1), regions.Region.rotated(0.5, 0.4, 0.3, 0.1, 0.6), regions.Region.of_polygon([(0.2, 0.2), (0.7, 0.3), (0.4, 0.6)])]
    held = reduce(DataFrame.unionByName, [points.where(r.contains(F.col("x"), F.col("y"))).withColumn("query_id", F.lit(i).cast("long")) for i, r in enumerate(kinds)])
    return digest.digest_points(held, 20)


def _ablation(spark, sf_dir, plane: str, name: str, options: dict[str, dict], kind: str = "budget") -> DataFrame:
    tree, _ = _plane(spark, sf_dir, plane, small=True)
    batch = checkpointed(centred_windows(tree, SIDE))
    parts = []
    for label, how in options.items():
        rule, grouping = how.pop("count_rule", "node_area"), how.pop("grouping", "greedy")
        boxes, trace = digest.digest(batch, how.pop("tree", tree), SMALL["k"], SMALL["alpha"], kind, grouping, count_rule=rule, **how)
        extent = F.expr(f"cnt * {measures.EXTENT}")
        one = boxes.groupBy("query_id").agg(F.count("*").alias("boxes"), F.round(F.sum("cnt"), 6).alias("counted"), F.round(F.sum(extent) / F.sum("cnt"), 9).alias("avg_loss"))
        parts.append(one.join(measures.pages(trace), "query_id").withColumns({"ablation": F.lit(name), "choice": F.lit(label)}))
    return reduce(DataFrame.unionByName, parts)


@query("w_ablate_count_rule")
def _count_rule(spark, sf_dir):
    return _ablation(spark, sf_dir, "skew", "count_rule", {r: {"count_rule": r} for r in regions.COUNT_RULES})


@query("w_ablate_packing")
def _packing(spark, sf_dir):
    return _ablation(spark, sf_dir, "part", "packing", {p: {"tree": built(spark, sf_dir, "part", p)} for p in ("curve", "tile", "prefix")})


@query("w_ablate_cost")
def _cost(spark, sf_dir):
    return _ablation(spark, sf_dir, "skew", "cost", {c: {"grouping": "curve", "cost": c} for c in ("curve", "box")})


@query("w_ablate_anchor")
def _anchor(spark, sf_dir):
    return _ablation(spark, sf_dir, "skew", "anchor", {a: {"anchor": a} for a in ("centroid", "box")})


@query("w_ablate_seeds")
def _seeds(spark, sf_dir):
    return _ablation(spark, sf_dir, "skew", "seeds", {str(s): {"seeds": s} for s in (1, 5, 20)} | {p: {"seed_policy": p} for p in ("first", "heaviest")})


@query("w_ablate_order")
def _order(spark, sf_dir):
    return _ablation(spark, sf_dir, "part", "order", {str(h): {"grouping": "curve", "order": h} for h in (4, 8, 16)})


@query("w_dims")
def dims(spark, sf_dir):
    """Grouping in 2, 3 and 4 dimensions: vectors collapsed to lattice cells, loss by curve and by greedy grouping."""
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").where("embedding is not null")
    order, k, parts = 3, SMALL["k"], []
    for d in (2, 3, 4):
        unit = F.transform(F.slice("embedding", 1, d), lambda v: F.least(F.greatest((v.cast("double") + 1) / 2, F.lit(0.0)), F.lit(1.0)))
        cell = F.transform(unit, lambda v: F.least(F.floor(v * (1 << order)), F.lit((1 << order) - 1)).cast("double"))
        parts.append(rows.select(F.lit(d).alias("d"), cell.alias("cell"), hilbert_key_nd(unit, order).alias("key")).groupBy("d", "cell", "key").agg(F.count("*").cast("double").alias("weight")))

    def kernel(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("key")
        at, w = np.stack(frame["cell"].to_numpy()) / (1 << order), frame["weight"].to_numpy()
        found = []
        for name in ("curve", "greedy"):
            if name == "curve":
                group, _ = line_grouping(frame["key"].to_numpy(float), w, k)
            else:
                group = greedy_grouping(at, None, w, k, SMALL["seeds"])
            loss = sum((at[group == g].max(0) - at[group == g].min(0)).sum() * w[group == g].sum() for g in np.unique(group))
            found.append((int(frame["d"].iloc[0]), name, len(np.unique(group)), float(w.sum()), round(float(loss), 6)))
        return pd.DataFrame(found, columns=["d", "grouping", "boxes", "points", "loss"])

    return reduce(DataFrame.unionByName, parts).groupBy("d").applyInPandas(kernel, "d int, grouping string, boxes int, points double, loss double")


__all__ = ["run_workload", "settings", "workload_sql"]
