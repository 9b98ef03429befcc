"""Named queries of the methods, baselines and measures, with SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boxdigest import baselines, curve, descent, digest, line, measures, objects, planes, pyramid, regions
from boxdigest.operators.registry import query
from boxdigest.plans import sql as S
from boxdigest.session import remove_folder

#: Windows on the planes (lower-left and upper-right corners).
WINDOWS = [(0.0, 0.0, 0.1, 0.1), (0.2, 0.02, 0.3, 0.12), (0.45, 0.45, 0.55, 0.55), (0.0, 0.0, 0.2, 0.2)]
LEAF_CAP, FANOUT, K, ALPHA = 16, 8, 12, 4.0

_BUILT: dict[tuple, pyramid.Pyramid] = {}


#: Pyramids that are kept for further queries; the folder of the one unused for longest is removed.
KEPT = 24


def built(spark: SparkSession, sf_dir: str, plane: str, packing: str = "curve", leaf_cap: int = LEAF_CAP, fanout: int = FANOUT) -> pyramid.Pyramid:
    """A plane's pyramid, built once a session while it is in use."""
    key = (spark.sparkContext.applicationId, sf_dir, plane, packing, leaf_cap, fanout)
    if key in _BUILT:
        _BUILT[key] = _BUILT.pop(key)  # the latest
    else:
        for old in list(_BUILT)[: max(0, len(_BUILT) - KEPT + 1)]:
            gone = _BUILT.pop(old)
            if old[0] == key[0]:
                remove_folder(spark, gone.path)
        _BUILT[key] = pyramid.build_pyramid(planes.load(spark, sf_dir, plane), leaf_cap, fanout, packing)
    return _BUILT[key]


def windows(spark: SparkSession) -> DataFrame:
    return regions.queries(spark, WINDOWS)


def held(spark: SparkSession, sf_dir: str, plane: str) -> DataFrame:
    return regions.filter_points(planes.load(spark, sf_dir, plane), windows(spark))


def grid_of(spark: SparkSession, sf_dir: str, plane: str = "event", side: int = 5) -> DataFrame:
    return baselines.grid_digest(held(spark, sf_dir, plane), windows(spark), side)


_GRID = f"WITH {S.held('event', WINDOWS)},\n{S.grid(5)}\n"


@query(
    "m_digest_from_groups",
    f"WITH {S.held('event', WINDOWS)} SELECT query_id, CAST(({planes.sql_lattice('x', 64)} + 3 * {planes.sql_lattice('y', 64)}) % 7 AS BIGINT) AS box_no, "
    "min(x) AS xlo, min(y) AS ylo, max(x) AS xhi, max(y) AS yhi, CAST(count(*) AS DOUBLE) AS cnt, TRUE AS is_exact FROM held GROUP BY ALL",
)
def _groups(spark, sf_dir):
    points = held(spark, sf_dir, "event").withColumn("group_no", (planes.lattice(F.col("x"), 64) + 3 * planes.lattice(F.col("y"), 64)) % 7)
    return digest.digest_from_groups(points)


@query("c_loss", _GRID + "SELECT query_id, round(sum(cnt * (xhi - xlo + yhi - ylo)), 6) AS loss FROM grid GROUP BY query_id")
def _loss(spark, sf_dir):
    return measures.loss(grid_of(spark, sf_dir)).withColumn("loss", F.round("loss", 6))


@query("c_avg_loss", _GRID + "SELECT query_id, round(sum(cnt * (xhi - xlo + yhi - ylo)) / sum(cnt), 9) AS avg_loss FROM grid GROUP BY query_id")
def _avg_loss(spark, sf_dir):
    return measures.avg_loss(grid_of(spark, sf_dir)).withColumn("avg_loss", F.round("avg_loss", 9))


@query(
    "c_audited_loss",
    _GRID + "SELECT query_id, round(sum(extent), 6) AS audited_loss FROM (SELECT h.query_id, h.x, h.y, h.at, min(g.xhi - g.xlo + g.yhi - g.ylo) AS extent "
    "FROM (SELECT query_id, x, y, row_number() OVER () AS at FROM held) h JOIN grid g ON g.query_id = h.query_id AND h.x BETWEEN g.xlo AND g.xhi AND h.y BETWEEN g.ylo AND g.yhi "
    "GROUP BY ALL) GROUP BY query_id",
)
def _audited(spark, sf_dir):
    """The loss of the points themselves, each in the smallest box that holds it."""
    points = held(spark, sf_dir, "event").select("query_id", "x", "y")
    found = measures.audited_loss(points, grid_of(spark, sf_dir))
    return found.withColumn("audited_loss", F.round("audited_loss", 6))


@query(
    "c_size",
    _GRID + "SELECT query_id, n * 8 AS exact_bytes, k * 20 AS digest_bytes, round(n * 8 / (k * 20), 6) AS reduction FROM "
    "(SELECT query_id, count(*) AS n FROM held GROUP BY 1) JOIN (SELECT query_id, count(*) AS k FROM grid GROUP BY 1) USING (query_id)",
)
def _size(spark, sf_dir):
    return measures.size_bytes(held(spark, sf_dir, "event"), grid_of(spark, sf_dir)).withColumn("reduction", F.round("reduction", 6))


@query(
    "c_density",
    _GRID + "SELECT query_id, box_no, round(CASE WHEN (xhi - xlo) * (yhi - ylo) > 0 THEN cnt / ((xhi - xlo) * (yhi - ylo)) END, 3) AS density FROM grid",
)
def _density(spark, sf_dir):
    dense = measures.density(grid_of(spark, sf_dir))
    return dense.select("query_id", F.col("box_no").cast("int").alias("box_no"), F.when(F.col("density") < float("inf"), F.round("density", 3)).alias("density"))


@query(
    "m_render_order",
    _GRID + ", dense AS (SELECT *, CASE WHEN (xhi - xlo) * (yhi - ylo) > 0 THEN cnt / ((xhi - xlo) * (yhi - ylo)) ELSE CAST('inf' AS DOUBLE) END AS density FROM grid) "
    "SELECT query_id, CAST(box_no AS BIGINT) AS box_no, row_number() OVER (PARTITION BY query_id ORDER BY density, cnt, xlo, ylo, xhi, yhi) AS layer FROM dense",
)
def _render(spark, sf_dir):
    return digest.render_order(grid_of(spark, sf_dir)).select("query_id", F.col("box_no").cast("long").alias("box_no"), F.col("layer").cast("long").alias("layer"))


@query(
    "c_overlap",
    f"WITH {S.held('event', WINDOWS)}, boxes AS (SELECT query_id, ({planes.sql_lattice('x', 64)} + 3 * {planes.sql_lattice('y', 64)}) % 7 AS g, "
    "min(x) AS xlo, min(y) AS ylo, max(x) AS xhi, max(y) AS yhi FROM held GROUP BY ALL) "
    "SELECT a.query_id AS query_id, count(*) AS pairs, round(sum((least(a.xhi, b.xhi) - greatest(a.xlo, b.xlo)) * (least(a.yhi, b.yhi) - greatest(a.ylo, b.ylo))), 9) AS area "
    "FROM boxes a JOIN boxes b ON a.query_id = b.query_id AND a.g < b.g AND least(a.xhi, b.xhi) > greatest(a.xlo, b.xlo) AND least(a.yhi, b.yhi) > greatest(a.ylo, b.ylo) GROUP BY 1",
)
def _overlap(spark, sf_dir):
    return measures.overlap(_groups(spark, sf_dir)).withColumn("area", F.round("area", 9))


# ---- line grouping


_SIZES = "SELECT CAST(p_size AS DOUBLE) AS x, CAST(count(*) AS DOUBLE) AS weight FROM part WHERE p_size IS NOT NULL GROUP BY 1"
_LINE = "line AS (SELECT 0 AS grp, row_number() OVER (ORDER BY x) AS i, x AS p, sum({w}) OVER (ORDER BY x) AS w FROM ({source}))"
_PRICES = "SELECT DISTINCT floor(p_retailprice) AS x FROM part WHERE p_retailprice IS NOT NULL"
_RUNS = (
    "SELECT CAST(r.j AS INTEGER) AS run, min(l.p) AS lo, max(l.p) AS hi, CAST(count(*) AS BIGINT) AS points, "
    "CAST(max(l.w) - min(l.w - l.own) AS DOUBLE) AS weight FROM runs r JOIN own l ON l.i BETWEEN r.first AND r.last GROUP BY 1"
)
_OWN = "own AS (SELECT *, w - coalesce(lag(w) OVER (ORDER BY i), 0) AS own FROM line)"


def _line_sql(source: str, weight: str, k: int) -> str:
    return f"WITH RECURSIVE {_LINE.format(source=source, w=weight)}, {S.line_program('line', k)}, {_OWN} {_RUNS}"


def _run_rows(points: DataFrame, k: int, method: str, min_size: float = 0.0) -> DataFrame:
    """Runs of one line (x, weight), grouped inside one task: the line is collapsed to its distinct points before."""

    def kernel(rows):
        rows = rows.sort_values("x")
        group, _ = line.line_grouping(rows["x"].to_numpy(), rows["weight"].to_numpy(), k, method, min_size)
        out = rows.assign(run=(group + 1).astype("int32")).groupby("run").agg(lo=("x", "min"), hi=("x", "max"), points=("x", "size"), weight=("weight", "sum"))
        return out.reset_index()

    return points.groupBy(F.lit(0).alias("g")).applyInPandas(lambda rows: kernel(rows), "run int, lo double, hi double, points long, weight double")


@query("m_line_dp", _line_sql(_PRICES, "1", 5))
def _line_dp(spark, sf_dir):
    part = spark.read.parquet(f"{sf_dir}/part.parquet").where("p_retailprice is not null")
    return _run_rows(part.select(F.floor("p_retailprice").cast("double").alias("x")).distinct().withColumn("weight", F.lit(1.0)), 5, "quadratic")


@query("m_line_dp_monotone", _line_sql(_PRICES, "1", 5))
def _line_monotone(spark, sf_dir):
    part = spark.read.parquet(f"{sf_dir}/part.parquet").where("p_retailprice is not null")
    return _run_rows(part.select(F.floor("p_retailprice").cast("double").alias("x")).distinct().withColumn("weight", F.lit(1.0)), 5, "monotone")


@query("m_line_dp_weighted", _line_sql(_SIZES, "weight", 6))
def _line_weighted(spark, sf_dir):
    part = spark.read.parquet(f"{sf_dir}/part.parquet").where("p_size is not null")
    return _run_rows(line.collapse_ties(part.select(F.col("p_size").cast("double").alias("x"))), 6, "monotone")


_LEAST = 50
_BOUNDED = f"""WITH RECURSIVE {_LINE.format(source=_SIZES, w='weight')},
dp AS (
  SELECT 1 AS j, i, w * (p - (SELECT min(p) FROM line)) AS loss, CAST(1 AS BIGINT) AS start FROM line WHERE w >= {_LEAST}
  UNION ALL
  SELECT j, i, b.loss, b.start FROM (
    SELECT d.j + 1 AS j, e.i AS i, min(struct_pack(loss := d.loss + (e.w - t.w) * (e.p - s.p), start := d.i + 1)) AS b
    FROM dp d JOIN line t ON t.i = d.i JOIN line s ON s.i = d.i + 1 JOIN line e ON e.i > d.i AND e.w - t.w >= {_LEAST}
    WHERE d.j < 8 GROUP BY d.j, e.i)),
runs AS (
  SELECT j, start AS first, i AS last FROM (SELECT * FROM dp WHERE i = (SELECT max(i) FROM line) ORDER BY loss, j LIMIT 1)
  UNION ALL
  SELECT d.j, d.start, d.i FROM runs r JOIN dp d ON d.j = r.j - 1 AND d.i = r.first - 1),
{_OWN} {_RUNS}"""


@query("m_line_min_size", _BOUNDED)
def _line_min_size(spark, sf_dir):
    """At most 8 runs of 50 objects at least."""
    part = spark.read.parquet(f"{sf_dir}/part.parquet").where("p_size is not null")
    return _run_rows(line.collapse_ties(part.select(F.col("p_size").cast("double").alias("x"))), 8, "quadratic", _LEAST)


@query("m_line_ties", _SIZES)
def _ties(spark, sf_dir):
    part = spark.read.parquet(f"{sf_dir}/part.parquet").where("p_size is not null")
    return line.collapse_ties(part.select(F.col("p_size").cast("double").alias("x")))


@query(
    "m_line_dp_layers",
    f"WITH RECURSIVE {_LINE.format(source=_SIZES, w='weight')}, {S.line_program('line', 4)} SELECT CAST(i AS BIGINT) AS i, CAST(j AS INTEGER) AS j, loss, CAST(start AS BIGINT) AS start FROM dp",
)
def _layers(spark, sf_dir):
    part = spark.read.parquet(f"{sf_dir}/part.parquet").where("p_size is not null")
    return line.line_grouping_df(part.select(F.col("p_size").cast("double").alias("x")), 4)


@query(
    "m_loss_capped_line",
    f"WITH RECURSIVE {_LINE.format(source=_SIZES, w='weight')}, {S.line_program('line', 50)}, last AS (SELECT max(i) AS n FROM line), "
    "caps AS (SELECT unnest([0.5, 0.2, 0.1, 0.02]) AS part) "
    "SELECT CAST(part AS DOUBLE) AS part, CAST(min(j) AS INTEGER) AS k FROM caps, dp, last WHERE i = n AND loss <= part * (SELECT loss FROM dp, last WHERE j = 1 AND i = n) GROUP BY 1",
)
def _capped_line(spark, sf_dir):
    """For several caps, the least number of runs: one dynamic program holds them all."""
    part = spark.read.parquet(f"{sf_dir}/part.parquet").where("p_size is not null")

    def kernel(rows):
        import pandas as pd

        rows = rows.sort_values("x")
        made = line.Layers(rows["x"].to_numpy(), rows["weight"].to_numpy(), 50)
        one = made.loss(1)
        found = [(c, next((j for j in range(1, made.k + 1) if made.loss(j) <= c * one), None)) for c in (0.5, 0.2, 0.1, 0.02)]
        return pd.DataFrame([f for f in found if f[1]], columns=["part", "k"]).astype({"k": "int32"})

    points = line.collapse_ties(part.select(F.col("p_size").cast("double").alias("x")))
    return points.groupBy(F.lit(0).alias("g")).applyInPandas(lambda rows: kernel(rows), "part double, k int")


# ---- keys and curve grouping


@query("m_hilbert_key", f"WITH {S.points('order')},\n{curve.sql_hilbert('pts', 16)} SELECT x, y, key FROM keyed")
def _hilbert(spark, sf_dir):
    return curve.with_hilbert(planes.load(spark, sf_dir, "order"), 16).select("x", "y", "key")


_SPREAD = " | ".join(f"((({{g}} >> {b}) & 1) << {2 * b})" for b in range(16))


@query(
    "m_zorder_key",
    f"WITH {S.points('order')}, l AS (SELECT x, y, {planes.sql_lattice('x')} AS gx, {planes.sql_lattice('y')} AS gy FROM pts) "
    f"SELECT x, y, (({_SPREAD.format(g='gx')}) << 1) | ({_SPREAD.format(g='gy')}) AS key FROM l",
)
def _zorder(spark, sf_dir):
    return planes.load(spark, sf_dir, "order").select("x", "y", curve.zorder_key(F.col("x"), F.col("y")).alias("key"))


PIVOTS = [(0.25, 0.25), (0.75, 0.25), (0.25, 0.75), (0.75, 0.75)]


@query(
    "m_pivot_key",
    f"WITH {S.points('order')}, d AS (SELECT x, y, least("
    + ", ".join(f"struct_pack(d := (x - {a}) * (x - {a}) + (y - {b}) * (y - {b}), i := {i})" for i, (a, b) in enumerate(PIVOTS))
    + ") AS near FROM pts) SELECT x, y, round(near.i + sqrt(near.d) / 2, 9) AS key FROM d",
)
def _pivot(spark, sf_dir):
    key = curve.pivot_distance_key(F.col("x"), F.col("y"), PIVOTS)
    return planes.load(spark, sf_dir, "order").select("x", "y", F.round(key, 9).alias("key"))


_CURVE_ORDER, _CURVE_K = 5, 6


def _curve_sql(plane: str) -> str:
    return (
        f"WITH RECURSIVE {S.held(plane, WINDOWS)},\n{curve.sql_hilbert('held', _CURVE_ORDER)},\n"
        "cells AS (SELECT query_id AS grp, key, min(x) AS xlo, min(y) AS ylo, max(x) AS xhi, max(y) AS yhi, count(*) AS m FROM keyed GROUP BY ALL),\n"
        "line AS (SELECT grp, row_number() OVER (PARTITION BY grp ORDER BY key) AS i, key AS p, CAST(sum(m) OVER (PARTITION BY grp ORDER BY key) AS BIGINT) AS w, xlo, ylo, xhi, yhi, m FROM cells),\n"
        f"{S.line_program('line', _CURVE_K)}\n"
        "SELECT l.grp AS query_id, CAST(r.j - 1 AS INTEGER) AS box_no, min(xlo) AS xlo, min(ylo) AS ylo, max(xhi) AS xhi, max(yhi) AS yhi, CAST(sum(m) AS DOUBLE) AS cnt, TRUE AS is_exact "
        "FROM runs r JOIN line l ON l.grp = r.grp AND l.i BETWEEN r.first AND r.last GROUP BY l.grp, r.j"
    )


for _plane in ("event", "skew", "part"):

    @query("m_curve_grouping" if _plane == "event" else f"m_curve_grouping_{_plane}", _curve_sql(_plane))
    def _curve(spark, sf_dir, plane=_plane):
        return digest.curve_grouping(held(spark, sf_dir, plane).select("query_id", "x", "y"), _CURVE_K, _CURVE_ORDER)


# ---- pyramid and descents


_NODES = "SELECT level, node_id, parent_id, xlo, ylo, xhi, yhi, n, child_count FROM nodes"
for _packing, _name in (("curve", "m_pyramid_nodes"), ("tile", "m_pyramid_tile"), ("prefix", "m_pyramid_prefix")):

    @query(_name, f"WITH {S.pyramid('event', LEAF_CAP, FANOUT, _packing)} {_NODES}")
    def _nodes(spark, sf_dir, packing=_packing):
        return built(spark, sf_dir, "event", packing).nodes


@query("m_pyramid_append", f"WITH {S.pyramid('event', LEAF_CAP, 102, 'prefix')} {_NODES}")
def _append(spark, sf_dir):
    """Half of the points (by time) indexed, the other half appended: the index of all."""
    points = planes.load(spark, sf_dir, "event")
    first = pyramid.build_pyramid(points.where("y < 0.05"), packing="prefix")
    return pyramid.append_points(first, points.where("y >= 0.05")).nodes


@query(
    "m_exact_range",
    f"WITH {S.held('event', WINDOWS)} SELECT query_id, x AS xlo, y AS ylo, CAST(count(*) AS DOUBLE) AS weight FROM held GROUP BY ALL",
)
def _exact(spark, sf_dir):
    return descent.exact_range(built(spark, sf_dir, "event"), windows(spark)).items.select("query_id", "xlo", "ylo", "weight")


def _shown(items: DataFrame) -> DataFrame:
    return items.select("query_id", "xlo", "ylo", "xhi", "yhi", F.round("weight", 6).alias("weight"), "is_exact", "level")


_SHOWN = "SELECT query_id, xlo, ylo, xhi, yhi, round(weight, 6) AS weight, is_exact, level FROM emitted"
_PAGES = "SELECT query_id, CAST(sum(pages) AS BIGINT) AS pages FROM opened GROUP BY query_id"
_FANIN = "SELECT query_id, count(*) AS kprime FROM emitted GROUP BY query_id"


def _base(plane: str, packing: str = "curve") -> str:
    return f"WITH {S.pyramid(plane, LEAF_CAP, FANOUT, packing)},\n{S.windows(WINDOWS)},\n"


for _kind, _make, _sql in (("level", descent.level_descent, S.level_descent), ("budget", descent.budget_descent, S.budget_descent)):
    for _plane in ("event", "skew", "part"):

        @query(f"m_{_kind}_descent" + ("" if _plane == "event" else f"_{_plane}"), _base(_plane) + _sql(K, ALPHA) + _SHOWN.replace("SELECT", "\nSELECT", 1))
        def _descend(spark, sf_dir, make=_make, plane=_plane):
            return _shown(make(built(spark, sf_dir, plane), windows(spark), K, ALPHA).items)

    @query(f"m_{_kind}_descent_query_area", _base("event") + _sql(K, ALPHA, "query_area") + "\n" + _SHOWN)
    def _by_query_area(spark, sf_dir, make=_make):
        return _shown(make(built(spark, sf_dir, "event"), windows(spark), K, ALPHA, "query_area").items)

    @query(f"m_{_kind}_descent_tile", _base("event", "tile") + _sql(K, ALPHA) + "\n" + _SHOWN)
    def _on_tiles(spark, sf_dir, make=_make):
        return _shown(make(built(spark, sf_dir, "event", "tile"), windows(spark), K, ALPHA).items)

    @query(f"c_pages_{_kind}", _base("event") + _sql(K, ALPHA) + "\n" + _PAGES)
    def _count_pages(spark, sf_dir, make=_make):
        return measures.pages(make(built(spark, sf_dir, "event"), windows(spark), K, ALPHA).trace)

    @query(f"c_fanin_{_kind}", _base("event") + _sql(K, ALPHA) + "\n" + _FANIN)
    def _count_items(spark, sf_dir, make=_make):
        return measures.fanin(make(built(spark, sf_dir, "event"), windows(spark), K, ALPHA).items)

    @query(
        f"c_count_error_{_kind}",
        f"WITH {S.pyramid('event', LEAF_CAP, FANOUT)},\n{S.windows(WINDOWS)},\n" + _sql(K, ALPHA)
        + ",\ntruth AS (SELECT query_id, count(*) AS n FROM pts JOIN wins ON x BETWEEN qxlo AND qxhi AND y BETWEEN qylo AND qyhi GROUP BY 1), "
        "guess AS (SELECT query_id, sum(weight) AS g FROM emitted GROUP BY 1) "
        "SELECT query_id, round(coalesce(g, 0), 6) AS counted, n AS true_n, round(coalesce(g, 0) - n, 6) AS error FROM truth LEFT JOIN guess USING (query_id)",
    )
    def _error(spark, sf_dir, make=_make):
        items = make(built(spark, sf_dir, "event"), windows(spark), K, ALPHA).items.withColumnRenamed("weight", "cnt")
        truth = held(spark, sf_dir, "event").groupBy("query_id").agg(F.count("*").alias("n"))
        found = measures.count_error(items, truth)
        return found.select("query_id", F.round("counted", 6).alias("counted"), "true_n", F.round("error", 6).alias("error"))


_CHILDREN = (
    "kids AS (SELECT query_id, l_returnflag AS child, CAST(count(*) AS DOUBLE) AS weight, CAST((max(l_extendedprice) - min(l_extendedprice)) / 100000.0 * (max(l_quantity) - min(l_quantity)) / 50.0 AS DOUBLE) AS area, kappa "
    "FROM (SELECT l_returnflag, l_extendedprice, l_quantity, CASE l_linestatus WHEN 'O' THEN 0 ELSE 1 END AS query_id, CASE l_linestatus WHEN 'O' THEN 10 ELSE 25 END AS kappa FROM lineitem) GROUP BY ALL)"
)


def _kids(spark, sf_dir) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    open_ = F.col("l_linestatus") == "O"
    return rows.groupBy(F.when(open_, 0).otherwise(1).alias("query_id"), F.when(open_, 10).otherwise(25).alias("kappa"), F.col("l_returnflag").alias("child")).agg(
        F.count("*").cast("double").alias("weight"),
        ((F.max("l_extendedprice") - F.min("l_extendedprice")) / 100000.0 * (F.max("l_quantity") - F.min("l_quantity")) / 50.0).alias("area"),
    )


_SHARES = (
    f"WITH {_CHILDREN}, rated AS (SELECT *, pow(weight, 2.0/3.0) * pow(area, 1.0/3.0) AS r FROM kids), "
    "split AS (SELECT *, CAST(greatest(1, ceil(kappa * r / sum(r) OVER (PARTITION BY query_id) - 1e-9)) AS INTEGER) AS share FROM rated) "
)


@query("m_allocation", _SHARES + "SELECT CAST(query_id AS INTEGER) AS query_id, child, share FROM split")
def _allocation(spark, sf_dir):
    return descent.allocate_budget(_kids(spark, sf_dir), ["query_id"]).select("query_id", "child", "share")


@query("c_predicted_loss", _SHARES + "SELECT CAST(query_id AS INTEGER) AS query_id, round(sum(2 * weight * sqrt(area / share)), 3) AS predicted_loss FROM split GROUP BY 1")
def _predicted(spark, sf_dir):
    split = descent.allocate_budget(_kids(spark, sf_dir), ["query_id"])
    return descent.predicted_loss(split, ["query_id"]).withColumn("predicted_loss", F.round("predicted_loss", 3))


# ---- the four methods, and unindexed ones


def _lines_sql(descent_sql: str) -> str:
    """The curve lines of emitted items, after their descent's CTEs."""
    body = _base("event").replace("WITH ", "WITH RECURSIVE ", 1) + descent_sql
    return f"{body},\n{S.curve_lines('emitted')},\n"


_run_boxes = S.run_boxes


def _grouped_sql(descent_sql: str) -> str:
    """Curve grouping of emitted items after their descent's CTEs."""
    return f"{_lines_sql(descent_sql)}{S.line_program('line', K)}\n{S.digest_boxes(K)}"


#: k of each step of the progressive digests.
_STEPS = (10, 20, 40)


def _progressive_sql() -> str:
    found = ",\n".join(S.line_runs("line", k, f"runs{k}") for k in _STEPS[:-1])
    parts = [_run_boxes("runs" if k == _STEPS[-1] else f"runs{k}", f"{step} AS step, {k} AS k,") for step, k in enumerate(_STEPS)]
    return f"{_lines_sql(S.budget_descent(_STEPS[-1], ALPHA))}{S.line_program('line', _STEPS[-1])},\n{found}\n" + "\nUNION ALL ".join(parts)


for _descent, _sql in (("level", S.level_descent), ("budget", S.budget_descent)):
    for _grouping in ("curve", "greedy"):

        @query(f"m_digest_{_descent}_{_grouping}", _grouped_sql(_sql(K, ALPHA)) if _grouping == "curve" else None)
        def _method(spark, sf_dir, how=(_descent, _grouping)):
            return digest.digest(windows(spark), built(spark, sf_dir, "event"), K, ALPHA, *how)[0].withColumn("cnt", F.round("cnt", 6))


#: Emitted nodes with the objects below them that lie in the window: a leaf's ancestor at level L is its id div FANOUT ** L.
_REFINED = (
    f"refined AS (SELECT e.query_id, e.xlo, e.ylo, e.xhi, e.yhi, CASE WHEN e.is_exact THEN e.weight ELSE (SELECT coalesce(sum(p.weight), 0) FROM placed p WHERE p.leaf_id // CAST(pow({FANOUT}, greatest(e.level, 0)) AS BIGINT) = e.node_id "
    f"AND {S.MEET.format(n='p', q='q')}) END AS weight, TRUE AS is_exact FROM emitted e JOIN wins q ON q.query_id = e.query_id)"
)


@query(
    "m_digest_exact_counts",
    _base("event").replace("WITH ", "WITH RECURSIVE ", 1) + S.budget_descent(K, ALPHA) + f",\n{_REFINED},\n{S.curve_lines('refined')},\n{S.line_program('line', K)}\n{S.digest_boxes(K)}",
)
def _exact_counts(spark, sf_dir):
    """Digests whose items are counted exactly before they are grouped."""
    made, _ = digest.digest(windows(spark), built(spark, sf_dir, "event"), K, ALPHA, "budget", "curve", counts="exact")
    return made.withColumn("cnt", F.round("cnt", 6))


@query("m_greedy_unindexed")
def _greedy_points(spark, sf_dir):
    return digest.digest_points(held(spark, sf_dir, "event").select("query_id", "x", "y"), K, "greedy", seeds=3)


_CELL = 64


@query(
    "m_greedy_pair",
    f"WITH RECURSIVE {S.held('event', WINDOWS)},\ncells AS (SELECT query_id, floor(x * {_CELL}) / {_CELL} AS gx, floor(y * {_CELL}) / {_CELL} AS gy, CAST(count(*) AS DOUBLE) AS w FROM held GROUP BY ALL),\n"
    f"items AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY gx, gy) AS no, gx AS x, gy AS y, w FROM cells),{S.greedy_pair('items')}\n"
    "SELECT query_id, CAST(CASE WHEN list_contains(members, no) THEN 0 ELSE 1 END AS INTEGER) AS box_no, min(x) AS xlo, min(y) AS ylo, max(x) AS xhi, max(y) AS yhi, sum(w) AS cnt, TRUE AS is_exact "
    "FROM items JOIN pair USING (query_id) GROUP BY 1, 2",
)
def _greedy_pair(spark, sf_dir):
    """Greedy grouping of lattice cells into two, grown from the first cell."""
    cell = lambda v: F.floor(F.col(v) * _CELL) / _CELL
    cells = held(spark, sf_dir, "event").groupBy("query_id", cell("x").alias("xlo"), cell("y").alias("ylo")).agg(F.count("*").cast("double").alias("weight"))
    items = cells.select("query_id", "xlo", "ylo", F.col("xlo").alias("xhi"), F.col("ylo").alias("yhi"), "weight")
    return digest.group_items(items, 2, "greedy", seeds=1, seed_policy="first")


@query("m_curve_box_cost")
def _box_cost(spark, sf_dir):
    return digest.curve_grouping(held(spark, sf_dir, "event").select("query_id", "x", "y"), K, 8, cost="box")


_CAP = 20.0


def _capped_sql() -> str:
    """All k from one dynamic program, the loss of each from its true boxes, and the halving of the range of k."""
    whole = "sum(cnt * (xhi - xlo + yhi - ylo))"
    return (
        f"{_lines_sql(S.budget_descent(K, ALPHA))}{S.line_program('line', 100000)},\n{S.all_runs('line')},\n"
        "boxes AS (SELECT r.grp, r.k, r.j, min(xlo) AS xlo, min(ylo) AS ylo, max(xhi) AS xhi, max(yhi) AS yhi, sum(m) AS cnt, bool_and(e) AS is_exact "
        "FROM every_k r JOIN line l ON l.grp = r.grp AND l.i BETWEEN r.first AND r.last GROUP BY r.grp, r.k, r.j),\n"
        "sizes AS (SELECT query_id AS grp, count(*) AS n, sum(weight * (xhi - xlo + yhi - ylo)) AS alone FROM heavy GROUP BY 1),\n"
        f"by_cells AS (SELECT grp, k, {whole} AS loss FROM boxes GROUP BY ALL),\n"
        "most AS (SELECT grp, max(k) AS c FROM by_cells GROUP BY 1),\n"
        "tried AS (SELECT t.grp, t.k, CASE WHEN t.k >= n THEN alone ELSE b.loss END AS loss FROM (SELECT s.*, c, unnest(range(1, n + 1)) AS k FROM sizes s JOIN most USING (grp)) t "
        "JOIN by_cells b ON b.grp = t.grp AND b.k = least(t.k, c)),\n"
        "halved AS (SELECT grp, CAST(1 AS BIGINT) AS low, n AS high FROM sizes UNION ALL "
        f"SELECT h.grp, CASE WHEN loss <= {_CAP} THEN low ELSE (low + high) // 2 + 1 END, CASE WHEN loss <= {_CAP} THEN (low + high) // 2 ELSE high END "
        "FROM halved h JOIN tried t ON t.grp = h.grp AND t.k = (low + high) // 2 WHERE low < high),\n"
        "chosen AS (SELECT h.grp, h.low AS k, s.n, m.c, t.loss FROM halved h JOIN tried t ON t.grp = h.grp AND t.k = low JOIN sizes s ON s.grp = h.grp JOIN most m ON m.grp = h.grp WHERE h.low = h.high),\n"
        "shown AS (SELECT b.grp AS query_id, CAST(b.j - 1 AS INTEGER) AS box_no, xlo, ylo, xhi, yhi, cnt, is_exact, loss FROM chosen h JOIN boxes b ON b.grp = h.grp AND b.k = least(h.k, c) WHERE h.k < n UNION ALL "
        "SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY xlo, ylo, xhi, yhi, weight) - 1 AS INTEGER), xlo, ylo, xhi, yhi, weight, is_exact, loss FROM heavy JOIN chosen h ON h.grp = query_id WHERE h.k >= n)\n"
        f"SELECT query_id, box_no, xlo, ylo, xhi, yhi, round(cnt, 6) AS cnt, is_exact, CAST(count(*) OVER (PARTITION BY query_id) AS INTEGER) AS k, round(loss, 6) AS loss, loss <= {_CAP} AS met FROM shown"
    )


@query("m_loss_capped", _capped_sql())
def _capped(spark, sf_dir):
    items = descent.budget_descent(built(spark, sf_dir, "event"), windows(spark), K, ALPHA).items
    made = digest.digest_for_loss(items, _CAP, "curve", "binary")
    return made.withColumns({"cnt": F.round("cnt", 6), "loss": F.round("loss", 6)})


@query("m_progressive", _progressive_sql())
def _progressive(spark, sf_dir):
    items = descent.budget_descent(built(spark, sf_dir, "event"), windows(spark), _STEPS[-1], ALPHA).items
    out = None
    for step, k, made in digest.progressive(items, _STEPS[0], 2, len(_STEPS), "curve"):
        made = made.withColumn("cnt", F.round("cnt", 6)).withColumn("step", F.lit(step)).withColumn("k", F.lit(k))
        out = made if out is None else out.unionByName(made)
    return out


@query(
    "m_explore_switch",
    f"WITH RECURSIVE {S.held('order', WINDOWS)},\nitems AS (SELECT query_id, x AS xlo, y AS ylo, x AS xhi, y AS yhi, CAST(count(*) AS DOUBLE) AS weight, TRUE AS is_exact FROM held GROUP BY ALL),\n"
    f"few AS (SELECT query_id FROM held GROUP BY 1 HAVING count(*) * 8 <= 400),\nmany AS (SELECT * FROM items WHERE query_id NOT IN (SELECT query_id FROM few)),\n{S.curve_lines('many')},\n{S.line_program('line', 20)}\n"
    f"SELECT query_id, 'digest' AS answer, xlo, ylo, xhi, yhi, cnt FROM ({S.run_boxes()}) UNION ALL SELECT query_id, 'points', x, y, x, y, 1.0 FROM held WHERE query_id IN (SELECT query_id FROM few)",
)
def _explore(spark, sf_dir):
    """What interactive steps of 400 bytes answer with: the points, or 20 boxes."""
    points, out = planes.load(spark, sf_dir, "order").select("x", "y"), None
    for number, window in enumerate(WINDOWS):
        kind, rows = digest.explore(points, window, 400, "curve")
        if kind == "points":
            rows = rows.select(F.col("x").alias("xlo"), F.col("y").alias("ylo"), F.col("x").alias("xhi"), F.col("y").alias("yhi"), F.lit(1.0).alias("cnt"))
        rows = rows.select(F.lit(number).cast("long").alias("query_id"), F.lit(kind).alias("answer"), "xlo", "ylo", "xhi", "yhi", "cnt")
        out = rows if out is None else out.unionByName(rows)
    return out


# ---- objects, attributes, shapes


@query(
    "m_object_boxes",
    "WITH b AS (SELECT (epoch(o_orderdate)/86400 - 9131)/2557.0 AS a, (epoch(l_shipdate)/86400 - 9131)/2557.0 AS b, l_extendedprice/105000.0 AS y FROM lineitem JOIN orders ON l_orderkey = o_orderkey) "
    "SELECT least(a, b) AS xlo, y AS ylo, greatest(a, b) AS xhi, y AS yhi FROM b",
)
def _lines(spark, sf_dir):
    return objects.spans(spark, sf_dir)


@query(
    "m_object_rectangles",
    f"WITH b AS (SELECT {planes.PLANES['skew'].sql_x} AS x, {planes.PLANES['skew'].sql_y} AS y, {objects.SQL_HALF_X} AS hx, {objects.SQL_HALF_Y} AS hy FROM lineitem) "
    "SELECT x - hx AS xlo, y - hy AS ylo, x + hx AS xhi, y + hy AS yhi FROM b",
)
def _rects(spark, sf_dir):
    return objects.rectangles(spark, sf_dir)


_ATTRIBUTES = (
    "l0 AS (SELECT 0 AS level, leaf_id AS node_id, attr, count(*) AS n FROM pts JOIN placed ON x = xlo AND y = ylo GROUP BY ALL), "
    + ", ".join(
        f"l{i + 1} AS (SELECT {i + 1} AS level, parent_id AS node_id, attr, CAST(sum(l.n) AS BIGINT) AS n FROM l{i} l JOIN nodes p ON p.level = {i} AND p.node_id = l.node_id WHERE parent_id IS NOT NULL GROUP BY ALL)"
        for i in range(S.LEVELS - 1)
    )
    + ", every_attr AS (" + " UNION ALL ".join(f"SELECT level, CAST(node_id AS BIGINT) AS node_id, attr, n FROM l{i}" for i in range(S.LEVELS)) + ")"
)


@query("m_attr_counts", f"WITH {S.pyramid('event', LEAF_CAP, FANOUT)}, {_ATTRIBUTES} SELECT level, node_id, attr, n FROM every_attr")
def _attr(spark, sf_dir):
    return pyramid.attribute_counts(built(spark, sf_dir, "event"), planes.load(spark, sf_dir, "event"))


def _box_attr_sql() -> str:
    return (
        f"{_lines_sql(S.budget_descent(K, ALPHA))}{_ATTRIBUTES},\n{S.line_program('line', K)},\n"
        "numbered AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY xlo, ylo, xhi, yhi, weight) - 1 AS own, count(*) OVER (PARTITION BY query_id) AS many FROM ckeyed),\n"
        f"boxed AS (SELECT c.*, CAST(CASE WHEN many <= {K} THEN own ELSE r.j - 1 END AS INTEGER) AS box_no FROM numbered c JOIN line l ON l.grp = c.query_id AND l.p = c.key JOIN runs r ON r.grp = l.grp AND l.i BETWEEN r.first AND r.last)\n"
        "SELECT query_id, box_no, attr, round(sum(n), 6) AS n FROM ("
        "SELECT b.query_id, b.box_no, a.attr, a.n * b.weight / w.n AS n FROM boxed b JOIN nodes w ON w.level = b.level AND w.node_id = b.node_id JOIN every_attr a ON a.level = b.level AND a.node_id = b.node_id WHERE b.level >= 0 "
        "UNION ALL SELECT b.query_id, b.box_no, p.attr, CAST(1 AS DOUBLE) FROM boxed b JOIN pts p ON p.x = b.xlo AND p.y = b.ylo WHERE b.level < 0) GROUP BY ALL"
    )


@query("m_attr_boxes", _box_attr_sql())
def _attr_boxes(spark, sf_dir):
    """How many events of each type each box of a digest counts."""
    tree, points = built(spark, sf_dir, "event"), planes.load(spark, sf_dir, "event")
    boxed = digest.boxed_items(descent.budget_descent(tree, windows(spark), K, ALPHA).items, K, "curve")
    return digest.box_attributes(boxed, tree, pyramid.attribute_counts(tree, points), points).withColumn("n", F.round("n", 6))


@query(
    "m_shape_circle",
    f"WITH {S.points('order')} SELECT count(*) AS n, min(x) AS xlo, max(x) AS xhi FROM pts WHERE (x - 0.5) * (x - 0.5) + (y - 0.4) * (y - 0.4) <= 0.15 * 0.15",
)
def _circle(spark, sf_dir):
    inside = regions.Region.circle(0.5, 0.4, 0.15).contains(F.col("x"), F.col("y"))
    return planes.load(spark, sf_dir, "order").where(inside).agg(F.count("*").alias("n"), F.min("x").alias("xlo"), F.max("x").alias("xhi"))


_TRIANGLE = [(0.2, 0.1), (0.8, 0.2), (0.4, 0.7)]


def _triangle_sql() -> str:
    tests = []
    for (ax, ay), (bx, by) in zip(_TRIANGLE, _TRIANGLE[1:] + _TRIANGLE[:1], strict=True):
        slope = (bx - ax) / (by - ay)
        tests.append(f"(CASE WHEN y < {max(ay, by)!r} AND y >= {min(ay, by)!r} AND x < {ax!r} + (y - {ay!r}) * CAST({slope!r} AS DOUBLE) THEN 1 ELSE 0 END)")
    return " + ".join(tests)


@query("m_shape_polygon", f"WITH {S.points('order')} SELECT count(*) AS n, max(y) AS top FROM pts WHERE ({_triangle_sql()}) % 2 = 1")
def _polygon(spark, sf_dir):
    inside = regions.Region.of_polygon(_TRIANGLE).contains(F.col("x"), F.col("y"))
    return planes.load(spark, sf_dir, "order").where(inside).agg(F.count("*").alias("n"), F.max("y").alias("top"))


@query(
    "m_shape_box_overlap",
    _GRID + "SELECT query_id, box_no, round(greatest(0, least(xhi, 0.15) - greatest(xlo, 0.05)) * greatest(0, least(yhi, 0.06) - greatest(ylo, 0.01)), 12) AS area FROM grid",
)
def _box_overlap(spark, sf_dir):
    area = regions.overlap_area(regions.Region.box(0.05, 0.01, 0.15, 0.06))
    boxes = grid_of(spark, sf_dir)
    return boxes.select("query_id", F.col("box_no").cast("int").alias("box_no"), F.round(area(F.col("xlo"), F.col("ylo"), F.col("xhi"), F.col("yhi")), 12).alias("area"))


@query("m_shape_descent")
def _shape_descent(spark, sf_dir):
    """Digests of a circle and of a rotated box through the pyramid, by both descents."""
    tree, out = built(spark, sf_dir, "order"), None
    for i, region in enumerate((regions.Region.circle(0.5, 0.4, 0.15), regions.Region.rotated(0.5, 0.4, 0.4, 0.1, 0.5))):
        for kind in ("level", "budget"):
            made, _ = digest.digest(descent.region_query(spark, region), tree, K, ALPHA, kind, "curve", region=region)
            made = made.withColumns({"region": F.lit(i), "descent": F.lit(kind), "cnt": F.round("cnt", 6)})
            out = made if out is None else out.unionByName(made)
    return out


def _costs(spark, names: tuple[str, ...], run) -> DataFrame:
    """A row of costs for each method; the numbers differ from run to run."""
    rows = []
    for name in names:
        found = measures.spent(spark, lambda name=name: run(name))
        rows.append((name, *(int(found[c]) for c in ("rows_read", "bytes_read", "shuffle_bytes", "tasks")), *(float(round(found[c], 1)) for c in ("jvm_ms", "python_ms", "wall_ms"))))
    return spark.createDataFrame(rows, "method string, rows_read long, bytes_read long, shuffle_bytes long, tasks long, jvm_ms double, python_ms double, wall_ms double")


@query("c_spark_io")
def _spark_io(spark, sf_dir):
    """What the descents of one window read of the index in files, beside the exact range and a scan of all objects."""
    tree = built(spark, sf_dir, "ship", "curve", *pyramid.page_capacity())
    window = regions.queries(spark, [(0.4, 0.4, 0.5, 0.5)])
    runs = {
        "budget": lambda: descent.budget_descent(tree, window, K, ALPHA).items, "level": lambda: descent.level_descent(tree, window, K, ALPHA).items,
        "exact": lambda: descent.exact_range(tree, window).items, "scan": lambda: tree.items,
    }
    return _costs(spark, tuple(runs), lambda name: runs[name]())


@query("c_cpu")
def _cpu(spark, sf_dir):
    """CPU of the executors' JVMs and Python kernels for each of the six methods: one window of the default setting."""
    tree, points = built(spark, sf_dir, "order", "curve", *pyramid.page_capacity()), planes.load(spark, sf_dir, "order").select("x", "y")
    window = regions.queries(spark, [(0.45, 0.25, 0.55, 0.35)])

    def run(name: str) -> DataFrame:
        if name == "kmeans":
            return baselines.kmeans_digest(regions.filter_points(points, window), 60)
        if name == "minskew":
            return baselines.minskew_digest(regions.filter_points(points, window), window, 60)
        return digest.digest(window, tree, 60, 8.0, *name.split("+"))[0]

    return _costs(spark, ("budget+curve", "budget+greedy", "level+curve", "level+greedy", "kmeans", "minskew"), run)


# ---- baselines


@query("b_grid", _GRID + "SELECT query_id, CAST(box_no AS INTEGER) AS box_no, xlo, ylo, xhi, yhi, cnt, is_exact FROM grid")
def _grid(spark, sf_dir):
    return grid_of(spark, sf_dir).withColumn("box_no", F.col("box_no").cast("int"))


@query(
    "b_raw_nodes",
    _base("event") + f"met AS (SELECT * FROM nodes n JOIN wins q ON level = 1 AND {S.MEET.format(n='n', q='q')}) "
    f"SELECT query_id, CAST(node_id AS INTEGER) AS box_no, {S.CLIP}, round(n * ({S.share('node_area')}), 6) AS cnt, {S.INSIDE} AS is_exact FROM met",
)
def _raw(spark, sf_dir):
    return baselines.raw_node_digest(built(spark, sf_dir, "event"), windows(spark), 1).withColumn("cnt", F.round("cnt", 6))


def _nearest_sql(points: str, centres: str) -> str:
    return (
        f"SELECT p.query_id, p.x, p.y, min(struct_pack(d := (p.x - cx) * (p.x - cx) + (p.y - cy) * (p.y - cy), c := c)).c AS c "
        f"FROM (SELECT *, row_number() OVER () AS rn FROM {points}) p JOIN {centres} USING (query_id) GROUP BY p.rn, p.query_id, p.x, p.y"
    )


_CENTRES = (
    f"{curve.sql_hilbert('held', 16)},\nr AS (SELECT query_id, x, y, row_number() OVER (PARTITION BY query_id ORDER BY key, x, y) - 1 AS r, count(*) OVER (PARTITION BY query_id) AS n FROM keyed),\n"
    "c0 AS (SELECT query_id, j AS c, x AS cx, y AS cy FROM r, range(0, 8) t(j) WHERE j < n AND r = (2 * j + 1) * n // (2 * least(8, n)))"
)
_ROUND = (
    "a{a} AS (" + _nearest_sql("held", "c{a}") + "),\nc{b} AS (SELECT query_id, c, coalesce(nx, cx) AS cx, coalesce(ny, cy) AS cy FROM c{a} LEFT JOIN "
    "(SELECT query_id, c, avg(x) AS nx, avg(y) AS ny FROM a{a} GROUP BY ALL) USING (query_id, c))"
)
_BOXES = "SELECT query_id, CAST(c AS INTEGER) AS box_no, min(x) AS xlo, min(y) AS ylo, max(x) AS xhi, max(y) AS yhi, CAST(count(*) AS DOUBLE) AS cnt, TRUE AS is_exact FROM {a} GROUP BY ALL"


@query(
    "b_kmeans_lloyd",
    f"WITH {S.held('event', WINDOWS)},\n{_CENTRES},\n" + ",\n".join(_ROUND.format(a=i, b=i + 1) for i in range(3)) + ",\na3 AS (" + _nearest_sql("held", "c3") + ") " + _BOXES.format(a="a3"),
)
def _kmeans(spark, sf_dir):
    return baselines.kmeans_digest(held(spark, sf_dir, "event"), 8, 3)


@query(
    "b_sample",
    f"WITH {S.held('event', WINDOWS)}, s AS (SELECT DISTINCT query_id, x, y, ({planes.sql_lattice('x')} * 40503 + {planes.sql_lattice('y')} * 60493 + {planes.sql_lattice('x')} * {planes.sql_lattice('y')} * 2477) % 1000003 AS h FROM held), "
    "c AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY h, x, y) - 1 AS c, x AS cx, y AS cy FROM s QUALIFY c < 8), "
    "a AS (" + _nearest_sql("held", "c") + ") " + _BOXES.format(a="a"),
)
def _sample(spark, sf_dir):
    return baselines.sample_digest(held(spark, sf_dir, "event"), 8)


_SKEW_GRID = 16


@query(
    "b_minskew_first_split",
    f"WITH {S.held('event', WINDOWS)}, cells AS (SELECT query_id, CAST(least(floor((x - qxlo) / (qxhi - qxlo) * {_SKEW_GRID}), {_SKEW_GRID - 1}) AS BIGINT) AS gx, "
    f"CAST(least(floor((y - qylo) / (qyhi - qylo) * {_SKEW_GRID}), {_SKEW_GRID - 1}) AS BIGINT) AS gy, count(*) AS f FROM held GROUP BY ALL), "
    f"cuts AS (SELECT axis, cut_at FROM (VALUES (0), (1)) a(axis), range(1, {_SKEW_GRID}) r(cut_at)), "
    "sums AS (SELECT query_id, axis, cut_at, sum(f * f) AS two, sum(f) AS one, coalesce(sum(f) FILTER (WHERE CASE WHEN axis = 0 THEN gx ELSE gy END < cut_at), 0) AS low FROM cells, cuts GROUP BY ALL), "
    f"falls AS (SELECT *, low * low / (cut_at * {_SKEW_GRID}.0) + (one - low) * (one - low) / (({_SKEW_GRID} - cut_at) * {_SKEW_GRID}.0) - one * one / ({_SKEW_GRID * _SKEW_GRID}.0) AS fall FROM sums) "
    "SELECT query_id, CAST(axis AS INTEGER) AS axis, CAST(cut_at AS INTEGER) AS cut_at, CAST(low AS DOUBLE) AS low FROM falls QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY round(fall, 6) DESC, axis, cut_at) = 1",
)
def _first_split(spark, sf_dir):
    """The first split of each query's min-skew histogram: axis, cut, and the count before it."""
    import numpy as np
    import pandas as pd

    cells = baselines.minskew_cells(held(spark, sf_dir, "event"), windows(spark), _SKEW_GRID)

    def kernel(rows):
        density = np.zeros((_SKEW_GRID, _SKEW_GRID))
        density[rows["gx"], rows["gy"]] = rows["weight"]
        first = baselines.minskew_splits(density, 2)[0]
        axis = 0 if first[1] < _SKEW_GRID else 1
        a, b, c, d = first
        return pd.DataFrame([(int(rows["query_id"].iloc[0]), axis, b if axis == 0 else d, density[a:b, c:d].sum())], columns=["query_id", "axis", "cut_at", "low"])

    return cells.groupBy("query_id").applyInPandas(kernel, "query_id long, axis int, cut_at int, low double")


@query(
    "b_minskew",
    f"WITH RECURSIVE {S.held('event', WINDOWS)}, cells AS (SELECT query_id, CAST(least(floor((x - qxlo) / (qxhi - qxlo) * {_SKEW_GRID}), {_SKEW_GRID - 1}) AS BIGINT) AS gx, "
    f"CAST(least(floor((y - qylo) / (qyhi - qylo) * {_SKEW_GRID}), {_SKEW_GRID - 1}) AS BIGINT) AS gy, CAST(count(*) AS DOUBLE) AS f, min(x) AS xlo, min(y) AS ylo, max(x) AS xhi, max(y) AS yhi FROM held GROUP BY ALL),"
    f"{S.minskew('cells', _SKEW_GRID, K)}\n"
    "SELECT b.query_id, CAST(row_number() OVER (PARTITION BY b.query_id ORDER BY no) - 1 AS INTEGER) AS box_no, min(xlo) AS xlo, min(ylo) AS ylo, max(xhi) AS xhi, max(yhi) AS yhi, sum(f) AS cnt, TRUE AS is_exact "
    "FROM buckets b JOIN cells x ON x.query_id = b.query_id AND gx >= a AND gx < b.b AND gy >= c AND gy < d GROUP BY b.query_id, no",
)
def _minskew(spark, sf_dir):
    return baselines.minskew_digest(held(spark, sf_dir, "event"), windows(spark), K, _SKEW_GRID)


def grid_runs_sql(k: int) -> str:
    """Curve grouping of the grid digest's boxes into at most k."""
    return (
        f"WITH RECURSIVE {S.held('event', WINDOWS)},\n{S.grid(5)},\nitems AS (SELECT *, cnt AS weight FROM grid),\n{S.curve_lines('items')},\n{S.line_program('line', k)}\n"
        f"SELECT query_id AS query_id, box_no, xlo, ylo, xhi, yhi, cnt FROM ({S.digest_boxes(k)})"
    )
