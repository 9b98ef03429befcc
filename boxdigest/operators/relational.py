"""Relational operators around the planes: scans, joins, aggregations, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from boxdigest import planes
from boxdigest.operators.registry import query
from boxdigest.plans import sql as S
from boxdigest.plans.methods import WINDOWS, windows
from boxdigest.session import shared_folder


def t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# ---- scans and round trips


@query("o_scan_parquet", "SELECT l_orderkey, l_extendedprice FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01 00:00:00' AND l_discount <= 0.02")
def _scan(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").where("l_shipdate >= TIMESTAMP_NTZ '1998-01-01 00:00:00' AND l_discount <= 0.02").select("l_orderkey", "l_extendedprice")


_PART = "p_partkey, p_name, p_size, p_retailprice"


def _trip(kind: str):
    def run(spark, sf_dir):
        rows = t(spark, sf_dir, "part").select("p_partkey", "p_name", "p_size", "p_retailprice")
        path = shared_folder(spark)
        rows.write.format(kind).save(path)
        return spark.read.format(kind).schema(rows.schema).load(path)

    return run


for _kind in ("csv", "json", "orc"):
    query(f"o_{_kind}_roundtrip", f"SELECT {_PART} FROM part")(_trip(_kind))


@query("o_range_source", "SELECT p_partkey AS id, i AS no, (i % 8 + 0.5) / 8.0 AS x, (i // 8 + 0.5) / 8.0 AS y FROM (SELECT p_partkey, unnest(range(0, CAST(p_size AS BIGINT))) AS i FROM part)")
def _range(spark, sf_dir):
    """A range of lattice points for each part, as many as its size."""
    parts = t(spark, sf_dir, "part").where("p_size >= 1")
    made = parts.select(F.col("p_partkey").alias("id"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("p_size").cast("long") - 1)).alias("no"))
    return made.select("id", "no", ((F.col("no") % 8 + 0.5) / 8.0).alias("x"), ((F.floor(F.col("no") / 8) + 0.5) / 8.0).alias("y"))


@query("o_project_plane", f"WITH {S.points('event')} SELECT x, y, {planes.sql_lattice('x')} AS gx, {planes.sql_lattice('y')} AS gy, attr FROM pts")
def _project(spark, sf_dir):
    return planes.load(spark, sf_dir, "event").withColumns({"gx": planes.lattice(F.col("x")), "gy": planes.lattice(F.col("y"))})


# ---- predicates


@query("o_filter_window", f"WITH {S.points('order')} SELECT x, y FROM pts WHERE x BETWEEN 0.2 AND 0.4 AND y BETWEEN 0.1 AND 0.3")
def _in_window(spark, sf_dir):
    return planes.load(spark, sf_dir, "order").where(F.col("x").between(0.2, 0.4) & F.col("y").between(0.1, 0.3)).select("x", "y")


@query(
    "o_filter_partial",
    "SELECT p_partkey, p_type FROM part WHERE p_type LIKE '%BRASS%' OR regexp_matches(p_name, '^[a-m].*e') OR p_size IN (1, 7, 49)",
)
def _partial(spark, sf_dir):
    keep = F.col("p_type").like("%BRASS%") | F.col("p_name").rlike("^[a-m].*e") | F.col("p_size").isin(1, 7, 49)
    return t(spark, sf_dir, "part").where(keep).select("p_partkey", "p_type")


@query(
    "o_filter_null_safe",
    "SELECT doc_id, quality IS NOT DISTINCT FROM toxic AS same, quality = toxic AS plain, NOT (quality = 1) AS negated FROM documents LEFT JOIN labels USING (doc_id)",
)
def _null_safe(spark, sf_dir):
    both = t(spark, sf_dir, "documents").select("doc_id").join(t(spark, sf_dir, "labels"), "doc_id", "left")
    return both.select("doc_id", F.col("quality").eqNullSafe(F.col("toxic")).alias("same"), (F.col("quality") == F.col("toxic")).alias("plain"), (~(F.col("quality") == 1)).alias("negated"))


# ---- joins


_JOIN = "SELECT o_orderpriority, count(*) AS n, min(l_extendedprice) AS low, max(l_extendedprice) AS high FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"


def _joined(lines: DataFrame, orders: DataFrame) -> DataFrame:
    both = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return both.groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.min("l_extendedprice").alias("low"), F.max("l_extendedprice").alias("high"))


#: Rows of a side up to which it is broadcast.
BROADCAST_ROWS = 1_000_000


@query("o_join_broadcast", _JOIN)
def _broadcast(spark, sf_dir):
    orders = t(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority")
    return _joined(t(spark, sf_dir, "lineitem"), F.broadcast(orders) if orders.count() <= BROADCAST_ROWS else orders)


@query("o_join_merge", _JOIN)
def _merge(spark, sf_dir):
    return _joined(t(spark, sf_dir, "lineitem"), t(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority").hint("merge"))


_ANY = "EXISTS (SELECT 1 FROM wins WHERE x BETWEEN qxlo AND qxhi AND y BETWEEN qylo AND qyhi)"


def _in_any(spark, sf_dir, how: str) -> DataFrame:
    inside = F.col("x").between(F.col("qxlo"), F.col("qxhi")) & F.col("y").between(F.col("qylo"), F.col("qyhi"))
    return planes.load(spark, sf_dir, "order").join(F.broadcast(windows(spark)), inside, how).select("x", "y")


@query("o_join_semi", f"WITH {S.points('order')}, {S.windows(WINDOWS)} SELECT x, y FROM pts WHERE {_ANY}")
def _semi(spark, sf_dir):
    return _in_any(spark, sf_dir, "left_semi")


@query("o_join_anti", f"WITH {S.points('order')}, {S.windows(WINDOWS)} SELECT x, y FROM pts WHERE NOT {_ANY}")
def _anti(spark, sf_dir):
    return _in_any(spark, sf_dir, "left_anti")


@query("o_join_range", f"WITH {S.held('order', WINDOWS)} SELECT query_id, count(*) AS n, min(x) AS xlo, max(y) AS yhi FROM held GROUP BY 1")
def _range_join(spark, sf_dir):
    from boxdigest.regions import filter_points

    held = filter_points(planes.load(spark, sf_dir, "order"), windows(spark))
    return held.groupBy("query_id").agg(F.count("*").alias("n"), F.min("x").alias("xlo"), F.max("y").alias("yhi"))


@query(
    "o_join_overlap",
    f"WITH {S.points('order')}, boxes AS (SELECT attr, {planes.sql_lattice('x', 4)} AS g, min(x) AS xlo, min(y) AS ylo, max(x) AS xhi, max(y) AS yhi FROM pts GROUP BY ALL) "
    "SELECT a.attr AS attr, a.g AS g, count(*) AS n FROM boxes a JOIN boxes b ON (a.attr, a.g) <> (b.attr, b.g) AND a.xlo <= b.xhi AND b.xlo <= a.xhi AND a.ylo <= b.yhi AND b.ylo <= a.yhi GROUP BY ALL",
)
def _overlap(spark, sf_dir):
    """Boxes of groups that meet others: a theta join of some dozens of boxes."""
    points = planes.load(spark, sf_dir, "order").withColumn("g", planes.lattice(F.col("x"), 4))
    boxes = points.groupBy("attr", "g").agg(F.min("x").alias("xlo"), F.min("y").alias("ylo"), F.max("x").alias("xhi"), F.max("y").alias("yhi"))
    a, b = boxes.alias("a"), F.broadcast(boxes).alias("b")
    c = F.col
    meet = (c("a.xlo") <= c("b.xhi")) & (c("b.xlo") <= c("a.xhi")) & (c("a.ylo") <= c("b.yhi")) & (c("b.ylo") <= c("a.yhi"))
    other = (c("a.attr") != c("b.attr")) | (c("a.g") != c("b.g"))
    return a.join(b, meet & other).groupBy(c("a.attr").alias("attr"), c("a.g").alias("g")).agg(F.count("*").alias("n"))


@query(
    "o_join_asof",
    "SELECT event_id, l.event_id_before FROM (SELECT e.event_id, (SELECT max(p.event_id) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND (p.ts < e.ts OR (p.ts = e.ts AND p.event_id < e.event_id)) "
    "AND NOT EXISTS (SELECT 1 FROM events q WHERE q.user_id = e.user_id AND q.event_type = 'purchase' AND (q.ts < e.ts OR (q.ts = e.ts AND q.event_id < e.event_id)) AND (q.ts > p.ts OR (q.ts = p.ts AND q.event_id > p.event_id)))) AS event_id_before FROM events e) l",
)
def _asof(spark, sf_dir):
    """The user's last purchase before each event: one pass over a sorted window instead of an inequality join."""
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(before)
    return t(spark, sf_dir, "events").select("event_id", last.alias("event_id_before"))


def asof_join(left: DataFrame, right: DataFrame, by: list[str], time: str, value: str, column: str) -> DataFrame:
    """Each left row with the value of the last right row at or before it: a union and one sorted window, no theta join."""
    both = left.withColumns({"__v": F.lit(None).cast(right.schema[value].dataType), "__l": F.lit(1)}).unionByName(
        right.select(*by, time, F.col(value).alias("__v"), F.lit(0).alias("__l")), allowMissingColumns=True
    )
    upto = Window.partitionBy(*by).orderBy(time, "__l").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn(column, F.last("__v", ignorenulls=True).over(upto)).where("__l = 1").drop("__v", "__l")


@query(
    "o_join_outer",
    "SELECT n_name, count(s_suppkey) AS suppliers, count(c_custkey) AS customers FROM nation LEFT JOIN (SELECT s_suppkey, s_nationkey FROM supplier WHERE s_acctbal > 9000) ON s_nationkey = n_nationkey FULL JOIN (SELECT c_custkey, c_nationkey FROM customer WHERE c_acctbal < -900) ON c_nationkey = n_nationkey GROUP BY 1",
)
def _outer(spark, sf_dir):
    rich = t(spark, sf_dir, "supplier").where("s_acctbal > 9000").select("s_suppkey", "s_nationkey")
    poor = t(spark, sf_dir, "customer").where("c_acctbal < -900").select("c_custkey", "c_nationkey")
    both = t(spark, sf_dir, "nation").join(rich, F.col("s_nationkey") == F.col("n_nationkey"), "left").join(poor, F.col("c_nationkey") == F.col("n_nationkey"), "full")
    return both.groupBy("n_name").agg(F.count("s_suppkey").alias("suppliers"), F.count("c_custkey").alias("customers"))


@query("o_join_cross", "SELECT r_name, n_name, r_regionkey = n_regionkey AS own FROM region, nation")
def _cross(spark, sf_dir):
    """Every pair of two tables of fixed size."""
    return t(spark, sf_dir, "region").crossJoin(F.broadcast(t(spark, sf_dir, "nation"))).select("r_name", "n_name", (F.col("r_regionkey") == F.col("n_regionkey")).alias("own"))


@query(
    "o_join_lateral",
    "SELECT o_custkey, o_orderkey, o_totalprice FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 2 AND o_custkey IN (SELECT c_custkey FROM customer)",
)
def _lateral(spark, sf_dir):
    """The two dearest orders of each customer."""
    t(spark, sf_dir, "customer").createOrReplaceTempView("boxdigest_customer")
    t(spark, sf_dir, "orders").createOrReplaceTempView("boxdigest_orders")
    return spark.sql(
        "SELECT c.c_custkey AS o_custkey, l.o_orderkey, l.o_totalprice FROM boxdigest_customer c, LATERAL "
        "(SELECT o_orderkey, o_totalprice FROM boxdigest_orders WHERE o_custkey = c.c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2) l"
    )


# ---- aggregations


@query("o_agg_box", f"WITH {S.points('ship')} SELECT attr, min(x) AS xlo, min(y) AS ylo, max(x) AS xhi, max(y) AS yhi, count(*) AS n FROM pts GROUP BY 1")
def _agg_box(spark, sf_dir):
    return planes.load(spark, sf_dir, "ship").groupBy("attr").agg(F.min("x").alias("xlo"), F.min("y").alias("ylo"), F.max("x").alias("xhi"), F.max("y").alias("yhi"), F.count("*").alias("n"))


@query("o_agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def _distinct(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


_PREFIX = "k AS (SELECT {x} // 16 AS a, {x} // 4 AS b, {x} AS c FROM (SELECT {g} AS gx FROM pts))".format(x="gx", g=planes.sql_lattice("x", 64))


@query("o_agg_rollup_levels", f"WITH {S.points('ship')}, {_PREFIX} SELECT a, b, c, count(*) AS n FROM k GROUP BY ROLLUP (a, b, c)")
def _rollup(spark, sf_dir):
    """Levels of a pyramid along one axis as a rollup of prefixes."""
    gx = planes.lattice(F.col("x"), 64)
    rows = planes.load(spark, sf_dir, "ship").select(F.floor(gx / 16).alias("a"), F.floor(gx / 4).alias("b"), gx.alias("c"))
    return rows.rollup("a", "b", "c").agg(F.count("*").alias("n"))


@query("o_agg_cube_attr", "SELECT o_orderpriority, o_orderstatus, count(*) AS n, max(o_totalprice) AS top FROM orders GROUP BY CUBE (o_orderpriority, o_orderstatus)")
def _cube(spark, sf_dir):
    return t(spark, sf_dir, "orders").cube("o_orderpriority", "o_orderstatus").agg(F.count("*").alias("n"), F.max("o_totalprice").alias("top"))


@query(
    "o_agg_grouping_sets",
    "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping(l_returnflag) AS INTEGER) AS no_flag FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_linestatus))",
)
def _sets(spark, sf_dir):
    t(spark, sf_dir, "lineitem").createOrReplaceTempView("boxdigest_lineitem")
    return spark.sql(
        "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping(l_returnflag) AS INT) AS no_flag FROM boxdigest_lineitem "
        "GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_linestatus))"
    )


@query(
    "o_agg_pivot_attr",
    f"WITH {S.points('ship')} SELECT {planes.sql_lattice('x', 8)} AS gx, count(*) FILTER (WHERE attr = 'A') AS a, count(*) FILTER (WHERE attr = 'N') AS n, count(*) FILTER (WHERE attr = 'R') AS r FROM pts GROUP BY 1",
)
def _pivot(spark, sf_dir):
    pivoted = planes.load(spark, sf_dir, "ship").groupBy(planes.lattice(F.col("x"), 8).alias("gx")).pivot("attr", ["A", "N", "R"]).count()
    return pivoted.select("gx", *(F.coalesce(F.col(v), F.lit(0)).alias(v.lower()) for v in "ANR"))


@query("o_agg_percentile")
def _percentile(spark, sf_dir):
    rows = planes.load(spark, sf_dir, "ship")
    return rows.groupBy("attr").agg(
        F.percentile_approx("x", [0.1, 0.5, 0.9]).alias("quantiles"), F.approx_count_distinct("x").alias("distinct"), F.histogram_numeric("y", F.lit(5)).alias("histogram")
    )


@query(
    "o_agg_quantiles",
    f"WITH {S.points('ship')}\nSELECT attr, round(quantile_cont(x, 0.1), 9) AS low, round(quantile_cont(x, 0.5), 9) AS middle, round(quantile_cont(x, 0.9), 9) AS high, count(DISTINCT x) AS n_distinct FROM pts GROUP BY attr",
)
def _quantiles(spark, sf_dir):
    """The exact form of o_agg_percentile."""
    exact = lambda share: F.round(F.percentile("x", F.lit(share)), 9)
    return planes.load(spark, sf_dir, "ship").groupBy("attr").agg(
        exact(0.1).alias("low"), exact(0.5).alias("middle"), exact(0.9).alias("high"), F.count_distinct("x").alias("n_distinct")
    )


@query(
    "o_agg_by_extreme",
    "SELECT c_mktsegment, arg_max(c_name, (c_acctbal, c_custkey)) AS richest, arg_min(c_name, (c_acctbal, c_custkey)) AS poorest, round(corr(c_acctbal, c_nationkey), 9) AS r, round(stddev_samp(c_acctbal), 6) AS sd FROM customer GROUP BY 1",
)
def _extreme(spark, sf_dir):
    at = F.struct("c_acctbal", "c_custkey")
    return t(spark, sf_dir, "customer").groupBy("c_mktsegment").agg(
        F.max_by("c_name", at).alias("richest"), F.min_by("c_name", at).alias("poorest"),
        F.round(F.corr("c_acctbal", "c_nationkey"), 9).alias("r"), F.round(F.stddev_samp("c_acctbal"), 6).alias("sd"),
    )


@query("o_agg_collect", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
def _collect(spark, sf_dir):
    """Names of the nations of each region (25 in all)."""
    return t(spark, sf_dir, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"))


# ---- windows


_ORDERS_BY = "PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey"


def _by():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")



@query(
    "o_win_rank",
    f"SELECT o_orderkey, row_number() OVER ({_ORDERS_BY}) AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr, "
    "round(percent_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority), 9) AS pr, round(cume_dist() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority), 9) AS cd FROM orders",
)
def _rank(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return t(spark, sf_dir, "orders").select(
        "o_orderkey", F.row_number().over(_by()).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"),
        F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"),
    )


@query("o_win_ntile", "SELECT p_partkey, ntile(8) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS slab FROM part")
def _ntile(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", F.ntile(8).over(Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")).alias("slab"))


@query(
    "o_win_lag_gap",
    f"SELECT o_orderkey, date_diff('day', lag(o_orderdate) OVER ({_ORDERS_BY}), o_orderdate) AS gap, lead(o_orderkey) OVER ({_ORDERS_BY}) AS following FROM orders",
)
def _lag(spark, sf_dir):
    gap = F.datediff(F.col("o_orderdate"), F.lag("o_orderdate").over(_by())).cast("long")
    return t(spark, sf_dir, "orders").select("o_orderkey", gap.alias("gap"), F.lead("o_orderkey").over(_by()).alias("following"))


@query("o_win_prefix", f"SELECT o_orderkey, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) OVER ({_ORDERS_BY} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS cents FROM orders")
def _prefix(spark, sf_dir):
    upto = _by().rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return t(spark, sf_dir, "orders").select("o_orderkey", F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).over(upto).alias("cents"))


@query("o_win_range_frame", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM part")
def _range_frame(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", F.count("*").over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-2, 2)).alias("near"))


@query(
    "o_win_first_last",
    f"SELECT o_orderkey, first_value(o_orderkey) OVER ({_ORDERS_BY}) AS f, nth_value(o_orderkey, 2) OVER ({_ORDERS_BY} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second, "
    f"last_value(o_orderkey) OVER ({_ORDERS_BY} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS l FROM orders",
)
def _first_last(spark, sf_dir):
    every = _by().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return t(spark, sf_dir, "orders").select("o_orderkey", F.first("o_orderkey").over(_by()).alias("f"), F.nth_value("o_orderkey", 2).over(every).alias("second"), F.last("o_orderkey").over(every).alias("l"))


@query("o_win_share", "SELECT p_brand, p_type, round(n / sum(n) OVER (PARTITION BY p_brand), 9) AS share FROM (SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY ALL)")
def _share(spark, sf_dir):
    counted = t(spark, sf_dir, "part").groupBy("p_brand", "p_type").count()
    return counted.select("p_brand", "p_type", F.round(F.col("count") / F.sum("count").over(Window.partitionBy("p_brand")), 9).alias("share"))


# ---- sort, limit, top-k, sets, subqueries


@query("o_topk_dense", f"WITH {S.points('event')} SELECT {planes.sql_lattice('x', 32)} AS gx, {planes.sql_lattice('y', 32)} AS gy, count(*) AS n FROM pts GROUP BY ALL ORDER BY n DESC, gx, gy LIMIT 10")
def _topk(spark, sf_dir):
    cells = planes.load(spark, sf_dir, "event").groupBy(planes.lattice(F.col("x"), 32).alias("gx"), planes.lattice(F.col("y"), 32).alias("gy"))
    return cells.agg(F.count("*").alias("n")).orderBy(F.desc("n"), "gx", "gy").limit(10)


@query(
    "o_topk_per_query",
    f"WITH {S.held('event', WINDOWS)}, c AS (SELECT query_id, {planes.sql_lattice('x', 64)} AS gx, {planes.sql_lattice('y', 64)} AS gy, count(*) AS n FROM held GROUP BY ALL) "
    "SELECT * FROM c QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY n DESC, gx, gy) <= 3",
)
def _topk_each(spark, sf_dir):
    from boxdigest.regions import filter_points

    held = filter_points(planes.load(spark, sf_dir, "event"), windows(spark))
    cells = held.groupBy("query_id", planes.lattice(F.col("x"), 64).alias("gx"), planes.lattice(F.col("y"), 64).alias("gy")).agg(F.count("*").alias("n"))
    order = Window.partitionBy("query_id").orderBy(F.desc("n"), "gx", "gy")
    return cells.withColumn("r", F.row_number().over(order)).where("r <= 3").drop("r")


@query("o_sort_offset", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")
def _offset(spark, sf_dir):
    return t(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20)


@query("o_sort_total", "SELECT o_orderkey, row_number() OVER (ORDER BY o_orderdate, o_totalprice, o_orderkey) - 1 AS rank FROM orders")
def _total(spark, sf_dir):
    """A total order's ranks by range partitions, without a window over all rows."""
    from boxdigest.pyramid import ranked

    return ranked(t(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate", "o_totalprice"), "o_orderdate", "o_totalprice", "o_orderkey").select("o_orderkey", "rank")


_A = f"SELECT CAST(floor(x * 256) AS BIGINT) AS gx, CAST(floor(y * 256) AS BIGINT) AS gy FROM ({planes.PLANES['order'].sql()}) WHERE x BETWEEN 0.1 AND 0.5 AND y BETWEEN 0.1 AND 0.5"
_B = _A.replace("BETWEEN 0.1 AND 0.5", "BETWEEN 0.3 AND 0.7")


def _cells(spark, sf_dir, low: float, high: float) -> DataFrame:
    rows = planes.load(spark, sf_dir, "order").where(F.col("x").between(low, high) & F.col("y").between(low, high))
    return rows.select(F.floor(F.col("x") * 256).alias("gx"), F.floor(F.col("y") * 256).alias("gy"))


for _name, _word, _op in (
    ("o_set_union", "UNION", lambda a, b: a.union(b).distinct()),
    ("o_set_union_all", "UNION ALL", lambda a, b: a.unionByName(b)),
    ("o_set_intersect", "INTERSECT", lambda a, b: a.intersect(b)),
    ("o_set_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)),
    ("o_set_except", "EXCEPT", lambda a, b: a.subtract(b)),
    ("o_set_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
):

    @query(_name, f"{_A} {_word} {_B}")
    def _set(spark, sf_dir, op=_op):
        return op(_cells(spark, sf_dir, 0.1, 0.5), _cells(spark, sf_dir, 0.3, 0.7))


def _sql(text: str, *tables: str):
    """A query in Spark SQL over temporary views of these tables."""

    def run(spark, sf_dir):
        for name in tables:
            t(spark, sf_dir, name).createOrReplaceTempView(f"boxdigest_{name}")
        return spark.sql(text)

    return run


query("o_subquery_scalar", "SELECT p_partkey FROM part WHERE p_retailprice > (SELECT avg(p_retailprice) FROM part)")(
    _sql("SELECT p_partkey FROM boxdigest_part WHERE p_retailprice > (SELECT avg(p_retailprice) FROM boxdigest_part)", "part")
)
query("o_subquery_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000) AND c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey < 3)")(
    _sql(
        "SELECT c_custkey FROM boxdigest_customer WHERE EXISTS (SELECT 1 FROM boxdigest_orders WHERE o_custkey = c_custkey AND o_totalprice > 300000) "
        "AND c_nationkey IN (SELECT n_nationkey FROM boxdigest_nation WHERE n_regionkey < 3)",
        "customer", "orders", "nation",
    )
)
query("o_subquery_correlated", "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)")(
    _sql("SELECT o_orderkey FROM boxdigest_orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM boxdigest_orders i WHERE i.o_custkey = o.o_custkey)", "orders")
)


# ---- scalar functions


def _six(c: Column) -> Column:
    return F.round(c, 6)


@query(
    "o_fn_math",
    "SELECT p_partkey, CAST(floor(p_retailprice) AS BIGINT) AS f, CAST(ceil(p_retailprice) AS BIGINT) AS c, round(pow(p_retailprice, 1.5), 3) AS p, round(sqrt(p_retailprice), 6) AS s, round(cbrt(p_retailprice), 6) AS b, round(log2(p_retailprice), 6) AS l, "
    "least(p_size, 25) AS lo, greatest(p_size, 25) AS hi, p_size & 12 AS a, p_size | 3 AS o, xor(p_size, 5) AS x, p_size << 2 AS sl, p_size >> 1 AS sr FROM part",
)
def _math(spark, sf_dir):
    c = F.col
    return t(spark, sf_dir, "part").select(
        "p_partkey", F.floor("p_retailprice").alias("f"), F.ceil("p_retailprice").alias("c"), F.round(F.pow("p_retailprice", F.lit(1.5)), 3).alias("p"),
        _six(F.sqrt("p_retailprice")).alias("s"), _six(F.cbrt("p_retailprice")).alias("b"), _six(F.log2("p_retailprice")).alias("l"),
        F.least(c("p_size"), F.lit(25)).alias("lo"), F.greatest(c("p_size"), F.lit(25)).alias("hi"), c("p_size").bitwiseAND(12).alias("a"), c("p_size").bitwiseOR(3).alias("o"),
        c("p_size").bitwiseXOR(5).alias("x"), F.shiftleft("p_size", 2).alias("sl"), F.shiftright("p_size", 1).alias("sr"),
    )


@query("o_fn_width_bucket", "SELECT p_partkey, CAST(least(greatest(floor((p_retailprice - 900) / 100.0 * 10) + 1, 0), 11) AS BIGINT) AS bucket FROM part")
def _bucket(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", F.width_bucket(F.col("p_retailprice"), F.lit(900.0), F.lit(1000.0), F.lit(10)).alias("bucket"))


@query(
    "o_fn_date",
    "SELECT o_orderkey, CAST(epoch(o_orderdate) / 86400 AS BIGINT) AS day, CAST(extract(year FROM o_orderdate) AS INTEGER) AS y, CAST(extract(month FROM o_orderdate) AS INTEGER) AS m, CAST(extract(quarter FROM o_orderdate) AS INTEGER) AS q, "
    "CAST(date_diff('day', date_trunc('month', o_orderdate), o_orderdate) AS INTEGER) AS since FROM orders",
)
def _date(spark, sf_dir):
    return t(spark, sf_dir, "orders").select(
        "o_orderkey", planes.days("o_orderdate").cast("long").alias("day"), F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.quarter("o_orderdate").alias("q"),
        F.datediff(F.col("o_orderdate"), F.date_trunc("month", F.col("o_orderdate"))).alias("since"),
    )


@query(
    "o_fn_string",
    "SELECT p_partkey, CAST(length(p_name) AS INTEGER) AS n, split_part(p_name, ' ', 1) AS first, substr(p_name, 2, 3) AS part, regexp_extract(p_brand, '([0-9]+)', 1) AS number, translate(p_type, 'AEIOU', 'aeiou') AS lowered, concat_ws('/', p_brand, p_type) AS both FROM part",
)
def _string(spark, sf_dir):
    return t(spark, sf_dir, "part").select(
        "p_partkey", F.length("p_name").alias("n"), F.get(F.split("p_name", " "), 0).alias("first"), F.substring("p_name", 2, 3).alias("part"),
        F.regexp_extract("p_brand", "([0-9]+)", 1).alias("number"), F.translate("p_type", "AEIOU", "aeiou").alias("lowered"), F.concat_ws("/", "p_brand", "p_type").alias("both"),
    )


@query(
    "o_fn_array",
    "SELECT vec_id, CAST(len(embedding) AS INTEGER) AS n, list_min(embedding) AS lo, list_max(embedding) AS hi, embedding[3] AS third, round(list_sum(list_transform(embedding, lambda v: CAST(v AS DOUBLE) * v)), 5) AS sq FROM embeddings",
)
def _array(spark, sf_dir):
    square = F.aggregate("embedding", F.lit(0.0), lambda s, v: s + v.cast("double") * v.cast("double"))
    return t(spark, sf_dir, "embeddings").select(
        "vec_id", F.size("embedding").alias("n"), F.array_min("embedding").alias("lo"), F.array_max("embedding").alias("hi"), F.element_at("embedding", 3).alias("third"), F.round(square, 5).alias("sq")
    )


@query("o_fn_explode", "SELECT vec_id, CAST(i - 1 AS INTEGER) AS pos, embedding[i] AS v FROM embeddings, range(1, len(embedding) + 1) r(i)")
def _explode(spark, sf_dir):
    return t(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "v"))


@query("o_fn_map", "SELECT event_type, string_agg(u || '=' || n, ',' ORDER BY u) AS counts FROM (SELECT event_type, user_id % 4 AS u, count(*) AS n FROM events GROUP BY ALL) GROUP BY 1")
def _map(spark, sf_dir):
    """Attribute counts as maps (four keys), and back to text by their sorted entries."""
    counted = t(spark, sf_dir, "events").groupBy("event_type", (F.col("user_id") % 4).alias("u")).count()
    maps = counted.groupBy("event_type").agg(F.map_from_entries(F.collect_list(F.struct("u", "count"))).alias("m"))
    entries = F.array_sort(F.map_entries("m"))
    return maps.select("event_type", F.array_join(F.transform(entries, lambda e: F.concat(e["key"].cast("string"), F.lit("="), e["value"].cast("string"))), ",").alias("counts"))


@query("o_fn_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k, CAST(json_extract(props, '$.k') AS BIGINT) * 2 AS twice FROM events")
def _json(spark, sf_dir):
    k = F.from_json("props", "k long")["k"]
    return t(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), (k * 2).alias("twice"))


# ---- planes of text tables


@query("o_plane_documents", f"SELECT lang, CAST(coalesce(quality, -1) AS INTEGER) AS quality, count(*) AS n, max(n_chars) AS longest FROM documents LEFT JOIN labels USING (doc_id) GROUP BY ALL")
def _documents(spark, sf_dir):
    both = t(spark, sf_dir, "documents").join(t(spark, sf_dir, "labels"), "doc_id", "left")
    return both.groupBy("lang", F.coalesce("quality", F.lit(-1)).alias("quality")).agg(F.count("*").alias("n"), F.max("n_chars").alias("longest"))


@query("o_plane_pages", "SELECT page_id, length(html) AS chars, length(html) - length(replace(html, '<', '')) AS tags FROM pages")
def _pages(spark, sf_dir):
    return t(spark, sf_dir, "pages").select("page_id", F.length("html").cast("long").alias("chars"), (F.length("html") - F.length(F.replace(F.col("html"), F.lit("<"), F.lit("")))).cast("long").alias("tags"))


@query("o_plane_conversations", "SELECT role, turn, count(*) AS n, max(length(text)) AS longest FROM conversations GROUP BY ALL")
def _conversations(spark, sf_dir):
    return t(spark, sf_dir, "conversations").groupBy("role", "turn").agg(F.count("*").alias("n"), F.max(F.length("text")).cast("long").alias("longest"))


@query("o_plane_benchmark", "SELECT CAST(length(text) // 50 AS BIGINT) AS bucket, count(*) AS n FROM benchmark GROUP BY 1")
def _benchmark(spark, sf_dir):
    return t(spark, sf_dir, "benchmark").groupBy(F.floor(F.length("text") / 50).alias("bucket")).agg(F.count("*").alias("n"))


__all__ = ["asof_join", "shared_folder"]
