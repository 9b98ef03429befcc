"""Early-stopping descents of a box pyramid, for a whole batch of queries at once.

Both go level by level: the frontier (query, node to open) joins the next level's nodes,
and what is emitted leaves the loop. What a level finds is checkpointed once; frontier,
items and trace are filters of it. The frontier's rows follow budget and queries, not
the data; it is sent to the executors only up to a checked size. The ranges of ids it
asks for are pushed into the scan of the level, so what is read follows the pages opened.

k and alpha may differ from query to query: columns ``k`` and ``alpha`` of the queries
come before the parameters, so one descent serves a whole grid of settings.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from boxdigest.pyramid import Pyramid
from boxdigest.regions import Region, clipped, covered_share, inside, meets, overlap_area
from boxdigest.session import checkpointed

#: Frontier rows (48 bytes each) sent to every executor; larger frontiers are joined by shuffle.
BROADCAST_ROWS = 200_000
#: Ranges of ids that are pushed into a scan.
RANGES = 48
QUERY_COLUMNS = ("query_id", "qxlo", "qylo", "qxhi", "qyhi")
CORNERS = ("xlo", "ylo", "xhi", "yhi")
EPS = 1e-9


@dataclass
class Descent:
    """items: query_id, box, weight, is_exact, level, node_id; trace: query_id, level, pages, boxes."""

    items: DataFrame
    trace: DataFrame


def small(df: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def start(pyramid: Pyramid, queries: DataFrame, k: int, alpha: float) -> DataFrame:
    """The root of the pyramid for each query that it meets, with the boxes wanted (alpha * k)."""
    given = lambda c, v: F.col(c).cast("double") if c in queries.columns else F.lit(float(v))
    root = pyramid.level(pyramid.height).select("node_id", *CORNERS)
    return queries.select(*QUERY_COLUMNS, (given("alpha", alpha) * given("k", k)).alias("want")).join(F.broadcast(root), meets()).select(*QUERY_COLUMNS, "want", "node_id")


def asked(frontier: DataFrame, last: int) -> tuple[int, list[tuple[int, int]]]:
    """(rows of the frontier, ranges of ids that hold its nodes): one row for each of RANGES stretches of ids."""
    stretch = F.floor(F.col("node_id") * F.lit(RANGES) / F.lit(last + 1))
    rows = frontier.groupBy(stretch.alias("s")).agg(F.min("node_id").alias("a"), F.max("node_id").alias("b"), F.count("*").alias("m")).collect()
    return sum(r.m for r in rows), sorted((r.a, r.b) for r in rows)


def within(column: str, ranges: list[tuple[int, int]]) -> Column:
    """Whether ids lie in one of the ranges; simple enough for files and their pages to be left out by statistics."""
    tests = [(F.col(column) >= a) & (F.col(column) <= b) for a, b in ranges]
    while len(tests) > 1:  # a flat tree
        tests = [reduce(or_, tests[i : i + 2]) for i in range(0, len(tests), 2)]
    return tests[0] if tests else F.lit(False)


def children(pyramid: Pyramid, frontier: DataFrame, seen: tuple[int, list[tuple[int, int]]], level: int, rule: str, region: Region | None = None) -> DataFrame:
    """The entries of the opened nodes (of this level) that meet the query: clipped box, weight, exactness.

    With a region, the queries are its bounding box, and nodes count the share of their area within it.
    """
    rows, ranges = seen
    if level:
        below = pyramid.level(level - 1).where(within("parent_id", ranges)).select(F.col("parent_id").alias("__p"), F.col("node_id").alias("child"), *CORNERS, "n")
    else:
        below = pyramid.items.where(within("leaf_id", ranges)).select(F.col("leaf_id").alias("__p"), F.lit(None).cast("long").alias("child"), *CORNERS, F.col("weight").alias("n"))
    pairs = below.join(small(frontier, rows), (F.col("__p") == F.col("node_id")) & meets())
    if region is not None:
        return _in_region(pairs, frontier, level, region)
    # leaf entries are objects: one that meets the query counts in full
    n = F.col("n") * covered_share(rule) if level else F.col("n")
    exact = inside() if level else F.lit(True)
    return pairs.select(
        *QUERY_COLUMNS, *(c for c in frontier.columns if c not in (*QUERY_COLUMNS, "node_id")), F.col("node_id").alias("parent"), "child",
        *(c.alias(k) for k, c in clipped().items()), n.alias("weight"), exact.alias("is_exact"),
    )


def _in_region(pairs: DataFrame, frontier: DataFrame, level: int, region: Region) -> DataFrame:
    """Entries within a region of any shape: objects by their centres, nodes by the common area."""
    corners = [F.col(c) for c in CORNERS]
    held = region.contains((F.col("xlo") + F.col("xhi")) / 2, (F.col("ylo") + F.col("yhi")) / 2)
    area = (F.col("xhi") - F.col("xlo")) * (F.col("yhi") - F.col("ylo"))
    if level:
        rated = pairs.withColumn("__area", area).withColumn("__common", overlap_area(region)(*corners))
        flat = F.when(held, 1.0).otherwise(0.0)
        rated = rated.withColumn("__share", F.when(F.col("__area") > 0, F.least(F.lit(1.0), F.col("__common") / F.col("__area"))).otherwise(flat))
        rated = rated.where("__share > 0").withColumn("__exact", F.col("__share") >= 1 - EPS)
    else:
        rated = pairs.where(held).withColumns({"__share": F.lit(1.0), "__exact": F.lit(True)})
    return rated.select(
        *QUERY_COLUMNS, *(c for c in frontier.columns if c not in (*QUERY_COLUMNS, "node_id")), F.col("node_id").alias("parent"), "child",
        *(c.alias(k) for k, c in clipped().items()), (F.col("n") * F.col("__share")).alias("weight"), F.col("__exact").alias("is_exact"),
    )


def _item_columns(level: int) -> list:
    return ["query_id", *CORNERS, "weight", "is_exact", F.lit(level - 1).alias("level"), F.col("child").alias("node_id")]


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def level_descent(pyramid: Pyramid, queries: DataFrame, k: int, alpha: float = 8.0, count_rule: str = "node_area", region: Region | None = None) -> Descent:
    """Emits, for each query, the first level with alpha * k boxes in it at least (or the objects)."""
    frontier = checkpointed(start(pyramid, queries, k, alpha))
    items, traces = [], []
    for level in range(pyramid.height, -1, -1):
        seen = asked(frontier, pyramid.last[level] if pyramid.last else 0)
        if not seen[0] and items:
            break
        found = children(pyramid, frontier, seen, level, count_rule, region)
        if level:
            # fewer than alpha * k nodes were opened for a query, so a window holds fan-outs of these at most
            found = found.withColumn("stop", F.count("*").over(Window.partitionBy("query_id")) >= F.col("want"))
        found = checkpointed(found)
        items.append((found.where("stop") if level else found).select(*_item_columns(level)))
        traces.append(_opened(frontier, found, level))
        if level == 0:
            break
        frontier = found.where(~F.col("stop")).select(*QUERY_COLUMNS, "want", F.col("child").alias("node_id"))
    return Descent(_union(items), _traced(traces))


def _opened(frontier: DataFrame, found: DataFrame, level: int) -> DataFrame:
    """Single events of a level: nodes opened and boxes found."""
    at = F.lit(level).alias("level")
    opened = frontier.select("query_id", at, F.lit(1).alias("pages"), F.lit(0).alias("boxes"))
    return opened.unionByName(found.select("query_id", at, F.lit(0).alias("pages"), F.lit(1).alias("boxes")))


def _traced(events: list[DataFrame]) -> DataFrame:
    return _union(events).groupBy("query_id", "level").agg(F.sum("pages").alias("pages"), F.sum("boxes").alias("boxes"))


def allocate_budget(children: DataFrame, by: list[str], n: str = "weight", area: str = "area", kappa: str = "kappa", dims: int = 2, column: str = "share") -> DataFrame:
    """Splits a node's budget over its children in proportion to n**(d/(d+1)) * area**(1/(d+1)).

    Children without area get shares by n only if none has an area; every share is a whole number, 1 at least.
    """
    window = Window.partitionBy(*by)
    rated = children.withColumn("__w", F.pow(F.col(n), F.lit(dims / (dims + 1))) * F.pow(F.col(area), F.lit(1 / (dims + 1))))
    total, mass = F.sum("__w").over(window), F.sum(n).over(window)
    share = F.when(total > 0, F.col("__w") / total).otherwise(F.when(mass > 0, F.col(n) / mass).otherwise(F.lit(0.0)))
    return rated.withColumn(column, F.greatest(F.lit(1), F.ceil(F.col(kappa) * share - EPS)).cast("int")).drop("__w")


def predicted_loss(children: DataFrame, by: list[str], n: str = "weight", area: str = "area", kappa: str = "share", dims: int = 2) -> DataFrame:
    """The loss expected when each child's objects are spread evenly over its budget of cubes."""
    each = F.lit(float(dims)) * F.col(n) * F.pow(F.col(area) / F.col(kappa), F.lit(1 / dims))
    return children.groupBy(*by).agg(F.sum(each).alias("predicted_loss"))


def budget_descent(pyramid: Pyramid, queries: DataFrame, k: int, alpha: float = 8.0, count_rule: str = "node_area", region: Region | None = None) -> Descent:
    """Splits a budget of alpha * k boxes top-down; a node with enough children in the query emits them all."""
    frontier = checkpointed(start(pyramid, queries, k, alpha).withColumn("kappa", F.ceil(F.col("want") - EPS).cast("int")).drop("want"))
    items, traces = [], []
    for level in range(pyramid.height, -1, -1):
        seen = asked(frontier, pyramid.last[level] if pyramid.last else 0)
        if not seen[0] and items:
            break
        found = children(pyramid, frontier, seen, level, count_rule, region)
        if level:
            by = ["query_id", "parent"]
            counted = found.withColumn("b", F.count("*").over(Window.partitionBy(*by))).withColumn(
                "area", (F.col("xhi") - F.col("xlo")) * (F.col("yhi") - F.col("ylo"))
            )
            found = allocate_budget(counted, by).withColumn("emits", (F.col("b") >= F.col("kappa")) | (F.col("share") <= 1))
        found = checkpointed(found)
        items.append((found.where("emits") if level else found).select(*_item_columns(level)))
        traces.append(_opened(frontier, found, level))
        if level == 0:
            break
        frontier = found.where(~F.col("emits")).select(*QUERY_COLUMNS, F.col("child").alias("node_id"), F.col("share").alias("kappa"))
    return Descent(_union(items), _traced(traces))


def exact_range(pyramid: Pyramid, queries: DataFrame) -> Descent:
    """All objects that meet each query, through every page that meets it."""
    frontier = checkpointed(start(pyramid, queries, 1, 1.0).drop("want"))
    traces = []
    for level in range(pyramid.height, -1, -1):
        found = children(pyramid, frontier, asked(frontier, pyramid.last[level] if pyramid.last else 0), level, "node_area")
        found = checkpointed(found) if level else found
        traces.append(_opened(frontier, found, level))
        if level:
            frontier = found.select(*QUERY_COLUMNS, F.col("child").alias("node_id"))
    return Descent(found.select(*_item_columns(0)), _traced(traces))


def region_query(spark: SparkSession, region: Region) -> DataFrame:
    """The query of a region's bounding box."""
    from boxdigest.regions import queries

    return queries(spark, [tuple(float(v) for v in region.bounds())])


DESCENTS = {"level": level_descent, "budget": budget_descent}
