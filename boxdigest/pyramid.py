"""Box pyramids: a count-augmented spatial index as DataFrames, one row per node.

Leaf pages (level 0) hold collapsed points; each further level packs nodes of the one
below, up to a single root. Three packings: ``curve`` (runs of the Hilbert order),
``tile`` (slabs by x, then runs by y) and ``prefix`` (fixed curve cells: only
aggregations, mergeable).

A pyramid lies in files: a folder for each level, sorted by parent, and the objects sorted
by leaf, in small row groups and pages. A descent asks for ranges of parents, so it reads
the folder of one level and there the pages whose statistics meet these ranges.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from boxdigest.curve import ORDER, with_hilbert
from boxdigest.session import checkpointed, shared_folder

ROW_BITS = 33
CORNERS = ["xlo", "ylo", "xhi", "yhi"]
NODE = "level int, node_id long, parent_id long, xlo double, ylo double, xhi double, yhi double, n double, child_count int"
OBJECT = "leaf_id long, xlo double, ylo double, xhi double, yhi double, weight double"
#: Bytes of a row group and rows of a page: what a descent reads around a node.
LAYOUT = {"parquet.block.size": str(4 << 20), "parquet.page.row.count.limit": "1024"}


def page_capacity(page: int = 4096) -> tuple[int, int]:
    """(points of 24 bytes, child entries of 40 bytes) that fit on a page."""
    return page // 24, page // 40


LEAF_CAP, FANOUT = page_capacity()


@dataclass
class Pyramid:
    """nodes: level, node_id, parent_id, box, n, child_count; items: leaf_id, box, weight (the points).

    ``last``: the largest node id of each level, from the leaves up.
    """

    nodes: DataFrame
    items: DataFrame
    height: int
    packing: str
    last: tuple[int, ...] = ()
    path: str | None = None

    def level(self, number: int) -> DataFrame:
        return self.nodes.where(F.col("level") == number)


def open_pyramid(spark: SparkSession, path: str, packing: str) -> Pyramid:
    """The pyramid in a folder; the root is the one node of the highest level."""
    nodes = spark.read.schema(NODE).parquet(f"{path}/nodes")
    levels = nodes.groupBy("level").agg(F.max("node_id").alias("last")).orderBy("level").collect()  # a row for each level
    height = max(0, len(levels) - 1)
    parent = F.when(F.col("level") < height, F.col("parent_id")).alias("parent_id")
    columns = [parent if c == "parent_id" else F.col(c) for c in ("level", "node_id", "parent_id", *CORNERS, "n", "child_count")]
    return Pyramid(nodes.select(*columns), spark.read.schema(OBJECT).parquet(f"{path}/items"), height, packing, tuple(r["last"] for r in levels), path)


def write_items(placed: DataFrame, path: str, dealt: bool = False) -> DataFrame:
    """Writes objects in the order of their leaves (as they are, if dealt out in that order) and reads them back."""
    placed = placed.select(F.col("leaf_id").cast("long").alias("leaf_id"), *CORNERS, F.col("weight").cast("double").alias("weight"))
    if not dealt:
        placed = placed.repartitionByRange("leaf_id").sortWithinPartitions("leaf_id", *CORNERS)
    placed.write.options(**LAYOUT).parquet(f"{path}/items")
    return placed.sparkSession.read.schema(OBJECT).parquet(f"{path}/items")


def write_level(nodes: DataFrame, path: str, level: int) -> DataFrame:
    """Writes the nodes of a level (with parent_id) in the order of their parents and reads them back."""
    folder = f"{path}/nodes/level={level}"
    columns = [F.col(c).cast("long").alias(c) for c in ("node_id", "parent_id")]
    rows = nodes.select(*columns, *CORNERS, F.col("n").cast("double").alias("n"), F.col("child_count").cast("int").alias("child_count"))
    order = ["parent_id", "node_id"]
    rows.repartitionByRange(*order).sortWithinPartitions(*order).write.options(**LAYOUT).parquet(folder)
    return rows.sparkSession.read.schema(NODE.split(", ", 1)[1]).parquet(folder)


def ranked(df: DataFrame, *order: str, column: str = "rank", partitions: int | None = None) -> DataFrame:
    """Adds each row's global rank (from 0) in this order, without a window over all rows.

    Rows are range-partitioned and sorted; a row's rank is its place in its partition plus the sizes of
    the partitions before it, of which there are as many figures as partitions.
    """
    dealt = df.repartitionByRange(*( [partitions] if partitions else []), *order).sortWithinPartitions(*order)
    placed = checkpointed(dealt.withColumn("__m", F.monotonically_increasing_id()))
    part = F.shiftright("__m", ROW_BITS)
    sizes = placed.groupBy(part.alias("__p")).count()
    before = sizes.select(
        "__p", F.coalesce(F.sum("count").over(Window.orderBy("__p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__o")
    )
    joined = placed.withColumn("__p", part).join(F.broadcast(before), "__p")
    return joined.withColumn(column, F.col("__o") + F.col("__m").bitwiseAND((1 << ROW_BITS) - 1)).drop("__p", "__o", "__m")


def _boxes(by: list[Column], df: DataFrame, n: str, children: Column) -> DataFrame:
    return df.groupBy(*by).agg(*_corner_sums(), F.sum(n).alias("n"), children.cast("int").alias("child_count"))


def collapse_points(points: DataFrame) -> DataFrame:
    """Identical points as one item (box and weight); rows that are boxes already stay boxes."""
    if "xlo" in points.columns:
        rows = points
    else:
        rows = points.select("*", *(F.col(a).alias(b) for a, b in (("x", "xlo"), ("y", "ylo"), ("x", "xhi"), ("y", "yhi"))))
    weight = F.sum("weight") if "weight" in points.columns else F.count("*")
    return rows.groupBy("xlo", "ylo", "xhi", "yhi").agg(weight.cast("double").alias("weight"))


def build_pyramid(points: DataFrame, leaf_cap: int = LEAF_CAP, fanout: int = FANOUT, packing: str = "curve", order: int = ORDER, leaf_order: int = 8, path: str | None = None) -> Pyramid:
    """The pyramid of points (x, y [, weight]) or boxes (xlo..yhi [, weight]), in a folder (a fresh shared one if none is given)."""
    if leaf_cap < 1 or fanout < 2:
        raise ValueError("leaf_cap must be 1 and fanout 2 at least")
    items = _centred(collapse_points(points))
    if packing == "curve":
        placed = ranked(with_hilbert(items, order), "key", "x", "y", *CORNERS).withColumn("leaf_id", F.floor(F.col("rank") / leaf_cap))
        parent = lambda nodes: nodes.withColumn("parent_id", F.floor(F.col("node_id") / fanout))
    elif packing == "tile":
        placed = _tiled(items, leaf_cap, "leaf_id")
        parent = lambda nodes: _tiled(_centred(nodes), fanout, "parent_id", "node_id")
    elif packing == "prefix":
        placed = _in_cells(items, order, leaf_order)
        parent = lambda nodes: nodes.withColumn("parent_id", F.shiftright("node_id", 2 * _prefix_bits(fanout)))
    else:
        raise ValueError("packing must be curve, tile or prefix")
    path = path or shared_folder(points.sparkSession)
    kept = write_items(placed, path, packing == "curve")  # ranked rows are in the order of leaves
    nodes, level = checkpointed(_boxes([F.col("leaf_id").alias("node_id")], kept, "weight", F.count("*"))), 0
    while True:
        above = write_level(parent(nodes), path, level)
        if above.count() <= 1:
            return open_pyramid(points.sparkSession, path, packing)
        nodes, level = _boxes([F.col("parent_id").alias("node_id")], above, "n", F.count("*")), level + 1
        nodes = checkpointed(nodes) if packing == "tile" else nodes


def _prefix_bits(fanout: int) -> int:
    """Bits of each axis that a level of a ``prefix`` pyramid takes off."""
    return max(1, round(math.log2(fanout) / 2))


def _in_cells(items: DataFrame, order: int, leaf_order: int) -> DataFrame:
    return with_hilbert(items, order).withColumn("leaf_id", F.shiftright("key", 2 * (order - leaf_order)))


def _centred(nodes: DataFrame) -> DataFrame:
    return nodes.select("*", ((F.col("xlo") + F.col("xhi")) / 2).alias("x"), ((F.col("ylo") + F.col("yhi")) / 2).alias("y"))


def _tiled(df: DataFrame, cap: int, column: str, tie: str | None = None) -> DataFrame:
    """Slabs of S * cap rows by x, runs of cap by y inside a slab; the windows hold one slab."""
    total = df.count()
    slabs = max(1, math.ceil(math.sqrt(math.ceil(total / cap))))
    ties = [tie] if tie else CORNERS
    slabbed = ranked(df, "x", "y", *ties, column="__r").withColumn("__s", F.floor(F.col("__r") / (slabs * cap)))
    inside = F.row_number().over(Window.partitionBy("__s").orderBy("y", "x", *ties)) - 1
    return slabbed.withColumn(column, F.col("__s") * slabs + F.floor(inside / cap)).drop("__r", "__s")


def append_points(pyramid: Pyramid, points: DataFrame, order: int = ORDER, leaf_order: int = 8, fanout: int = FANOUT, path: str | None = None) -> Pyramid:
    """A ``prefix`` pyramid with more points, in a fresh folder: new leaves are merged and counts added along their paths.

    Paths follow from ids alone, so new points may lie where there is no node yet, or need more levels.
    Other packings depend on ranks of all objects; they are built anew.
    """
    if pyramid.packing != "prefix":
        raise ValueError("only prefix pyramids are appended to in place; rebuild the others")
    spark, bits = points.sparkSession, _prefix_bits(fanout)
    above = F.shiftright("node_id", 2 * bits)
    if not pyramid.nodes.where(F.col("parent_id") != above).isEmpty():
        raise ValueError("the pyramid was built with another fan-out")
    more = build_pyramid(points, fanout=fanout, packing="prefix", order=order, leaf_order=leaf_order)
    tops = [p for p in (pyramid, more) if p.last]
    if len(tops) < 2:
        return tops[0] if tops else pyramid
    path = path or shared_folder(spark)
    both = collapse_points(pyramid.items.drop("leaf_id").unionByName(more.items.drop("leaf_id")))
    kept = write_items(_in_cells(_centred(both), order, leaf_order), path)
    entries = kept.groupBy(F.col("leaf_id").alias("node_id")).agg(F.count("*").alias("child_count"))
    level, merged = 0, reduce(DataFrame.unionByName, (p.level(0).select("node_id", *CORNERS, "n") for p in tops))
    while True:
        nodes = merged.groupBy("node_id").agg(*_corner_sums(), F.sum("n").alias("n")).join(entries, "node_id")
        written = write_level(nodes.withColumn("parent_id", above), path, level)
        if level >= max(p.height for p in tops) and written.count() <= 1:
            return open_pyramid(spark, path, "prefix")
        entries = written.groupBy(F.col("parent_id").alias("node_id")).agg(F.count("*").alias("child_count"))
        level += 1
        # a pyramid that is lower has its top carried on; one that is not gives its own nodes
        parts = [p.level(level).select("node_id", *CORNERS, "n") if level <= p.height else p.level(p.height).select(F.shiftright("node_id", 2 * bits * (level - p.height)).alias("node_id"), *CORNERS, "n") for p in tops]
        merged = reduce(DataFrame.unionByName, parts)


def _corner_sums() -> list[Column]:
    return [F.min("xlo").alias("xlo"), F.min("ylo").alias("ylo"), F.max("xhi").alias("xhi"), F.max("yhi").alias("yhi")]


def attribute_counts(pyramid: Pyramid, points: DataFrame, attr: str = "attr") -> DataFrame:
    """(level, node_id, attr, n) of every node, for all values: rows follow the values that nodes have, not all pairs."""
    counted = points.groupBy("x", "y", F.col(attr).alias("attr")).agg(F.count("*").alias("n"))
    leaves = counted.join(pyramid.items.select("leaf_id", F.col("xlo").alias("x"), F.col("ylo").alias("y")), ["x", "y"])
    now = checkpointed(leaves.groupBy(F.col("leaf_id").alias("node_id"), "attr").agg(F.sum("n").alias("n")))
    out = now.withColumn("level", F.lit(0))
    for level in range(pyramid.height):
        up = pyramid.level(level).select("node_id", "parent_id")
        now = now.join(up, "node_id").groupBy(F.col("parent_id").alias("node_id"), "attr").agg(F.sum("n").alias("n"))
        out = out.unionByName(now.withColumn("level", F.lit(level + 1)))
    return out.select("level", "node_id", "attr", "n")
