"""Lines and rectangles as boxes, indexed and queried like points."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxdigest.planes import days, load


def objects_to_items(df: DataFrame, x1: Column, y1: Column, x2: Column, y2: Column) -> DataFrame:
    """The boxes of objects given by two opposite corners in any order; objects without a coordinate are left out."""
    given = x1.isNotNull() & y1.isNotNull() & x2.isNotNull() & y2.isNotNull()
    made = df.where(given).select(F.least(x1, x2).alias("xlo"), F.least(y1, y2).alias("ylo"), F.greatest(x1, x2).alias("xhi"), F.greatest(y1, y2).alias("yhi"))
    return made.where(~F.isnan("xhi") & ~F.isnan("yhi"))  # NaN is the greatest value


def spans(spark, sf_dir: str) -> DataFrame:
    """Lines from order date to ship date at the height of the price."""
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    both = read("lineitem").join(read("orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    x = lambda c: (days(c) - 9131) / F.lit(2557.0)
    y = F.col("l_extendedprice") / 105000.0
    return objects_to_items(both, x("o_orderdate"), y, x("l_shipdate"), y)


#: The widest half extent of a rectangle (the published interval is lost; this one is ours).
HALF = 0.01
#: Multipliers and moduli of the spread half extents.
_SPREAD_X, _SPREAD_Y = (7919, 104729, 10007), (15485863, 32452843, 10009)
SQL_HALF_X, SQL_HALF_Y = (f"((l_orderkey * {a} + l_linenumber * {b}) % {m}) * {HALF / m!r}" for a, b, m in (_SPREAD_X, _SPREAD_Y))


def rectangles(spark, sf_dir: str) -> DataFrame:
    """Rectangles around the skewed points; half extents are spread evenly over 0..HALF by a hash of the row's key."""
    from boxdigest.planes import PLANES

    p = PLANES["skew"]
    half = lambda spread: (F.col("l_orderkey") * spread[0] + F.col("l_linenumber") * spread[1]) % spread[2] * F.lit(HALF / spread[2])
    rows = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select(p.x().alias("x"), p.y().alias("y"), half(_SPREAD_X).alias("hx"), half(_SPREAD_Y).alias("hy"))
    return objects_to_items(rows, F.col("x") - F.col("hx"), F.col("y") - F.col("hy"), F.col("x") + F.col("hx"), F.col("y") + F.col("hy"))


__all__ = ["load", "objects_to_items", "rectangles", "spans"]
