"""Planes: two expressions of a table, brought to the unit square with fixed constants.

Constants do not depend on the data, so all scale factors share one space. Points with
a null or non-finite coordinate are left out.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Lattice cells per side, for keys and exact comparison.
SIDE = 65536


def days(column: str) -> Column:
    return F.datediff(F.col(column), F.to_date(F.lit("1970-01-01")))


def seconds(column: str) -> Column:
    """Seconds since the epoch of a timestamp with or without zone (UTC)."""
    return F.unix_micros(F.col(column).cast("timestamp")) / 1e6


def _ship_x() -> Column:
    return (days("l_shipdate") - 9131) / F.lit(2557.0)


def _fifth(u: Column) -> Column:
    return u * u * u * u * u


@dataclass(frozen=True)
class Plane:
    """A table's plane: how to compute x, y and the attribute, in Spark and in SQL."""

    table: str
    x: Callable[[], Column]
    y: Callable[[], Column]
    attr: str
    sql_x: str
    sql_y: str

    def sql(self) -> str:
        """SQL of the points (x, y, attr)."""
        return (
            f"SELECT * FROM (SELECT CAST({self.sql_x} AS DOUBLE) AS x, CAST({self.sql_y} AS DOUBLE) AS y, "
            f"{self.attr} AS attr FROM {self.table}) WHERE isfinite(x) AND isfinite(y)"
        )


_SHIP_X = "((epoch(l_shipdate)/86400 - 9131)/2557.0)"
_SHIP_Y = "(l_extendedprice/105000.0)"

PLANES = {
    "ship": Plane("lineitem", _ship_x, lambda: F.col("l_extendedprice") / 105000.0, "l_returnflag", _SHIP_X, _SHIP_Y),
    "skew": Plane(
        "lineitem",
        lambda: _fifth(_ship_x()),
        lambda: _fifth(F.col("l_extendedprice") / 105000.0),
        "l_returnflag",
        "*".join([_SHIP_X] * 5),
        "*".join([_SHIP_Y] * 5),
    ),
    "event": Plane(
        "events",
        lambda: (seconds("ts") - 1704067200) / F.lit(2592000.0),
        lambda: F.col("value") / 1000.0,
        "event_type",
        "(epoch(ts) - 1704067200)/2592000.0",
        "value/1000.0",
    ),
    "order": Plane(
        "orders",
        lambda: (days("o_orderdate") - 9131) / F.lit(2557.0),
        lambda: F.col("o_totalprice") / 500000.0,
        "o_orderpriority",
        "(epoch(o_orderdate)/86400 - 9131)/2557.0",
        "o_totalprice/500000.0",
    ),
    "part": Plane(
        "part",
        lambda: (F.col("p_retailprice") - 900) / 100.0,
        lambda: F.col("p_size") / F.lit(50.0),
        "p_type",
        "(p_retailprice - 900)/100.0",
        "p_size/50.0",
    ),
    "doc": Plane(
        "documents",
        lambda: F.log2(F.col("n_chars")) / 18,
        lambda: F.log2(1 + F.length("text") - F.length(F.replace(F.col("text"), F.lit(" "), F.lit("")))) / 18,
        "lang",
        "log2(n_chars)/18",
        "log2(1 + length(text) - length(replace(text, ' ', '')))/18",
    ),
    "vec": Plane(
        "embeddings",
        lambda: (F.get("embedding", 0).cast("double") + 1) / 2,
        lambda: (F.get("embedding", 1).cast("double") + 1) / 2,
        "CAST(label AS VARCHAR)",
        "(CAST(embedding[1] AS DOUBLE)+1)/2",
        "(CAST(embedding[2] AS DOUBLE)+1)/2",
    ),
}


def finite(column: str) -> Column:
    c = F.col(column)
    return c.isNotNull() & ~F.isnan(c) & (F.abs(c) < float("inf"))


def points(df: DataFrame, x: Column, y: Column, attr: Column | None = None) -> DataFrame:
    """The plane of any two numeric expressions of a DataFrame."""
    made = df.select(x.cast("double").alias("x"), y.cast("double").alias("y"), (F.lit(None) if attr is None else attr).cast("string").alias("attr"))
    return made.where(finite("x") & finite("y"))


def load(spark: SparkSession, sf_dir: str, plane: str) -> DataFrame:
    """(x, y, attr) of a named plane."""
    p = PLANES[plane]
    attr = F.col("label") if p.table == "embeddings" else F.col(p.attr)
    return points(spark.read.parquet(f"{sf_dir}/{p.table}.parquet"), p.x(), p.y(), attr)


def observed(df: DataFrame, name: str = "plane") -> DataFrame:
    """Adds an observation of how many points have an unusable coordinate (for use before they are left out)."""
    bad = F.count_if(~(finite("x") & finite("y")))
    return df.observe(name, F.count("*").alias("rows"), bad.alias("unusable"))


def lattice(x: Column, side: int = SIDE) -> Column:
    """The lattice cell of a coordinate, within 0..side-1."""
    return F.least(F.greatest(F.floor(x * side), F.lit(0)), F.lit(side - 1)).cast("long")


def sql_lattice(x: str, side: int = SIDE) -> str:
    return f"CAST(least(greatest(floor({x}*{side}), 0), {side - 1}) AS BIGINT)"
