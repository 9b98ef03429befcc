"""Query regions and how boxes lie to them: boxes, rotated boxes, circles, polygons."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from boxdigest.model import QUERY

COUNT_RULES = ("node_area", "query_area")


def queries(spark: SparkSession, boxes: list[tuple[float, float, float, float]]) -> DataFrame:
    """A batch of box queries, numbered from 0."""
    return spark.createDataFrame([(i, *map(float, b)) for i, b in enumerate(boxes)], QUERY)


def meets(prefix: str = "") -> Column:
    """Whether a closed box (xlo..yhi) and the closed query box (qxlo..qyhi) have a point in common."""
    c = lambda n: F.col(prefix + n)
    return (c("xlo") <= F.col("qxhi")) & (c("xhi") >= F.col("qxlo")) & (c("ylo") <= F.col("qyhi")) & (c("yhi") >= F.col("qylo"))


def inside() -> Column:
    """Whether the box lies within the query box."""
    return (F.col("xlo") >= F.col("qxlo")) & (F.col("xhi") <= F.col("qxhi")) & (F.col("ylo") >= F.col("qylo")) & (F.col("yhi") <= F.col("qyhi"))


def clipped() -> dict[str, Column]:
    """The corners of the part of the box within the query box."""
    return {
        "xlo": F.greatest("xlo", "qxlo"),
        "ylo": F.greatest("ylo", "qylo"),
        "xhi": F.least("xhi", "qxhi"),
        "yhi": F.least("yhi", "qyhi"),
    }


def covered_share(rule: str = "node_area") -> Column:
    """The share of a box's objects taken to lie within the query box, if they are spread evenly.

    ``node_area`` divides the common area by the box's (by lengths on axes where the box has one);
    ``query_area`` divides it by the query's.
    """
    width, height = F.least("xhi", "qxhi") - F.greatest("xlo", "qxlo"), F.least("yhi", "qyhi") - F.greatest("ylo", "qylo")
    if rule == "node_area":
        part = lambda over, lo, hi: F.when(F.col(hi) > F.col(lo), over / (F.col(hi) - F.col(lo))).otherwise(1.0)
        share = part(width, "xlo", "xhi") * part(height, "ylo", "yhi")
    elif rule == "query_area":
        area = (F.col("qxhi") - F.col("qxlo")) * (F.col("qyhi") - F.col("qylo"))
        share = F.when(area > 0, width * height / area).otherwise(0.0)
    else:
        raise ValueError(f"count rule must be one of {COUNT_RULES}")
    return F.when(inside(), F.lit(1.0)).otherwise(share)


def filter_points(points: DataFrame, batch: DataFrame, grid: int = 32) -> DataFrame:
    """(query_id, x, y, ...) of the points in each query box of a batch.

    One query filters the scan. A batch joins on grid cells the queries cover, then filters exactly, so
    the pairs tried are those that share a cell.
    """
    cell = lambda c: F.least(F.greatest(F.floor(F.col(c) * grid), F.lit(-1)), F.lit(grid)).cast("int")
    spread = batch.withColumn("__cx", F.explode(F.sequence(cell("qxlo"), cell("qxhi")))).withColumn("__cy", F.explode(F.sequence(cell("qylo"), cell("qyhi"))))
    placed = points.withColumn("__px", cell("x")).withColumn("__py", cell("y"))
    joined = placed.join(spread, (F.col("__px") == F.col("__cx")) & (F.col("__py") == F.col("__cy")))
    exact = F.col("x").between(F.col("qxlo"), F.col("qxhi")) & F.col("y").between(F.col("qylo"), F.col("qyhi"))
    return joined.where(exact).drop("__px", "__py", "__cx", "__cy")


@dataclass(frozen=True)
class Region:
    """A region of some kind with its parameters; ``polygon()`` approximates circles by many sides."""

    kind: str
    params: tuple[float, ...]

    @staticmethod
    def box(xlo: float, ylo: float, xhi: float, yhi: float) -> Region:
        return Region("box", (xlo, ylo, xhi, yhi))

    @staticmethod
    def rotated(cx: float, cy: float, width: float, height: float, angle: float) -> Region:
        return Region("rotated", (cx, cy, width, height, angle))

    @staticmethod
    def circle(cx: float, cy: float, radius: float) -> Region:
        return Region("circle", (cx, cy, radius))

    @staticmethod
    def of_polygon(vertices: list[tuple[float, float]]) -> Region:
        return Region("polygon", tuple(v for p in vertices for v in p))

    def vertices(self, sides: int = 256) -> np.ndarray:
        p = self.params
        if self.kind == "box":
            return np.array([(p[0], p[1]), (p[2], p[1]), (p[2], p[3]), (p[0], p[3])])
        if self.kind == "rotated":
            c, s = math.cos(p[4]), math.sin(p[4])
            half = np.array([(-1, -1), (1, -1), (1, 1), (-1, 1)]) * (p[2] / 2, p[3] / 2)
            return half @ np.array([(c, s), (-s, c)]) + (p[0], p[1])
        if self.kind == "circle":
            t = np.arange(sides) * 2 * math.pi / sides
            grow = math.sqrt(2 * math.pi / sides / math.sin(2 * math.pi / sides))  # the polygon has the circle's area
            return np.stack([p[0] + p[2] * grow * np.cos(t), p[1] + p[2] * grow * np.sin(t)], axis=1)
        return np.array(p).reshape(-1, 2)

    def bounds(self) -> tuple[float, float, float, float]:
        if self.kind == "circle":
            x, y, r = self.params
            return (x - r, y - r, x + r, y + r)
        v = self.vertices()
        return (*v.min(axis=0), *v.max(axis=0))

    def contains(self, x: Column, y: Column) -> Column:
        """Whether a point lies within (borders count for boxes and circles)."""
        p = self.params
        if self.kind == "box":
            return x.between(p[0], p[2]) & y.between(p[1], p[3])
        if self.kind == "circle":
            return (x - p[0]) * (x - p[0]) + (y - p[1]) * (y - p[1]) <= p[2] * p[2]
        if self.kind == "rotated":
            c, s = math.cos(p[4]), math.sin(p[4])
            u, v = (x - p[0]) * c + (y - p[1]) * s, (y - p[1]) * c - (x - p[0]) * s
            return (F.abs(u) <= p[2] / 2) & (F.abs(v) <= p[3] / 2)
        odd, corner = F.lit(False), self.vertices()
        for (ax, ay), (bx, by) in zip(corner, np.roll(corner, -1, axis=0), strict=True):
            if ay != by:
                crosses = ((y < float(max(ay, by))) & (y >= float(min(ay, by)))) & (x < float(ax) + (y - float(ay)) * float((bx - ax) / (by - ay)))
                odd = odd != crosses
        return odd


def clip_area(vertices: np.ndarray, box: tuple[float, float, float, float]) -> float:
    """The area of a polygon within a box: it is cut by one side after the other."""
    shape = [tuple(v) for v in vertices]
    for axis, bound, sign in ((0, box[0], 1), (0, box[2], -1), (1, box[1], 1), (1, box[3], -1)):
        cut = []
        for a, b in zip(shape, shape[1:] + shape[:1], strict=True):
            da, db = sign * (a[axis] - bound), sign * (b[axis] - bound)
            if da >= 0:
                cut.append(a)
            if (da > 0) != (db > 0) and da != db and not (da == 0 or db == 0):
                t = da / (da - db)
                cut.append((a[0] + t * (b[0] - a[0]), a[1] + t * (b[1] - a[1])))
        shape = cut
        if not shape:
            return 0.0
    x, y = np.array(shape).T
    return abs(float(np.dot(x, np.roll(y, -1)) - np.dot(y, np.roll(x, -1)))) / 2


def overlap_area(region: Region, how: str = "exact", cells: int = 64, seed: int = 0):
    """A function of four corner columns: the area of the box within the region.

    ``exact`` clips polygons (circles by 256 sides); ``sample`` draws ``cells`` squared points;
    ``grid`` tests the centres of a grid. Boxes are exact column arithmetic.
    """
    if region.kind == "box" and how == "exact":
        a, b, c, d = region.params

        def area(xlo: Column, ylo: Column, xhi: Column, yhi: Column) -> Column:
            return F.greatest(F.lit(0.0), F.least(xhi, F.lit(c)) - F.greatest(xlo, F.lit(a))) * F.greatest(F.lit(0.0), F.least(yhi, F.lit(d)) - F.greatest(ylo, F.lit(b)))

        return area
    if how == "grid":

        def by_grid(xlo: Column, ylo: Column, xhi: Column, yhi: Column) -> Column:
            steps = F.sequence(F.lit(0), F.lit(cells - 1))
            at = lambda lo, hi, i: lo + (hi - lo) * (i + 0.5) / cells
            hits = F.aggregate(
                steps,
                F.lit(0),
                lambda n, i: n + F.size(F.filter(steps, lambda j: region.contains(at(xlo, xhi, i), at(ylo, yhi, j)))),
            )
            return (xhi - xlo) * (yhi - ylo) * hits / (cells * cells)

        return by_grid
    corner = region.vertices()

    @F.pandas_udf("double")
    def by_kernel(xlo: pd.Series, ylo: pd.Series, xhi: pd.Series, yhi: pd.Series) -> pd.Series:
        out = []
        draws = np.random.Generator(np.random.PCG64(seed)).random((cells * cells, 2))
        for a, b, c, d in zip(xlo, ylo, xhi, yhi, strict=True):
            if how == "exact":
                out.append(clip_area(corner, (a, b, c, d)))
            else:
                spots = draws * (c - a, d - b) + (a, b)
                out.append((c - a) * (d - b) * float(_within(corner, spots).mean()))
        return pd.Series(out, dtype=float)

    return by_kernel


def _within(corner: np.ndarray, spots: np.ndarray) -> np.ndarray:
    x, y = spots.T
    odd = np.zeros(len(spots), bool)
    for (ax, ay), (bx, by) in zip(corner, np.roll(corner, -1, axis=0), strict=True):
        if ay != by:
            odd ^= (y < max(ay, by)) & (y >= min(ay, by)) & (x < ax + (y - ay) * (bx - ax) / (by - ay))
    return odd
