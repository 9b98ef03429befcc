"""Baselines on the exact result: clustering, histogram, sampling, grid, raw index boxes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from boxdigest.curve import ORDER, with_hilbert
from boxdigest.digest import digest_from_groups
from boxdigest.measures import timed, timed_batches
from boxdigest.model import DIGEST
from boxdigest.planes import lattice
from boxdigest.pyramid import Pyramid
from boxdigest.session import checkpointed


#: Rows of a side that is sent to all executors: queries, or all centres of a query as one row.
BROADCAST_ROWS = 200_000


def sent(df: DataFrame) -> DataFrame:
    """A small side, to be broadcast; a larger one is joined by shuffle."""
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def weighted(points: DataFrame) -> DataFrame:
    """(query_id, x, y, weight): the distinct points of each query and how many there are of each, so copies cost nothing later."""
    n = F.sum("weight") if "weight" in points.columns else F.count("*")
    return points.groupBy("query_id", "x", "y").agg(n.cast("long").alias("weight"))


def ks_of(points: DataFrame, k: int | DataFrame) -> DataFrame:
    """(query_id, n, k) of each query that has points (with weights or without); k is one number or given by query (query_id, k)."""
    counted = points.groupBy("query_id").agg((F.sum("weight") if "weight" in points.columns else F.count("*")).alias("n"))
    return counted.withColumn("k", F.lit(k)) if isinstance(k, int) else counted.join(sent(k.select("query_id", "k")), "query_id")


def _running(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Adds the weight of all rows of the partition before each row."""
    total = 0
    for rows in batches:
        until = total + rows["weight"].cumsum()
        yield rows.assign(before=until - rows["weight"])
        total = int(until.iloc[-1]) if len(rows) else total


def initial_centres(points: DataFrame, k: int | DataFrame, order: int = ORDER) -> DataFrame:
    """(query_id, c, cx, cy): the points at the ranks (j + 1/2) n / k of each query's curve order, where a point of weight w has w ranks.

    Ranks come from one range partitioning of all queries' points, so a query with very many points is shared by many tasks.
    """
    single = points.select("query_id", "x", "y", "weight") if "weight" in points.columns else weighted(points)
    by = ["query_id", "key", "x", "y"]
    dealt = with_hilbert(single, order).repartitionByRange(*by).sortWithinPartitions(*by).drop("key").withColumn("part", F.spark_partition_id())
    placed = checkpointed(dealt.mapInPandas(timed_batches(_running), "query_id long, x double, y double, weight long, part int, before long"))
    sizes = placed.groupBy("part").agg(F.sum("weight").alias("size"))
    earlier = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each partition
    offsets = sizes.select("part", F.coalesce(F.sum("size").over(earlier), F.lit(0)).alias("offset"))
    ranks = placed.join(F.broadcast(offsets), "part").withColumn("rank", F.col("offset") + F.col("before"))
    asked = ks_of(single, k).join(ranks.groupBy("query_id").agg(F.min("rank").alias("first")), "query_id")
    asked = checkpointed(asked.select("query_id", "n", "first", F.least(F.col("k").cast("long"), F.col("n")).alias("many")))
    found = ranks.join(sent(asked), "query_id").withColumn("at", F.col("rank") - F.col("first"))
    # the first centre whose rank is ``at`` or later
    reached = lambda at: F.expr(f"CASE WHEN 2 * many * ({at}) <= n THEN 0L ELSE (2 * many * ({at}) + n - 1) DIV (2 * n) END")
    found = found.withColumns({"low": reached("at"), "high": F.least(reached("at + weight"), F.col("many"))}).where("low < high")
    return found.select("query_id", F.explode(F.sequence(F.col("low").cast("int"), (F.col("high") - 1).cast("int"))).alias("c"), F.col("x").alias("cx"), F.col("y").alias("cy"))


#: Centres (queries times k) that travel with the plan of a round.
MAX_CENTRES = 200_000
_PARTIAL = "query_id long, c int, n long, sx double, sy double, xlo double, ylo double, xhi double, yhi double"


def centre_arrays(centres: DataFrame) -> dict[int, np.ndarray]:
    """For each query its centres (rows c, x, y) in the order of c. They are parameters of a round, k a query, and refused beyond MAX_CENTRES."""
    if (n := centres.count()) > MAX_CENTRES:
        raise ValueError(f"{n} centres are too many for one batch of queries (at most {MAX_CENTRES}); give fewer queries at a time")
    rows = centres.toPandas().sort_values(["query_id", "c"])
    return {int(q): own[["c", "cx", "cy"]].to_numpy(float) for q, own in rows.groupby("query_id")}


#: Points that are compared with the centres in one array operation.
PIECE = 1024


def near_box(held: np.ndarray, lo: tuple[float, float], hi: tuple[float, float]) -> np.ndarray:
    """Places of the centres (rows c, x, y) that may be nearest to a point of the box lo..hi: others are farther from all of it than some centre is."""
    out, far = np.zeros(len(held)), np.zeros(len(held))
    for c in (0, 1):
        below, above = lo[c] - held[:, c + 1], held[:, c + 1] - hi[c]
        out += np.maximum(np.maximum(below, above), 0) ** 2
        far += np.maximum(np.abs(below), np.abs(above)) ** 2
    return np.flatnonzero(out <= far.min() * (1 + 1e-9) + 1e-300)


def _joined(held: np.ndarray, px: np.ndarray, py: np.ndarray) -> np.ndarray:
    """The place of each point's centre, the first of equally near ones."""
    some = near_box(held, (px.min(), py.min()), (px.max(), py.max()))
    if len(some) == 1:
        return np.full(len(px), some[0])
    return some[np.argmin((px[:, None] - held[some, 1]) ** 2 + (py[:, None] - held[some, 2]) ** 2, axis=1)]


def nearest(points: DataFrame, centres: dict[int, np.ndarray]) -> DataFrame:
    """Of each query's centres (the first of equally near ones): how many points (with weights or without) join them, their sums and box.

    Points are compared with the centres near to them, so :func:`along_curve` makes it fast, and only a task's sums leave it.
    """

    def summed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sums: dict[int, np.ndarray] = {}  # n, sx, sy and box of each centre
        for whole in batches:
            for query, rows in whole.groupby("query_id"):
                held = centres.get(int(query))
                if held is None:
                    continue
                if query not in sums:
                    sums[query] = np.repeat(np.array([0.0, 0.0, 0.0, np.inf, np.inf, -np.inf, -np.inf])[:, None], len(held), axis=1)
                n, sx, sy, xlo, ylo, xhi, yhi = sums[query]
                x, y, w = (rows[c].to_numpy() for c in ("x", "y", "weight"))
                at = np.concatenate([_joined(held, x[a : a + PIECE], y[a : a + PIECE]) for a in range(0, len(x), PIECE)])
                for total, values in ((n, w), (sx, x * w), (sy, y * w)):
                    total += np.bincount(at, values, len(held))
                for least, values in ((xlo, x), (ylo, y)):
                    np.minimum.at(least, at, values)
                for most, values in ((xhi, x), (yhi, y)):
                    np.maximum.at(most, at, values)
        for query, found in sums.items():
            some = np.flatnonzero(found[0])
            columns = [np.full(len(some), query), centres[int(query)][some, 0].astype(np.int32), found[0, some].astype(np.int64), *found[1:, some]]
            yield pd.DataFrame(dict(zip([p.split()[0] for p in _PARTIAL.split(", ")], columns, strict=True)))

    weight = F.col("weight").cast("long") if "weight" in points.columns else F.lit(1).cast("long").alias("weight")
    parts = points.select("query_id", "x", "y", weight).mapInPandas(timed_batches(summed), _PARTIAL)
    sums = [F.sum(c).alias(c) for c in ("n", "sx", "sy")]
    return parts.groupBy("query_id", "c").agg(*sums, F.min("xlo").alias("xlo"), F.min("ylo").alias("ylo"), F.max("xhi").alias("xhi"), F.max("yhi").alias("yhi"))


def along_curve(points: DataFrame, order: int = ORDER) -> DataFrame:
    """The points by ranges of their query and place on the curve, so that points that follow each other lie close together."""
    by = ["query_id", "key", "x", "y"]
    return with_hilbert(points, order).repartitionByRange(*by).sortWithinPartitions(*by).drop("key")


def centre_digest(points: DataFrame, centres: dict[int, np.ndarray]) -> DataFrame:
    """The boxes of the points that join each centre."""
    return nearest(points, centres).select("query_id", F.col("c").alias("box_no"), "xlo", "ylo", "xhi", "yhi", F.col("n").cast("double").alias("cnt"), F.lit(True).alias("is_exact"))


def kmeans_digest(points: DataFrame, k: int | DataFrame, iters: int = 20, centres: DataFrame | None = None) -> DataFrame:
    """Boxes of the clusters after fixed rounds of Lloyd's method; empty clusters keep their centre and give no box.

    Centres (k a query) are the only state; each round is one scan of the distinct points and their weights with partial sums.
    """
    points = checkpointed(along_curve(weighted(points)))
    now = centre_arrays(initial_centres(points, k) if centres is None else centres)
    for _ in range(iters):
        for r in nearest(points, now).select("query_id", "c", "n", "sx", "sy").collect():  # a row for each centre at most
            at = np.searchsorted(now[r.query_id][:, 0], r.c)
            now[r.query_id][at, 1:] = r.sx / r.n, r.sy / r.n
    return centre_digest(points, now)


def minskew_splits(density: np.ndarray, k: int) -> list[tuple[int, int, int, int]]:
    """At most k buckets (row range, column range) of a density grid, split where the skew falls most."""
    n = density.shape[0]
    one = np.zeros((n + 1, n + 1))
    two = np.zeros((n + 1, n + 1))
    one[1:, 1:] = density.cumsum(0).cumsum(1)
    two[1:, 1:] = (density.astype(float) ** 2).cumsum(0).cumsum(1)
    area = lambda t, a, b, c, d: t[b, d] - t[a, d] - t[b, c] + t[a, c]

    def skew(a, b, c, d):
        cells = (b - a) * (d - c)
        return area(two, a, b, c, d) - area(one, a, b, c, d) ** 2 / cells

    def best_cut(bucket):
        a, b, c, d = bucket
        whole, best = skew(a, b, c, d), (0.0, 0, 0)
        for axis, (lo, hi) in enumerate(((a, b), (c, d))):
            if hi - lo > 1:
                at = np.arange(lo + 1, hi)
                fall = whole - (skew(a, at, c, d) + skew(at, b, c, d) if axis == 0 else skew(a, b, c, at) + skew(a, b, at, d))
                i = int(np.argmax(fall))
                if fall[i] > best[0] + 1e-9:
                    best = (float(fall[i]), axis, int(at[i]))
        return best

    buckets = [(0, n, 0, n)]
    cuts = [best_cut(buckets[0])]
    while len(buckets) < k:
        i = max(range(len(buckets)), key=lambda j: (cuts[j][0], -j))
        fall, axis, at = cuts[i]
        if fall <= 0:
            break
        a, b, c, d = buckets[i]
        halves = [(a, at, c, d), (at, b, c, d)] if axis == 0 else [(a, b, c, at), (a, b, at, d)]
        buckets[i : i + 1] = halves
        cuts[i : i + 1] = [best_cut(h) for h in halves]
    return buckets


def minskew_cells(points: DataFrame, queries: DataFrame, grid: int = 64) -> DataFrame:
    """Counts and tight boxes of the cells of a grid over each query box: one scan, grid squared rows a query."""
    weight = F.sum("weight") if "weight" in points.columns else F.count("*")
    held = points.select("query_id", "x", "y", *(c for c in points.columns if c == "weight")).join(sent(queries), "query_id")

    def cell(v: str, lo: str, hi: str) -> Column:
        side = F.when(F.col(hi) > F.col(lo), F.col(hi) - F.col(lo)).otherwise(1.0)
        return F.least(F.floor((F.col(v) - F.col(lo)) / side * grid), F.lit(grid - 1)).cast("int")

    return held.groupBy("query_id", cell("x", "qxlo", "qxhi").alias("gx"), cell("y", "qylo", "qyhi").alias("gy")).agg(
        F.min("x").alias("xlo"), F.min("y").alias("ylo"), F.max("x").alias("xhi"), F.max("y").alias("yhi"), weight.cast("double").alias("weight")
    )


def minskew_digest(points: DataFrame, queries: DataFrame, k: int, grid: int = 64, box: str = "tight") -> DataFrame:
    """Buckets of a min-skew histogram as boxes: the tight boxes of their points, or the buckets themselves.

    A column k of the queries comes before the parameter.
    """
    cells = minskew_cells(points, queries, grid).join(sent(queries), "query_id")

    def kernel(rows: pd.DataFrame) -> pd.DataFrame:
        density = np.zeros((grid, grid))
        gx, gy = rows["gx"].to_numpy(), rows["gy"].to_numpy()
        density[gx, gy] = rows["weight"]
        q = rows.iloc[0]
        wide, high = (q["qxhi"] - q["qxlo"]) / grid, (q["qyhi"] - q["qylo"]) / grid
        out = []
        for a, b, c, d in minskew_splits(density, int(q["k"]) if "k" in rows else k):
            own = rows[(gx >= a) & (gx < b) & (gy >= c) & (gy < d)]
            if len(own):
                tight = (own["xlo"].min(), own["ylo"].min(), own["xhi"].max(), own["yhi"].max())
                whole = (q["qxlo"] + a * wide, q["qylo"] + c * high, q["qxlo"] + b * wide, q["qylo"] + d * high)
                out.append((int(q["query_id"]), len(out), *(tight if box == "tight" else whole), own["weight"].sum(), True))
        return pd.DataFrame(out, columns=["query_id", "box_no", "xlo", "ylo", "xhi", "yhi", "cnt", "is_exact"])

    return cells.groupBy("query_id").applyInPandas(timed(kernel), DIGEST)


def sample_rank(x, y):
    """An order of points that is the same in every engine and has no pattern along the plane."""
    gx, gy = lattice(x), lattice(y)
    return F.pmod(gx * 40503 + gy * 60493 + gx * gy * 2477, F.lit(1000003))


def sample_digest(points: DataFrame, k: int) -> DataFrame:
    """k sampled points a query; every point joins the nearest one, and the groups' boxes are returned."""
    single = points.groupBy("query_id", "x", "y").agg(F.count("*").alias("m")).withColumn("h", sample_rank(F.col("x"), F.col("y")))
    order = Window.partitionBy("query_id").orderBy("h", "x", "y")
    # the engine keeps k rows of each partition before it shuffles
    first = single.withColumn("r", F.row_number().over(order)).where(F.col("r") <= k)
    centres = first.select("query_id", (F.col("r") - 1).alias("c"), F.col("x").alias("cx"), F.col("y").alias("cy"))
    return centre_digest(points, centre_arrays(centres))


def grid_digest(points: DataFrame, queries: DataFrame, side: int) -> DataFrame:
    """The non-empty cells of a uniform grid over each query, as tight boxes."""
    cells = minskew_cells(points, queries, side)
    return digest_from_groups(cells.withColumn("group_no", F.col("gx") * side + F.col("gy")))


def raw_node_digest(pyramid: Pyramid, queries: DataFrame, level: int) -> DataFrame:
    """The index boxes of one level that meet the query, clipped, as they are."""
    from boxdigest.regions import clipped, covered_share, inside, meets

    nodes = pyramid.level(level).join(sent(queries), meets())
    return nodes.select(
        "query_id", F.col("node_id").cast("int").alias("box_no"), *(c.alias(n) for n, c in clipped().items()),
        (F.col("n") * covered_share()).alias("cnt"), inside().alias("is_exact"),
    )
