"""Grouping on a line: the cheapest partition into k runs of consecutive points.

A run costs its span times its weight. The partition is optimal among partitions into
runs; with nested groups a cheaper one can exist. Equal coordinates may be merged into
one weighted point without raising the cost.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def collapse_ties(df: DataFrame, x: str = "x") -> DataFrame:
    """Equal coordinates as one point with their total weight."""
    weight = F.sum("weight") if "weight" in df.columns else F.count("*")
    return df.groupBy(x).agg(weight.cast("double").alias("weight"))


#: Back pointers (4 bytes each) that one dynamic program may hold.
MAX_POINTERS = 250_000_000
#: Starts of runs that are tried in one pass over arrays, but for one prefix's own (some 50 bytes each).
PIECE = 1 << 18
#: Points that the DataFrame form joins with each other.
MAX_LAYER_POINTS = 20_000


class Layers:
    """All layers of the dynamic program: ``loss(j)`` of j runs and where these start. Points are never merged or left out;
    programs that would need more than MAX_POINTERS are refused."""

    def __init__(self, xs, ws=None, k: int = 1, method: str = "monotone", min_size: float = 0.0, keep: bool = False):
        self.x = np.asarray(xs, np.float64)
        n = len(self.x)
        if n and (np.diff(self.x) < 0).any():
            raise ValueError("points must be sorted")
        self.w = np.concatenate([[0.0], np.cumsum(np.ones(n) if ws is None else np.asarray(ws, np.float64))])
        self.min_size = min_size
        self.k = min(k, n)
        if n * self.k > MAX_POINTERS:
            raise ValueError(f"{n} points times {self.k} runs are too many for one program; ask for a lower curve order, or descend an index first")
        if min_size and method == "monotone":
            method = "quadratic"  # a lower bound on runs breaks the order of the argmins
        first = self.w[1:] * (self.x - self.x[0]) if n else np.empty(0)
        if min_size:
            first = np.where(self.w[1:] >= min_size, first, np.inf)
        value, self.back = first, [np.zeros(n, np.int32)]
        self.losses = [float(first[-1])] if n else []
        #: with ``keep``, the costs of all prefixes for each number of runs
        self.values = [first] if keep else []
        for j in range(1, self.k):
            value, back = (self._quadratic if method == "quadratic" else self._monotone)(value, j)
            self.losses.append(float(value[-1]))
            self.values += [value] if keep else []
            self.back.append(back)

    def _quadratic(self, previous: np.ndarray, j: int) -> tuple[np.ndarray, np.ndarray]:
        n = len(self.x)
        value, back = np.full(n, np.inf), np.zeros(n, np.int32)
        for i in range(j, n):
            t = np.arange(j, i + 1)
            held = self.w[i + 1] - self.w[t]
            cost = previous[t - 1] + held * (self.x[i] - self.x[t])
            if self.min_size:
                cost = np.where(held >= self.min_size, cost, np.inf)
            at = int(np.argmin(cost))
            value[i], back[i] = cost[at], t[at]
        return value, back

    def _monotone(self, previous: np.ndarray, j: int) -> tuple[np.ndarray, np.ndarray]:
        """First starts of last runs never move back, so halves are solved within narrowed ranges, all halves of one depth at once."""
        n = len(self.x)
        value, back = np.full(n, np.inf), np.zeros(n, np.int32)
        a, b, low, high = (np.array([v]) for v in (j, n - 1, j, n - 1))
        while len(a):
            i = (a + b) // 2
            sizes = np.minimum(i, high) - low + 1
            piece = np.cumsum(sizes) // PIECE  # ranges overlap by their ends only, so a depth has hardly more than n tries
            for own in np.split(np.arange(len(i)), np.flatnonzero(np.diff(piece)) + 1):
                value[i[own]], back[i[own]] = self._tried(previous, i[own], low[own], sizes[own])
            at = back[i].astype(np.int64)
            halves = (np.stack(pair, axis=1).ravel() for pair in ((a, i + 1), (i - 1, b), (low, at), (at, high)))
            a, b, low, high = halves
            left = a <= b
            a, b, low, high = a[left], b[left], low[left], high[left]
        return value, back

    def _tried(self, previous: np.ndarray, i: np.ndarray, low: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(least cost, first start with it) of prefixes up to i whose last run starts at one of ``sizes`` points from ``low`` on."""
        begin = np.cumsum(sizes) - sizes
        t = np.arange(int(sizes.sum())) + np.repeat(low - begin, sizes)
        cost = previous[t - 1] + (np.repeat(self.w[i + 1], sizes) - self.w[t]) * (np.repeat(self.x[i], sizes) - self.x[t])
        least = np.minimum.reduceat(cost, begin)
        hits = np.flatnonzero(cost == np.repeat(least, sizes))
        return least, t[hits[np.searchsorted(hits, begin)]]

    def loss(self, j: int) -> float:
        """The cost of the best partition into j runs."""
        return self.losses[j - 1]

    def starts(self, j: int) -> list[int]:
        """First positions of the j runs."""
        at, found = len(self.x) - 1, []
        for layer in range(j - 1, -1, -1):
            start = int(self.back[layer][at]) if layer else 0
            found.append(start)
            at = start - 1
        return found[::-1]


def line_grouping(xs, ws=None, k: int = 1, method: str = "monotone", min_size: float = 0.0) -> tuple[np.ndarray, float]:
    """(group of each point, cost) of the best partition of sorted points into at most k runs."""
    if k < 1:
        raise ValueError("k must be positive")
    n = len(xs)
    if not n:
        return np.empty(0, np.int64), 0.0
    layers = Layers(xs, ws, k, method, min_size)
    best = min(range(1, layers.k + 1), key=lambda j: (layers.loss(j), j)) if min_size else layers.k
    starts = layers.starts(best)
    group = np.zeros(n, np.int64)
    group[starts[1:]] = 1
    return np.cumsum(group), layers.loss(best)


def box_cost_grouping(lo: np.ndarray, hi: np.ndarray, ws: np.ndarray, k: int, limit: int = 5000) -> tuple[np.ndarray, float]:
    """Runs of an ordered sequence of boxes, at the cost of their true union boxes (quadratic only)."""
    n = len(ws)
    if n > limit:
        raise ValueError(f"{n} items are too many for true-box runs; coarsen them to {limit}")
    if not n:
        return np.empty(0, np.int64), 0.0
    k = min(k, n)
    cost = np.full((n, n), np.inf)
    for i in range(n):
        extent = (np.maximum.accumulate(hi[i:], axis=0) - np.minimum.accumulate(lo[i:], axis=0)).sum(axis=1)
        cost[i, i:] = extent * np.cumsum(ws[i:])
    value, backs = cost[0].copy(), []
    for j in range(1, k):
        table = np.full((n, n), np.inf)
        table[1:] = value[:-1, None] + cost[1:]
        table[:j] = np.inf
        backs.append(np.argmin(table, axis=0))
        value = table.min(axis=0)
    group, at = np.zeros(n, np.int64), n - 1
    for back in reversed(backs):
        start = int(back[at])
        group[start] = 1
        at = start - 1
    return np.cumsum(group), float(value[-1])


def line_grouping_df(df: DataFrame, k: int, x: str = "x") -> DataFrame:
    """The dynamic program as DataFrame layers: (i, j, loss, start) for prefixes of the distinct points.

    Each layer joins the last one with the runs that may follow it and keeps the least cost for each
    prefix. It serves one line of thousands of points and refuses more; the kernel serves longer ones.
    """
    tied = _fixed(collapse_ties(df, x))
    if (n := tied.count()) > MAX_LAYER_POINTS:
        raise ValueError(f"{n} points are too many to join with each other; use line_grouping")
    one = Window.orderBy(x)  # one line is one sequence
    line = tied.select(
        F.row_number().over(one).cast("long").alias("i"), F.col(x).alias("p"), F.sum("weight").over(one).alias("w"), F.min(x).over(one).alias("p0")
    )
    line = _fixed(line)
    layers = [line.select("i", F.lit(1).alias("j"), (F.col("w") * (F.col("p") - F.col("p0"))).alias("loss"), F.lit(1).cast("long").alias("start"))]
    ends = line.select(F.col("i").alias("e"), F.col("p").alias("pe"), F.col("w").alias("we"))
    nexts = line.select((F.col("i") - 1).alias("t"), F.col("p").alias("ps"))
    before = line.select(F.col("i").alias("t"), F.col("w").alias("wt"))
    starts = nexts.join(before, "t")
    for j in range(2, k + 1):
        last = layers[-1].select(F.col("i").alias("t"), "loss").join(starts, "t")
        tried = last.join(ends, last["t"] < ends["e"]).where(F.col("t") >= j - 1)
        cost = F.col("loss") + (F.col("we") - F.col("wt")) * (F.col("pe") - F.col("ps"))
        best = tried.groupBy(F.col("e").alias("i")).agg(F.min(F.struct(cost.alias("loss"), (F.col("t") + 1).alias("start"))).alias("b"))
        layers.append(_fixed(best.select("i", F.lit(j).alias("j"), "b.loss", "b.start")))
    out = layers[0]
    for layer in layers[1:]:
        out = out.unionByName(layer)
    return out


def _fixed(df: DataFrame) -> DataFrame:
    from boxdigest.session import checkpointed

    return checkpointed(df)
