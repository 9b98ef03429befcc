"""Keys that map the plane to a line: Hilbert curve, bit interleaving, distance to pivots."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxdigest.planes import lattice, sql_lattice

ORDER = 16


def with_hilbert(df: DataFrame, order: int = ORDER, x: str = "x", y: str = "y", column: str = "key") -> DataFrame:
    """Adds the Hilbert value of each point's cell at this order.

    One projection for each bit keeps the expressions small, and all of them in generated
    code: read a bit of each coordinate, append the quadrant's rank, turn the rest.
    """
    kept = [c for c in df.columns if c != column]
    side = 1 << order
    now = df.select(*kept, lattice(F.col(x), side).alias("__x"), lattice(F.col(y), side).alias("__y"), F.lit(0).cast("long").alias("__d"))
    for bit in range(order - 1, -1, -1):
        bx, by = F.shiftright("__x", bit).bitwiseAND(1), F.shiftright("__y", bit).bitwiseAND(1)
        rank = (bx * 3).bitwiseXOR(by)
        now = now.select(*kept, "__x", "__y", (F.col("__d") * 4 + rank).alias("__d"), bx.alias("__bx"), by.alias("__by"))
        mask = (1 << bit) - 1
        low = lambda c: F.col(c).bitwiseAND(mask)
        turned = lambda c: F.when(F.col("__bx") == 1, low(c).bitwiseXOR(mask)).otherwise(low(c))
        now = now.select(
            *kept,
            F.when(F.col("__by") == 0, turned("__y")).otherwise(low("__x")).alias("__x"),
            F.when(F.col("__by") == 0, turned("__x")).otherwise(low("__y")).alias("__y"),
            "__d",
        )
    return now.select(*kept, F.col("__d").alias(column))


def sql_hilbert(source: str, order: int, x: str = "x", y: str = "y") -> str:
    """CTEs (without WITH) that end in ``keyed``: the columns of ``source`` and key."""
    side = 1 << order
    parts = [f"h{order} AS (SELECT *, {sql_lattice(x, side)} AS hx, {sql_lattice(y, side)} AS hy, CAST(0 AS BIGINT) AS key FROM {source})"]
    for bit in range(order - 1, -1, -1):
        mask = (1 << bit) - 1
        parts.append(
            f"b{bit} AS (SELECT * EXCLUDE (hx, hy, key), hx & {mask} AS lx, hy & {mask} AS ly, (hx >> {bit}) & 1 AS bx, (hy >> {bit}) & 1 AS by_, "
            f"key * 4 + xor(((hx >> {bit}) & 1) * 3, (hy >> {bit}) & 1) AS key FROM h{bit + 1})"
        )
        turned = lambda c: f"CASE WHEN bx = 1 THEN {mask} - {c} ELSE {c} END"  # noqa: E731, B023
        parts.append(
            f"h{bit} AS (SELECT * EXCLUDE (lx, ly, bx, by_, key), CASE WHEN by_ = 0 THEN {turned('ly')} ELSE lx END AS hx, "
            f"CASE WHEN by_ = 0 THEN {turned('lx')} ELSE ly END AS hy, key FROM b{bit})"
        )
    parts.append("keyed AS (SELECT * EXCLUDE (hx, hy) FROM h0)")
    return ",\n".join(parts)


def zorder_key(x: Column, y: Column, order: int = ORDER) -> Column:
    """Interleaved bits of the cell, x first."""
    gx, gy = lattice(x, 1 << order), lattice(y, 1 << order)
    for step, mask in ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555)):
        gx, gy = (g.bitwiseOR(F.shiftleft(g, step)).bitwiseAND(F.lit(mask)) for g in (gx, gy))
    return F.shiftleft(gx, 1).bitwiseOR(gy)


def pivot_distance_key(x: Column, y: Column, pivots: Sequence[tuple[float, float]]) -> Column:
    """Number of the nearest pivot (first of equals) plus the distance to it, scaled into [0, 1)."""
    near = F.least(*(F.struct(((x - a) * (x - a) + (y - b) * (y - b)).alias("d"), F.lit(i).alias("i")) for i, (a, b) in enumerate(pivots)))
    return near["i"] + F.sqrt(near["d"]) / 2


def hilbert_nd(cells: np.ndarray, order: int) -> np.ndarray:
    """Hilbert values of lattice cells (rows of d coordinates), d * order <= 63.

    Gray-code transform of the transposed bits, as published for d dimensions, over all rows at once.
    """
    x = cells.astype(np.int64).copy()
    d = x.shape[1]
    if d * order > 63:
        raise ValueError("d * order must be 63 at most")
    top = 1 << (order - 1)
    bit = top
    while bit > 1:
        mask = bit - 1
        for i in range(d):
            on = (x[:, i] & bit) != 0
            swap = np.where(on, 0, (x[:, 0] ^ x[:, i]) & mask)
            x[:, 0] = np.where(on, x[:, 0] ^ mask, x[:, 0] ^ swap)
            x[:, i] ^= swap
        bit >>= 1
    for i in range(1, d):
        x[:, i] ^= x[:, i - 1]
    fix = np.zeros(len(x), np.int64)
    bit = top
    while bit > 1:
        fix = np.where(x[:, d - 1] & bit, fix ^ (bit - 1), fix)
        bit >>= 1
    x ^= fix[:, None]
    key = np.zeros(len(x), np.int64)
    for b in range(order - 1, -1, -1):
        for i in range(d):
            key = (key << 1) | ((x[:, i] >> b) & 1)
    return key


def hilbert_key_nd(coords: Column, order: int) -> Column:
    """Hilbert value of an array of unit coordinates (Arrow UDF, since d is not fixed)."""

    @F.pandas_udf("long")
    def key(values: pd.Series) -> pd.Series:
        cells = np.clip(np.floor(np.stack(values.to_numpy()) * (1 << order)), 0, (1 << order) - 1)
        return pd.Series(hilbert_nd(cells, order))

    return key(coords)


def collapse_cells(df: DataFrame, by: Sequence[str] = ("query_id", "key")) -> DataFrame:
    """One weighted item for each cell, with the tight box of its points (x, y, and weight if present)."""
    weight = F.sum("weight") if "weight" in df.columns else F.count("*").cast("double")
    return df.groupBy(*by).agg(
        F.min("x").alias("xlo"), F.min("y").alias("ylo"), F.max("x").alias("xhi"), F.max("y").alias("yhi"), weight.alias("weight")
    )
