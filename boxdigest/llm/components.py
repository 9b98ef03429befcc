"""Connected components by min-label propagation with pointer jumping; no graph reaches the driver.

Each round takes the least label of a node's neighbours and then the label of that
label. Minima are partially aggregated. A node with very many neighbours, or the label
of a very large component, would bring its rows to one task of a join: keys with more
than 1/256 of the rows are told apart first (256 at most), and their rows, wherever they
are, meet the few labels of these keys by a broadcast. Rounds are checkpointed.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from boxdigest.llm.common import checkpointed

#: A key is heavy with more than one part in so many of all rows, and more rows than the least.
PARTS, LEAST = 256, 64


def heavy_keys(rows: DataFrame, key: str, total: int) -> list[int]:
    """The keys with more than total / PARTS rows: fewer than PARTS."""
    many = rows.where(F.col(key).isNotNull()).groupBy(key).count().where(F.col("count") > max(LEAST, total // PARTS))
    return [r[0] for r in many.select(key).collect()]


def joined_evenly(rows: DataFrame, side: DataFrame, keys: list[str], heavy: list[int], how: str = "inner", nulls: bool = False) -> DataFrame:
    """rows joined with a side of one row a key; rows whose first key is heavy (or null, if told so) are not shuffled."""
    if not heavy and not nulls:
        return rows.join(side, keys, how)
    first = F.col(keys[0])
    apart = first.isin(heavy) if heavy else F.lit(False)
    apart = first.isNull() | apart if nulls else apart
    few = rows.where(apart).join(F.broadcast(side.where(apart)), keys, how)
    return rows.where(~apart).join(side.where(~apart), keys, how).unionByName(few)


def components(edges: DataFrame) -> DataFrame:
    """(node, component = smallest node reachable) of the nodes of edges (u long, v long).

    Loops and repeated edges are ignored; null ends are ignored; no edges give no rows.
    """
    both = edges.where("u <> v").select("u", "v")
    links = checkpointed(both.union(both.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct())
    labels = checkpointed(links.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("c")))
    n_links, n_nodes = links.count(), labels.count()
    hubs = heavy_keys(links, "v", n_links)
    while True:
        near = joined_evenly(links, labels.select(F.col("u").alias("v"), F.col("c").alias("w")), ["v"], hubs).groupBy("u").agg(F.min("w").alias("w"))
        stepped = checkpointed(labels.join(near, "u").select("u", F.col("c").alias("old"), F.least("c", "w").alias("c")))
        jump = stepped.select(F.col("u").alias("c"), F.col("c").alias("d"))
        jumped = joined_evenly(stepped, jump, ["c"], heavy_keys(stepped, "c", n_nodes), "left")
        jumped = checkpointed(jumped.select("u", "old", F.coalesce(F.least("d", "c"), "c").alias("c")))
        if jumped.where("c <> old").isEmpty():
            return jumped.select(F.col("u").alias("node"), F.col("c").alias("component"))
        labels = jumped.select("u", "c")
