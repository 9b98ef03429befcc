"""Rendezvous hashing of stable record keys over weighted shards, with gapless slots.

Every (key, shard) pair has a hash of its own; a record goes to the shard with the
least ``-ln(u) / weight``. Key and shard count alone decide, so a further shard only
takes records into itself. DataFrame functions only.

Slots number the rows of a shard from 0 without gaps and without a window over a
whole shard: rows are counted by (shard, bucket), where buckets follow
the number of rows, the counts' running sums are the
buckets' offsets, and only rows of one bucket are ranked together. Equal rows are
counted first and expanded last, in chunks, so a key with a third of all rows is
neither ranked nor written by one task.

Defined results: a null key is a key of its own; a null text has no bytes; repeated
rows take as many slots; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from boxdigest.llm.common import bucket_bits, checkpointed

SHARDS = 16
CHUNK = 1 << 16


def _scores(key: Column, weights: Sequence[float]) -> list[Column]:
    """(score, shard) for each shard; the least score wins."""
    found = []
    for shard, weight in enumerate(weights):
        if weight <= 0:
            raise ValueError("weights must be positive")
        u = (F.shiftrightunsigned(F.xxhash64(key, F.lit(shard)), 11).cast("double") + 0.5) / float(1 << 53)
        found.append(F.struct((-F.log(u) / F.lit(float(weight))).alias("score"), F.lit(shard).alias("shard")))
    return found


def shard_of(key: Column, weights: Sequence[float]) -> Column:
    """The shard (int) of a key over ``len(weights)`` shards."""
    scores = _scores(key, weights)
    return (F.least(*scores) if len(scores) > 1 else scores[0])["shard"].cast("int")


def with_shards(records: DataFrame, key: str, weights: Sequence[float], column: str = "shard") -> DataFrame:
    """Adds each record's shard; all columns of the records stay."""
    return records.withColumn(column, shard_of(records[key], weights))


def with_slots(rows: DataFrame, group: str, column: str = "slot") -> DataFrame:
    """Numbers the rows of each group from 0 in an order set by all their columns. Buckets follow the number of rows."""
    keys = rows.columns
    counted = checkpointed(rows.groupBy(*keys).agg(F.count("*").alias("__n")))
    counted = counted.withColumn("__b", F.pmod(F.xxhash64(*keys), F.lit(1 << bucket_bits(counted.count()))))
    in_group = Window.partitionBy(group).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = (
        counted.groupBy(group, "__b")
        .agg(F.sum("__n").alias("__t"))
        .select(
            F.col(group).alias("__g"), F.col("__b").alias("__c"), F.coalesce(F.sum("__t").over(in_group), F.lit(0)).alias("__o")
        )
    )
    in_bucket = Window.partitionBy(group, "__b").orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)
    ranked = counted.withColumn("__r", F.coalesce(F.sum("__n").over(in_bucket), F.lit(0)))
    placed = ranked.join(offsets, ranked[group].eqNullSafe(offsets["__g"]) & (ranked["__b"] == offsets["__c"]))
    first = (F.col("__r") + F.col("__o")).alias("__first")
    chunks = placed.select(*keys, first, "__n", F.explode(F.sequence(F.lit(0), F.floor((F.col("__n") - 1) / CHUNK))).alias("__k"))
    spread = chunks.repartition(*keys, F.col("__k"))
    last = F.least(F.col("__n"), (F.col("__k") + 1) * CHUNK) - 1
    return spread.select(*keys, "__first", F.explode(F.sequence(F.col("__k") * CHUNK, last)).alias("__i")).select(
        *keys, (F.col("__first") + F.col("__i")).cast("long").alias(column)
    )


def shard_documents(
    docs: DataFrame, shards: int = SHARDS, weights: Sequence[float] | None = None, *, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """The placing of every document: doc_id, size, text_crc32, law, shard, slot, grown_shard (with one more shard)."""
    weights = list(weights or [1.0] * shards)
    data = F.coalesce(docs[text_col], F.lit(""))
    scores = _scores(F.col("doc_id"), [*weights, weights[-1]])
    rows = (
        docs.select(
            docs[id_col].cast("long").alias("doc_id"),
            (F.octet_length(data) + 1).cast("long").alias("size"),
            F.crc32(data.cast("binary")).alias("text_crc32"),
        )
        .withColumn("__s", F.array(*scores))
        .select(
            "doc_id",
            "size",
            "text_crc32",
            F.array_min(F.slice("__s", 1, shards))["shard"].cast("int").alias("shard"),
            F.array_min("__s")["shard"].cast("int").alias("grown_shard"),
        )
    )
    return with_slots(rows, "shard").select(
        "doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard"
    )


def write_shards(records: DataFrame, key: str, weights: Sequence[float], path: str) -> None:
    """Writes the records themselves, one folder per shard; no shuffle, each task writes its own rows."""
    with_shards(records, key, weights).write.partitionBy("shard").parquet(path)
