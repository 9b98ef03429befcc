"""Mixing of sources to target weights: temperature, repetition or entropy limits, block permutations.

A source with the share s of all tokens gets a weight in proportion to s ** alpha.
The exponent is bisected (each round cuts the interval at many points at once): it is
the flattest that keeps every source within ``max_repeat`` passes, or the one whose
weights have ``entropy`` (nats). Without a budget, the stream is the shortest in which
every source is passed once at least, so no row is left out.

Weights become a stream: passes over a source follow each other in an order set by a
hash; a last, partial pass takes the beginning of that order up to the source's quota.
The stream is cut into blocks of about ``block_tokens`` tokens with every source at
its weight in each block, and a block's rows are permuted by a hash.

DataFrame functions only. Nothing but figures of the whole reaches the driver. Running
sums go over hash buckets first and then within a bucket, so a source with a third of
all rows is shared by many tasks.

Defined results: a null source counts as the empty name; a text has one token more
than words (null and empty ones too); rows with equal ids, sources and lengths share a
place in the order and are taken or left together in a partial pass; an empty table
gives no rows; extra columns are left out of the plan and kept by :func:`mixed`.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from boxdigest.llm.common import bucket_bits, checkpointed, fresh, word_gaps

MAX_REPEAT = 2.0
BLOCK_TOKENS = 1 << 18
CUTS, ROUNDS = 32, 7
BROADCAST_SOURCES = 100_000
CHUNK = 1 << 16


def tokens_of(text: Column) -> Column:
    return word_gaps(text)


def order_of(doc_id: Column) -> Column:
    """A place in [0, 2**63) for an id."""
    return F.shiftrightunsigned(F.xxhash64(doc_id), 1)


def source_name(source: Column) -> Column:
    return F.coalesce(source, F.lit(""))


def measures(sources: DataFrame, alphas: list[float]) -> list[dict]:
    """For each exponent: repetition over the least-passed source, entropy, and total passes' figures."""
    largest = sources.agg(F.max("n")).first()[0]
    share = F.col("n") / F.lit(float(largest))
    each = sources.select("n", share.alias("s"), F.explode(F.lit(alphas)).alias("alpha"))
    figures = each.groupBy("alpha").agg(
        F.sum(F.pow("s", "alpha")).alias("z"),
        F.sum(F.pow("s", "alpha") * F.log("s")).alias("zl"),
        F.max(F.pow("s", F.col("alpha") - 1)).alias("most"),
        F.min(F.pow("s", F.col("alpha") - 1)).alias("least"),
        F.sum("n").alias("total"),
    )
    rows = [r.asDict() for r in figures.collect()]  # a row for each exponent tried
    for r in rows:
        r["largest"] = largest
        r["entropy"] = math.log(r["z"]) - r["alpha"] * r["zl"] / r["z"]
    return sorted(rows, key=lambda r: r["alpha"])


def passes(r: dict, budget: float | None) -> tuple[float, float]:
    """(passes of the most repeated source, passes of a source of share s = passes * s ** (alpha - 1))."""
    unit = (1 / r["least"]) if budget is None else budget / (r["largest"] * r["z"])
    return unit * r["most"], unit


def choose_exponent(
    sources: DataFrame, *, max_repeat: float | None = MAX_REPEAT, entropy: float | None = None, budget: float | None = None
) -> dict:
    """The figures of the chosen exponent in [0, 1]: the least that meets the limit.

    A limit that even 1 (no flattening) does not meet is refused: a budget of more passes than allowed, or
    an entropy below that of the sources themselves.
    """
    low, high, best = 0.0, 1.0, None
    for _ in range(ROUNDS):
        tried = measures(sources, [low + (high - low) * i / CUTS for i in range(CUTS + 1)])
        if entropy is None:
            good = [passes(r, budget)[0] <= max_repeat * (1 + 1e-12) for r in tried]
        else:
            good = [r["entropy"] <= entropy + 1e-12 for r in tried]
        if True not in good:
            raise ValueError(f"no exponent in [0, 1] meets max_repeat={max_repeat}, entropy={entropy}, budget={budget}")
        at = good.index(True)
        best = tried[at]
        if at == 0:
            break
        low, high = tried[at - 1]["alpha"], tried[at]["alpha"]
    return best


def plan(
    docs: DataFrame,
    *,
    max_repeat: float | None = MAX_REPEAT,
    entropy: float | None = None,
    budget: float | None = None,
    id_col: str = "doc_id",
    source_col: str = "source",
    text_col: str = "text",
) -> tuple[DataFrame, DataFrame]:
    """(rows, sources): counted rows with their place in the source, and each source's weight and passes.

    rows: doc_id, source, tokens, times, v, at (tokens of the source before the row).
    sources: source, n (tokens), weight, passes, full, until (rows with v up to it get one pass more), quota.
    """
    narrow = docs.select(
        docs[id_col].cast("long").alias("doc_id"), source_name(docs[source_col]).alias("source"), tokens_of(docs[text_col]).alias("tokens")
    )
    rows = checkpointed(
        narrow.groupBy("doc_id", "source", "tokens")
        .agg(F.count("*").alias("times"))
        .withColumn("v", order_of(F.col("doc_id")))
    )
    rows = rows.withColumn("b", F.shiftright("v", 63 - bucket_bits(rows.count())))
    buckets = checkpointed(rows.groupBy("source", "b").agg(F.sum(F.col("times") * F.col("tokens")).alias("n")))
    sources = checkpointed(buckets.groupBy("source").agg(F.sum("n").alias("n")))
    if sources.isEmpty():
        chosen = {"alpha": 1.0, "z": 1.0, "least": 1.0, "most": 1.0, "largest": 1.0}
    else:
        chosen = choose_exponent(sources, max_repeat=max_repeat, entropy=entropy, budget=budget)
    _, unit = passes(chosen, budget)
    share = F.col("n") / F.lit(float(chosen["largest"]))
    weighted = sources.select(
        "source",
        "n",
        (F.pow(share, F.lit(chosen["alpha"])) / F.lit(chosen["z"])).alias("weight"),
        (F.lit(unit) * F.pow(share, F.lit(chosen["alpha"] - 1))).alias("passes"),
    ).withColumn("full", F.floor(F.col("passes") + 1e-9))
    before = Window.partitionBy("source").orderBy("b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = buckets.select("source", "b", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("o"))
    inside = Window.partitionBy("source", "b").orderBy("v", "doc_id", "tokens").rowsBetween(Window.unboundedPreceding, -1)
    ranked = rows.withColumn("r", F.coalesce(F.sum(F.col("times") * F.col("tokens")).over(inside), F.lit(0)))
    placed = checkpointed(
        ranked.join(offsets, ["source", "b"]).select("doc_id", "source", "tokens", "times", "v", (F.col("o") + F.col("r")).alias("at"))
    )
    part = weighted.select("source", ((F.col("passes") - F.col("full")) * F.col("n")).alias("part"))
    until = _with_sources(placed, part).where(F.col("at") < F.col("part") - 0.5).groupBy("source").agg(F.max("v").alias("until"))
    return placed, checkpointed(
        weighted.join(until, "source", "left").select(
            "source", "n", "weight", "passes", "full", F.coalesce("until", F.lit(-1)).alias("until"), (F.col("passes") * F.col("n")).alias("quota")
        )
    )


def _with_sources(rows: DataFrame, sources: DataFrame) -> DataFrame:
    """Joins on the source; sources are sent to the executors only while they are few."""
    return rows.join(F.broadcast(sources) if sources.count() <= BROADCAST_SOURCES else sources, "source")


def stream(docs: DataFrame, *, block_tokens: int = BLOCK_TOKENS, **limits) -> DataFrame:
    """The mixed stream: doc_id, source, tokens, weight, epoch, block, slot (place in the block)."""
    placed, sources = plan(docs, **limits)
    total = sources.agg(F.sum("quota")).first()[0] or 0
    blocks = max(1, -int(-total // block_tokens))
    known = _with_sources(placed, sources)
    copies = (F.col("full") + F.when(F.col("v") <= F.col("until"), 1).otherwise(0)).cast("long")
    chunks = known.withColumn("copies", copies).select(
        "*", F.explode(F.sequence(F.lit(0), F.floor((F.col("times") - 1) / CHUNK))).alias("chunk")
    )
    spread = chunks.repartition("source", "doc_id", "chunk").where("copies > 0")
    last = F.least(F.col("times"), (F.col("chunk") + 1) * CHUNK) - 1
    single = spread.select("*", F.explode(F.sequence(F.col("chunk") * CHUNK, last)).alias("i"))
    epochs = single.select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.col("copies") - 1)).alias("epoch"))
    place = F.col("epoch") * F.col("n") + F.col("at") + F.col("i") * F.col("tokens")
    block = F.least(F.floor(place / F.col("quota") * blocks), F.lit(blocks - 1))
    shuffled = Window.partitionBy("block").orderBy(F.xxhash64("doc_id", "epoch", "i"), "doc_id", "epoch", "i", "tokens", "source")
    return epochs.withColumn("block", block.cast("long")).select(
        "doc_id",
        "source",
        "tokens",
        "weight",
        F.col("epoch").cast("int").alias("epoch"),
        "block",
        (F.row_number().over(shuffled) - 1).cast("long").alias("slot"),
    )


def mixed(docs: DataFrame, *, id_col: str = "doc_id", source_col: str = "source", **limits) -> DataFrame:
    """The rows of docs, each as often as the mix takes it, with all columns; texts are not shuffled."""
    _, sources = plan(docs, id_col=id_col, source_col=source_col, **limits)
    few = sources.count() <= BROADCAST_SOURCES
    name, full, until, one = fresh(docs, "source", "full", "until", "one")
    side = sources.select(F.col("source").alias(name), F.col("full").alias(full), F.col("until").alias(until))
    joined = docs.join(F.broadcast(side) if few else side, source_name(docs[source_col]) == F.col(name))
    copies = F.col(full) + F.when(order_of(docs[id_col].cast("long")) <= F.col(until), 1).otherwise(0)
    return (
        joined.where(copies > 0)
        .withColumn(one, F.explode(F.array_repeat(F.lit(1), copies.cast("int"))))
        .select(*(docs[c] for c in docs.columns))
    )


def mixed_stream(docs: DataFrame, *, block_tokens: int = BLOCK_TOKENS, id_col: str = "doc_id", source_col: str = "source", text_col: str = "text", **limits) -> DataFrame:
    """The rows of docs, with all columns, in the order of :func:`stream`: partitions hold whole blocks, in order of slots.

    Rows of equal ids, sources and lengths are told apart by their texts. Texts are shuffled twice: to their places and
    to their blocks.
    """
    placed, sources = plan(docs, id_col=id_col, source_col=source_col, text_col=text_col, **limits)
    total = sources.agg(F.sum("quota")).first()[0] or 0
    blocks = max(1, -int(-total // block_tokens))
    *keys, at, n, quota, copies, i, epoch, block = fresh(docs, "none", "id", "source", "tokens", "at", "n", "quota", "copies", "i", "epoch", "block")
    none, known_id, source, tokens = keys
    named = [F.col("doc_id").isNull(), F.coalesce("doc_id", F.lit(0)), F.col("source"), F.col("tokens")]
    known = _with_sources(placed, sources).select("*", (F.col("full") + F.when(F.col("v") <= F.col("until"), 1).otherwise(0)).cast("long").alias(copies))
    places = known.where(F.col(copies) > 0).select(
        *(c.alias(k) for c, k in zip(named, keys, strict=True)), *(F.col(c).alias(k) for c, k in (("at", at), ("n", n), ("quota", quota))), copies
    )
    own = docs[id_col].cast("long")
    whole = [own.isNull(), F.coalesce(own, F.lit(0)), source_name(docs[source_col]), tokens_of(docs[text_col])]
    rows = docs.select(*(docs[c] for c in docs.columns), *(c.alias(k) for c, k in zip(whole, keys, strict=True)))
    text = rows[text_col]
    numbered = rows.withColumn(i, F.row_number().over(Window.partitionBy(*keys).orderBy(F.xxhash64(text), F.xxhash64(F.lit(1), text))) - 1)
    copied = numbered.join(places, keys).withColumn(epoch, F.explode(F.sequence(F.lit(0).cast("long"), F.col(copies) - 1)))
    place = F.col(epoch) * F.col(n) + F.col(at) + F.col(i) * F.col(tokens)
    of_place = F.least(F.floor(place / F.col(quota) * blocks), F.lit(blocks - 1))
    parts = min(blocks, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    doc_id = F.when(~F.col(none), F.col(known_id))
    slot = [F.xxhash64(doc_id, epoch, F.col(i).cast("long")), doc_id, epoch, i, tokens, source]
    dealt = copied.withColumn(block, of_place.cast("long")).repartitionById(parts, F.floor(F.col(block) * parts / blocks).cast("int"))
    return dealt.sortWithinPartitions(block, *slot).select(*(dealt[c] for c in docs.columns))
