"""The corpus pipeline: language, near duplicates, mixture, packing.

Each stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept;
all but the last return the columns of documents.
"""

from __future__ import annotations

from functools import reduce
from operator import and_

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from boxdigest.llm import langid, lshforest, mixing, packing
from boxdigest.llm.common import checkpointed, fresh, table
from boxdigest.llm.queries import vocabulary

#: A document stays if one language holds this share of its letters.
LANGUAGE_SHARE = 0.5
#: Up to so many marks (24 bytes each) are sent to all executors; beyond, they are joined.
BROADCAST_IDS = 200_000


def _marks(docs: DataFrame) -> list[Column]:
    """What a decision holds for: id and 128 bits of the text, so rows that share an id are told apart."""
    return [docs["doc_id"].cast("long"), *lshforest.text_marks(docs["text"])]


def _matched(docs: DataFrame, rows: DataFrame, how: str) -> DataFrame:
    """The rows of docs whose id and text are (left_semi) or are not (left_anti) among rows (doc_id, t1, t2)."""
    keys = fresh(docs, "doc", "t1", "t2")
    side = checkpointed(rows.select("doc_id", "t1", "t2").distinct().toDF(*keys))
    side = F.broadcast(side) if side.count() <= BROADCAST_IDS else side
    same = reduce(and_, (mark.eqNullSafe(side[key]) for mark, key in zip(_marks(docs), keys, strict=True)))
    return docs.join(side, same, how)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter, and those in which no language holds half of the letters, go."""
    return langid.spoken(docs, LANGUAGE_SHARE)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of exact and near copies stays: the one with the smallest id."""
    found = checkpointed(lshforest.jaccard_join(docs, per_row=True))
    left = _matched(docs, found.where(~F.col("stays")), "left_anti")
    repeated = found.where("stays").groupBy("doc_id", "t1", "t2").count().where("count > 1")
    if repeated.isEmpty():
        return left
    # rows of equal id and text are one document
    single, several = _matched(left, repeated, "left_anti"), _matched(left, repeated, "left_semi")
    return single.unionByName(several.dropDuplicates(["doc_id", "text"]))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows as often as the mixture of sources takes them, every row at least once, in permuted blocks of all sources."""
    return mixing.mixed_stream(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token sequences: a row for each."""
    return packing.pack(docs, vocabulary(), emit_ids=False)


STAGES = [
    ("language", language),
    ("near_duplicates", near_duplicates),
    ("mixture", mixture),
    ("packing", pack),
]

#: Language models, min-hash joins and subword packing are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; what a stage returns is fixed before the next reads it."""
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = checkpointed(docs)
    return docs
