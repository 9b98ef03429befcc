"""What the operators of this subpackage share: table access, checkpoints and word rules."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import math
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from boxdigest.session import prepared

#: A word: a maximal run of digits, ASCII letters (lower-cased before) and non-ASCII characters.
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
NOT_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checkpointed(df: DataFrame) -> DataFrame:
    """A reliable checkpoint: later steps see fixed rows even if executors are lost."""
    prepared(df.sparkSession)
    return df.checkpoint(eager=True)


def tidy(kernel: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A kernel of ``mapInArrow`` that hands its memory back at its end: workers are used again for many tasks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from kernel(batches)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            with contextlib.suppress(OSError, AttributeError):  # not every platform has it
                ctypes.CDLL(None).malloc_trim(0)

    return run


def spread(rows: DataFrame) -> DataFrame:
    """Rows dealt evenly over the cores if they come in fewer partitions than there are cores (a table of one row group).

    Large tables come in more partitions and stay where they are.
    """
    cores = rows.sparkSession.sparkContext.defaultParallelism
    return rows if rows._jdf.queryExecution().toRdd().getNumPartitions() >= cores else rows.repartition(cores)


#: Rows of a batch that goes to a Python worker, so that buffers follow the length of few texts.
BATCH_ROWS = 1024
_BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


def arrow_map(rows: DataFrame, kernel: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema) -> DataFrame:
    """``mapInArrow`` with small batches and a kernel that hands its memory back."""
    conf = rows.sparkSession.conf
    if not 0 < int(conf.get(_BATCH)) <= BATCH_ROWS:
        conf.set(_BATCH, str(BATCH_ROWS))
    return rows.mapInArrow(tidy(kernel), schema)


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names for helper columns that no column of df has (in any case)."""
    taken, mark = {c.lower() for c in df.columns}, "__"
    while any(f"{mark}{n}".lower() in taken for n in names):
        mark += "_"
    return [f"{mark}{n}" for n in names]


def bucket_bits(rows: int, least: int = 12, of: int = 1 << 16) -> int:
    """Bits of a bucket number, so that a bucket has about ``of`` rows at most."""
    return min(40, max(least, math.ceil(math.log2(max(1, rows) / of))))


def ascii_lower(text: Column) -> Column:
    """Lower-cases A-Z only, so that every engine agrees on the result."""
    return F.translate(text, UPPER, UPPER.lower())


def word_line(text: Column) -> Column:
    """The words of a text in order, one blank between two; null and wordless texts give ''."""
    return F.trim(F.regexp_replace(F.coalesce(ascii_lower(text), F.lit("")), NOT_WORD, " "))


def word_count(line: Column) -> Column:
    """How many words a :func:`word_line` holds."""
    blanks = F.length(line) - F.length(F.replace(line, F.lit(" "), F.lit("")))
    return F.when(line == "", F.lit(0)).otherwise(blanks + 1).cast("long")


#: All that parts words, with capital letters among the words' characters; a run is never tried again at a shorter length.
_BETWEEN = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]++"


def word_gaps(text: Column) -> Column:
    """One more than the words of a text (1 for null and wordless ones), without lower-casing it: the gaps before, between and after them."""
    spaced = F.regexp_replace(F.concat(F.lit(" "), F.coalesce(text, F.lit("")), F.lit(" ")), _BETWEEN, " ")
    return (F.length(spaced) - F.length(F.replace(spaced, F.lit(" "), F.lit("")))).cast("long")
