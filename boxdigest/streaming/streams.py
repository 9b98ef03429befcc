"""Streams of events and their named queries; each runs over all available files and returns the final state.

State is bounded by cells and open windows, never by rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from boxdigest import digest, planes
from boxdigest.operators.registry import query
from boxdigest.operators.relational import t
from boxdigest.plans import sql as S
from boxdigest.session import shared_folder

CHUNK_DAYS = 5
GRID = 8


def event_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = t(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")
    return rows.withColumns({"x": (planes.seconds("ts") - 1704067200) / F.lit(2592000.0), "y": F.col("value") / 1000.0})


def chunk() -> Column:
    """The chunk of some days that a row belongs to."""
    return F.floor((planes.seconds("ts") - 1704067200) / (86400 * CHUNK_DAYS)).cast("int")


def as_stream(rows: DataFrame, batch: str, files: int = 1) -> DataFrame:
    """Writes rows as files in the order of an integer column and reads them as a stream, a file at a time.

    The rows are computed and dealt out by chunk once; each chunk is then read from its own folder.
    """
    spark = rows.sparkSession
    dealt, path = shared_folder(spark), shared_folder(spark)
    rows.write.partitionBy(batch).parquet(dealt)
    kept = spark.read.schema(rows.schema).parquet(dealt)
    numbers = sorted(r[0] for r in kept.select(batch).distinct().collect())  # a few chunks
    for n in numbers:
        kept.where(F.col(batch) == n).drop(batch).coalesce(files).write.mode("append").parquet(path)
    return spark.readStream.schema(rows.drop(batch).schema).option("maxFilesPerTrigger", 1).parquet(path)


def finish(stream: DataFrame, mode: str, each: Callable[[DataFrame, int], None] | None = None) -> DataFrame:
    """Runs a stream over what is there; returns its output (complete mode: the last state).

    Each batch has a folder of its own that is overwritten, so a batch that is tried again does not count twice.
    """
    spark = stream.sparkSession
    out, last = shared_folder(spark), [0]

    def keep(batch: DataFrame, number: int) -> None:
        if each is not None:
            each(batch, number)
        batch.write.mode("overwrite").parquet(f"{out}/batch_no={number}")
        last[0] = max(last[0], number)

    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", shared_folder(spark)).trigger(availableNow=True)
    writer.foreachBatch(keep).start().awaitTermination()
    found = spark.read.parquet(out)
    return found if mode == "update" else found.where(F.col("batch_no") == last[0]).drop("batch_no") if mode == "complete" else found.drop("batch_no")


def _boxes() -> list:
    return [F.count("*").alias("n"), F.min("x").alias("xlo"), F.min("y").alias("ylo"), F.max("x").alias("xhi"), F.max("y").alias("yhi")]


_BOX_SQL = "count(*) AS n, min(x) AS xlo, min(y) AS ylo, max(x) AS xhi, max(y) AS yhi"
_ROWS = "rows AS (SELECT *, (epoch(ts) - 1704067200)/2592000.0 AS x, value/1000.0 AS y FROM events)"


@query("s_tumbling", f"WITH {_ROWS} SELECT CAST(epoch(time_bucket(INTERVAL 1 DAY, ts)) AS BIGINT) AS started, event_type, {_BOX_SQL} FROM rows GROUP BY 1, 2")
def _tumbling(spark, sf_dir):
    rows = as_stream(event_rows(spark, sf_dir).withColumn("c", chunk()), "c").withWatermark("ts", "1 hour")
    agg = rows.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(*_boxes())
    return finish(agg, "complete").select(F.unix_timestamp("w.start").alias("started"), "event_type", "n", "xlo", "ylo", "xhi", "yhi")


@query(
    "s_sliding",
    f"WITH {_ROWS}, s AS (SELECT *, epoch(time_bucket(INTERVAL 1 DAY, ts)) - 86400 * k AS started FROM rows, range(0, 2) r(k)) SELECT CAST(started AS BIGINT) AS started, {_BOX_SQL} FROM s GROUP BY 1",
)
def _sliding(spark, sf_dir):
    rows = as_stream(event_rows(spark, sf_dir).withColumn("c", chunk()), "c").withWatermark("ts", "1 hour")
    return finish(rows.groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(*_boxes()), "complete").select(
        F.unix_timestamp("w.start").alias("started"), "n", "xlo", "ylo", "xhi", "yhi"
    )


@query(
    "s_session",
    "WITH g AS (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events), "
    "s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS no FROM g) "
    "SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS started, count(*) AS n FROM s GROUP BY user_id, no",
)
def _session(spark, sf_dir):
    rows = as_stream(event_rows(spark, sf_dir).withColumn("c", chunk()), "c").withWatermark("ts", "1 hour")
    agg = rows.groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return finish(agg, "complete").select("user_id", F.unix_timestamp("w.start").alias("started"), "n")


def delayed(rows: DataFrame) -> DataFrame:
    """Every 50th row two chunks late."""
    return rows.withColumn("c", chunk() + F.when(F.col("event_id") % 50 == 0, 2).otherwise(0))


_LATE = (
    f"WITH c AS (SELECT *, CAST(floor((epoch(ts) - 1704067200) / {86400 * CHUNK_DAYS}) AS INTEGER) + CASE WHEN event_id % 50 = 0 THEN 2 ELSE 0 END AS c, epoch(time_bucket(INTERVAL 1 HOUR, ts)) + 3600 AS ends FROM events), "
    "m AS (SELECT c, max(epoch(ts)) AS top FROM c GROUP BY c), w AS (SELECT c.event_id, c.ends, (SELECT max(top) FROM m WHERE m.c < c.c - 1) - 7200 AS mark, (SELECT max(top) FROM m) - 7200 AS last FROM c) "
)


@query("s_late", _LATE + "SELECT CAST(ends AS BIGINT) AS ends, count(*) AS n FROM w WHERE (mark IS NULL OR ends > mark) GROUP BY 1")
def _late(spark, sf_dir):
    """Hourly counts under a watermark of two hours.

    Late rows are judged by the watermark of the batch before, so rows two chunks late are dropped.
    """
    rows = delayed(event_rows(spark, sf_dir))
    top = rows.agg(F.max("ts"), F.max("c")).first()
    far = rows.limit(1).withColumns({"ts": F.lit(top[0]) + F.expr("INTERVAL 100 DAYS"), "c": F.lit(top[1] + 1)})  # closes all windows
    stream = as_stream(rows.unionByName(far), "c").withWatermark("ts", "2 hours")
    agg = stream.groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return finish(agg, "append").select(F.unix_timestamp("w.end").alias("ends"), "n")


@query("s_dedup", "SELECT event_id, event_type FROM events")
def _dedup(spark, sf_dir):
    """Every 50th event comes again in the next chunk; within the watermark each id is kept once."""
    rows = event_rows(spark, sf_dir).withColumn("c", chunk())
    again = rows.where("event_id % 50 = 0").withColumn("c", F.col("c") + 1)
    stream = as_stream(rows.unionByName(again), "c").withWatermark("ts", "15 days")
    return finish(stream.dropDuplicatesWithinWatermark(["event_id"]), "append").select("event_id", "event_type")


@query("s_static_join", "SELECT c_mktsegment, event_type, count(*) AS n, max(value) AS top FROM events JOIN customer ON user_id = c_custkey GROUP BY 1, 2")
def _static(spark, sf_dir):
    stream = as_stream(event_rows(spark, sf_dir).withColumn("c", chunk()), "c")
    joined = stream.join(t(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment"), F.col("user_id") == F.col("c_custkey"))
    return finish(joined.groupBy("c_mktsegment", "event_type").agg(F.count("*").alias("n"), F.max("value").alias("top")), "complete")


class RunningBox(StatefulProcessor):
    """Keeps the count and box of a cell."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("box", "n long, xlo double, ylo double, xhi double, yhi double")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        now = self.state.get() if self.state.exists() else (0, float("inf"), float("inf"), float("-inf"), float("-inf"))
        n, xlo, ylo, xhi, yhi = now
        for frame in rows:
            n += len(frame)
            xlo, ylo = min(xlo, frame["x"].min()), min(ylo, frame["y"].min())
            xhi, yhi = max(xhi, frame["x"].max()), max(yhi, frame["y"].max())
        self.state.update((n, xlo, ylo, xhi, yhi))
        yield pd.DataFrame({"cell": [key[0]], "n": [n], "xlo": [xlo], "ylo": [ylo], "xhi": [xhi], "yhi": [yhi]})

    def close(self) -> None:
        pass


_CELL = f"CAST(least(greatest(floor(x * {GRID}), 0), {GRID - 1}) * {GRID} + least(greatest(floor(y * {GRID}), 0), {GRID - 1}) AS BIGINT)"
STORE = "spark.sql.streaming.stateStore.providerClass"


@query("s_running_digest", f"WITH {_ROWS} SELECT {_CELL} AS cell, {_BOX_SQL} FROM rows GROUP BY 1")
def _running(spark, sf_dir):
    """Boxes of grid cells, updated as rows come; the last update of each cell is its digest box."""
    rows = event_rows(spark, sf_dir).withColumn("cell", planes.lattice(F.col("x"), GRID) * GRID + planes.lattice(F.col("y"), GRID))
    stream = as_stream(rows.withColumn("c", chunk()), "c").select("cell", "x", "y")
    before = spark.conf.get(STORE)
    spark.conf.set(STORE, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        updates = finish(
            stream.groupBy("cell").transformWithStateInPandas(
                RunningBox(), outputStructType="cell long, n long, xlo double, ylo double, xhi double, yhi double", outputMode="Update", timeMode="None"
            ),
            "update",
        )
    finally:
        spark.conf.set(STORE, before)
    last = updates.groupBy("cell").agg(F.max_by(F.struct("n", "xlo", "ylo", "xhi", "yhi"), "batch_no").alias("b"))
    return last.select("cell", "b.*")


_DAY_K = 8
_DAY_ITEMS = (
    f"WITH RECURSIVE {_ROWS}, items AS (SELECT CAST(epoch(time_bucket(INTERVAL 1 DAY, ts)) AS BIGINT) AS query_id, {planes.sql_lattice('x', 4096)} * 64 + {planes.sql_lattice('y', 64)} AS cell, "
    "min(x) AS xlo, min(y) AS ylo, max(x) AS xhi, max(y) AS yhi, CAST(count(*) AS DOUBLE) AS weight, TRUE AS is_exact FROM rows GROUP BY 1, 2),\n"
    f"{S.curve_lines('items')},\n{S.line_program('line', _DAY_K)}\n"
)


@query("s_window_digest", _DAY_ITEMS + S.digest_boxes(_DAY_K))
def _window_digest(spark, sf_dir):
    """A digest of each day: streams keep cells, and a day's cells are grouped."""
    rows = event_rows(spark, sf_dir).withColumn("c", chunk())
    stream = as_stream(rows, "c").withWatermark("ts", "1 hour")
    cell = planes.lattice(F.col("x"), 4096) * 64 + planes.lattice(F.col("y"), 64)
    sketch = stream.groupBy(F.window("ts", "1 day").alias("w"), cell.alias("cell")).agg(*_boxes())
    cells = finish(sketch, "complete").select(F.unix_timestamp("w.start").alias("query_id"), "xlo", "ylo", "xhi", "yhi", F.col("n").cast("double").alias("weight"))
    return digest.group_items(cells, _DAY_K, "curve")


@query("w_stream", _DAY_ITEMS + f"SELECT query_id, round(sum(cnt * (xhi - xlo + yhi - ylo)) / sum(cnt), 9) AS avg_loss FROM ({S.digest_boxes(_DAY_K)}) GROUP BY 1")
def _stream_workload(spark, sf_dir):
    """Average loss of the daily digests."""
    from boxdigest.measures import avg_loss

    return avg_loss(_window_digest(spark, sf_dir)).withColumn("avg_loss", F.round("avg_loss", 9))
