"""Cost and accuracy measures of digests and descents."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Four corners and a count of 4 bytes each; two coordinates of 4 bytes.
BOX_BYTES, POINT_BYTES = 20, 8

EXTENT = "(xhi - xlo + yhi - ylo)"


def loss(boxes: DataFrame) -> DataFrame:
    """query_id, loss: counts times extents. Objects are not needed."""
    return boxes.groupBy("query_id").agg(F.sum(F.expr(f"cnt * {EXTENT}")).alias("loss"))


def avg_loss(boxes: DataFrame) -> DataFrame:
    total = F.sum("cnt")
    return boxes.groupBy("query_id").agg(F.when(total > 0, F.sum(F.expr(f"cnt * {EXTENT}")) / total).alias("avg_loss"))


#: Boxes (48 bytes each) sent to every executor.
BROADCAST_BOXES = 200_000


def audited_loss(points: DataFrame, boxes: DataFrame) -> DataFrame:
    """Loss with true counts: each point (query_id, x, y) counts in the smallest box that holds it.

    A digest has k boxes a query: they go to the points, which stay where they are. Beyond the limit they are joined by query.
    """
    side = boxes.select("query_id", "xlo", "ylo", "xhi", "yhi")
    side = F.broadcast(side) if boxes.count() <= BROADCAST_BOXES else side
    distinct = points.groupBy("query_id", "x", "y").count()
    held = distinct.join(side, "query_id").where("x between xlo and xhi and y between ylo and yhi")
    best = held.groupBy("query_id", "x", "y", "count").agg(F.min(F.expr(EXTENT)).alias("extent"))
    return best.groupBy("query_id").agg(F.sum(F.col("count") * F.col("extent")).alias("audited_loss"))


def pages(trace: DataFrame) -> DataFrame:
    return trace.groupBy("query_id").agg(F.sum("pages").alias("pages"))


def fanin(items: DataFrame, points_per_query: DataFrame | None = None) -> DataFrame:
    """query_id, kprime (boxes handed to the grouping) and, if given n, their ratio."""
    out = items.groupBy("query_id").agg(F.count("*").alias("kprime"))
    if points_per_query is None:
        return out
    return out.join(points_per_query, "query_id").withColumn("ratio", F.col("kprime") / F.col("n"))


def size_bytes(points: DataFrame, boxes: DataFrame) -> DataFrame:
    """query_id, exact_bytes, digest_bytes, reduction."""
    n = points.groupBy("query_id").agg((F.count("*") * POINT_BYTES).alias("exact_bytes"))
    k = boxes.groupBy("query_id").agg((F.count("*") * BOX_BYTES).alias("digest_bytes"))
    return n.join(k, "query_id").withColumn("reduction", F.col("exact_bytes") / F.col("digest_bytes"))


def density(boxes: DataFrame) -> DataFrame:
    area = F.expr("(xhi - xlo) * (yhi - ylo)")
    return boxes.withColumn("density", F.when(area > 0, F.col("cnt") / area).otherwise(F.lit(float("inf"))))


def count_error(boxes: DataFrame, truth: DataFrame) -> DataFrame:
    """query_id, counted, true, error: summed counts against exact ones (query_id, n)."""
    counted = boxes.groupBy("query_id").agg(F.sum("cnt").alias("counted"))
    return truth.join(counted, "query_id", "left").select("query_id", F.coalesce("counted", F.lit(0.0)).alias("counted"), F.col("n").alias("true_n"), (F.coalesce("counted", F.lit(0.0)) - F.col("n")).alias("error"))


def overlap(boxes: DataFrame) -> DataFrame:
    """query_id, pairs of boxes with a common area, and the sum of these areas (k boxes a query)."""
    a, b = boxes.alias("a"), boxes.alias("b")
    width = F.least("a.xhi", "b.xhi") - F.greatest("a.xlo", "b.xlo")
    height = F.least("a.yhi", "b.yhi") - F.greatest("a.ylo", "b.ylo")
    met = a.join(b, (F.col("a.query_id") == F.col("b.query_id")) & (F.col("a.box_no") < F.col("b.box_no")) & (width > 0) & (height > 0))
    return met.groupBy(F.col("a.query_id").alias("query_id")).agg(F.count("*").alias("pairs"), F.sum(width * height).alias("area"))


def driver_cpu_ms(action) -> tuple[object, float]:
    """(result, CPU milliseconds of the driver's Python process) of a call."""
    import time

    began = time.process_time()
    return action(), (time.process_time() - began) * 1000


def spent(spark: SparkSession, action: Callable[[], DataFrame]) -> dict[str, float]:
    """What a method costs: its jobs (those it runs while it is planned, and the one that computes its rows) are added up.

    bytes and rows read, bytes shuffled, tasks, stages, CPU milliseconds of the executors' JVMs and, where kernels are
    timed by :func:`timed`, of their Python workers, and wall milliseconds.
    """
    import time

    context = spark.sparkContext
    group = f"boxdigest-{uuid.uuid4().hex}"
    python = context.accumulator(0.0)
    began = time.time()
    context.setJobGroup(group, "spent")
    _PYTHON_MS.append(python)
    try:
        action().write.format("noop").mode("overwrite").save()
    finally:
        _PYTHON_MS.remove(python)
        context.setLocalProperty("spark.jobGroup.id", None)
    wall = (time.time() - began) * 1000
    context._jsc.sc().listenerBus().waitUntilEmpty()
    tracker, store = context.statusTracker(), context._jsc.sc().statusStore()
    stages = {s for job in tracker.getJobIdsForGroup(group) for s in tracker.getJobInfo(job).stageIds}
    found = {"bytes_read": 0, "rows_read": 0, "shuffle_bytes": 0, "tasks": 0, "stages": 0, "jvm_ms": 0.0}
    for stage in stages:
        if tracker.getStageInfo(stage) is None:  # skipped stages, which cost nothing, are forgotten first in a long session
            continue
        data = store.lastStageAttempt(stage)
        done = data.numCompleteTasks()
        found["bytes_read"] += data.inputBytes()
        found["rows_read"] += data.inputRecords()
        found["shuffle_bytes"] += data.shuffleWriteBytes()
        found["jvm_ms"] += data.executorCpuTime() / 1e6
        found["tasks"] += done
        found["stages"] += done > 0
    return found | {"python_ms": python.value, "wall_ms": wall}


#: Where kernels that are planned now add their CPU milliseconds (the last one).
_PYTHON_MS: list = []


def timed(kernel: Callable) -> Callable:
    """A kernel that adds its CPU time to the accumulator of the :func:`spent` it is planned in, if any."""
    if not _PYTHON_MS:
        return kernel
    total = _PYTHON_MS[-1]

    def run(rows):
        import time

        began = time.process_time()
        try:
            return kernel(rows)
        finally:
            total.add((time.process_time() - began) * 1000)

    return run


def timed_batches(kernel: Callable) -> Callable:
    """:func:`timed` for kernels from batches to batches."""
    if not _PYTHON_MS:
        return kernel
    total = _PYTHON_MS[-1]

    def run(batches):
        import time

        began = time.process_time()
        yield from kernel(batches)
        total.add((time.process_time() - began) * 1000)

    return run


def spark_io(df: DataFrame) -> dict[str, float]:
    """:func:`spent` of computing a DataFrame."""
    return spent(df.sparkSession, lambda: df)
