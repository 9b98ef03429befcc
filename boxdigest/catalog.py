"""All named queries of the engine."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from boxdigest import digest, regions, workloads  # noqa: F401
from boxdigest.operators.registry import QUERIES, SQL, Query
from boxdigest.functions import sqlapi  # noqa: F401
from boxdigest.operators import relational  # noqa: F401
from boxdigest.plans import methods
from boxdigest.sources import pyramid_source  # noqa: F401
from boxdigest.streaming import streams  # noqa: F401


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Budget descent and greedy grouping over the event plane."""
    window = regions.queries(spark, [(0.0, 0.0, 0.1, 0.1)])
    return digest.digest(window, methods.built(spark, sf_dir, "event"), 8, 4.0, "budget", "greedy", seeds=3)[0]


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
