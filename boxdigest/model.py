"""Relations of the engine and checks at their borders."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

CORNERS = ("xlo", "ylo", "xhi", "yhi")
BOX = T.StructType([T.StructField(c, T.DoubleType()) for c in CORNERS])

POINT = "item_id bigint, x double, y double"
ITEM = "query_id bigint, item_no bigint, xlo double, ylo double, xhi double, yhi double, weight double"
NODE = (
    "level int, node_id bigint, parent_id bigint, xlo double, ylo double, xhi double, yhi double, "
    "n double, child_count int"
)
QUERY = "query_id bigint, qxlo double, qylo double, qxhi double, qyhi double"
DIGEST = "query_id bigint, box_no int, xlo double, ylo double, xhi double, yhi double, cnt double, is_exact boolean"
TRACE = "query_id bigint, level int, pages bigint, boxes bigint"


def require(df: DataFrame, columns: str) -> DataFrame:
    """Raises ``ValueError`` unless df has the columns (a DDL list) with these types; extra columns may follow."""
    have = dict(df.dtypes)
    for part in columns.split(","):
        name, kind = part.split()
        if have.get(name) != kind:
            raise ValueError(f"column {name} must be {kind}, it is {have.get(name, 'missing')}")
    return df
