"""SQL surface: UDFs, an aggregate, a table function and views."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.udtf import AnalyzeResult, PartitioningColumn

from boxdigest import planes, regions
from boxdigest.curve import ORDER, hilbert_key_nd, sql_hilbert, with_hilbert
from boxdigest.digest import CORNERS, group_boxes, hilbert_2d
from boxdigest.operators.registry import query
from boxdigest.plans import sql as S
from boxdigest.plans.methods import _GRID, WINDOWS, grid_of, grid_runs_sql, held


class BoxDigest:
    """``SELECT * FROM box_digest(TABLE(items) PARTITION BY (query_id), k, method)``: items have query_id, corners, weight."""

    def __init__(self) -> None:
        self.rows: list[tuple] = []
        self.k, self.method, self.query = 1, "curve", None

    def eval(self, row, k: int, method: str):
        self.k, self.method, self.query = k, method, row["query_id"]
        self.rows.append((row["xlo"], row["ylo"], row["xhi"], row["yhi"], row["weight"]))

    def terminate(self) -> Iterator[tuple]:
        data = np.array(sorted(r for r in self.rows if r[4] > 0), float)
        if len(data):
            box, w = data[:, :4], data[:, 4]
            group = group_boxes(box, w, self.k, self.method, query=int(self.query))
            for number, g in enumerate(np.unique(group)):
                own = group == g
                yield (int(self.query), number, *box[own, :2].min(axis=0).tolist(), *box[own, 2:].max(axis=0).tolist(), float(w[own].sum()))


class BoxDigestOf(BoxDigest):
    """``SELECT * FROM box_digest_of(TABLE(items), 'region', k, method)``: the named column tells the queries apart.

    Its type and name are those of the given table, and rows are dealt by it without a PARTITION BY in the call.
    """

    @staticmethod
    def analyze(table, key, k, method) -> AnalyzeResult:
        named = {f.name: f.dataType for f in table.dataType.fields}
        if key.value not in named or not {*CORNERS, "weight"} <= set(named):
            raise ValueError(f"the table needs {key.value}, {', '.join(CORNERS)} and weight")
        fields = [T.StructField(key.value, named[key.value]), T.StructField("box_no", T.IntegerType())]
        fields += [T.StructField(c, T.DoubleType()) for c in (*CORNERS, "cnt")]
        return AnalyzeResult(T.StructType(fields), partitionBy=[PartitioningColumn(key.value)])

    def eval(self, row, key: str, k: int, method: str):
        self.k, self.method, self.query = k, method, row[key]
        self.rows.append((row["xlo"], row["ylo"], row["xhi"], row["yhi"], row["weight"]))

    def terminate(self) -> Iterator[tuple]:
        own, self.query = self.query, 0
        for found in super().terminate():
            yield (own, *found[1:])


@F.pandas_udf(T.LongType())
def hilbert_key(x: pd.Series, y: pd.Series) -> pd.Series:
    """The curve key of order 16 for SQL texts (``curve.with_hilbert`` is the generated-code form)."""
    side = 1 << ORDER
    cells = np.stack([np.clip(np.floor(v.to_numpy(float) * side), 0, side - 1) for v in (x, y)], axis=1)
    return pd.Series(hilbert_2d(cells, ORDER))


@F.pandas_udf(T.DoubleType())
def box_extent(xlo: pd.Series, ylo: pd.Series, xhi: pd.Series, yhi: pd.Series) -> pd.Series:
    return (xhi - xlo) + (yhi - ylo)


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def box_union(xlo: pd.Series, ylo: pd.Series, xhi: pd.Series, yhi: pd.Series) -> list:
    """Grouped aggregate: the corners of the union box (native minima and maxima are preferred)."""
    return [float(xlo.min()), float(ylo.min()), float(xhi.max()), float(yhi.max())]


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """Registers box_digest, box_digest_of, hilbert_key, box_extent and box_union; with data, views plane_* of the planes with their keys."""
    kind = F.udtf(BoxDigest, returnType="query_id long, box_no int, xlo double, ylo double, xhi double, yhi double, cnt double")
    spark.udtf.register("box_digest", kind)
    spark.udtf.register("box_digest_of", F.udtf(BoxDigestOf))
    for name, function in (("hilbert_key", hilbert_key), ("box_extent", box_extent), ("box_union", box_union)):
        spark.udf.register(name, function)
    if sf_dir is not None:
        for name in planes.PLANES:
            with_hilbert(planes.load(spark, sf_dir, name)).createOrReplaceTempView(f"plane_{name}")


@query("u_box_digest_sql", grid_runs_sql(8))
def _table_function(spark, sf_dir) -> DataFrame:
    register(spark)
    grid_of(spark, sf_dir).select("query_id", *CORNERS, F.col("cnt").alias("weight")).createOrReplaceTempView("boxdigest_items")
    return spark.sql("SELECT * FROM box_digest(TABLE(boxdigest_items) PARTITION BY (query_id), 8, 'curve')")


@query("u_box_digest_of", grid_runs_sql(8).replace("SELECT query_id AS query_id", "SELECT query_id AS region"))
def _polymorphic(spark, sf_dir) -> DataFrame:
    """The same through the polymorphic function, whose key column keeps its name and type."""
    register(spark)
    grid_of(spark, sf_dir).select(F.col("query_id").alias("region"), *CORNERS, F.col("cnt").alias("weight")).createOrReplaceTempView("boxdigest_regions")
    return spark.sql("SELECT * FROM box_digest_of(TABLE(boxdigest_regions), 'region', 8, 'curve')")


@query("u_hilbert_key", f"WITH {S.points('order')},\n{sql_hilbert('pts', 16)} SELECT attr, min(key) AS low, max(key) AS high, count(DISTINCT key) AS n FROM keyed GROUP BY 1")
def _registered_key(spark, sf_dir) -> DataFrame:
    register(spark)
    planes.load(spark, sf_dir, "order").createOrReplaceTempView("boxdigest_order")
    return spark.sql("SELECT attr, min(key) AS low, max(key) AS high, count(DISTINCT key) AS n FROM (SELECT attr, hilbert_key(x, y) AS key FROM boxdigest_order) GROUP BY attr")


@query("u_hilbert_nd")
def _key_nd(spark, sf_dir) -> DataFrame:
    """Keys of the first three components of the embeddings."""
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").where("embedding is not null and size(embedding) >= 3")
    unit = F.transform(F.slice("embedding", 1, 3), lambda v: F.least(F.greatest((v.cast("double") + 1) / 2, F.lit(0.0)), F.lit(1.0)))
    return rows.select("vec_id", hilbert_key_nd(unit, 10).alias("key"))


@query("u_box_extent", _GRID + "SELECT query_id, CAST(box_no AS INTEGER) AS box_no, round(xhi - xlo + yhi - ylo, 12) AS extent FROM grid")
def _extent(spark, sf_dir) -> DataFrame:
    return grid_of(spark, sf_dir).select("query_id", F.col("box_no").cast("int").alias("box_no"), F.round(box_extent(*CORNERS), 12).alias("extent"))


@query("u_box_union", _GRID + "SELECT query_id, min(xlo) AS xlo, min(ylo) AS ylo, max(xhi) AS xhi, max(yhi) AS yhi FROM grid GROUP BY 1")
def _union(spark, sf_dir) -> DataFrame:
    made = grid_of(spark, sf_dir).groupBy("query_id").agg(box_union(*CORNERS).alias("u"))
    return made.select("query_id", *(F.get("u", i).alias(c) for i, c in enumerate(CORNERS)))


@query("u_overlap_area")
def _overlap(spark, sf_dir) -> DataFrame:
    """Overlap of grid boxes with a rotated box, a circle and a triangle, by clipping and by samples."""
    shapes = {
        "rotated": regions.Region.rotated(0.1, 0.05, 0.12, 0.06, 0.5),
        "circle": regions.Region.circle(0.1, 0.05, 0.04),
        "triangle": regions.Region.of_polygon([(0.02, 0.0), (0.2, 0.05), (0.05, 0.12)]),
    }
    boxes = grid_of(spark, sf_dir)
    c = [F.col(n) for n in CORNERS]
    return boxes.select(
        "query_id", F.col("box_no").cast("int").alias("box_no"),
        *(F.round(regions.overlap_area(s)(*c), 9).alias(n) for n, s in shapes.items()),
        F.round(regions.overlap_area(shapes["circle"], "sample", 32)(*c), 9).alias("circle_sampled"),
        F.round(regions.overlap_area(shapes["circle"], "grid", 16)(*c), 9).alias("circle_grid"),
    )


@query(
    "u_sql_surface",
    f"WITH {S.points('order')},\n{sql_hilbert('pts', 16)} SELECT attr, count(*) AS n, min(key) AS low, max(key) AS high FROM keyed WHERE x BETWEEN 0.2 AND 0.5 GROUP BY 1",
)
def _surface(spark, sf_dir) -> DataFrame:
    register(spark, sf_dir)
    return spark.sql(
        "SELECT attr, count(*) AS n, min(key) AS low, max(key) AS high FROM plane_order WHERE x BETWEEN :low AND :high GROUP BY attr", args={"low": 0.2, "high": 0.5}
    )


__all__ = ["WINDOWS", "held", "register"]
