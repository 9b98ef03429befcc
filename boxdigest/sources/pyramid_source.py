"""The data source ``box_pyramid``: node files written by level, read with level and box pruning.

Equality on ``level`` picks folders; bounds on corners and counts prune row groups by their statistics.
Paths are what pyarrow's file systems open (local, HDFS, object stores); inputs that only the engine can
read are read by :func:`read_levels` instead.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual

from boxdigest.operators.registry import query
from boxdigest.plans.methods import _GRID, FANOUT, LEAF_CAP, built, grid_of
from boxdigest.plans import sql as S
from boxdigest.pyramid import Pyramid
from boxdigest.session import shared_folder

SCHEMA = "level int, node_id long, parent_id long, xlo double, ylo double, xhi double, yhi double, n double, child_count int"
BOUNDS = {GreaterThan: ">", GreaterThanOrEqual: ">=", LessThan: "<", LessThanOrEqual: "<="}


def write_levels(pyramid: Pyramid, path: str) -> None:
    """A folder for each level, each sorted by node id (the curve order), so statistics prune."""
    nodes = pyramid.nodes.repartitionByRange("level", "node_id").sortWithinPartitions("level", "node_id")
    nodes.write.partitionBy("level").parquet(path)


def read_levels(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(SCHEMA).parquet(path)


class File(InputPartition):
    def __init__(self, path: str, level: int):
        self.path, self.level = path, level


class PyramidReader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.level, self.bounds = path, None, []

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("level",):
                if self.level is not None and self.level != f.value:
                    yield f
                self.level = f.value
            else:
                if type(f) in BOUNDS and f.attribute[0] in ("xlo", "ylo", "xhi", "yhi", "n"):
                    self.bounds.append((f.attribute[0], BOUNDS[type(f)], f.value))
                yield f  # row groups are pruned, rows are filtered by the engine

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        system, root = fs.FileSystem.from_uri(self.path)
        found = []
        for info in system.get_file_info(fs.FileSelector(root, recursive=True)):
            part = next((p for p in info.path.split("/") if p.startswith("level=")), None)
            if part and info.path.endswith(".parquet"):
                level = int(part.split("=")[1])
                if self.level is None or level == self.level:
                    found.append(File(info.path, level))
        return found

    def read(self, partition: File) -> Iterator[pa.RecordBatch]:
        import pyarrow.dataset as ds
        from pyarrow import fs

        system, _ = fs.FileSystem.from_uri(self.path)
        keep = None
        for column, op, value in self.bounds:
            field = ds.field(column)
            test = {">": field > value, ">=": field >= value, "<": field < value, "<=": field <= value}[op]
            keep = test if keep is None else keep & test
        names = [p.split()[0] for p in SCHEMA.split(",")][1:]
        for batch in ds.dataset(partition.path, filesystem=system, format="parquet").to_batches(columns=names, filter=keep):
            level = pa.array([partition.level] * batch.num_rows, pa.int32())
            yield pa.RecordBatch.from_arrays([level, *batch.columns], ["level", *names])


class PyramidSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "box_pyramid"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> PyramidReader:
        path = self.options["path"]
        return PyramidReader(path if "://" in path or path.startswith("file:") else f"file://{path}")


PUSHDOWN = "spark.sql.python.filterPushdown.enabled"
_WHERE = "level = 1 AND xlo <= 0.1 AND xhi >= 0.05"


def _nodes_sql(where: str) -> str:
    return f"WITH {S.pyramid('event', LEAF_CAP, FANOUT)} SELECT level, node_id, parent_id, xlo, ylo, xhi, yhi, n, child_count FROM nodes WHERE {where}"


@query("o_pyramid_source", _nodes_sql(_WHERE))
def _source(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_folder(spark)
    write_levels(built(spark, sf_dir, "event"), path)
    spark.dataSource.register(PyramidSource)
    spark.conf.set(PUSHDOWN, "true")
    return spark.read.format("box_pyramid").option("path", path).load().where(_WHERE)


@query("o_sink_levels", _nodes_sql("level >= 1"))
def _sink(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_folder(spark)
    write_levels(built(spark, sf_dir, "event"), path)
    names = [p.split()[0] for p in SCHEMA.split(",")]
    return read_levels(spark, path).where(F.col("level") >= 1).select(names)


def digest_json(boxes: DataFrame) -> DataFrame:
    """Each box as a GeoJSON-like feature in one string column."""
    corners = [("xlo", "ylo"), ("xhi", "ylo"), ("xhi", "yhi"), ("xlo", "yhi"), ("xlo", "ylo")]
    ring = F.array(*(F.array(F.col(a), F.col(b)) for a, b in corners))
    shape = F.struct(F.lit("Polygon").alias("type"), F.array(ring).alias("coordinates"))
    props = F.struct("query_id", F.col("box_no").cast("long").alias("box_no"), "cnt")
    return boxes.select("query_id", "box_no", F.to_json(F.struct(F.lit("Feature").alias("type"), shape.alias("geometry"), props.alias("properties"))).alias("feature"))


@query("o_digest_json", _GRID + "SELECT query_id, CAST(box_no AS BIGINT) AS box_no, cnt, xlo, ylo, xhi, yhi FROM grid")
def _json(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Features written as lines of text and read back as JSON."""
    path = shared_folder(spark)
    digest_json(grid_of(spark, sf_dir)).select("feature").write.text(path)
    read = spark.read.schema("geometry struct<type:string,coordinates:array<array<array<double>>>>, properties struct<query_id:bigint,box_no:bigint,cnt:double>").json(path)
    ring = F.element_at("geometry.coordinates", 1)
    corner = lambda i, j, name: F.get(F.get(ring, i), j).alias(name)
    return read.select("properties.query_id", "properties.box_no", "properties.cnt", corner(0, 0, "xlo"), corner(0, 1, "ylo"), corner(2, 0, "xhi"), corner(2, 1, "yhi"))
