"""Graphs in files: tables of arcs in the usual formats, line-based edge lists, and a Python data source."""

from __future__ import annotations

import io

from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .graph import NO_LABEL, LabeledGraph
from .scratch import scratch_path

ARC_TYPE = "src long, slabel string, elabel string, dst long, dlabel string"


def round_trip(arcs: DataFrame, kind: str) -> DataFrame:
    """Writes arcs in a format and reads them back with the schema given, never inferred."""
    spark, path = arcs.sparkSession, scratch_path(arcs.sparkSession, f"arcs-{kind}")
    options = {"csv": {"header": "true"}}.get(kind, {})
    arcs.write.options(**options).format(kind).save(path)
    return spark.read.options(**options).schema(ARC_TYPE).format(kind).load(path)


def by_label(arcs: DataFrame) -> DataFrame:
    """Arcs stored in a folder for each label, so that a filter on it reads one folder."""
    path = scratch_path(arcs.sparkSession, "arcs-by-label")
    arcs.write.partitionBy("slabel").parquet(path)
    return arcs.sparkSession.read.parquet(path)


def write_edge_text(g: LabeledGraph, path: str) -> None:
    """Lines ``v id label`` and ``e a b label``."""
    v = g.vertices.select(F.concat_ws(" ", F.lit("v"), F.col("vid").cast("string"), "label").alias("value"))
    e = g.edges.select(F.concat_ws(" ", F.lit("e"), F.col("a").cast("string"), F.col("b").cast("string"), "elabel").alias("value"))
    v.union(e).write.text(path)


def read_edge_text(spark: SparkSession, path: str) -> LabeledGraph:
    """Labels may hold spaces; a line's label is all that follows its numbers. Other lines are passed over."""
    part = spark.read.text(path)
    v = part.where(F.col("value").startswith("v ")).select(F.split("value", " ", 3).alias("p")).select(F.col("p")[1].cast("long").alias("vid"), F.col("p")[2].alias("label"))
    e = part.where(F.col("value").startswith("e ")).select(F.split("value", " ", 4).alias("p")).select(F.col("p")[1].cast("long").alias("a"), F.col("p")[2].cast("long").alias("b"), F.coalesce(F.col("p")[3], F.lit(NO_LABEL)).alias("elabel"))
    return LabeledGraph(v, e)


class TextPartition(InputPartition):
    def __init__(self, name: str, start: int, stop: int):
        self.name, self.start, self.stop = name, start, stop


def _files(uri: str) -> tuple[fs.FileSystem, list[fs.FileInfo]]:
    """File system of a folder's URI, and the data files in it."""
    system, path = fs.FileSystem.from_uri(uri if "://" in uri or not uri.startswith("file:/") else "file://" + uri[5:])
    return system, sorted((f for f in system.get_file_info(fs.FileSelector(path)) if f.is_file and not f.base_name.startswith(("_", "."))), key=lambda f: f.path)


class EdgeListReader(DataSourceReader):
    """Each task reads some bytes of a file: the lines that begin among them."""

    def __init__(self, options):
        self.uri, self.size = options["path"], int(options.get("bytes", 8 << 20))

    def partitions(self):
        return [TextPartition(f.path, at, min(at + self.size, f.size)) for f in _files(self.uri)[1] for at in range(0, f.size, self.size)]

    def read(self, partition):
        system, _ = _files(self.uri)
        with io.BufferedReader(system.open_input_file(partition.name)) as f:
            at = partition.start
            if at:  # the line before belongs to the task before, unless it ends just here
                f.seek(at - 1)
                at += len(f.readline()) - 1
            f.seek(at)
            while at < partition.stop:
                line = f.readline()
                if not line:
                    break
                at += len(line)
                kind, *rest = line.decode().rstrip("\r\n").split(" ", 3)
                if kind == "e" and len(rest) >= 2:
                    yield int(rest[0]), int(rest[1]), rest[2] if len(rest) > 2 else NO_LABEL


class EdgeListSource(DataSource):
    """``spark.read.format("edgelist").option("path", uri)``: the edges of a folder of edge-list text."""

    @classmethod
    def name(cls):
        return "edgelist"

    def schema(self):
        return "a long, b long, elabel string"

    def reader(self, schema):
        return EdgeListReader(self.options)
