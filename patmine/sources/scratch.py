"""Tables that a run writes and reads again: in the folder that driver and executors share, removed when the driver ends."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def scratch_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the folder that ``spark.checkpoint.dir`` names; a temporary one only for local sessions without it."""
    home = spark.conf.get("spark.checkpoint.dir", None)
    if not home:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the whole cluster shares")
        home = tempfile.mkdtemp(prefix="patmine-")
    uri = f"{(home if ':' in home else 'file://' + home).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    atexit.register(remove, spark, uri)
    return uri


def remove(spark: SparkSession, uri: str) -> None:
    jvm = spark.sparkContext._jvm
    if jvm is None:
        return
    try:
        path = jvm.org.apache.hadoop.fs.Path(uri)
        path.getFileSystem(jvm.org.apache.hadoop.conf.Configuration()).delete(path, True)
    except Exception:  # the JVM may have gone by then
        pass


def cut(df: DataFrame, name: str = "cut") -> DataFrame:
    """Cuts lineage: narrow rows, written in as few files as their bytes ask for, and read again."""
    spark, uri = df.sparkSession, scratch_path(df.sparkSession, name)
    df.hint("rebalance").write.parquet(uri)
    out = spark.read.schema(df.schema).parquet(uri)
    out.scratch_uri = uri
    return out


def drop(*tables: DataFrame) -> None:
    """Removes tables that ``cut`` made and nothing will read again."""
    for df in tables:
        uri = df.__dict__.pop("scratch_uri", None)
        if uri:
            remove(df.sparkSession, uri)
