"""Shared folders, lineage cuts and small column helpers of the corpus operators."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import gc
import tempfile
import uuid

import pyarrow as pa
from pyspark import StorageLevel, cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

WHITE = r"\x20\x09-\x0D"
WORD = f"[^{WHITE}]+"
ALNUM_WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
#: Bitmaps, of 4 KB for 32,768 neighbouring identifiers each, that are broadcast; a set that needs more is joined as it is.
MOST_BITMAPS = 8192
LOWER = UPPER.lower()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as a URI; a temporary one only for local sessions without the setting."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = held.get() if held.isDefined() else None
    if not found:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the whole cluster shares")
        found = tempfile.mkdtemp(prefix="patmine-shared-")
        spark.sparkContext.setCheckpointDir(found)
    return found if "://" in found or found.startswith("file:") else f"file://{found}"


def _remove(spark: SparkSession, uri: str) -> None:
    jvm = spark.sparkContext._jvm
    if jvm is None:
        return
    try:
        path = jvm.org.apache.hadoop.fs.Path(uri)
        path.getFileSystem(jvm.org.apache.hadoop.conf.Configuration()).delete(path, True)
    except Exception:  # the JVM may have gone by then; the folder belongs to the session and goes with it
        pass


def scratch_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder, removed when the driver ends."""
    uri = f"{shared_dir(spark).rstrip('/')}/patmine-{name}-{uuid.uuid4().hex}"
    atexit.register(_remove, spark, uri)
    return uri


def materialise(df: DataFrame, name: str, narrow: bool = False) -> DataFrame:
    """Cuts lineage with a table in the shared folder: a lost executor costs no recomputation of what came before. A
    ``narrow`` table's rows are cheap to move: they are dealt anew into as few files as their bytes ask for."""
    spark = df.sparkSession
    uri = scratch_path(spark, name)
    (df.hint("rebalance") if narrow else df).write.parquet(uri)
    out = spark.read.schema(df.schema).parquet(uri)
    out.scratch_uri = uri
    return out


def hold(df: DataFrame) -> DataFrame:
    """Computes narrow rows once and keeps them on the executors' disks. What a lost executor held is computed again, so
    the written tables that it comes from must stay until nothing reads it any more."""
    df.persist(StorageLevel.DISK_ONLY)
    df.count()
    return df


def discard(*tables: DataFrame | None) -> None:
    """Removes tables that ``materialise`` or ``hold`` made and nothing will read again, and has Spark drop the shuffle files
    of finished jobs: what is held on disk is then what the next steps need, not everything since the driver began."""
    for df in tables:
        uri = df.__dict__.pop("scratch_uri", None) if df is not None else None
        if uri:
            _remove(df.sparkSession, uri)
        elif df is not None:
            df.unpersist()
    release(next((df.sparkSession for df in tables if df is not None), None))


def release(spark: SparkSession | None) -> None:
    """Lets Spark's cleaner see which shuffles and broadcasts no plan refers to any more, and gives the freed memory of the driver
    and of the executors back: their heaps would otherwise stay as large as the largest step before made them."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # where the C library can
        ctypes.CDLL(None).malloc_trim(0)
    if spark is not None and spark.sparkContext._jvm is not None:
        spark.sparkContext._jvm.System.gc()
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            n = spark.sparkContext.defaultParallelism  # a task a core
            spark.range(0, n, 1, n).select(F.reflect(F.lit("java.lang.System"), F.lit("gc"))).collect()


def fresh(df: DataFrame, *names: str) -> DataFrame:
    """Drops input columns that clash with columns an operator is about to add."""
    clash = {n.lower() for n in names}
    return df.drop(*[c for c in df.columns if c.lower() in clash])


def marked(rows: DataFrame, ids: DataFrame, id_col: str, name: str) -> DataFrame:
    """Adds the boolean column ``name``: whether the row's identifier is in ``ids``, a table of one column without repeats. Whole
    numbers travel as bitmaps, a bit or a little more each where they lie close, so a set of any share of the rows moves no row."""
    (own,) = ids.columns
    whole = {"tinyint", "smallint", "int", "bigint"}
    if {dict(rows.dtypes)[id_col], ids.dtypes[0][1]} <= whole:
        number, asked = F.col(own).cast("long"), F.col(id_col).cast("long")
        maps = ids.groupBy(F.bitmap_bucket_number(number).alias("__bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(number)).alias("__bits"))
        maps = materialise(maps, "bitmaps", True)
        if maps.count() <= MOST_BITMAPS:
            spot = F.bitmap_bit_position(asked).cast("int")
            byte = F.conv(F.hex(F.substr("__bits", F.floor(spot / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
            there = rows.join(F.broadcast(maps), F.bitmap_bucket_number(asked) == F.col("__bucket"), "left")
            return there.withColumn(name, F.coalesce(F.getbit(byte, spot % 8) == 1, F.lit(False))).drop("__bucket", "__bits")
    found = ids.select(F.col(own).alias("__id"), F.lit(True).alias("__there"))
    return rows.join(found, F.col(id_col) == F.col("__id"), "left").withColumn(name, F.coalesce("__there", F.lit(False))).drop("__id", "__there")


def ascii_lower(text: Column) -> Column:
    return F.translate(text, UPPER, LOWER)


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def spread(spark: SparkSession, least: int = 12) -> int:
    """Partitions for an explicit repartition: what the session shuffles by, but enough for every core."""
    return max(least, int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism)


def let(value: Column, body) -> Column:
    """body(value) with the value computed once a row."""
    return F.get(F.transform(F.array(value), body), 0)


def shared_file(uri: str):
    """File system and path of a URI, for Python workers; local, HDFS and object-store URIs alike."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if not uri.startswith("file:/") or uri.startswith("file://") else "file://" + uri[5:])


def put_whole(uri: str, chunks) -> int:
    """Writes a file under a name of this attempt and then moves it to its own name, so that readers see whole files and
    a task that runs twice leaves one file. Returns its bytes."""
    system, path = shared_file(uri)
    system.create_dir(path.rsplit("/", 1)[0], recursive=True)
    part, total = f"{path}.{uuid.uuid4().hex}.part", 0
    with system.open_output_stream(part) as out:
        for chunk in chunks:
            out.write(chunk)
            total += len(chunk)
    system.move(part, path)
    return total


class Shipped:
    """A value broadcast together with the code of its class."""

    def __init__(self, spark: SparkSession, value):
        self.handle = spark.sparkContext.broadcast(cloudpickle.dumps(value))

    @property
    def value(self):
        if "held" not in self.__dict__:
            self.held = cloudpickle.loads(self.handle.value)
        return self.held

    def __getstate__(self):
        return {"handle": self.handle}

    def destroy(self) -> None:
        """Frees memory and disk of driver and executors; no plan that uses the value may run afterwards."""
        self.__dict__.pop("held", None)
        self.handle.destroy()


class ShippedArrays:
    """A value made of arrays and numbers, broadcast as these: a worker holds them once, from task to task."""

    def __init__(self, spark: SparkSession, make, *parts):
        self.make, self.handle = make, spark.sparkContext.broadcast(parts)

    @property
    def value(self):
        return self.make(*self.handle.value)

    def destroy(self) -> None:
        """Frees memory and disk of driver and executors; no plan that uses the value may run afterwards."""
        self.handle.destroy()


def settled(df: DataFrame, columns: dict[str, Column]) -> DataFrame:
    """Adds columns behind a generator of one row: a filter on them above isn't pushed into their expressions, which
    would compute these again for every mention."""
    rows = F.explode(F.array(F.struct(*[c.alias(n) for n, c in columns.items()]))).alias("__settled")
    kept = [F.col(f"`{c}`") for c in df.columns]
    return df.select(*kept, rows).select(*kept, *[F.col("__settled")[n].alias(n) for n in columns])


def worker_state(name: str, make):
    """A value that a Python worker keeps from task to task, made on first use."""
    import sys
    import types

    home = sys.modules.setdefault("patmine_worker_state", types.ModuleType("patmine_worker_state"))
    if name not in home.__dict__:
        home.__dict__[name] = make()
    return home.__dict__[name]


@contextlib.contextmanager
def small_batches(spark: SparkSession, rows: int = 250):
    """While jobs run inside, Python workers get batches of so many rows: long texts then take little memory. The setting
    is one of the running session, and is put back."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)
