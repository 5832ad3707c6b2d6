"""Arcs that arrive over time: windows, deduplication, joins, running supports and warm restarts of the search.

Every query here drains a file stream with ``availableNow`` into a memory or table sink, so its result can be held against
the same rows in batch. Event times are cast to TIMESTAMP, since watermarks refuse the zone-less type of the files.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..plans.topk import MiningResult, mine_topk
from ..sources.graph import LabeledGraph
from ..sources.scratch import cut, scratch_path

#: How late a row may be: the files hold the events in no order.
WATERMARK = "40 days"


def event_stream(spark: SparkSession, sf_dir: str, watermark: str | None = WATERMARK) -> DataFrame:
    """(event_id, user_id, event_type, k, ts) of the events table as a stream."""
    path = f"{sf_dir}/events.parquet"
    raw = spark.readStream.schema(spark.read.parquet(path).schema).option("maxFilesPerTrigger", 4).parquet(f"{sf_dir}/event?.parquet")
    out = raw.select("event_id", "user_id", "event_type", F.get_json_object("props", "$.k").cast("long").alias("k"), F.col("ts").cast("timestamp").alias("ts"))
    return out.withWatermark("ts", watermark) if watermark else out


def drain(df: DataFrame, mode: str) -> DataFrame:
    """All rows a stream gives until its source is used up: appended rows as files, and the last values of a few groups in
    memory."""
    spark, name = df.sparkSession, f"patmine_{uuid.uuid4().hex}"
    out = df.writeStream.outputMode(mode).option("checkpointLocation", scratch_path(spark, name)).trigger(availableNow=True)
    if mode == "append":
        path = scratch_path(spark, f"{name}-rows")
        out.format("parquet").option("path", path).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(path)
    out.format("memory").queryName(name).start().awaitTermination()
    return spark.table(name)


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = event_stream(spark, sf_dir).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drain(w, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = event_stream(spark, sf_dir).groupBy(F.window("ts", "2 days", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    return drain(w, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = event_stream(spark, sf_dir).groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count(F.lit(1)).alias("n"))
    return drain(w, "complete").groupBy("user_id").agg(F.count(F.lit(1)).alias("n_sessions"), F.sum("n").alias("n_events"))


def late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(kept, late): rows behind the watermark are dropped by a stateful operator and counted in its progress. The first
    half of the events arrives before the whole table does again, and the watermark allows no delay."""
    path = scratch_path(spark, "late")
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    events.where("event_id % 2 = 0").coalesce(1).write.parquet(f"{path}/in/a")
    name = f"late_{uuid.uuid4().hex}"

    def start():
        stream = spark.readStream.schema("event_id long, ts timestamp").parquet(f"{path}/in/*").withWatermark("ts", "0 seconds").groupBy(F.window("ts", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
        q = stream.writeStream.format("parquet").outputMode("append").option("path", f"{path}/out").option("checkpointLocation", f"{path}/{name}").trigger(availableNow=True).start()
        q.awaitTermination()
        return sum(int(s["numRowsDroppedByWatermark"]) for p in q.recentProgress for s in p["stateOperators"])

    start()
    events.where("event_id % 2 = 1").coalesce(1).write.parquet(f"{path}/in/b")
    dropped = start()
    total = events.count()
    return spark.createDataFrame([(total, dropped)], "n_rows long, n_late long")


def dedup_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drain(event_stream(spark, sf_dir).dropDuplicatesWithinWatermark(["user_id", "k"]).select("user_id", "k"), "append")


def static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    customer = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("label"))
    return drain(event_stream(spark, sf_dir).join(customer, "user_id").groupBy("label", "event_type").agg(F.count(F.lit(1)).alias("n")), "complete")


def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of events of two users with the same key within an hour, as a stream-stream join. Either side is kept no longer
    than the bound and the delay of late rows ask for."""
    x = event_stream(spark, sf_dir).select(F.col("user_id").alias("x"), F.col("k").alias("xk"), F.col("ts").alias("xt"))
    y = event_stream(spark, sf_dir).select(F.col("user_id").alias("y"), F.col("k").alias("yk"), F.col("ts").alias("yt"))
    pairs = x.join(y, F.expr("xk = yk AND x <> y AND yt >= xt AND yt <= xt + INTERVAL 1 HOUR"))
    return drain(pairs.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")), "append").distinct()


class SeenEnds(StatefulProcessor):
    """Running numbers of different users and keys of one label triple, held in map state."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.users = handle.getMapState("users", "v long", "one int")
        self.keys = handle.getMapState("keys", "v long", "one int")
        self.counts = handle.getValueState("counts", "users long, keys long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        n_users, n_keys = self.counts.get() if self.counts.exists() else (0, 0)
        for batch in rows:
            for v in batch["user_id"].unique():
                if not self.users.containsKey((int(v),)):
                    self.users.updateValue((int(v),), (1,))
                    n_users += 1
            for v in batch["k"].unique():
                if not self.keys.containsKey((int(v),)):
                    self.keys.updateValue((int(v),), (1,))
                    n_keys += 1
        self.counts.update((n_users, n_keys))
        yield pd.DataFrame({"label": [key[0]], "elabel": [key[1]], "klabel": [key[2]], "isup": [min(n_users, n_keys)]})

    def close(self) -> None:
        pass


def edge_support(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running support of every (segment, event type, key class), exact at any time; the last value of each is returned."""
    customer = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("label"))
    rows = event_stream(spark, sf_dir, None).join(customer, "user_id").select("user_id", "k", "label", F.col("event_type").alias("elabel"), F.concat(F.lit("k"), (F.col("k") % 10).cast("string")).alias("klabel"))
    held = rows.groupBy("label", "elabel", "klabel").transformWithStateInPandas(SeenEnds(), "label string, elabel string, klabel string, isup long", "Update", "None")
    key = "spark.sql.streaming.stateStore.providerClass"  # a setting of the running session; map state needs this store
    before = spark.conf.get(key)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        seen = drain(held, "update")
    finally:
        spark.conf.set(key, before)
    return seen.groupBy("label", "elabel", "klabel").agg(F.max("isup").alias("isup"))


def refresh(g: LabeledGraph, more: DataFrame, k: int, before: MiningResult, **options) -> MiningResult:
    """The search again after edges were added. Embeddings are not induced, so no support ever falls with more edges, and the
    old answers are k patterns that still reach the old bar: it is the new search's bound from below, under which nothing
    is bounded, evaluated or grown."""
    known = g.edges.select("a", "b")
    grown = LabeledGraph(g.vertices, g.edges.unionByName(more.join(known, ["a", "b"], "left_anti").dropDuplicates(["a", "b"])), g.directed)
    full = len(before.rows) >= k
    after = mine_topk(grown, k, **options, start_bar=before.bar if full else 0)
    if after.bar < before.bar:
        raise AssertionError("a support fell although edges were only added")
    return after


def refresh_stream(g: LabeledGraph, arriving: DataFrame, k: int, **options) -> MiningResult:
    """Answers kept up to date while edges (a, b, elabel) arrive: each micro-batch adds its edges and searches again from the
    last bar on. The last result is returned when the stream's source is used up."""
    held = {"edges": cut(g.edges, "edges"), "last": None}

    def step(batch: DataFrame, number: int) -> None:
        whole = cut(held["edges"].unionByName(batch.select("a", "b", "elabel")).dropDuplicates(["a", "b"]), "edges")
        now = LabeledGraph(g.vertices, whole, g.directed)
        held["last"] = mine_topk(now, k, **options) if held["last"] is None else refresh(LabeledGraph(g.vertices, held["edges"], g.directed), whole, k, held["last"], **options)
        held["edges"] = whole

    path = scratch_path(arriving.sparkSession, "refresh")
    arriving.writeStream.foreachBatch(step).option("checkpointLocation", path).trigger(availableNow=True).start().awaitTermination()
    return held["last"] or mine_topk(g, k, **options)
