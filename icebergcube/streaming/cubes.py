"""Windowed and stateful cubes over event streams; HAVING applies to closed windows only."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..runtime import work_dir

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream; its zone-less times are read as UTC."""
    s = spark.readStream.schema(SCHEMA).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return s.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("price", F.col("value").cast("decimal(14,2)"))


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs the stream over what there is and returns the rows written to the shared folder."""
    spark = stream.sparkSession
    path = f"{work_dir(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").outputMode("append").trigger(availableNow=True).start()
    else:
        def put(batch: DataFrame, k: int) -> None:
            batch.write.mode("overwrite").parquet(f"{path}/out/batch={k}")

        q = stream.writeStream.foreachBatch(put).option("checkpointLocation", f"{path}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/out" if mode == "append" else f"{path}/out/batch=*")


def windowed(stream: DataFrame, window, k: int, v: float) -> DataFrame:
    """Closed windows' cells by event type with enough events and a high enough mean."""
    agg = stream.withWatermark("ts", "1 hour").groupBy(window.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("cnt"), F.sum("price").alias("s"))
    return agg.where((F.col("cnt") >= k) & (F.col("s") >= v * F.col("cnt"))).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "cnt", F.col("s").cast("double").alias("total"))


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drain(windowed(events(spark, sf_dir), F.window("ts", "1 day"), 5, 20))


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drain(windowed(events(spark, sf_dir), F.window("ts", "1 day", "6 hours"), 5, 20))


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = events(spark, sf_dir).withWatermark("ts", "1 hour")
    agg = s.groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("cnt"), F.sum("price").alias("s"))
    return drain(agg.where("cnt >= 2").select(F.col("w.start").cast("timestamp_ntz").alias("start"), "user_id", "cnt", F.col("s").cast("double").alias("total")))


def running_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base cells kept up to date batch by batch; any cube is a merge of them."""
    s = events(spark, sf_dir).groupBy("event_type", "user_id").agg(F.count(F.lit(1)).alias("cnt"), F.sum("price").cast("double").alias("total"))
    return drain(s, "complete")


def enriched(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream joined with the customer table: user ids as customer keys."""
    c = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_mktsegment")
    s = events(spark, sf_dir).join(c, F.col("user_id") == F.col("c_custkey")).groupBy("c_mktsegment", "event_type").agg(F.count(F.lit(1)).alias("cnt"), F.sum("price").cast("double").alias("total"))
    return drain(s, "complete")


def stateful(spark: SparkSession, sf_dir: str, large: int = 60, ttl_ms: int = 3_600_000) -> DataFrame:
    """Base cells (event type, user) in managed state: count, sum and the bin of large values, one row per key and batch.

    Sums are whole cents, so their order is of no matter. A cell leaves the state once the watermark is `ttl_ms` past its last event.
    """
    import pandas as pd

    def fold(key, frames, state):
        if state.hasTimedOut:
            state.remove()
            return
        n, cents, c0, s0, last = state.get if state.exists else (0, 0, 0, 0, state.getCurrentWatermarkMs())
        for pdf in frames:
            m, last = pdf["cents"], max(last, int(pdf["ms"].max()))
            big = m >= large * 100
            n, cents, c0, s0 = n + len(m), cents + int(m.sum()), c0 + int(big.sum()), s0 + int(m[big].sum())
        state.update((n, cents, c0, s0, last))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + ttl_ms)
        yield pd.DataFrame({"event_type": [key[0]], "user_id": [key[1]], "cnt": [n], "total": [cents / 100], "large": [c0], "large_total": [s0 / 100]})

    s = events(spark, sf_dir).withWatermark("ts", "1 hour").select("event_type", "user_id", "ts", F.unix_millis("ts").alias("ms"), (F.col("price") * 100).cast("long").alias("cents"))
    rows = "event_type string, user_id long, cnt long, total double, large long, large_total double"
    return drain(s.groupBy("event_type", "user_id").applyInPandasWithState(fold, rows, "n long, cents long, c0 long, s0 long, last long", "append", "EventTimeTimeout"))


def late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Days by event type when a tenth of the events older than three days before the last arrives after all others.

    Three files make three batches: the bulk, the last day, the late rows. A batch drops rows whose windows ended before
    the watermark that the batch before it worked with, so the late rows meet the watermark of the bulk."""
    path = f"{work_dir(spark)}/late-{uuid.uuid4().hex}"
    table = spark.read.parquet(f"{sf_dir}/events.parquet")
    last = table.agg(F.max("ts").alias("last"))
    behind = (F.col("event_id") % 10 == 0) & (F.col("ts") < F.col("last") - F.expr("INTERVAL 3 DAYS"))
    marked = table.crossJoin(F.broadcast(last))  # one row
    newest = F.col("ts") >= F.col("last") - F.expr("INTERVAL 1 DAY")
    for name, part in (("first", marked.where(~behind & ~newest)), ("second", marked.where(newest)), ("third", marked.where(behind))):
        part.drop("last").repartition(1).write.parquet(f"{path}/{name}")
    s = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(f"{path}/*")
    s = s.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("price", F.col("value").cast("decimal(14,2)"))
    return drain(windowed(s, F.window("ts", "1 day"), 1, 0).select("start", "event_type", "cnt"))
