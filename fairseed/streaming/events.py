"""Structured Streaming over event slices: windows, interval joins, late rows, refresh of seeds.

Streams read a folder of Parquet files and run until it is exhausted, so the same code serves live use and
bounded replay. Results of replays are written to the shared folder and read back.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairseed.sources.tables import load, work_dir

WATERMARK = "24 hours"


def slices(spark: SparkSession, d: str, parts: int = 4) -> str:
    """Write the events as ``parts`` files by time, and return their folder."""
    path = f"{work_dir(spark)}/events-{uuid.uuid4().hex}"
    e = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    for k in range(parts):
        day = F.dayofmonth("ts")
        e.where((day > k * 31 / parts) & (day <= (k + 1) * 31 / parts)).coalesce(1).write.mode("append").parquet(path)
    return path


def stream(spark: SparkSession, path: str) -> DataFrame:
    schema = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path).withWatermark("ts", WATERMARK)


def replay(df: DataFrame, mode: str = "complete") -> DataFrame:
    """Run a streaming query over all input and return its last full result (complete) or all rows (append)."""
    spark = df.sparkSession
    out, state = (f"{work_dir(spark)}/{k}-{uuid.uuid4().hex}" for k in ("stream", "state"))

    def write(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(out)

    q = df.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", state).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def tumbling(events: DataFrame) -> DataFrame:
    n = events.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return n.select(F.col("window.start").alias("day"), "event_type", "n")


def sliding(events: DataFrame) -> DataFrame:
    n = events.groupBy(F.window("ts", "1 day", "6 hours"), "event_type").agg(F.count("*").alias("n"))
    return n.select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "2 hours") -> DataFrame:
    n = events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return n.select("user_id", F.col("session_window.start").alias("start"), "n")


def interval_edges(events: DataFrame, hours: int = 6) -> DataFrame:
    """Stream-stream interval join: an earlier event links its user to the user of a later one."""
    e = events.select("ts", "user_id", "event_type", F.get_json_object("props", "$.k").cast("int").alias("k"))
    a, b = e.toDF("t1", "src", "event_type", "k"), e.toDF("t2", "dst", "type2", "k2")
    near = (F.col("event_type") == F.col("type2")) & (F.col("k") == F.col("k2")) & (F.col("t1") < F.col("t2")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {hours} HOURS")) & (F.col("src") != F.col("dst"))
    return a.join(b, near).select("src", "dst")


def first_seen(events: DataFrame) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(["event_id"]).select("event_id")


def activity_state(events: DataFrame) -> DataFrame:
    """A stateful operator: for each user the number of events so far and the last time, as one row a batch."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def update(key, batches, state: GroupState):
        n, last = state.get if state.exists else (0, 0)
        for b in batches:
            n, last = n + len(b), max(last, int(b.ts.max().timestamp()))
        state.update((n, last))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "last": [last]})

    return events.groupBy("user_id").applyInPandasWithState(update, "user_id long, n long, last long", "n long, last long", "append", GroupStateTimeout.NoTimeout)


def late_rows(spark: SparkSession, d: str) -> DataFrame:
    """(batch, late): how many rows arrive behind the watermark when a slice of early events comes last.

    The watermark of a batch is the latest time of the batches before it, less the allowed delay; the rows it
    leaves out are counted beside the stream, so that nothing is lost unseen."""
    path = f"{work_dir(spark)}/late-{uuid.uuid4().hex}"
    e = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    early = (F.dayofmonth("ts") == 2) & (F.col("event_id") % 2 == 0)
    e.where(~early).coalesce(1).write.mode("append").parquet(path)
    e.where(early).coalesce(1).write.mode("append").parquet(path)
    rows: list[tuple[int, int]] = []
    top = None

    def count(batch: DataFrame, epoch: int) -> None:
        nonlocal top
        limit = F.lit(None).cast("timestamp") if top is None else F.lit(top) - F.expr("INTERVAL 24 HOURS")
        r = batch.agg(F.count_if(F.col("ts") < limit).alias("late"), F.max("ts").alias("top")).first()
        rows.append((epoch, r["late"]))
        top = max(x for x in (top, r["top"]) if x is not None) if top or r["top"] else None

    schema = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"
    q = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path).writeStream.foreachBatch(count).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.createDataFrame(rows, "batch bigint, late bigint")


def reseed(edges: DataFrame, k: int = 5) -> DataFrame:
    """Keep the top seeds of a growing edge stream fresh: each batch appends its edges to the store and ranks anew; the
    result is swapped in as a whole, under a run number."""
    spark = edges.sparkSession
    store, out = (f"{work_dir(spark)}/{n}-{uuid.uuid4().hex}" for n in ("edges", "seeds"))

    def refresh(batch: DataFrame, epoch: int) -> None:
        batch.select("src", "dst").write.mode("append").parquet(store)
        top = spark.read.schema("src bigint, dst bigint").parquet(store).distinct().groupBy("src").agg(F.count("*").alias("d")).orderBy(F.desc("d"), "src").limit(k)
        top.select(F.col("src").alias("node_id"), "d").write.mode("overwrite").parquet(out)

    q = edges.writeStream.foreachBatch(refresh).option("checkpointLocation", f"{store}-state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema("node_id bigint, d bigint").parquet(out)
