"""Structured Streaming forms; each reads all files that are there now and ends."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.blocks import shared_folder
from ..operators.prefix import cut


def source(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table as a stream of its files, ts as a timestamp (watermarks take no timestamp_ntz)."""
    path = f"{sf_dir}/{name}.parquet"
    schema = spark.read.parquet(path).schema
    df = spark.readStream.schema(schema).option("pathGlobFilter", f"{name}*.parquet").parquet(sf_dir)
    return df.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in df.columns else df


def drain(spark: SparkSession, stream: DataFrame, mode: str) -> DataFrame:
    """Run a stream to the end of what is there; its last output (complete) or all of it (append) as a table."""
    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"

    def write(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(f"{folder}/out")

    stream.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).foreachBatch(write).start().awaitTermination()
    return spark.read.parquet(f"{folder}/out")


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = source(spark, sf_dir, "events").groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drain(spark, s.select(F.unix_micros("window.start").alias("start_us"), "event_type", "n"), "complete")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = source(spark, sf_dir, "events").groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    return drain(spark, s.select(F.unix_micros("window.start").alias("start_us"), "n"), "complete")


def session(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = source(spark, sf_dir, "events").groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drain(spark, s.select(F.unix_micros("session_window.start").alias("start_us"), "user_id", "n"), "complete")


def dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = source(spark, sf_dir, "events").dropDuplicates(["user_id", "event_type"]).select("user_id", "event_type")
    return drain(spark, s, "append")


def keyed_reservoir(spark: SparkSession, sf_dir: str, m: int = 3) -> DataFrame:
    """A sample of m events for each user, kept in the stream's state: the m least of a random key (md5 of the id).

    The state of a user is a count and at most m rows, however many events come; the order of batches doesn't matter.
    One row for each kept event, with the number of events seen of its user.
    """
    kept = "array<struct<key:string,event_id:bigint>>"

    def fold(key, frames, state):
        seen, rows = state.get if state.exists else (0, [])
        rows = [tuple(r) for r in rows]
        for f in frames:
            seen += len(f)
            rows = sorted([*rows, *zip(f["key"], f["event_id"].astype(int).tolist(), strict=True)])[:m]
        state.update((seen, rows))
        yield pd.DataFrame({"user_id": [key[0]], "seen": [seen], "kept": [[{"key": k, "event_id": i} for k, i in rows]]})

    s = source(spark, sf_dir, "events").where("user_id is not null").select("user_id", "event_id", F.md5(F.col("event_id").cast("string")).alias("key"))
    out = s.groupBy("user_id").applyInPandasWithState(fold, f"user_id bigint, seen bigint, kept {kept}", f"seen bigint, kept {kept}", "update", "NoTimeout")
    last = drain(spark, out, "update").groupBy("user_id").agg(F.max("seen").alias("seen"), F.max_by("kept", "seen").alias("kept"))
    return last.select("user_id", "seen", F.explode("kept").alias("row")).select("user_id", "seen", F.col("row.event_id").alias("event_id"))


def stream_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_nationkey")
    s = source(spark, sf_dir, "events").join(customers, "user_id").select("event_id", "c_nationkey")
    return drain(spark, s, "append")


def stream_stream(spark: SparkSession, sf_dir: str, seconds: int = 300) -> DataFrame:
    """The band self-join with state: rows are kept until the watermark says that no partner can come."""
    a = source(spark, sf_dir, "events").select("event_id", "user_id", "ts").withWatermark("ts", "1 hour")
    b = source(spark, sf_dir, "events").select(F.col("event_id").alias("id2"), F.col("user_id").alias("user2"), F.col("ts").alias("ts2")).withWatermark("ts2", "1 hour")
    d = F.expr(f"interval {seconds} seconds")
    on = (F.col("user_id") == F.col("user2")) & (F.col("ts") > F.col("ts2") - d) & (F.col("ts") < F.col("ts2") + d)
    return drain(spark, a.join(b, on).select("event_id", "id2"), "append")


def run_synopsis(spark: SparkSession, stream: DataFrame, apply: Callable[[DataFrame, int], None], checkpoint: str) -> None:
    """Feed a maintained synopsis from a stream: apply(batch, batch_id) once for each micro-batch."""
    stream.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(apply).start().awaitTermination()


MICROS = "timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', ts)"


def arrivals(events: DataFrame, us: str, bounds: list[tuple[int, int]], folder: str) -> None:
    """A file of the rows of each time range, in the order of their arrival."""
    for low, high in bounds:
        events.where((F.col(us) >= low) & (F.col(us) < high)).coalesce(1).write.mode("append").parquet(folder)


def late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts per hour under a watermark of an hour. The newer half of the events comes first: the older half is late, and dropped.

    Windows are put out once the watermark has passed them.
    """
    folder = f"{shared_folder(spark)}/late-{uuid.uuid4().hex}"
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("ts").cast("timestamp").alias("ts"), F.expr(MICROS).alias("us"))
    low, high = events.agg(F.min("us"), F.max("us")).first()
    mid = low + (high - low) // 2
    last = mid + (high - mid) // 2
    # a batch is held against the watermark of the one before: two batches of newer events, then the older half
    arrivals(events, "us", [(mid, last), (last, high + 1), (low, mid)], f"{folder}/in")
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{folder}/in")
    counts = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    return drain(spark, counts.select(F.unix_micros("window.start").alias("start_us"), "n"), "append")


def over_window(spark: SparkSession, sf_dir: str, columns: list[str], joins: list, aliases: list[str], batches: int, window_s: int, m: int):
    """A synopsis of copies of the events, fed by a stream in time order; rows that leave the window are deletes."""
    from ..operators.maintain import JoinSynopsis
    from ..plans.spec import QuerySpec, SynopsisSpec

    folder = f"{shared_folder(spark)}/window-{uuid.uuid4().hex}"
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select(*columns, F.expr(MICROS).alias("ts_us"), F.col("event_id").alias("rid"))
    low, high = events.agg(F.min("ts_us"), F.max("ts_us")).first()
    step = (high - low) // batches + 1
    arrivals(events, "ts_us", [(low + i * step, low + (i + 1) * step) for i in range(batches)], f"{folder}/in")
    s = JoinSynopsis(QuerySpec(dict.fromkeys(aliases, events.limit(0)), joins), SynopsisSpec("wor", m=m))

    def apply(batch: DataFrame, _: int) -> None:
        if batch.isEmpty():
            return
        new = cut(batch)
        edge = new.agg(F.max("ts_us")).first()[0] - window_s * 1_000_000
        old = cut(s.index.frames[aliases[0]].where(F.col("ts_us") < edge))
        s.apply(dict.fromkeys(aliases, new.where(F.col("ts_us") >= edge)), dict.fromkeys(aliases, old))

    run_synopsis(spark, spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{folder}/in"), apply, f"{folder}/state")
    return s, high - window_s * 1_000_000


def synopsis_over_window(spark: SparkSession, sf_dir: str, batches: int = 4, window_s: int = 6 * 3600, m: int = 200) -> DataFrame:
    """A synopsis of a two-copy self-join by user. One row: the size at the end, the sample's rows, how many are in the window."""
    from ..plans.spec import JoinPred

    s, edge = over_window(spark, sf_dir, ["user_id"], [JoinPred("e1", "user_id", "=", "e2", "user_id")], ["e1", "e2"], batches, window_s, m)
    alive = s.read().where((F.col("e1__ts_us") >= edge) & (F.col("e2__ts_us") >= edge) & (F.col("e1__user_id") == F.col("e2__user_id"))).count()
    return spark.createDataFrame([(s.size, s.sample.count(), alive)], "join_size long, sampled long, alive long")


def band_synopsis(spark: SparkSession, sf_dir: str, batches: int = 2, window_s: int = 6 * 3600, m: int = 200, seconds: int = 300) -> DataFrame:
    """A synopsis of the three-copy band self-join. One row: the size at the end, the sample's rows, those outside of window or band."""
    from ..plans.spec import JoinPred

    d = seconds * 1_000_000
    s, edge = over_window(spark, sf_dir, ["event_id"], [JoinPred("e1", "ts_us", "band", "e2", "ts_us", d), JoinPred("e2", "ts_us", "band", "e3", "ts_us", d)], ["e1", "e2", "e3"], batches, window_s, m)
    rows = s.read()
    ok = (F.least("e1__ts_us", "e2__ts_us", "e3__ts_us") >= edge) & (F.abs(F.col("e1__ts_us") - F.col("e2__ts_us")) < d) & (F.abs(F.col("e2__ts_us") - F.col("e3__ts_us")) < d)
    return spark.createDataFrame([(s.size, rows.count(), rows.where(~ok).count())], "join_size long, sampled long, outside long")
