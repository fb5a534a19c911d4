"""Arrivals as extents, windows over event time, late data, and per-user state, in Structured Streaming."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rederive.service import Rederive
from rederive.storage import Files


def daily_files(spark: SparkSession, events: DataFrame, root: str, days: int | None = None, again: int | None = None) -> str:
    """One Parquet file a day for all days (or the first `days`), in order of arrival; again: a day that is delivered
    twice.  Event times as timestamps."""
    path = f"{root}/arrivals"
    e = events.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("day"))
    days = days or (e.agg(F.max("day")).first()[0] or 0) + 1
    for d in [*range(days), *([again] if again is not None else [])]:
        e.where(F.col("day") == d).drop("day").coalesce(1).write.mode("append").parquet(path)
    return path


SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double"


def source(spark: SparkSession, path: str, files_each: int = 1, watermark: str | None = "1 day") -> DataFrame:
    out = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_each).parquet(path)
    return out.withWatermark("ts", watermark) if watermark else out


def drain(df: DataFrame, root: str, mode: str = "append", each=None) -> DataFrame:
    """Run a stream over all that is there and return what it put out."""
    spark, run = df.sparkSession, uuid.uuid4().hex
    out = f"{root}/out-{run}"

    def write(batch: DataFrame, no: int) -> None:
        if each:
            batch = each(batch, no)
        # a batch that is run again after a failure writes the same folder
        batch.write.mode("overwrite").parquet(f"{out}/b={no}")

    q = df.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{root}/check-{run}").trigger(availableNow=True).start()
    q.awaitTermination()
    found = Files(spark).list(out)
    if not found:
        return spark.createDataFrame([], df.schema)
    last = f"{out}/b={max(int(p.rsplit('=', 1)[1]) for p in found)}"
    return spark.read.schema(df.schema).parquet(*([last] if mode == "complete" else found))


def tumble(df: DataFrame, width: str) -> DataFrame:
    return df.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.to_date("w.start").alias("day"), "event_type", "n")


def slide(df: DataFrame, width: str, step: str) -> DataFrame:
    return df.groupBy(F.window("ts", width, step).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.to_date("w.start").alias("day"), "event_type", "n")


def sessions(df: DataFrame, gap: str) -> DataFrame:
    return df.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("began"), "n")


def ingest(ctx: Rederive, df: DataFrame, stream: str, root: str) -> int:
    """Each micro-batch becomes an extent of a stream, once: the batch's number is committed with the extent, in one
    manifest, so a batch that is run again after a crash is either there as a whole or added as a whole."""
    run = uuid.uuid4().hex

    def each(batch: DataFrame, no: int) -> None:
        try:
            ctx.streams.manifest(stream)
        except KeyError:
            ctx.streams.create(stream, batch, "0", tag=f"{run}/{no}")
            return
        ctx.streams.append(stream, batch, tag=f"{run}/{no}")

    q = df.writeStream.foreachBatch(each).option("checkpointLocation", f"{root}/check-{run}").trigger(availableNow=True).start()
    q.awaitTermination()
    return ctx.streams.count(stream)


def with_late(df: DataFrame, root: str, days: int = 2) -> tuple[DataFrame, DataFrame]:
    """Rows in time and rows more than `days` behind the newest of the batches before: late ones go to an extent of
    their own, so nothing is lost."""
    spark, newest = df.sparkSession, f"{root}/newest-{uuid.uuid4().hex}"
    files = Files(spark)
    run = uuid.uuid4().hex

    def write(batch: DataFrame, no: int) -> None:
        seen = max((float(files.read(p)) for p in files.list(newest) if int(p.rsplit("/", 1)[1]) < no), default=0.0)
        late = F.unix_seconds("ts") < seen - days * 86400
        batch.where(~late).write.mode("overwrite").parquet(f"{root}/time-{run}/b={no}")
        batch.where(late).write.mode("overwrite").parquet(f"{root}/late-{run}/b={no}")
        top = batch.agg(F.max(F.unix_seconds("ts"))).first()[0]
        files.create(f"{newest}/{no}", str(max(seen, float(top or 0))), overwrite=True)

    q = df.writeStream.foreachBatch(write).option("checkpointLocation", f"{root}/check-{run}").trigger(availableNow=True).start()
    q.awaitTermination()
    read = lambda k: spark.read.schema(SCHEMA).parquet(*files.list(f"{root}/{k}-{run}"))
    return read("time"), read("late")


def active_users(df: DataFrame) -> DataFrame:
    """For each user the last click and the clicks so far, in keyed state; a row for each user and batch with news."""

    def update(key, frames, state):
        n, last = state.get if state.exists else (0, 0)
        for f in frames:
            n += len(f)
            last = max(last, int(f["at"].max()))
        state.update((n, last))
        yield pd.DataFrame({"user_id": [key[0]], "clicks": [n], "last_click": [last]})

    clicks = df.where("event_type = 'click'").select("user_id", F.unix_seconds("ts").alias("at"))
    return clicks.groupBy("user_id").applyInPandasWithState(update, "user_id long, clicks long, last_click long", "n long, last long", "update", "NoTimeout")
