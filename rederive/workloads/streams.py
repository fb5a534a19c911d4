"""Streaming queries over the daily arrivals of the event table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rederive.service import Rederive
from rederive.sources.streams import Streams
from rederive.storage import private_root
from rederive.streaming import arrivals
from rederive.workloads.common import expect, flow, table

_days: dict[tuple, str] = {}


def _source(spark: SparkSession, sf_dir: str, again: int | None = None, **kw) -> tuple[DataFrame, str]:
    key = spark.sparkContext.applicationId, sf_dir, again
    if key not in _days:
        _days[key] = arrivals.daily_files(spark, table(spark, sf_dir, "events"), private_root(spark), again=again)
    return arrivals.source(spark, _days[key], files_each=10, **kw), private_root(spark)


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, root = _source(spark, sf_dir)
    return arrivals.drain(arrivals.tumble(df, "1 day"), root, "complete")


def stream_tumbling_append(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Closed windows only: the last two days are still open behind a watermark of one day."""
    df, root = _source(spark, sf_dir)
    return arrivals.drain(arrivals.tumble(df, "1 day"), root, "append")


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, root = _source(spark, sf_dir)
    return arrivals.drain(arrivals.slide(df, "7 days", "1 day"), root, "complete")


def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Closed sessions only: those that may still grow behind a watermark of one day are left open."""
    df, root = _source(spark, sf_dir)
    return arrivals.drain(arrivals.sessions(df, "30 minutes"), root, "append").withColumn("began", F.unix_seconds("began"))


def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, root = _source(spark, sf_dir, again=5)
    return arrivals.drain(df.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"), root)


def stream_enrich(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, root = _source(spark, sf_dir)
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    top = pages.agg(F.max("page_id")).first()[0] + 1
    clicks = df.where("event_type = 'click'").select("event_id", (F.col("event_id") % top).alias("page_id"))
    return arrivals.drain(clicks.join(pages, "page_id").select("event_id", "url"), root)


def stream_stream_1h(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, root = _source(spark, sf_dir, watermark=None)
    a = df.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("t0")).withWatermark("t0", "1 day").alias("a")
    b = df.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("t1")).withWatermark("t1", "1 day").alias("b")
    out = a.join(b, F.expr("a.user_id = b.user_id and t1 >= t0 and t1 <= t0 + interval 1 hour")).select("click", "purchase")
    return arrivals.drain(out, root)


def stream_extents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Arrivals become extents; counts by type merge with those of the extents before."""
    df, root = _source(spark, sf_dir)
    ctx = Rederive(spark, root)
    ctx.streams = Streams(spark, root)
    n = arrivals.ingest(ctx, df, "arrived", root)
    counts = flow(ctx, "arrived").agg(["event_type"], n=("count", "*"))
    counts.run({"arrived": (0, n - 1)})
    out = counts.run({"arrived": (0, n)})
    expect(ctx, {"combine", "reuse", "compute"})
    return out


def stream_partials(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each arrival's partial counts are kept as an entry, and a read merges those of all arrivals: the state lies in the
    cache, not in a state store."""
    df, root = _source(spark, sf_dir)
    ctx = Rederive(spark, root)
    ctx.streams = Streams(spark, root)
    n = arrivals.ingest(ctx, df, "arrived", root)
    words = flow(ctx, "arrived").flat_map("explode(split(event_type, '')) as letter").agg(["letter"], n=("count", "*"))
    for i in range(n):
        words.run({"arrived": (i, i + 1)})
    out = words.run({"arrived": (0, n)})
    expect(ctx, {"combine", "reuse"})
    return out


def stream_late_extent(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, root = _source(spark, sf_dir, again=5, watermark=None)
    good, late = arrivals.with_late(df, root)
    return good.withColumn("late", F.lit(False)).union(late.withColumn("late", F.lit(True))).groupBy("late").agg(F.count("*").alias("n"))


def stream_active_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, root = _source(spark, sf_dir, watermark=None)
    out = arrivals.drain(arrivals.active_users(df), root, "update")
    return out.groupBy("user_id").agg(F.max("clicks").alias("clicks"), F.max("last_click").alias("last_click"))


_EV = "select cast(ts as date) as day, event_type, count(*) as n from events"
SQL = {
    "stream_tumbling": f"{_EV} group by all",
    "stream_tumbling_append": f"{_EV} where ts < (select max(ts) - interval 1 day from events)::date group by all",
    "stream_sliding": "select (cast(ts as date) - i::int)::date as day, event_type, count(*) as n from events, range(7) r(i) group by all",
    "stream_session": """
        with marked as (
            select user_id, ts, coalesce(ts > lag(ts) over w + interval 30 minutes, true)::int as opens
            from events where ts is not null window w as (partition by user_id order by ts)),
        numbered as (select user_id, ts, sum(opens) over (partition by user_id order by ts) as session from marked)
        select user_id, floor(epoch(min(ts)))::bigint as began, count(*) as n from numbered group by user_id, session
        having max(ts) + interval 30 minutes <= (select max(ts) - interval 1 day from events)""",
    "stream_dedup": "select event_id, event_type from events",
    "stream_enrich": "select event_id, url from events join pages on page_id = event_id % ((select max(page_id) from pages) + 1) where event_type = 'click'",
    "stream_stream_1h": "select a.event_id as click, b.event_id as purchase from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts between a.ts and a.ts + interval 1 hour",
    "stream_extents": "select event_type, count(*) as n from events group by event_type",
    "stream_partials": "select letter, count(*) as n from (select unnest(string_split(event_type, '')) as letter from events) group by letter",
    "stream_late_extent": "select false as late, count(*) as n from events union all select true, count(*) from events where ts::date = date '2024-01-06'",
    "stream_active_users": "select user_id, count(*) as clicks, floor(epoch(max(ts)))::bigint as last_click from events where event_type = 'click' group by user_id",
}
QUERIES = {k: globals()[k] for k in SQL}
