"""How stored datasets grow and go stale."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def stale_share(files: DataFrame, today: str, days: int = 250) -> DataFrame:
    """files (size, last_access): shares of files and bytes that nobody read for more than `days` days."""
    old = F.datediff(F.lit(today).cast("date"), F.to_date("last_access")) > days
    out = files.agg(F.count("*").alias("files"), F.count_if(old).alias("stale_files"), F.sum("size").cast("double").alias("bytes"), F.sum(F.when(old, F.col("size")).otherwise(F.lit(0).cast("decimal(18,2)"))).cast("double").alias("stale_bytes"))
    return out.withColumn("file_share", F.round(F.col("stale_files") / F.col("files"), 6)).withColumn("byte_share", F.round(F.col("stale_bytes") / F.col("bytes"), 6))


def live_storage(writes: DataFrame, keys: list[str], order: list[str]) -> DataFrame:
    """writes (keys, order, day, size): bytes alive after each day, when a write replaces what its path held."""
    change = F.col("size") - F.coalesce(F.lag("size").over(Window.partitionBy(*keys).orderBy(*order)), F.lit(0).cast("decimal(18,2)"))
    daily = writes.withColumn("change", change).groupBy("day").agg(F.sum("change").alias("change"))
    # a row for each day: small however many writes
    return daily.select("day", F.sum("change").over(Window.orderBy("day")).cast("double").alias("live_bytes"))


def project_unreferenced(curve: DataFrame, by: str, horizon_days: int = 730, stale: float = 0.5) -> DataFrame:
    """curve (by, day_no, live): a line through each curve, carried on to the horizon; the stale share of its growth is
    what nobody will refer to."""
    fit = curve.groupBy(by).agg(F.regr_slope("live", "day_no").alias("slope"))
    return fit.select(by, F.round(F.col("slope") * horizon_days * stale, 4).alias("unreferenced"))
