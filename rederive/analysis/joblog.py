"""Studies of a fleet's job log: which stages earlier jobs had computed already, and what that would have saved."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window


def signatures(stages: DataFrame) -> DataFrame:
    """stages (job_id, step, op, input_id, ...) with sig: the input and all operators up to the step, i.e. the path from
    the root of the job's graph."""
    w = Window.partitionBy("job_id").orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    return stages.withColumn("sig", F.concat_ws(">", F.col("input_id").cast("string"), F.collect_list("op").over(w)))


def classify_hits(jobs: DataFrame, stages: DataFrame) -> DataFrame:
    """A row for each stage with hit: an earlier job of the cluster (by submission, then id) ran the same path.

    The first job of each path is an aggregate and a join, not a window over the path, since popular paths are hot."""
    s = signatures(stages).join(jobs, "job_id")
    # the least (submission, id), in two steps of plain minima that hash aggregates can take
    first = s.groupBy("cluster", "sig").agg(F.min("submitted").alias("t"))
    ties = s.join(first, ["cluster", "sig"]).where("submitted = t").groupBy("cluster", "sig").agg(F.min("t").alias("t"), F.min("job_id").alias("j"))
    return s.join(ties, ["cluster", "sig"]).withColumn("hit", (F.col("submitted") > F.col("t")) | (F.col("job_id") > F.col("j"))).drop("t", "j")


def job_hit_share(hits: DataFrame) -> DataFrame:
    per_job = hits.groupBy("cluster", "job_id").agg(F.bool_or("hit").alias("hit"))
    return per_job.groupBy("cluster").agg(F.count("*").alias("jobs"), F.count_if("hit").alias("hit_jobs")).withColumn("share", F.round(F.col("hit_jobs") / F.col("jobs"), 6))


def time_saved(hits: DataFrame) -> DataFrame:
    m = F.col("machine_s")
    saved = F.sum(F.when(F.col("hit"), m).otherwise(F.lit(0).cast("decimal(18,2)")))
    return hits.groupBy("cluster").agg(saved.cast("double").alias("saved_s"), F.sum(m).cast("double").alias("all_s")).withColumn("share", F.round(F.col("saved_s") / F.col("all_s"), 6))


def hours_per_day(hits: DataFrame, days: int) -> DataFrame:
    out = time_saved(hits).select("cluster", F.round(F.col("saved_s") / 3600 / days, 6).alias("hours_per_day"))
    return out.withColumn("machines", F.round(F.col("hours_per_day") / 24, 6))


def window_hits(hits: DataFrame, width: int) -> DataFrame:
    """Of the hits, those whose path an earlier job ran within the `width` days before: programs that slide."""
    day = hits.withColumn("day", F.datediff(F.to_date("submitted"), F.lit("1995-01-01").cast("date")))
    days = day.select("cluster", "sig", "day").distinct()
    w = Window.partitionBy("cluster", "sig").orderBy("day")
    near = days.withColumn("prev", F.lag("day").over(w)).where(F.col("day") - F.col("prev") <= width).select("cluster", "sig", "day", F.lit(True).alias("near"))
    out = day.where("hit").join(near, ["cluster", "sig", "day"], "left")
    return out.groupBy("cluster").agg(F.count("*").alias("hits"), F.count_if(F.coalesce("near", F.lit(False))).alias("window_hits")).withColumn("share", F.round(F.col("window_hits") / F.col("hits"), 6))


def debug_pairs(jobs: DataFrame, stages: DataFrame, similarity: float = 0.8) -> DataFrame:
    """Jobs that a user ran again, almost the same, on the same source to the same target: the sets of operators overlap
    to `similarity` or more; saved: the older's elapsed time that the newer one would have kept."""
    s = stages.groupBy("job_id").agg(F.collect_set("op").alias("ops"), F.sum("elapsed_s").alias("elapsed"), F.min("input_id").alias("source"))
    j = jobs.join(s, "job_id")
    a = j.select("cluster", "user_id", "program", "source", F.col("job_id").alias("old_job"), F.col("submitted").alias("t0"), F.col("ops").alias("ops0"))
    b = j.select("cluster", "user_id", "program", "source", F.col("job_id").alias("new_job"), F.col("submitted").alias("t1"), F.col("ops").alias("ops1"), "elapsed")
    pairs = a.join(b, ["cluster", "user_id", "program", "source"]).where((F.col("t1") > F.col("t0")) | ((F.col("t1") == F.col("t0")) & (F.col("new_job") > F.col("old_job"))))
    same = F.size(F.array_intersect("ops0", "ops1")) >= similarity * F.size(F.array_union("ops0", "ops1"))
    return pairs.where(same).select("cluster", "old_job", "new_job", "elapsed")


def debug_saved(pairs: DataFrame) -> DataFrame:
    """Elapsed hours saved in each cluster: a newer job saves once, however many older ones it resembles."""
    once = pairs.groupBy("cluster", "new_job").agg(F.max("elapsed").alias("e"), F.count("*").alias("p"))
    return once.groupBy("cluster").agg(F.sum("p").alias("pairs"), F.count("*").alias("jobs"), F.round(F.sum("e").cast("double") / 3600, 6).alias("hours"))


def from_event_log(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """Jobs (job_id, submitted, stages) and stages (stage_id, name, machine_ms, shuffle_bytes) of a Spark event log."""
    log = spark.read.text(path)
    kind = F.get_json_object("value", "$.Event")
    job = T.StructType.fromDDL("`Job ID` long, `Submission Time` long, `Stage IDs` array<long>")
    jobs = log.where(kind == "SparkListenerJobStart").select(F.from_json("value", job).alias("j")).select(F.col("j.Job ID").alias("job_id"), F.timestamp_millis("j.Submission Time").alias("submitted"), F.col("j.Stage IDs").alias("stages"))
    task = T.StructType.fromDDL("`Stage ID` long, `Task Metrics` struct<`Executor Run Time`: long, `Shuffle Write Metrics`: struct<`Shuffle Bytes Written`: long>>")
    tasks = log.where(kind == "SparkListenerTaskEnd").select(F.from_json("value", task).alias("t"))
    stages = tasks.groupBy(F.col("t.Stage ID").alias("stage_id")).agg(F.sum("t.Task Metrics.Executor Run Time").alias("machine_ms"), F.sum("t.Task Metrics.Shuffle Write Metrics.Shuffle Bytes Written").alias("shuffle_bytes"))
    return jobs, stages
