"""Log studies on a job log and a write log made from the star schema, and the housekeeping of a populated cache."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rederive import policy
from rederive.analysis import joblog, storage
from rederive.plans.match import Segment, choose_disjoint
from rederive.storage import private_root
from rederive.workloads.common import table

TODAY = "2001-08-01"


def jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    o, c = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")
    return o.join(c, F.col("o_custkey") == F.col("c_custkey")).select(F.col("o_orderkey").alias("job_id"), F.col("c_nationkey").alias("cluster"), F.col("o_custkey").alias("user_id"), F.col("o_orderpriority").alias("program"), F.col("o_orderdate").alias("submitted"))


def stages(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity", "l_discount", "l_tax")
    return x.select(F.col("l_orderkey").alias("job_id"), F.row_number().over(w).alias("step"), F.col("p_type").alias("op"), (F.first("l_suppkey").over(w) % 10).alias("input_id"), F.col("l_extendedprice").cast("decimal(18,2)").alias("machine_s"), F.col("l_quantity").cast("decimal(18,2)").alias("elapsed_s"))


def hits(spark: SparkSession, sf_dir: str) -> DataFrame:
    return joblog.classify_hits(jobs(spark, sf_dir), stages(spark, sf_dir))


def writes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("o_custkey", "o_orderpriority", "o_orderdate", "o_orderkey", F.to_date("o_orderdate").alias("day"), F.col("o_totalprice").cast("decimal(18,2)").alias("size"), F.col("c_nationkey").alias("cluster"))


def cache_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Entries by customer: uses are orders, machine time their prices, size their lines."""
    lines = table(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.count("*").alias("lines"))
    o = table(spark, sf_dir, "orders").join(lines, "o_orderkey", "left")
    e = o.groupBy(F.col("o_custkey").alias("fp")).agg(F.count("*").alias("uses"), F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("double").alias("machine_s"), F.min("o_orderdate").alias("created"), F.max("o_orderdate").alias("last"), (F.lit(1) + F.coalesce(F.sum("lines"), F.lit(0))).alias("size"))
    return e.select("fp", "size", "uses", "machine_s", F.datediff(F.lit(TODAY).cast("date"), F.to_date("last")).alias("idle_s"), (F.to_date("created") >= F.lit("1995-10-01").cast("date")).alias("leased"))


def segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A hit for each order with lines: from its first month to its last, saving its price."""
    month = lambda c: (F.year(c) - 1995) * 12 + F.month(c) - 1
    o = table(spark, sf_dir, "orders")
    s = table(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.max("l_shipdate").alias("ship"))
    x = o.join(s, "o_orderkey").select(F.col("o_orderkey").alias("k"), month("o_orderdate").alias("a"), month("ship").alias("b"), F.col("o_totalprice").cast("decimal(18,2)").alias("saving"))
    return x.select("k", F.least("a", "b").alias("lo"), (F.greatest("a", "b") + 1).alias("hi"), "saving")


def _best(spark: SparkSession, sf_dir: str):
    # of equal stretches only the best can be chosen (of equal savings the least order): rows bounded by the stretches
    rows = segments(spark, sf_dir).groupBy("lo", "hi").agg(F.max(F.struct("saving", (-F.col("k")).alias("k"))).alias("x")).selectExpr("lo", "hi", "x.saving", "-x.k as k").collect()
    return choose_disjoint([Segment(r["lo"], r["hi"], float(r["saving"]), r["k"]) for r in rows])


def interval_best_saving(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame([(round(_best(spark, sf_dir)[1], 2),)], "saving double")


def interval_chosen(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame([(s.ref, s.lo, s.hi, float(s.saving)) for s in _best(spark, sf_dir)[0]], "k long, lo int, hi int, saving double")


def hit_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matching by joins on the first and the last extent, for more entries than one driver should hold."""
    s = segments(spark, sf_dir)
    extents = spark.range(84).select(F.col("id").cast("int").alias("no"))
    lo = extents.select(F.col("no").alias("lo"))
    last = extents.select((F.col("no") + 1).alias("hi"))
    return s.join(F.broadcast(lo), "lo").join(F.broadcast(last), "hi").where("hi > lo").select("k", "lo", "hi")


def gc_garbage(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Datasets of all customers and 50 without an entry, half of those leased."""
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("dataset_id"), F.lit(0.0).alias("lease_until"))
    extra = spark.range(50).select((-F.col("id") - 1).alias("dataset_id"), F.when(F.col("id") % 2 == 0, 10.0).otherwise(0.0).alias("lease_until"))
    return policy.garbage(c.union(extra), cache_entries(spark, sf_dir).select(F.col("fp").alias("dataset_id")), 5.0).select("dataset_id")


def evicted(spark: SparkSession, sf_dir: str, by: str = "cost_benefit") -> DataFrame:
    e = cache_entries(spark, sf_dir)
    need = e.agg(F.sum("size")).first()[0] * 0.1
    return policy.evict_until(e, need, by).select("fp", "size")


def storage_projection(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = writes(spark, sf_dir).where("day < date'1995-04-01'")
    daily = w.groupBy("cluster", "day").agg(F.sum("size").alias("s"))
    run = F.sum("s").over(Window.partitionBy("cluster").orderBy("day")).cast("double")
    curve = daily.select("cluster", F.datediff("day", F.lit("1995-01-01").cast("date")).cast("double").alias("day_no"), run.alias("live"))
    return storage.project_unreferenced(curve, "cluster")


def joblog_self(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Jobs and stages from an event log in Spark's own format."""
    lines = [
        '{"Event":"SparkListenerJobStart","Job ID":0,"Submission Time":1700000000000,"Stage IDs":[0,1]}',
        *(f'{{"Event":"SparkListenerTaskEnd","Stage ID":{s},"Task Metrics":{{"Executor Run Time":{ms},"Shuffle Write Metrics":{{"Shuffle Bytes Written":{b}}}}}}}' for s, ms, b in ((0, 40, 100), (0, 60, 50), (1, 10, 0))),
    ]
    path = f"{private_root(spark)}/log"
    spark.createDataFrame([(x,) for x in lines], "value string").coalesce(1).write.text(path)
    jobs_, stages_ = joblog.from_event_log(spark, path)
    return jobs_.select("job_id", F.explode("stages").alias("stage_id")).join(stages_, "stage_id").groupBy("job_id").agg(F.sum("machine_ms").alias("machine_ms"), F.sum("shuffle_bytes").alias("shuffle_bytes"))


_JOBS = "jobs as (select o_orderkey as job_id, c_nationkey as cluster, o_custkey as user_id, o_orderpriority as program, o_orderdate as submitted from orders join customer on o_custkey = c_custkey)"
_STAGES = "stages as (select l_orderkey as job_id, row_number() over w as step, p_type as op, first(l_suppkey) over w % 10 as input_id, l_extendedprice::decimal(18,2) as machine_s, l_quantity::decimal(18,2) as elapsed_s from lineitem join part on l_partkey = p_partkey window w as (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice, l_quantity, l_discount, l_tax))"
_HITS = f"with {_JOBS}, {_STAGES}, sigs as (select *, input_id || '>' || string_agg(op, '>') over (partition by job_id order by step) as sig from stages), hits as (select *, row_number() over (partition by cluster, sig order by submitted, job_id) > 1 as hit from sigs join jobs using (job_id))"
_SAVED = "select cluster, coalesce(sum(machine_s) filter (where hit), 0)::double as saved_s, sum(machine_s)::double as all_s from hits group by cluster"
_ENTRIES = f"with lines as (select l_orderkey, count(*) as n from lineitem group by 1), e as (select o_custkey as fp, (1 + coalesce(sum(n), 0))::bigint as size, count(*)::bigint as uses, sum(o_totalprice::decimal(18,2))::double as machine_s, datediff('day', max(o_orderdate)::date, date '{TODAY}')::int as idle_s, min(o_orderdate)::date >= date '1995-10-01' as leased from orders left join lines on l_orderkey = o_orderkey group by 1), r as (select *, case when uses * machine_s > 0 then size::double * idle_s / (uses * machine_s) else 'inf'::double end as ratio from e)"
_EVICT = _ENTRIES + ", x as (select *, sum(size) over (order by {by}, fp rows unbounded preceding) - size as before from r where not leased) select fp, size from x where before < 0.1 * (select sum(size) from e)"
_SEG = "s as (select o_orderkey as k, least((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1, (year(ship) - 1995) * 12 + month(ship) - 1)::int as lo, (greatest((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1, (year(ship) - 1995) * 12 + month(ship) - 1) + 1)::int as hi, o_totalprice::decimal(18,2) as saving from orders join (select l_orderkey, max(l_shipdate) as ship from lineitem group by 1) on l_orderkey = o_orderkey)"
_WRITES = "w as (select o_custkey, o_orderpriority, o_orderdate, o_orderkey, o_orderdate::date as day, o_totalprice::decimal(18,2) as size, c_nationkey as cluster from orders join customer on o_custkey = c_custkey)"
SQL = {
    "fleet_job_hit_share": _HITS + " select cluster, count(*)::bigint as jobs, count(*) filter (where hit)::bigint as hit_jobs, round(hit_jobs / jobs, 6) as share from (select cluster, job_id, bool_or(hit) as hit from hits group by all) group by cluster",
    "fleet_time_saved": _HITS + f" select *, round(saved_s / all_s, 6) as share from ({_SAVED})",
    "fleet_hours_per_day": _HITS + f" select cluster, round(saved_s / 3600 / 2405, 6) as hours_per_day, round(round(saved_s / 3600 / 2405, 6) / 24, 6) as machines from ({_SAVED})",
    "fleet_window_hits": _HITS + ", d as (select *, datediff('day', date '1995-01-01', submitted::date) as day from hits), p as (select distinct cluster, sig, day from d), n as (select *, day - lag(day) over (partition by cluster, sig order by day) <= 7 as near from p) select cluster, count(*)::bigint as hits, count(*) filter (where near)::bigint as window_hits, round(window_hits / hits, 6) as share from d join n using (cluster, sig, day) where hit group by cluster",
    "fleet_debug_saved": f"with {_JOBS}, {_STAGES}, s as (select job_id, list(distinct op) as ops, sum(elapsed_s) as elapsed, min(input_id) as source from stages group by 1), j as (select * from jobs join s using (job_id)), p as (select b.cluster, b.job_id as new_job, b.elapsed from j a join j b on a.cluster = b.cluster and a.user_id = b.user_id and a.program = b.program and a.source = b.source and (b.submitted > a.submitted or (b.submitted = a.submitted and b.job_id > a.job_id)) where len(list_intersect(a.ops, b.ops)) >= 0.8 * len(list_distinct(list_concat(a.ops, b.ops)))), o as (select cluster, new_job, max(elapsed) as e, count(*) as p from p group by all) select cluster, sum(p)::bigint as pairs, count(*)::bigint as jobs, round(sum(e)::double / 3600, 6) as hours from o group by cluster",
    "stale_share_250d": f"with f as (select o_custkey, o_orderpriority, max(o_orderdate) as last, max_by(o_totalprice::decimal(18,2), (o_orderdate, o_orderkey)) as size from orders group by all), x as (select *, datediff('day', last::date, date '{TODAY}') > 250 as old from f) select count(*)::bigint as files, count(*) filter (where old)::bigint as stale_files, sum(size)::double as bytes, coalesce(sum(size) filter (where old), 0)::double as stale_bytes, round(stale_files / files, 6) as file_share, round(stale_bytes / bytes, 6) as byte_share from x",
    "storage_growth": f"with {_WRITES}, c as (select day, size - coalesce(lag(size) over (partition by o_custkey, o_orderpriority order by o_orderdate, o_orderkey), 0) as change from w), d as (select day, sum(change) as change from c group by day) select day, (sum(change) over (order by day))::double as live_bytes from d",
    "storage_projection": f"with {_WRITES}, d as (select cluster, day, sum(size) as s from w where day < date '1995-04-01' group by all), c as (select cluster, datediff('day', date '1995-01-01', day)::double as day_no, (sum(s) over (partition by cluster order by day))::double as live from d) select cluster, case when count(*) > 1 then round(regr_slope(live, day_no) * 730 * 0.5, 4) end as unreferenced from c group by cluster",
    "cb_ratio_rank": _ENTRIES + " select fp, round(ratio, 12) as ratio from r",
    "evict_until": _EVICT.format(by="ratio desc"),
    "evict_lru": _EVICT.format(by="idle_s desc"),
    "evict_lfu": _EVICT.format(by="uses"),
    "evict_size": _EVICT.format(by="size desc"),
    "gc_garbage": "select dataset_id from (select c_custkey as dataset_id, false as leased from customer union all select -i - 1, i % 2 = 0 from range(50) t(i)) where not leased and dataset_id not in (select o_custkey from orders)",
    "joblog_self": "select 0::bigint as job_id, 110::bigint as machine_ms, 150::bigint as shuffle_bytes",
    "interval_best_saving": f"with recursive {_SEG}, best(p, v) as (select 0, [0::decimal(18,2)] union all select p + 1, list_append(v, greatest(v[-1], coalesce((select max(v[lo + 1] + saving) from s where hi = p + 1), 0::decimal(18,2)))) from best where p < 100) select v[-1]::double as saving from best where p = 100",
    "hit_segments": f"with {_SEG} select k, lo, hi from s where lo between 0 and 83 and hi between 1 and 84 and hi > lo",
}
QUERIES = {
    "fleet_job_hit_share": lambda s, d: joblog.job_hit_share(hits(s, d)),
    "fleet_time_saved": lambda s, d: joblog.time_saved(hits(s, d)),
    "fleet_hours_per_day": lambda s, d: joblog.hours_per_day(hits(s, d), 2405),
    "fleet_window_hits": lambda s, d: joblog.window_hits(hits(s, d), 7),
    "fleet_debug_saved": lambda s, d: joblog.debug_saved(joblog.debug_pairs(jobs(s, d), stages(s, d))),
    "stale_share_250d": lambda s, d: storage.stale_share(writes(s, d).groupBy("o_custkey", "o_orderpriority").agg(F.max("o_orderdate").alias("last_access"), F.max_by("size", F.struct("o_orderdate", "o_orderkey")).alias("size")), TODAY),
    "storage_growth": lambda s, d: storage.live_storage(writes(s, d), ["o_custkey", "o_orderpriority"], ["o_orderdate", "o_orderkey"]),
    "storage_projection": storage_projection,
    "cb_ratio_rank": lambda s, d: policy.cb_ratio(cache_entries(s, d)).select("fp", F.round("ratio", 12).alias("ratio")),
    "evict_until": evicted,
    "evict_lru": lambda s, d: evicted(s, d, "lru"),
    "evict_lfu": lambda s, d: evicted(s, d, "lfu"),
    "evict_size": lambda s, d: evicted(s, d, "size"),
    "gc_garbage": gc_garbage,
    "interval_best_saving": interval_best_saving,
    "interval_chosen": interval_chosen,
    "joblog_self": joblog_self,
    "hit_segments": hit_segments,
}
