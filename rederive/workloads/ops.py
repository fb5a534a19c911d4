"""One query for each operator and function family, most of them as SQL through Catalyst, with the SQL for the oracle."""

from __future__ import annotations

import re

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rederive.frontend import Frontend
from rederive.functions import udf as user
from rederive.operators import joins, layout
from rederive.plans.combine import merge_groups_sorted, merge_sorted
from rederive.plans.compile import positions
from rederive.policy import InsertPolicy
from rederive.service import Rederive
from rederive.sources.streams import Streams, fingerprint_files
from rederive.storage import private_root
from rederive.workloads.common import context, expect, flow, table

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()

#: name -> SQL that Spark and the oracle read alike.
SAME = {
    "scan_lineitem": "select l_orderkey, l_linenumber, l_quantity from lineitem",
    "project_rename": "select o_orderkey as id, o_custkey as customer, o_totalprice as price from orders",
    "project_case": "select o_orderkey, case when o_totalprice > 200000 then 'large' when o_totalprice > 100000 then 'middle' else 'small' end as class, coalesce(nullif(o_orderstatus, 'F'), 'none') as status from orders",
    "project_casts": "select o_orderkey, cast(floor(o_totalprice) as bigint) as price, cast(o_orderdate as date) as day, cast(o_custkey as string) as customer from orders",
    "filter_shipdate": "select l_orderkey, l_linenumber, l_partkey from lineitem where l_shipdate < timestamp '1996-01-01 00:00:00'",
    "filter_in_like": "select p_partkey from part where p_size in (1, 7, 30) or p_type like '%A%' or p_size between 40 and 42",
    "filter_above_avg": "select o_orderkey from orders where o_totalprice > (select avg(o_totalprice) from orders)",
    "filter_exists": "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 300000)",
    "join_orders_customer": "select o_orderkey, c_name from orders join customer on o_custkey = c_custkey",
    "join_lineitem_orders": "select l_orderkey, l_linenumber, l_partkey, o_custkey from lineitem join orders on l_orderkey = o_orderkey",
    "join_nation_region": "select n_name, r_name from nation join region on n_regionkey = r_regionkey",
    "join_price_theta": "select a.n_name as a, b.n_name as b from nation a join nation b on a.n_nationkey < b.n_nationkey and a.n_regionkey <> b.n_regionkey",
    "left_orders_lines": "select o_orderkey, l_partkey from orders left join lineitem on l_orderkey = o_orderkey",
    "right_lines_parts": "select p_partkey, l_orderkey from lineitem right join part on l_partkey = p_partkey",
    "semi_docs_labeled": "select doc_id, lang from documents where doc_id in (select doc_id from labels)",
    "anti_docs_unlabeled": "select doc_id, lang from documents where not exists (select 1 from labels where labels.doc_id = documents.doc_id)",
    "anti_not_in": "select c_custkey from customer where c_custkey not in (select o_custkey from orders)",
    "cross_regions": "select a.r_name as a, b.r_name as b from region a cross join region b",
    "lateral_top_line": "select o_orderkey, price from orders, lateral (select max(l_extendedprice) as price from lineitem where l_orderkey = o_orderkey) t where o_orderkey < 200",
    "agg_scalar": "select count(*) as n, cast(sum(cast(l_quantity as decimal(18,2))) as double) as q, min(l_tax) as lo, max(l_tax) as hi from lineitem",
    "agg_basic_by_type": "select event_type, count(*) as n, cast(sum(cast(value as decimal(18,2))) as double) as s, min(value) as lo, max(value) as hi, round(avg(value), 6) as mean from events group by event_type",
    "agg_having": "select o_custkey, count(*) as n from orders group by o_custkey having count(*) > 15",
    "agg_bool": "select event_type, bool_and(value > 0) as all_positive, bool_or(value > 90) as some_large, bit_xor(user_id) as x from events group by event_type",
    "agg_percentile": "select event_type, round(median(value), 6) as med from events group by event_type",
    "agg_filtered": "select l_returnflag, count(*) filter (where l_discount > 0.05) as n, count(*) as all_n from lineitem group by l_returnflag",
    "agg_distinct_users": "select event_type, count(distinct user_id) as users from events group by event_type",
    "win_rank_orders": "select o_orderkey, rank() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as r, dense_rank() over (partition by o_custkey order by o_orderdate) as d from orders",
    "win_ntile": "select o_orderkey, ntile(4) over (partition by o_custkey order by o_orderkey) as q, round(percent_rank() over (partition by o_custkey order by o_orderkey), 6) as p, round(cume_dist() over (partition by o_custkey order by o_orderkey), 6) as c from orders",
    "win_lag_gap": "select o_orderkey, lag(o_orderkey) over w as prev, lead(o_orderkey) over w as next from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey)",
    "win_first_last": "select o_orderkey, first_value(o_orderkey) over w as f, last_value(o_orderkey) over w as l, nth_value(o_orderkey, 2) over w as n from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and unbounded following)",
    "win_running_total": "select o_orderkey, cast(sum(cast(o_totalprice as decimal(18,2))) over (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and current row) as double) as total from orders",
    "win_moving_avg": "select event_id, count(*) over (partition by user_id order by event_id rows between 2 preceding and current row) as n, cast(sum(cast(value as decimal(18,2))) over (partition by user_id order by event_id rows between 2 preceding and current row) as double) as s from events",
    "win_share_of_total": "select o_orderkey, round(o_totalprice / sum(o_totalprice) over (partition by o_custkey), 9) as share from orders",
    "topk_orders": "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 25",
    "limit_offset": "select o_orderkey from orders order by o_orderkey limit 20 offset 40",
    "set_union_all": "select n_nationkey as k from nation union all select r_regionkey from region",
    "set_union": "select l_returnflag as x from lineitem union select o_orderstatus from orders",
    "set_intersect": "select l_partkey as k from lineitem intersect select p_partkey from part where p_size < 10",
    "set_except": "select c_custkey as k from customer except select o_custkey from orders",
    "fn_math_price": "select l_orderkey, l_linenumber, l_partkey, round(sqrt(l_extendedprice), 6) as r, floor(l_extendedprice) as f, ceil(l_extendedprice) as c, round(ln(l_extendedprice), 6) as l, abs(l_discount - 0.05) as a, greatest(l_tax, l_discount) as g, sign(l_discount - 0.05) as s from lineitem",
    "fn_string_parts": "select p_partkey, upper(p_name) as u, lower(p_brand) as l, length(p_name) as n, substring(p_name, 1, 5) as head, replace(p_name, 'a', 'b') as r, reverse(p_brand) as v, lpad(p_brand, 12, '*') as p, levenshtein(p_brand, p_type) as d, trim(p_type) as t from part",
    "values_small": "select * from (values (1, 'a'), (2, 'b'), (3, null)) as t(k, v)",
    "agg_pricing_summary": "select l_returnflag, l_linestatus, cast(sum(cast(l_quantity as decimal(18,2))) as double) as sum_qty, cast(sum(cast(l_extendedprice as decimal(18,2)) * (1 - cast(l_discount as decimal(18,2)))) as double) as sum_disc, count(*) as n from lineitem where l_shipdate <= timestamp '2000-09-02 00:00:00' group by l_returnflag, l_linestatus",
}
#: name -> (Spark's SQL, the oracle's).
PAIRS = {
    "filter_regex": ("select p_partkey from part where p_name rlike '^[a-m].*[0-9]'", "select p_partkey from part where regexp_matches(p_name, '^[a-m].*[0-9]')"),
    "filter_array": ("select vec_id from embeddings where exists(embedding, x -> x > 0.35) and size(embedding) = 64", "select vec_id from embeddings where len(list_filter(embedding, lambda x: x > 0.35)) > 0 and len(embedding) = 64"),
    "agg_stats_merge": ("select l_returnflag, round(var_samp(l_quantity), 6) as v, round(stddev_samp(l_quantity), 6) as s, round(corr(l_quantity, l_discount), 6) as c from lineitem group by l_returnflag",) * 2,
    "agg_collect_sets": ("select event_type, concat_ws(',', sort_array(collect_set(user_id % 10))) as users from events group by event_type", "select event_type, array_to_string(list_sort(list(distinct user_id % 10)), ',') as users from events group by event_type"),
    "agg_argmax": ("select o_custkey, max_by(o_orderkey, struct(o_totalprice, o_orderkey)) as best from orders group by o_custkey", "select o_custkey, arg_max(o_orderkey, (o_totalprice, o_orderkey)) as best from orders group by o_custkey"),
    "group_event_values": ("select event_type, concat_ws(',', slice(array_sort(collect_list(event_id)), 1, 5)) as first5 from events group by event_type", "select event_type, array_to_string(list_sort(list(event_id))[1:5], ',') as first5 from events group by event_type"),
    "win_range_3d": ("select day, user_id, count(*) over (partition by user_id order by datediff(day, date'2024-01-01') range between 2 preceding and current row) as n from (select distinct date(ts) as day, user_id from events)", "select day, user_id, count(*) over (partition by user_id order by datediff('day', date '2024-01-01', day) range between 2 preceding and current row) as n from (select distinct ts::date as day, user_id from events)"),
    "set_intersect_all": ("select l_partkey as k from lineitem intersect all select l_suppkey from lineitem",) * 2,
    "set_except_all": ("select l_partkey as k from lineitem except all select p_partkey from part",) * 2,
    "fn_string_docs": ("select doc_id, size(split(text, ' ')) as parts, instr(text, 'the') as at, concat_ws('-', lang, source) as tag, initcap(lang) as cap, translate(lang, 'en', 'xy') as tr, regexp_replace(lang, '[aeiou]', '_') as v, length(trim(text)) as n from documents", "select doc_id, len(string_split(text, ' ')) as parts, instr(text, 'the') as at, concat_ws('-', lang, source) as tag, upper(lang[1]) || lower(lang[2:]) as cap, translate(lang, 'en', 'xy') as tr, regexp_replace(lang, '[aeiou]', '_', 'g') as v, length(trim(text)) as n from documents"),
    "fn_url_parts": ("select page_id, parse_url(url, 'HOST') as host, parse_url(url, 'PATH') as path from pages", "select page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) as host, regexp_extract(url, '^https?://[^/?#]+(/[^?#]*)', 1) as path from pages"),
    "fn_html_title": ("select page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) as title from pages",) * 2,
    "fn_dates_orders": ("select o_orderkey, year(o_orderdate) as y, quarter(o_orderdate) as q, month(o_orderdate) as m, dayofweek(o_orderdate) - 1 as w, date_add(date(o_orderdate), 30) as later, datediff(date'2001-08-01', date(o_orderdate)) as age, date(date_trunc('month', o_orderdate)) as mon from orders", "select o_orderkey, year(o_orderdate) as y, quarter(o_orderdate) as q, month(o_orderdate) as m, dayofweek(o_orderdate) as w, (o_orderdate::date + 30)::date as later, datediff('day', o_orderdate::date, date '2001-08-01') as age, date_trunc('month', o_orderdate)::date as mon from orders"),
    "fn_time_events": ("select event_id, hour(ts) as h, minute(ts) as m, unix_seconds(cast(ts as timestamp)) as u from events", "select event_id, hour(ts) as h, minute(ts) as m, floor(epoch(ts))::bigint as u from events"),
    "fn_hash_md5": ("select doc_id, md5(text) as m, sha2(text, 256) as s from documents", "select doc_id, md5(text) as m, sha256(text) as s from documents"),
    "fn_array_vectors": ("select vec_id, size(embedding) as n, round(aggregate(transform(embedding, x -> cast(x as double) * x), 0d, (a, x) -> a + x), 6) as norm2, size(filter(embedding, x -> x > 0)) as positive from embeddings", "select vec_id, len(embedding) as n, round(list_sum(list_transform(embedding, lambda x: x::double * x::double)), 6) as norm2, len(list_filter(embedding, lambda x: x > 0)) as positive from embeddings"),
    "fn_array_words": ("select doc_id, size(array_distinct(split(text, ' '))) as n, size(array_intersect(split(text, ' '), array('the', 'of', 'and'))) as common from documents", "select doc_id, len(list_distinct(string_split(text, ' '))) as n, len(list_intersect(list_distinct(string_split(text, ' ')), ['the', 'of', 'and'])) as common from documents"),
    "fn_map_event_counts": ("select user_id, explode(map_filter(map_from_entries(collect_list(struct(event_type, n))), (k, v) -> v > 1)) as (event_type, n) from (select user_id, event_type, count(*) as n from events group by user_id, event_type) group by user_id", "select user_id, event_type, count(*) as n from events group by all having count(*) > 1"),
    "fn_json_props": ("select event_id, cast(get_json_object(props, '$.k') as int) as k, from_json(props, 'k int').k as k2, variant_get(parse_json(props), '$.k', 'int') as k3 from events", "select event_id, (props->>'$.k')::int as k, k as k2, k as k3 from events"),
    "fn_struct_flatten": ("select s.a as a, s.b.c as c from (select named_struct('a', n_name, 'b', named_struct('c', n_regionkey)) as s from nation)", "select n_name as a, n_regionkey as c from nation"),
    "text_lines_docs": ("select count(*) as n, sum(size(split(text, '\n'))) as lines, sum(n_chars) as chars from documents", "select count(*) as n, sum(len(string_split(text, chr(10))))::bigint as lines, sum(n_chars)::bigint as chars from documents"),
    "udtf_tokens": ("select doc_id, count(*) as n from documents lateral view explode(split(text, ' ')) as w group by doc_id", "select doc_id, len(string_split(text, ' '))::bigint as n from documents"),
}


def _views(spark: SparkSession, sf_dir: str, text: str) -> None:
    for t in TABLES:
        if re.search(rf"\b{t}\b", text):
            table(spark, sf_dir, t).createOrReplaceTempView(t)


def _sql(text: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        _views(spark, sf_dir, text)
        return spark.sql(text)

    return run


def sql_front_end(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same statement twice, then one that contains it, through the front end."""
    text = "select o_custkey, count(*) as n from orders where o_totalprice > 1000 group by o_custkey"
    _views(spark, sf_dir, text)
    front = Frontend(Rederive(spark))
    front.sql(text)
    out = front.sql(f"select n, count(*) as customers from ({text}) group by n")
    if front.hits != 1:
        raise AssertionError("the inner statement has a stored result")
    return out


def join_size_band(spark: SparkSession, sf_dir: str) -> DataFrame:
    bands = spark.createDataFrame([(i, i * 5.0, i * 5.0 + 7) for i in range(10)], "band int, lo double, hi double")
    p = table(spark, sf_dir, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"))
    return joins.range_join(p, bands, "size", "lo", "hi", 5.0).select("p_partkey", "band")


def join_click_purchase_1h(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    a = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("t0"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("t1"))
    return joins.interval_join(a, b, ["user_id"], "t0", "t1", 3600).select("click", "purchase")


def asof_view_purchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    a = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("purchase"))
    b = e.where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("view"))
    return joins.asof_join(a, b, ["user_id"], "ts", "view", ["view"]).where("view is not null").select("purchase", "view")


def join_salted(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("k"))
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k"), "c_name")
    return joins.salted(o, c, ["k"], 4).select("o_orderkey", "c_name")


def full_word_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("k"), "n_name")
    b = table(spark, sf_dir, "region").select((F.col("r_regionkey") * 10).alias("k"), "r_name")
    return a.join(b, "k", "full_outer")


def join_aligned_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stored groups in six buckets and an increment dealt alike: only the increment is shuffled."""
    ctx = context(spark, sf_dir, "orders", buckets=6)
    f = flow(ctx, "orders").agg(["o_custkey"], n=("count", "*"))
    n = ctx.streams.count("orders")
    f.run({"orders": (0, n - 9)})
    out = f.run({"orders": (0, n)})
    expect(ctx, {"combine", "reuse", "compute"})
    return out


def agg_sorted(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders")
    parts = [o.where(f"o_orderkey % 3 = {i}").groupBy("o_custkey").agg(F.count("*").alias("n"), F.max("o_orderkey").alias("top")) for i in range(3)]
    return merge_groups_sorted(parts, ["o_custkey"], ["sum(`n`) as `n`", "max(`top`) as `top`"])


def sort_merge_months(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    parts = [o.where(f"o_orderkey % 4 = {i}").orderBy("o_totalprice", "o_orderkey") for i in range(4)]
    return positions(merge_sorted(parts, ["o_totalprice", "o_orderkey"]), ["o_totalprice", "o_orderkey"], "pos").select("o_orderkey", "pos")


def sort_with_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    return positions(table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice"), ["o_totalprice", "o_orderkey"], "pos").select("o_orderkey", "pos")


def _grown(ctx: Rederive, f, stream: str, more: tuple[str, ...] = ()) -> DataFrame:
    """f over all but the last tenth of a stream's extents and then over all of it, from what the first run kept."""
    n = ctx.streams.count(stream)
    others = {x: (0, ctx.streams.count(x)) for x in f.node.inputs() if x != stream and x not in more}
    cut = {x: (0, ctx.streams.count(x) - ctx.streams.count(x) // 10) for x in more}
    keep = [f.node, *f.node.kids]
    ctx.run(f.node, {**others, **cut, stream: (0, n - n // 10)}, place=keep)
    out = ctx.run(f.node, place=keep)
    expect(ctx, {"combine", "reuse"})
    return out


def outer_join_grows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers with their orders as months of orders arrive: customers without any are looked at again."""
    ctx = context(spark, sf_dir, "customer", "orders")
    f = flow(ctx, "customer").select("c_custkey as k").join(flow(ctx, "orders").select("o_custkey as k", "o_orderkey"), ("k",), "left")
    return _grown(ctx, f, "orders")


def full_join_grows(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "customer", "orders")
    f = flow(ctx, "customer").where("c_custkey % 3 <> 0").select("c_custkey as k", "c_name").join(flow(ctx, "orders").select("o_custkey as k", "o_orderkey"), ("k",), "full")
    return _grown(ctx, f, "orders")


def semi_join_grows(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "customer", "orders")
    f = flow(ctx, "customer").select("c_custkey as k").join(flow(ctx, "orders").where("o_totalprice > 300000").select("o_custkey as k"), ("k",), "left_semi")
    return _grown(ctx, f, "orders")


def anti_join_grows(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "customer", "orders")
    f = flow(ctx, "customer").select("c_custkey as k").join(flow(ctx, "orders").where("o_totalprice > 100000").select("o_custkey as k"), ("k",), "left_anti")
    return _grown(ctx, f, "orders")


def group_join_grows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each customer with the number of its orders: the groups of orders merge, then meet the customers."""
    ctx = context(spark, sf_dir, "customer", "orders")
    f = flow(ctx, "customer").select("c_custkey as o_custkey").group_join(flow(ctx, "orders"), ["o_custkey"], n=("count", "*"))
    return _grown(ctx, f, "orders")


def _cubed(how: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ctx = context(spark, sf_dir, "lineitem")
        keys, f = ["l_returnflag", "l_linestatus"], flow(ctx, "lineitem")
        f = f.grouping_sets([keys[:1], keys[1:], []], n=("count", "*")) if how == "sets" else getattr(f, how)(keys, n=("count", "*"))
        return _grown(ctx, f, "lineitem")

    return run


def agg_pivot_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "events")
    f = flow(ctx, "events").select("to_date(ts) as day", "event_type").pivot(["day"], "event_type", ["click", "view", "purchase"], ("count", "*"))
    return _grown(ctx, f, "events")


def set_intersect_grows(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "lineitem")
    li = flow(ctx, "lineitem")
    return _grown(ctx, li.select("l_partkey as k").intersect(li.select("l_suppkey as k")), "lineitem")


def reduce_touched(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An opaque reducer over customers' orders: only customers with new orders are reduced again."""
    ctx = context(spark, sf_dir, "orders")
    f = flow(ctx, "orders").select("o_custkey", "o_orderkey").reduce(["o_custkey"], widest_gap, "o_custkey long, gap long")
    n = ctx.streams.count("orders")
    f.run({"orders": (0, n - 3)})
    out = f.run()
    expect(ctx, {"touched", "reuse"})
    return out


def widest_gap(pdf: pd.DataFrame) -> pd.DataFrame:
    k = sorted(pdf["o_orderkey"])
    return pd.DataFrame({"o_custkey": [pdf["o_custkey"].iloc[0]], "gap": [max((b - a for a, b in zip(k, k[1:], strict=False)), default=0)]})


def null_swap_streams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two streams whose rows hold the same values in other columns, nulls in between: neither answers for the other."""
    ctx = context(spark, sf_dir, "events")
    ev = table(spark, sf_dir, "events").where("user_id is not null")
    none, out = "cast(null as bigint)", None
    for name, x, y in (("x_null", none, "user_id"), ("y_null", "user_id", none)):
        own = Streams(spark, private_root(spark))
        own.create(name, ev.selectExpr(f"{x} as x", f"{y} as y"), "0")
        ctx.streams = own
        row = flow(ctx, name).agg([], sx=("sum", "x"), sy=("sum", "y")).select(f"'{name}' as stream", "sx", "sy").run()
        if ctx.last.reused():
            raise AssertionError("other contents must not be a hit")
        out = row if out is None else out.unionByName(row)
    return out


def udf_same_name(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Functions of one name and other code through the front end."""
    front, out = Frontend(Rederive(spark)), None
    for times in (2, 3):
        scale = F.udf(lambda x, times=times: x * times, "bigint")
        row = front.run(table(spark, sf_dir, "part").select("p_partkey", scale("p_partkey").alias("t")))
        if front.hits:
            raise AssertionError("other code must not be a hit")
        out = row if out is None else out.union(row)
    return out


def policy_adaptive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Without free space a prefix is kept once it was asked for often enough, not before."""
    ctx = context(spark, sf_dir, "events", insert=InsertPolicy(theta_lookups=2, theta_benefit=0), capacity=1)
    f = flow(ctx, "events").agg(["event_type"], n=("count", "*"))
    n, kept = ctx.streams.count("events"), []
    flow(ctx, "events").select("event_id").run({"events": (0, 1)})  # fills what space there is
    for i in range(5):
        out = f.run({"events": (0, n - 4 + i)})
        kept.append(any(e["op"] == "state" for e in ctx.entries()))
    if kept[0] or not kept[-1]:
        raise AssertionError(f"kept after each request: {kept}")
    expect(ctx, {"combine", "reuse"})
    return out


def policy_two_clients(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two drivers of one service: what one asked for and stored counts for the other."""
    a = context(spark, sf_dir, "events")
    b = context(spark, sf_dir, "events", root=a.root)
    f = lambda ctx: flow(ctx, "events").agg(["event_type"], n=("count", "*"))
    n = a.streams.count("events")
    f(a).run({"events": (0, n - 2)})
    out = f(b).run({"events": (0, n)})
    if b.lookups[b.program(f(b).node)] < 2:
        raise AssertionError("the other client's requests must count")
    expect(b, {"combine", "reuse", "compute"})
    return out


def window_grows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranks within customers as months arrive: only customers with new orders are ranked again."""
    ctx = context(spark, sf_dir, "orders")
    f = flow(ctx, "orders").select("o_custkey", "o_orderkey").window("row_number() over (partition by o_custkey order by o_orderkey) as r", by=["o_custkey"])
    return _grown(ctx, f, "orders")


def bag_intersect_grows(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "lineitem")
    li = flow(ctx, "lineitem")
    return _grown(ctx, li.select("l_partkey as k").intersect(li.select("l_suppkey as k"), all=True), "lineitem")


def zip_extents(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "orders", "customer")
    f = flow(ctx, "orders").select("o_orderkey").zip(flow(ctx, "customer").select("c_custkey"), ["o_orderkey"], ["c_custkey"])
    f.run()
    out = f.run()
    expect(ctx, {"reuse"})
    return out.select("pos", "o_orderkey", "c_custkey")


def counted_both(a: pa.Table, b: pa.Table) -> pa.Table:
    """k, orders, lines for all keys of a bucket at once; a null key matches nothing on the other side."""
    o, li = (t.group_by("k", use_threads=False).aggregate([([], "count_all")]).rename_columns(["k", n]) for t, n in ((a, "orders"), (b, "lines")))
    both = o.join(li, "k", join_type="full outer", use_threads=False)
    return pa.table({"k": both["k"], **{n: both[n].fill_null(0) for n in ("orders", "lines")}})


def cogroup_orders_lines(spark: SparkSession, sf_dir: str, rows_each: int = 1 << 15) -> DataFrame:
    """Both sides meet in buckets of about rows_each rows: a call of the function for each key would take longer than its work."""
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("k"))
    li = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("k"))
    bucket = F.pmod(F.xxhash64("k"), F.lit(1 + (o.count() + li.count()) // rows_each))
    return o.groupBy(bucket).cogroup(li.groupBy(bucket)).applyInArrow(counted_both, "k long, orders long, lines long")


def agg_hll_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "events")
    f = flow(ctx, "events").agg(["event_type"], users=("approx_distinct", "user_id"))
    f.run({"events": (0, 20)})
    out = f.run({"events": (0, 30)})
    expect(ctx, {"combine", "reuse"})
    return out


def agg_merged_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Averages, variances, sets and best-of over two stretches of days, merged from their states."""
    ctx = context(spark, sf_dir, "events")
    v = "cast(value as decimal(18,2))"
    f = flow(ctx, "events").agg(["event_type"], mean=("avg", v), var=("var_samp", v), users=("count_distinct", "user_id"), flag=("bool_or", "value > 95"), x=("bit_xor", "user_id"))
    f = f.select("event_type", "round(mean, 6) as mean", "round(var, 6) as var", "users", "flag", "x")
    f.run({"events": (0, 12)})
    out = f.run({"events": (0, 30)})
    expect(ctx, {"combine", "reuse"})
    return out


def udf_scalar(spark: SparkSession, sf_dir: str) -> DataFrame:
    @user.udf("bigint")
    def vowels(s: str) -> int:
        return sum(s.count(x) for x in "aeiou") if s else 0

    return table(spark, sf_dir, "part").select("p_partkey", vowels("p_name").alias("v"))


def udf_pandas(spark: SparkSession, sf_dir: str) -> DataFrame:
    @user.vudf("bigint")
    def length(s: pd.Series) -> pd.Series:
        return s.str.len()

    return table(spark, sf_dir, "part").select("p_partkey", length("p_name").alias("n"))


def udf_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    spark.udf.register("twice", lambda x: x * 2, "bigint")
    return table(spark, sf_dir, "part").selectExpr("p_partkey", "twice(p_partkey) as t")


def udaf_decomposed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The range of prices of each customer, by a reducer that is split and checked on samples."""
    r = user.Reducer(init=lambda: [float("inf"), float("-inf")], accumulate=lambda s, x: [min(s[0], x), max(s[1], x)], merge=lambda a, b: [min(a[0], b[0]), max(a[1], b[1])], finish=lambda s: round(s[1] - s[0], 2), state="array<double>")
    if not r.holds([3.0, 1.0, 7.0]):
        raise AssertionError("the reducer depends on order or grouping")
    return user.reduce_groups(table(spark, sf_dir, "orders"), ["o_custkey"], "o_totalprice", r, "spread")


def udaf_opaque_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    def gap(pdf: pd.DataFrame) -> pd.DataFrame:
        k = sorted(pdf["o_orderkey"])
        return pd.DataFrame({"o_custkey": [pdf["o_custkey"].iloc[0]], "gap": [max((b - a for a, b in zip(k, k[1:], strict=False)), default=0)]})

    return table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey").groupBy("o_custkey").applyInPandas(gap, "o_custkey long, gap long")


def apply_homomorphic(spark: SparkSession, sf_dir: str) -> DataFrame:
    def shout(batches):
        for b in batches:
            b["event_type"] = b["event_type"].str.upper()
            yield b[["event_id", "event_type"]]

    ctx = context(spark, sf_dir, "events")
    f = flow(ctx, "events").apply(shout, "event_id long, event_type string", homomorphic=True)
    f.run({"events": (0, 10)})
    out = f.run()
    expect(ctx, {"combine", "reuse", "compute"})
    return out


def apply_barrier(spark: SparkSession, sf_dir: str) -> DataFrame:
    def count(batches):
        yield pd.DataFrame({"n": [sum(len(b) for b in batches)]})

    ctx = context(spark, sf_dir, "events")
    return flow(ctx, "events").apply(count, "n long").agg([], n=("sum", "n")).run()


def save_and_open(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "events")
    ctx.save_as(flow(ctx, "events").agg(["event_type"], n=("count", "*")).node, "types")
    return ctx.open("types")


def _roundtrip(fmt: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        path = f"{private_root(spark)}/{fmt}"
        df = table(spark, sf_dir, "customer")
        df.write.option("header", "true").format(fmt).save(path)
        return spark.read.schema(df.schema).option("header", "true").format(fmt).load(path)

    return run


def binary_file_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    files = spark.read.format("binaryFile").load(f"{sf_dir}/*.parquet")
    return fingerprint_files(files).select(F.regexp_extract("path", "([^/]+)$", 1).alias("name"), "length", "fp")


def sample_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "events")
    return flow(ctx, "events").sample("event_id", 0.1, 7).select("event_id").run()


def repartition_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").repartition(5, "o_custkey").groupBy(F.spark_partition_id().alias("part")).count()


def layout_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = layout.write_layout(table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey"), private_root(spark), ["o_custkey"], 4)
    return out.groupBy("o_custkey").agg(F.count("*").alias("n"))


def export_csv(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, df = f"{private_root(spark)}/out", table(spark, sf_dir, "customer")
    df.write.csv(path)
    return spark.read.schema(df.schema).csv(path)


def fn_hash_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select("o_orderkey", F.xxhash64("*").alias("h"), F.crc32(F.col("o_orderpriority").cast("binary")).alias("c"))


_BOTH = {k: globals()[k] for k in "sql_front_end join_size_band join_click_purchase_1h asof_view_purchase join_salted full_word_sets join_aligned_groups agg_sorted sort_merge_months outer_join_grows window_grows bag_intersect_grows zip_extents cogroup_orders_lines agg_merged_measures udf_scalar udf_pandas udf_sql udaf_decomposed udaf_opaque_groups apply_homomorphic apply_barrier save_and_open layout_groups full_join_grows semi_join_grows anti_join_grows group_join_grows agg_pivot_types set_intersect_grows reduce_touched null_swap_streams udf_same_name policy_adaptive policy_two_clients sort_with_rank export_csv".split()} | {"agg_cube": _cubed("cube"), "agg_rollup": _cubed("rollup"), "agg_grouping_sets": _cubed("sets")}
_ONLY = {k: globals()[k] for k in "agg_hll_union binary_file_sizes sample_hash repartition_counts fn_hash_rows".split()}
QUERIES = {**{k: _sql(v) for k, v in SAME.items()}, **{k: _sql(v[0]) for k, v in PAIRS.items()}, **_BOTH, **_ONLY, **{f"roundtrip_{x}": _roundtrip(x) for x in ("csv", "json", "orc")}}
SQL = {
    **SAME,
    **{k: v[1] for k, v in PAIRS.items()},
    **{f"roundtrip_{x}": "select * from customer" for x in ("csv", "json", "orc")},
    "agg_cube": "select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)",
    "agg_rollup": "select l_returnflag, l_linestatus, count(*) as n from lineitem group by rollup (l_returnflag, l_linestatus)",
    "agg_grouping_sets": "select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())",
    "sort_with_rank": "select o_orderkey, row_number() over (order by o_totalprice, o_orderkey) as pos from orders",
    "agg_pivot_types": "select cast(ts as date) as day, count(*) filter (where event_type = 'click') as click, count(*) filter (where event_type = 'view') as view, count(*) filter (where event_type = 'purchase') as purchase from events group by 1",
    "full_join_grows": "select coalesce(c_custkey, o_custkey) as k, c_name, o_orderkey from (select * from customer where c_custkey % 3 <> 0) full join orders on o_custkey = c_custkey",
    "semi_join_grows": "select c_custkey as k from customer where c_custkey in (select o_custkey from orders where o_totalprice > 300000)",
    "anti_join_grows": "select c_custkey as k from customer where c_custkey not in (select o_custkey from orders where o_totalprice > 100000)",
    "group_join_grows": "select c_custkey as o_custkey, n from customer left join (select o_custkey, count(*) as n from orders group by 1) on o_custkey = c_custkey",
    "set_intersect_grows": "select l_partkey as k from lineitem intersect select l_suppkey from lineitem",
    "reduce_touched": "select o_custkey, coalesce(max(d), 0) as gap from (select o_custkey, o_orderkey - lag(o_orderkey) over (partition by o_custkey order by o_orderkey) as d from orders) group by o_custkey",
    "null_swap_streams": "select 'x_null' as stream, null::bigint as sx, sum(user_id)::bigint as sy from events union all select 'y_null', sum(user_id)::bigint, null from events",
    "udf_same_name": "select p_partkey, p_partkey * 2 as t from part union all select p_partkey, p_partkey * 3 from part",
    "policy_adaptive": "select event_type, count(*) as n from events group by event_type",
    "policy_two_clients": "select event_type, count(*) as n from events group by event_type",
    "export_csv": "select * from customer",
    "sql_front_end": "select n, count(*) as customers from (select count(*) as n from orders where o_totalprice > 1000 group by o_custkey) group by n",
    "join_size_band": "select p_partkey, band::int as band from part join range(10) r(band) on p_size between band * 5 and band * 5 + 7",
    "join_click_purchase_1h": "select a.event_id as click, b.event_id as purchase from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts between a.ts and a.ts + interval 1 hour",
    "asof_view_purchase": "select purchase, view from (select a.event_id as purchase, (select max((b.ts, b.event_id)) from events b where b.event_type = 'view' and b.user_id = a.user_id and b.ts <= a.ts)[2] as view from events a where a.event_type = 'purchase') where view is not null",
    "join_salted": "select o_orderkey, c_name from orders join customer on o_custkey = c_custkey",
    "full_word_sets": "select coalesce(n_nationkey, r_regionkey * 10) as k, n_name, r_name from nation full join region on n_nationkey = r_regionkey * 10",
    "join_aligned_groups": "select o_custkey, count(*) as n from orders group by o_custkey",
    "layout_groups": "select o_custkey, count(*) as n from orders group by o_custkey",
    "agg_sorted": "select o_custkey, count(*) as n, max(o_orderkey) as top from orders group by o_custkey",
    "sort_merge_months": "select o_orderkey, row_number() over (order by o_totalprice, o_orderkey) as pos from orders",
    "outer_join_grows": "select c_custkey as k, o_orderkey from customer left join orders on o_custkey = c_custkey",
    "window_grows": "select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_orderkey) as r from orders",
    "bag_intersect_grows": "select l_partkey as k from lineitem intersect all select l_suppkey from lineitem",
    "zip_extents": "select pos, o_orderkey, c_custkey from (select o_orderkey, row_number() over (order by o_orderkey) as pos from orders) join (select c_custkey, row_number() over (order by c_custkey) as pos from customer) using (pos)",
    "cogroup_orders_lines": "select k, coalesce(o, 0) as orders, coalesce(l, 0) as lines from (select o_orderkey as k, count(*) as o from orders group by 1) full join (select l_orderkey as k, count(*) as l from lineitem group by 1) using (k)",
    "agg_merged_measures": "select event_type, round(avg(value::decimal(18,2)), 6) as mean, round(var_samp(value), 6) as var, count(distinct user_id) as users, bool_or(value > 95) as flag, bit_xor(user_id) as x from events group by event_type",
    "udf_scalar": "select p_partkey, length(p_name) - length(translate(p_name, 'aeiou', '')) as v from part",
    "udf_pandas": "select p_partkey, length(p_name) as n from part",
    "udf_sql": "select p_partkey, p_partkey * 2 as t from part",
    "udaf_decomposed": "select o_custkey, round(max(o_totalprice) - min(o_totalprice), 2) as spread from orders group by o_custkey",
    "udaf_opaque_groups": "select o_custkey, coalesce(max(d), 0) as gap from (select o_custkey, o_orderkey - lag(o_orderkey) over (partition by o_custkey order by o_orderkey) as d from orders) group by o_custkey",
    "apply_homomorphic": "select event_id, upper(event_type) as event_type from events",
    "apply_barrier": "select count(*) as n from events",
    "save_and_open": "select event_type, count(*) as n from events group by event_type",
}
