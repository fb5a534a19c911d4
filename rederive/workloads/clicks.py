"""Click logs that grow day by day, and windows that slide over them."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession

from rederive.plans.flow import Flow
from rederive.service import Rederive
from rederive.workloads.common import context, expect, flow

_HOST = "regexp_extract(url, '^https?://([^/?#]+)', 1)"


def relevance_flow(ctx: Rederive, pages: int) -> Flow:
    """The most clicked hosts of each phrase: clicks of each day join the pages, counts merge over days."""
    clicks = flow(ctx, "events").where("event_type = 'click'").select("cast(get_json_object(props, '$.k') as int) as phrase", f"pmod(event_id, {pages}) as page_id")
    hosts = flow(ctx, "pages").select("page_id", f"{_HOST} as host")
    counts = clicks.join(hosts, ("page_id",)).agg(["phrase", "host"], n=("count", "*"))
    return counts.top_per(["phrase"], 5, ["n desc", "host"])


def _n_pages(ctx: Rederive) -> int:
    return ctx.streams.read("pages").agg({"page_id": "max"}).first()[0] + 1


def click_relevance(spark: SparkSession, sf_dir: str, last: int = 30) -> DataFrame:
    ctx = context(spark, sf_dir, "events", "pages")
    f = relevance_flow(ctx, _n_pages(ctx))
    for days in sorted({2, 3, 4, 5, min(last - 1, 12), last - 1, last} & set(range(2, last + 1))):
        out = f.run({"events": (0, days), "pages": (0, 1)})
    expect(ctx, {"combine", "reuse", "compute"})
    return out


def active_users_3d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users with a click in the last three days, for each end day: distinct users of a day are kept and met again."""
    ctx = context(spark, sf_dir, "events")
    days = ctx.streams.count("events")
    users = flow(ctx, "events").where("event_type = 'click'").select("user_id").distinct()
    out = None
    for d in range(days):
        f = users.agg([], users=("count", "*")).select(f"date_add(date'2024-01-01', {d}) as day", "users")
        row = f.run({"events": (max(0, d - 2), d + 1)}, per_extent=True)
        out = row if out is None else out.unionByName(row)
    expect(ctx, {"combine", "reuse"})
    return out


def _window_flow(ctx: Rederive) -> Flow:
    return flow(ctx, "events").select("event_type", "cast(value as decimal(18,2)) as v").agg(["event_type"], n=("count", "*"), total=("sum", "v")).select("event_type", "n", "cast(total as double) as total")


def sliding_7d(spark: SparkSession, sf_dir: str, column: str = "n") -> DataFrame:
    """Seven-day windows; each day's partial is kept once and met by up to seven windows."""
    ctx = context(spark, sf_dir, "events")
    out = None
    for i in range(ctx.streams.count("events") - 6):
        row = _window_flow(ctx).select("event_type", column).run({"events": (i, i + 7)}, per_extent=True).selectExpr(f"{i} as start_day", "*")
        out = row if out is None else out.unionByName(row)
    expect(ctx, {"combine", "reuse", "compute"})
    return out


def weekly_from_daily_prep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Reports on weeks over daily extracts that another program made."""
    ctx = context(spark, sf_dir, "events")
    prep = flow(ctx, "events").where("value > 0").select("event_type", "user_id", "cast(value as decimal(18,2)) as v")
    days = ctx.streams.count("events")
    for d in range(days):
        prep.run({"events": (d, d + 1)}, per_extent=False)
    report, out = prep.agg(["event_type"], n=("count", "*"), biggest=("max", "v")), None
    for d in range(0, days, 7):
        row = report.select(f"{d // 7} as week", "event_type", "n", "cast(biggest as double) as biggest").run({"events": (d, min(days, d + 7))}, per_extent=False)
        expect(ctx, {"combine", "reuse"})
        out = row if out is None else out.unionByName(row)
    return out


def multi_version_counts(spark: SparkSession, sf_dir: str, single: bool = False) -> DataFrame:
    """D, then D and D1, then D and D2: the last still meets D's result."""
    ctx = context(spark, sf_dir, "events", single_version=single)
    base = ctx.streams
    f = lambda name: Flow.stream(ctx, name).agg(["event_type"], n=("count", "*"))
    if "branch" not in base._last:
        m = base.manifest("events")
        base._last["branch"] = {**m, "name": "branch", "extents": m["extents"][:20] + m["extents"][25:30]}
    f("events").run({"events": (0, 20)})
    f("events").run({"events": (0, 25)})
    out = f("branch").run({"branch": (0, 25)})
    if not single:
        expect(ctx, {"combine", "reuse", "compute"})
    return out


def filter_map_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A filter and a projection over months, of which two stretches were asked for before."""
    ctx = context(spark, sf_dir, "lineitem")
    f = flow(ctx, "lineitem").where("l_discount > 0.05").select("l_orderkey", "l_linenumber", "l_partkey", "cast(cast(l_extendedprice as decimal(18,2)) * (1 - cast(l_discount as decimal(18,2))) as double) as price")
    n = ctx.streams.count("lineitem")
    f.run({"lineitem": (3, 20)})
    f.run({"lineitem": (40, 60)})
    out = f.run({"lineitem": (0, n)})
    expect(ctx, {"combine", "reuse", "compute"})
    return out


def orders_lines_both_grow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines of each customer as months of orders and of lines arrive together: only pairs with a new part are joined."""
    ctx = context(spark, sf_dir, "orders", "lineitem")
    lines = flow(ctx, "lineitem").select("l_orderkey as k", "l_partkey", "l_linenumber")
    f = lines.join(flow(ctx, "orders").select("o_orderkey as k", "o_custkey"), ("k",)).agg(["o_custkey"], n=("count", "*"))
    f.run({x: (0, ctx.streams.count(x) - 10) for x in ("orders", "lineitem")})
    out = f.run()
    expect(ctx, {"combine", "reuse", "compute"})
    return out


def scan_extent_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "events")
    return ctx.streams.read("events", 3, 6).select("event_id", "user_id", "event_type")


def stream_manifest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return context(spark, sf_dir, "events").streams.frame("events")


def append_last_extent(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows added to the last extent give it a new fingerprint: the same as if they had been there from the start."""
    from rederive.sources.streams import Streams
    from rederive.storage import private_root
    from rederive.workloads.common import table

    ev = table(spark, sf_dir, "events").where("ts < timestamp_ntz'2024-01-03'")
    s = Streams(spark, private_root(spark))
    s.create("a", ev.where("event_id % 2 = 0"), "datediff(to_date(ts), date'2024-01-01')")
    s.append("a", ev.where("event_id % 2 = 1 and ts >= timestamp_ntz'2024-01-02'"), into_last=True)
    s.create("b", ev.where("event_id % 2 = 0 or ts >= timestamp_ntz'2024-01-02'"), "datediff(to_date(ts), date'2024-01-01')")
    if s.manifest("a")["extents"][1]["fp"] != s.manifest("b")["extents"][1]["fp"]:
        raise AssertionError("equal contents must have equal fingerprints")
    return s.read("a").select("event_id", "event_type")


_CLICKS = "select (props->>'$.k')::int as phrase, event_id % ((select max(page_id) from pages) + 1) as page_id from events where event_type = 'click' and ts < date '2024-01-01' + {d}"
_REL = "select phrase, host, n, rank from (select *, row_number() over (partition by phrase order by n desc, host)::int as rank from (select phrase, regexp_extract(url, '^https?://([^/?#]+)', 1) as host, count(*)::bigint as n from (" + _CLICKS + ") join pages using (page_id) group by all)) where rank <= 5"
_DAYS = "(select distinct cast(ts as date) as d, user_id from events where event_type = 'click')"
_W7 = "select s::int as start_day, event_type, {c} from range(24) r(s) join events on datediff('day', date '2024-01-01', cast(ts as date)) between s and s + 6 group by all"
SQL = {
    **{f"click_relevance{x}": _REL.format(d=d) for x, d in (("", 30), ("_day3", 3), ("_day4", 4), ("_day5", 5))},
    "active_users_3d": f"select cast(day as date) as day, count(distinct user_id)::bigint as users from (select unnest(generate_series(date '2024-01-01', date '2024-01-30', interval 1 day)) as day) join {_DAYS} on d between day - interval 2 day and day group by day",
    "sliding_7d_counts": _W7.format(c="count(*)::bigint as n"),
    "sliding_7d_sum": _W7.format(c="sum(value::decimal(18,2))::double as total"),
    "weekly_from_daily_prep": "select (datediff('day', date '2024-01-01', ts::date) // 7)::int as week, event_type, count(*)::bigint as n, max(value) as biggest from events where value > 0 group by all",
    "multi_version_counts": "select event_type, count(*)::bigint as n from events where ts < date '2024-01-21' or ts >= date '2024-01-26' group by event_type",
    "single_version_counts": "select event_type, count(*)::bigint as n from events where ts < date '2024-01-21' or ts >= date '2024-01-26' group by event_type",
    "filter_map_segments": "select l_orderkey, l_linenumber, l_partkey, (l_extendedprice::decimal(18,2) * (1 - l_discount::decimal(18,2)))::double as price from lineitem where l_discount > 0.05",
    "orders_lines_both_grow": "select o_custkey, count(*)::bigint as n from orders join lineitem on l_orderkey = o_orderkey group by 1",
    "scan_extent_range": "select event_id, user_id, event_type from events where ts >= date '2024-01-04' and ts < date '2024-01-07'",
    "append_last_extent": "select event_id, event_type from events where ts < date '2024-01-03' and (event_id % 2 = 0 or ts >= date '2024-01-02')",
}
QUERIES = {
    "click_relevance": click_relevance,
    **{f"click_relevance_day{d}": partial(click_relevance, last=d) for d in (3, 4, 5)},
    "active_users_3d": active_users_3d,
    "sliding_7d_counts": sliding_7d,
    "sliding_7d_sum": partial(sliding_7d, column="total"),
    "weekly_from_daily_prep": weekly_from_daily_prep,
    "multi_version_counts": multi_version_counts,
    "single_version_counts": partial(multi_version_counts, single=True),
    "filter_map_segments": filter_map_segments,
    "orders_lines_both_grow": orders_lines_both_grow,
    "scan_extent_range": scan_extent_range,
    "append_last_extent": append_last_extent,
    "stream_manifest": stream_manifest,
}
