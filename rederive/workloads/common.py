"""Contexts and streams for the workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rederive.plans.flow import Flow
from rederive.service import Rederive
from rederive.sources.streams import Streams
from rederive.storage import private_root

_streams: dict[tuple, Streams] = {}

#: Streams of the given tables: the table and SQL for the ordinal of a row's extent.
EXTENTS = {
    "events": ("events", "datediff(to_date(ts), date'2024-01-01')"),
    "documents": ("documents", "cast(floor(doc_id * 10 / ({top} + 1)) as int)"),
    "orders": ("orders", "(year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1"),
    "lineitem": ("lineitem", "greatest(0, (year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1)"),
    "part": ("part", "0"),
    "pages": ("pages", "0"),
    "customer": ("customer", "0"),
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def context(spark: SparkSession, sf_dir: str, *names: str, **kw) -> Rederive:
    """A service with a private root, and the named streams (made once a session, since they are primary data)."""
    key = spark.sparkContext.applicationId, sf_dir
    if key not in _streams:
        _streams[key] = Streams(spark, private_root(spark))
    s = _streams[key]
    for n in names:
        try:
            s.manifest(n)
        except KeyError:
            of, extent = EXTENTS[n]
            df = table(spark, sf_dir, of)
            top = df.agg({"doc_id": "max"}).first()[0] if "{top}" in extent else 0
            s.create(n, df, extent.format(top=top))
    ctx = Rederive(spark, **kw)
    ctx.streams = s
    return ctx


def expect(ctx: Rederive, kinds: set[str], saved: bool = True) -> None:
    """The last plan must have used these kinds of steps: a silent cold run would hide a broken rewriter."""
    seen: set[str] = set()

    def walk(p) -> None:
        seen.add(p.kind)
        for k in p.kids:
            walk(k)

    walk(ctx.last)
    if not kinds <= seen or (saved and ctx.last.saving <= 0):
        raise AssertionError(f"expected {sorted(kinds)}:\n{ctx.last.explain()}")


def flow(ctx: Rederive, name: str) -> Flow:
    return Flow.stream(ctx, name)
