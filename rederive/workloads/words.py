"""Word statistics over a growing corpus, with shared prefixes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rederive.plans.flow import Flow
from rederive.service import Rederive
from rederive.workloads.common import context, expect, flow

_WORDS = "filter(split(lower(text), '\\\\s+'), w -> w <> '')"


def tokens(ctx: Rederive) -> Flow:
    return flow(ctx, "documents").flat_map("doc_id", f"explode({_WORDS}) as word")


def word_count_flow(ctx: Rederive) -> Flow:
    return tokens(ctx).agg(["word"], n=("count", "*"))


def stats_flow(ctx: Rederive) -> Flow:
    """Occurrences and documents of each word: each document gives its words once with a mark and once without."""
    both = f"explode(concat(transform({_WORDS}, w -> struct(w as word, 1 as n, 0 as nd)), transform(array_distinct({_WORDS}), w -> struct(w as word, 0 as n, 1 as nd)))) as x"
    rows = flow(ctx, "documents").flat_map(both).select("x.word as word", "x.n as n", "x.nd as nd")
    return rows.agg(["word"], n=("sum", "n"), nd=("sum", "nd"))


def word_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "documents", enabled=False)
    return word_count_flow(ctx).run()


def word_count_cached_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "documents")
    word_count_flow(ctx).agg([], total=("sum", "n")).run()
    out = word_count_flow(ctx).run()
    expect(ctx, {"reuse"})
    return out


def _append(spark: SparkSession, sf_dir: str, ends: list[int]) -> DataFrame:
    ctx = context(spark, sf_dir, "documents")
    for e in ends:
        out = word_count_flow(ctx).run({"documents": (0, e)})
    expect(ctx, {"combine", "reuse", "compute"})
    return out


def word_count_append(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _append(spark, sf_dir, [8, 10])


def word_count_append2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _append(spark, sf_dir, [8, 9, 10])


def longest_run(t):
    """The longest run of consecutive document ids among a word's documents: no two partial answers make it."""
    import numpy as np
    import pyarrow as pa

    ids = np.unique(t["doc_id"].to_numpy())
    ends = np.flatnonzero(np.append(np.diff(ids) != 1, True))
    return pa.table({"word": t["word"][:1], "longest": [int(np.diff(ends, prepend=-1).max())]})


def word_reduce_opaque(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Groups are cached before the reduction; words without new documents aren't reduced again."""
    ctx = context(spark, sf_dir, "documents")
    groups = tokens(ctx).distinct().group("word")
    out = groups.reduce(["word"], longest_run, "word string, longest bigint", arrow=True)
    out.run({"documents": (0, 8)}, place=[groups.node])
    result = out.run(place=[groups.node])
    expect(ctx, {"combine", "reuse"})
    return result


def word_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "documents")
    stats_flow(ctx).run()
    out = stats_flow(ctx).run()
    expect(ctx, {"reuse"})
    return out


def top_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "documents")
    stats_flow(ctx).run()
    out = stats_flow(ctx).select("word", "n").top(10, "n desc", "word").run()
    expect(ctx, {"reuse", "compute"})
    return out


def top_doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "documents")
    stats_flow(ctx).run()
    out = stats_flow(ctx).select("word", "nd").top(10, "nd desc", "word").run()
    expect(ctx, {"reuse", "compute"})
    return out


def top_words_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Reads the statistics twice: the service-off run computes them twice."""
    ctx = context(spark, sf_dir, "documents")
    stats_flow(ctx).run()
    top = stats_flow(ctx).select("word", "n").top(10, "n desc", "word").agg([], top=("sum", "n"))
    total = stats_flow(ctx).agg([], total=("sum", "n"))
    out = top.join(total, "true", "inner").select("round(cast(top as double) / total, 6) as share").run()
    expect(ctx, {"reuse", "compute"})
    return out


def regenerate_word_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "documents")
    ctx.save_as(stats_flow(ctx).node, "words/stats")
    for e in ctx.entries():
        ctx.files.delete(e["location"])
    if ctx.entries():
        raise AssertionError("entries without data must not count")
    return ctx.open("words/stats")


def open_by_name(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "documents")
    ctx.save_as(stats_flow(ctx).top(100, "n desc", "word").node, "words/top")
    return ctx.open("words/top")


def program_store_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "documents")
    stats_flow(ctx).top(3, "n desc", "word").run()
    n, size = ctx.program_store_size()
    return spark.createDataFrame([(n, size)], "programs int, bytes long")


def lineage_ancestors(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "documents")
    stats_flow(ctx).run()
    top = stats_flow(ctx).top(10, "n desc", "word")
    top.run()
    found = ctx.ancestors(ctx.key(top.node, ctx.whole(top.node)))
    if any(e["m_rebuild"] < e["m_observed"] + sum(x["m_observed"] for x in ctx.entries() if x["fp_pd"] in e["parents"]) for e in ctx.entries()):
        raise AssertionError("a result must cost at least as much as its parts")
    return found.groupBy("depth").count().withColumnRenamed("count", "n")


_T = "(select doc_id, unnest(regexp_split_to_array(lower(text), '\\s+')) as word from documents{w})"
_COUNT = "select word, count(*)::bigint as n from " + _T + " where word <> '' group by word"
_STATS = "select word, count(*)::bigint as n, count(distinct doc_id)::bigint as nd from " + _T.format(w="") + " where word <> '' group by word"
SQL = {
    "word_count": _COUNT.format(w=""),
    "word_count_cached_groups": _COUNT.format(w=""),
    "word_count_append": _COUNT.format(w=""),
    "word_count_append2": _COUNT.format(w=""),
    "word_reduce_opaque": "with t as (select distinct word, doc_id from " + _T.format(w="") + " where word <> ''), g as (select word, doc_id - row_number() over (partition by word order by doc_id) as k from t), r as (select word, k, count(*) as c from g group by word, k) select word, max(c)::bigint as longest from r group by word",
    "word_stats": _STATS,
    "top_words": f"select word, n from ({_STATS}) order by n desc, word limit 10",
    "top_doc_words": f"select word, nd from ({_STATS}) order by nd desc, word limit 10",
    "top_words_share": f"with s as ({_STATS}) select round((select sum(n) from (select n from s order by n desc, word limit 10))::double / (select sum(n) from s), 6) as share",
    "regenerate_word_stats": _STATS,
    "lineage_ancestors": "select * from (values (1::int, 2::bigint), (2::int, 1::bigint)) t(depth, n)",
    "open_by_name": f"select * from ({_STATS}) order by n desc, word limit 100",
}
ROWS = ["program_store_size"]
QUERIES = {k: globals()[k] for k in [*SQL, *ROWS]}
