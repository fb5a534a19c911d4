"""The word count by the baselines, and the ablations of the service on it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rederive.baselines import ByHand, SessionCache, SharedStep
from rederive.policy import InsertPolicy
from rederive.workloads.common import context, expect
from rederive.workloads.words import _COUNT, tokens, word_count_flow


def _words(ctx, lo: int, hi: int) -> DataFrame:
    return tokens(ctx).run({"documents": (lo, hi)})


def baseline_by_hand(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "documents", enabled=False)
    own = ByHand(spark)
    own.total({"0-8": lambda: _words(ctx, 0, 8)}).count()
    return own.total({"0-8": lambda: _words(ctx, 0, 8), "8-10": lambda: _words(ctx, 8, 10)})


def baseline_shared_step(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "documents", enabled=False)
    return SharedStep(spark, "tokens", lambda: _words(ctx, 0, 10)).read().groupBy("word").agg(F.count("*").alias("n"))


def baseline_session_cache(spark: SparkSession, sf_dir: str) -> DataFrame:
    ctx = context(spark, sf_dir, "documents", enabled=False)
    cache = SessionCache()
    words = cache.keep(_words(ctx, 0, 10).groupBy("word").agg(F.count("*").alias("n")))
    words.count()
    return words.where("n >= 1")


def ablation_finals_only(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Only finals are kept: a grown input finds no groups to merge, the same program over the same input is a hit."""
    ctx = context(spark, sf_dir, "documents", insert=InsertPolicy(mode="finals"))
    word_count_flow(ctx).run({"documents": (0, 8)})
    out = word_count_flow(ctx).run()
    if ctx.last.reused():
        raise AssertionError("no interior result should be there")
    return out


def ablation_net_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Savings less what reading the stored result costs."""
    ctx = context(spark, sf_dir, "documents", cost="net")
    word_count_flow(ctx).run({"documents": (0, 8)})
    out = word_count_flow(ctx).run()
    expect(ctx, {"combine", "reuse"})
    return out


def ablation_recursive_gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What no hit covers is rewritten itself, from hits on smaller prefixes."""
    ctx = context(spark, sf_dir, "documents", gap_mode="recurse")
    word_count_flow(ctx).run({"documents": (0, 8)})
    tokens(ctx).run({"documents": (8, 10)})
    out = word_count_flow(ctx).run()
    expect(ctx, {"combine", "reuse", "compute"})
    return out


NAMES = ["baseline_by_hand", "baseline_shared_step", "baseline_session_cache", "ablation_finals_only", "ablation_net_cost", "ablation_recursive_gaps"]
QUERIES = {k: globals()[k] for k in NAMES}
SQL = {k: _COUNT.format(w="") for k in NAMES}
