"""What the service is compared with: exhaustive rewriting, programs made incremental by hand, a step that an
administrator shares, the engine's own session cache, and storage that only its users delete."""

from __future__ import annotations

from collections.abc import Callable
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rederive.plans.combine import merge_groups_hash
from rederive.plans.ir import Node
from rederive.plans.match import match_segments_bruteforce
from rederive.service import Ranges, Rederive
from rederive.storage import Files, private_root


def rewrite_exhaustive(ctx: Rederive, n: Node, ranges: Ranges) -> float:
    """The largest saving over all plans, by trying every set of disjoint segments at every prefix: for tiny inputs,
    to hold the rewriter against."""
    if n.op == "stream":
        return 0.0
    e = ctx.find_exact(n, ranges)
    if e:
        return ctx._worth(e)
    best = sum(rewrite_exhaustive(ctx, k, {x: ranges[x] for x in k.inputs()}) for k in n.kids)
    for s in n.inputs():
        if not ctx.divisible(n, s):
            continue
        k = n.inputs().index(s)
        others = [ctx._input_fp(x, ranges) for x in n.inputs() if x != s]
        usable = [(e["inputs"][k]["first"], e["inputs"][k]["last"], e["inputs"][k]["n"], e["inputs"][k]["fp"], ctx._worth(e), e) for e in ctx.find_by_program(n) if [i["fp"] for i in e["inputs"] if i is not e["inputs"][k]] == others]
        segments = match_segments_bruteforce(usable, ctx.streams.index(s), *ranges[s])
        for size in range(1, len(segments) + 1):
            for some in combinations(segments, size):
                order = sorted(some, key=lambda x: x.lo)
                if all(a.hi <= b.lo for a, b in zip(order, order[1:], strict=False)):
                    best = max(best, sum(x.saving for x in some))
    return best


class ByHand:
    """A word count that its author made incremental: one folder of partial counts for each part of the input, named
    and kept by hand."""

    def __init__(self, spark: SparkSession, root: str | None = None) -> None:
        self.spark, self.root = spark, root or private_root(spark)
        self.files = Files(spark)

    def counts(self, part: str, words: Callable[[], DataFrame]) -> DataFrame:
        path = f"{self.root}/{part}"
        if not self.files.exists(f"{path}/_SUCCESS"):
            words().groupBy("word").agg(F.count("*").alias("n")).write.mode("overwrite").parquet(path)
        return self.spark.read.parquet(path)

    def total(self, parts: dict[str, Callable[[], DataFrame]]) -> DataFrame:
        return merge_groups_hash([self.counts(k, f) for k, f in parts.items()], ["word"], ["sum(`n`) as `n`"])


class SharedStep:
    """A preprocessing step that an administrator runs once, under a name that users are told."""

    def __init__(self, spark: SparkSession, name: str, make: Callable[[], DataFrame]) -> None:
        self.spark, self.path = spark, f"{private_root(spark)}/{name}"
        make().write.parquet(self.path)

    def read(self) -> DataFrame:
        return self.spark.read.parquet(self.path)


class SessionCache:
    """Spark's own cache of one session: kept by plan, in memory and on local disks, gone with the session."""

    def __init__(self) -> None:
        self.held: list[DataFrame] = []

    def keep(self, df: DataFrame) -> DataFrame:
        self.held.append(df.persist())
        return df

    def clear(self) -> None:
        for df in self.held:
            df.unpersist()


def manual_growth(writes: DataFrame, deletes: DataFrame | None = None) -> DataFrame:
    """Bytes alive after each day if nothing goes unless its user deletes it: writes (path, day, size), deletes (path,
    day); a later write of a path takes the place of the earlier."""
    from rederive.analysis.storage import live_storage

    gone = deletes.select("path", "day", F.lit(0).cast("decimal(18,2)").alias("size")) if deletes is not None else None
    return live_storage(writes if gone is None else writes.unionByName(gone), ["path"], ["day"])
