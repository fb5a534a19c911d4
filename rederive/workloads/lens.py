"""A three-way join that is debugged step by step: each step's program starts with the finished one before it."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rederive.plans.flow import Flow
from rederive.service import Rederive
from rederive.workloads.common import context, expect, flow, table


def steps(ctx: Rederive) -> list[Flow]:
    objects = flow(ctx, "part").select("p_partkey as id", "p_size as location", "cast(p_retailprice as decimal(18,2)) as brightness", "p_brand as colour")
    base = flow(ctx, "lineitem").select("l_orderkey", "l_partkey").distinct()
    left = base.select("l_orderkey", "l_partkey as left_id")
    right = base.select("l_orderkey", "l_partkey as right_id")
    pairs = left.join(right, ("l_orderkey",), hint="merge").where("left_id < right_id").select("left_id", "right_id").distinct()
    with_left = pairs.join(objects.select("id as left_id", "location as l1", "brightness as b1", "colour as c1"), ("left_id",))
    near = "abs(l1 - l2) <= 2 and b2 between b1 * 0.95 and b1 * 1.05 and c1 = c2"
    with_right = with_left.join(objects.select("id as right_id", "location as l2", "brightness as b2", "colour as c2"), ("right_id",)).where(near).select("left_id", "right_id")
    return [base, pairs, with_left, with_right]


def lens(spark: SparkSession, sf_dir: str, upto: int = 4) -> DataFrame:
    """Steps 1 to `upto` in turn; each reads the last finished one."""
    ctx = context(spark, sf_dir, "lineitem", "part")
    for k, f in enumerate(steps(ctx)[:upto]):
        out = f.run()
        if k:
            expect(ctx, {"reuse"})
    return out.select(*[c if c not in ("b1",) else F.col(c).cast("double").alias(c) for c in out.columns])


def lens_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same idea on vectors: pairs of a label at a small squared distance."""
    e = table(spark, sf_dir, "embeddings")
    a, b = e.select("label", F.col("vec_id").alias("left_id"), F.col("embedding").alias("x")), e.select("label", F.col("vec_id").alias("right_id"), F.col("embedding").alias("y"))
    d = F.expr("aggregate(zip_with(x, y, (p, q) -> (cast(p as double) - q) * (cast(p as double) - q)), 0d, (s, v) -> s + v)")
    return a.join(b, "label").where("left_id < right_id").withColumn("d", d).where("d < 1.5").select("left_id", "right_id")


_BASE = "b as (select distinct l_orderkey, l_partkey from lineitem)"
_PAIRS = "p as (select distinct x.l_partkey as left_id, y.l_partkey as right_id from b x join b y using (l_orderkey) where x.l_partkey < y.l_partkey)"
SQL = {
    "lens_step1": "select distinct l_orderkey, l_partkey from lineitem",
    "lens_step2": f"with {_BASE}, {_PAIRS} select * from p",
    "lens_step3": f"with {_BASE}, {_PAIRS} select left_id, right_id, p_size as l1, p_retailprice as b1, p_brand as c1 from p join part on p_partkey = left_id",
    "lens_step4": f"with {_BASE}, {_PAIRS} select left_id, right_id from p join part x on x.p_partkey = left_id join part y on y.p_partkey = right_id where abs(x.p_size - y.p_size) <= 2 and y.p_retailprice::decimal(18,2) between x.p_retailprice::decimal(18,2) * 0.95 and x.p_retailprice::decimal(18,2) * 1.05 and x.p_brand = y.p_brand",
    "lens_vectors": "select a.vec_id as left_id, b.vec_id as right_id from embeddings a join embeddings b on a.label = b.label and a.vec_id < b.vec_id where list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda z: (z[1]::double - z[2]::double) * (z[1]::double - z[2]::double))) < 1.5",
}
QUERIES = {**{f"lens_step{k}": partial(lens, upto=k) for k in (1, 2, 3, 4)}, "lens_vectors": lens_vectors}
