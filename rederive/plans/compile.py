"""Trees to DataFrames: each operator is a call of Spark's own, so Catalyst sees the whole plan."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rederive.operators import joins
from rederive.plans.ir import Node


def orders(keys) -> list:
    """Sort keys from SQL texts, each with an optional `desc` or `asc` behind it."""
    out = []
    for k in keys:
        expr, _, way = k.rpartition(" ")
        out.append(F.expr(expr).desc() if way.lower() == "desc" else F.expr(expr).asc() if way.lower() == "asc" else F.expr(k))
    return out


def positions(df: DataFrame, keys, name: str) -> DataFrame:
    """df with each row's place (1 up) in the order of keys: ranges are sorted apart and a small table of their counts
    gives each its start, so no task sees all rows.  The ranges are held in a table of the session, so that both uses
    see the same ones."""
    order = orders(keys)
    ranged = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_p", F.spark_partition_id()).withColumn("_k", F.monotonically_increasing_id())
    ranged = ranged.checkpoint() if df.sparkSession.sparkContext._jsc.sc().getCheckpointDir().isDefined() else ranged.persist()
    rows = sorted((r["_p"], r["n"], r["k"]) for r in ranged.groupBy("_p").agg(F.count("*").alias("n"), F.min("_k").alias("k")).collect())
    starts, total = [], 0  # a row for each range: as many as there are shuffle partitions
    for p, n, k in rows:
        starts.append((p, total - k + 1))
        total += n
    at = df.sparkSession.createDataFrame(starts, "_p int, _s long")
    return ranged.join(F.broadcast(at), "_p").withColumn(name, F.col("_k") + F.col("_s")).drop("_p", "_k", "_s")


def bag_operation(left: DataFrame, right: DataFrame, kind: str) -> DataFrame:
    """Intersect all or except all from counted rows (_n) of both sides, which, unlike the results, can be merged."""
    cols = [x for x in left.columns if x != "_n"]
    both = left.withColumnRenamed("_n", "_l").withColumn("_r", F.lit(0)).unionByName(right.withColumnRenamed("_n", "_r").withColumn("_l", F.lit(0)))
    n = both.groupBy(*(f"`{x}`" for x in cols)).agg(F.sum("_l").alias("_l"), F.sum("_r").alias("_r"))
    keep = F.least("_l", "_r") if kind == "intersect" else F.greatest(F.lit(0), F.col("_l") - F.col("_r"))
    return n.withColumn("_k", keep).where("_k > 0").select(*(f"`{x}`" for x in cols), F.explode(F.sequence(F.lit(1), F.col("_k").cast("int")))).drop("col")


def lower(spark: SparkSession, n: Node, kids: list[DataFrame]) -> DataFrame:
    df = kids[0]
    if n.op == "where":
        return df.where(n["pred"])
    if n.op in ("select", "explode"):
        return df.selectExpr(*n["exprs"])
    if n.op in ("agg", "state"):
        aggs = [F.expr(x) for x in n["aggs"]]
        return df.groupBy(*(F.expr(k) if " as " not in k else F.expr(k.rsplit(" as ", 1)[0]).alias(k.rsplit(" as ", 1)[1]) for k in n["keys"])).agg(*aggs)
    if n.op == "distinct":
        return df.distinct()
    if n.op == "group":  # bags stay flat rows, laid out by key: no unbounded arrays
        return df.repartition(n["parts"], *n["keys"]).sortWithinPartitions(*n["keys"]) if n["parts"] else df.repartition(*n["keys"]).sortWithinPartitions(*n["keys"])
    if n.op == "reduce":
        groups = df.groupBy(*n["keys"])
        return (groups.applyInArrow if n.get("arrow") else groups.applyInPandas)(n.fn, n["schema"])
    if n.op == "sort":
        return df.orderBy(*orders(n["keys"]))
    if n.op == "top":
        return df.orderBy(*orders(n["keys"])).limit(n["k"])
    if n.op == "take":
        return df.orderBy(*orders(n["keys"])).limit(n["k"])
    if n.op == "skip":
        return df.orderBy(*orders(n["keys"])).offset(n["k"])
    if n.op == "sample":
        return df.where(F.pmod(F.xxhash64(F.expr(n["key"]), F.lit(n["seed"])), F.lit(1_000_000)) < int(n["fraction"] * 1_000_000))
    if n.op == "window":
        return df.selectExpr("*", *n["exprs"])
    if n.op == "join":
        other = kids[1]
        if n.get("marks"):
            df, other = df.withColumn("_l", F.lit(True)), other.withColumn("_r", F.lit(True))
        a, b = df.alias("l"), other.alias("r")
        if n.get("hint"):
            b = b.hint(n["hint"])
        if n["how"] == "cross":
            return a.crossJoin(b)
        return a.join(b, list(n["on"]) if isinstance(n["on"], tuple) else F.expr(n["on"]), n["how"])
    if n.op == "union":
        return df.unionByName(kids[1])
    if n.op == "sets":  # grouping sets over states: the finest groups are merged upwards
        return df.groupingSets([[F.col(f"`{k}`") for k in x] for x in n["sets"]], *(F.col(f"`{k}`") for k in n["keys"])).agg(*(F.expr(x) for x in n["merge"]))
    if n.op == "bag":
        return bag_operation(df, kids[1], n["kind"])
    if n.op == "zip":
        left, right = (positions(k, n[x], "_pos") for k, x in zip(kids, ("left", "right"), strict=True))
        return left.join(right, "_pos").withColumnRenamed("_pos", n["name"])
    if n.op == "range_join":
        return joins.range_join(df, kids[1], n["value"], n["lo"], n["hi"], n["width"])
    if n.op == "asof_join":
        return joins.asof_join(df, kids[1], list(n["keys"]), n["time"], n["order"], list(n["values"]))
    if n.op == "cogroup":
        return df.groupBy(*n["keys"]).cogroup(kids[1].groupBy(*n["keys"])).applyInPandas(n.fn, n["schema"])
    if n.op == "intersect":
        return df.intersectAll(kids[1]) if n["all"] else df.intersect(kids[1])
    if n.op == "except":
        return df.exceptAll(kids[1]) if n["all"] else df.subtract(kids[1])
    if n.op == "repartition":
        return df.repartition(n["parts"], *n["keys"])
    if n.op == "apply":
        return df.mapInPandas(n.fn, n["schema"])
    if n.op == "pandas":
        return df.groupBy(*n["keys"]).applyInPandas(n.fn, n["schema"])
    if n.op == "sql":  # a statement over named inputs
        for name, k in zip(n["names"], kids, strict=True):
            k.createOrReplaceTempView(name)
        return spark.sql(n["text"])
    raise ValueError(f"no operator {n.op}")
