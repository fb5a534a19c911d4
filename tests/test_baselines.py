"""The rewriter against exhaustive search, layouts without needless shuffles, and deltas of joins and bags."""

import random

import pytest
from pyspark.sql import functions as F

from rederive.baselines import manual_growth, rewrite_exhaustive
from rederive.operators import joins, layout
from rederive.plans.combine import merge_groups_hash, merge_groups_sorted, pick_group_merge
from rederive.plans.compile import bag_operation
from rederive.plans.flow import Flow
from rederive.service import Rederive


def rows(df):
    return sorted(map(repr, df.collect()))


@pytest.mark.parametrize("seed", range(4))
def test_rewriter_saves_as_much_as_exhaustive_search(spark, tmp_path, seed):
    ctx = Rederive(spark, f"file://{tmp_path}/r")
    ctx.streams.create("s", spark.range(60).selectExpr("id", "id % 5 as k"), "id div 10")
    f = Flow.stream(ctx, "s").where("k > 0").agg(["k"], n=("count", "*"))
    rng = random.Random(seed)
    for _ in range(4):
        a = rng.randrange(5)
        (f if rng.random() < 0.6 else Flow.stream(ctx, "s").where("k > 0")).run({"s": (a, rng.randrange(a + 1, 7) if a < 5 else 6)} if a < 5 else None)
    for span in ((0, 6), (1, 5), (0, 3)):
        assert ctx.rewrite(f.node, {"s": span}).saving == pytest.approx(rewrite_exhaustive(ctx, f.node, {"s": span}))


def test_merge_of_stored_groups_shuffles_only_the_increment(spark, tmp_path):
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.shuffle.partitions", "6")
    try:
        df = spark.range(1000).selectExpr("id % 37 as k", "1 as n")
        old = layout.write_layout(df.groupBy("k").agg(F.sum("n").alias("n")), f"file://{tmp_path}", ["k"], 6)
        new = layout.align_to_layout(spark.range(500).selectExpr("id % 41 as k", "1 as n"), ["k"], 6).groupBy("k").agg(F.sum("n").alias("n"))
        merged = merge_groups_hash([old, new], ["k"], ["sum(`n`) as `n`"])
        assert layout.exchanges(merged) == 1
        want = df.union(spark.range(500).selectExpr("id % 41 as k", "1 as n")).groupBy("k").agg(F.sum("n").alias("n"))
        assert rows(merged) == rows(want) == rows(merge_groups_sorted([old, new], ["k"], ["sum(`n`) as `n`"]))
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.set("spark.sql.shuffle.partitions", "4")


def test_merge_is_chosen_by_layout():
    laid = {"sorted": True, "n": 4}
    assert pick_group_merge([laid, laid]) is merge_groups_sorted and pick_group_merge([laid, None]) is merge_groups_sorted
    assert pick_group_merge([None, None]) is merge_groups_hash and pick_group_merge([]) is merge_groups_hash


def test_the_service_merges_stored_buckets_without_shuffling_them(spark, tmp_path):
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        ctx = Rederive(spark, f"file://{tmp_path}/r", buckets=6)
        ctx.streams.create("s", spark.range(600).selectExpr("id", "nullif(id % 37, 5) as k"), "id div 100")
        f = Flow.stream(ctx, "s").agg(["k"], n=("count", "*"), top=("max", "id"))
        f.run({"s": (0, 4)})
        plan = ctx.rewrite(f.node.kids[0], {"s": (0, 6)})
        assert plan.kind == "combine" and [(k.entry or {}).get("layout", {}).get("n") for k in plan.kids][0] == 6
        merged = ctx._frame(plan)
        text = merged._jdf.queryExecution().executedPlan().toString()
        stored = text[: text.index("Bucketed: true")].rsplit("SortMergeJoin", 1)[1]
        assert "Exchange" not in stored  # between the join and the scan of the stored groups
        assert rows(f.run()) == rows(spark.range(600).selectExpr("id", "nullif(id % 37, 5) as k").groupBy("k").agg(F.count("*").alias("n"), F.max("id").alias("top")))
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert rows(f.run({"s": (0, 5)})) == rows(spark.range(500).selectExpr("id", "nullif(id % 37, 5) as k").groupBy("k").agg(F.count("*").alias("n"), F.max("id").alias("top")))


GROWN = ["inner", "left", "right", "full", "left_semi", "left_anti"]


@pytest.mark.parametrize("how", GROWN)
def test_joins_grow_on_either_side(spark, tmp_path, how):
    """Through the service: a stored join over part of one side, then over all of it, equals the join at once."""
    ctx = Rederive(spark, f"file://{tmp_path}/r")
    a = spark.createDataFrame([(i % 9 if i % 11 else None, i) for i in range(40)] + [(3, 7)], "k int, x int")
    b = spark.createDataFrame([(i % 13, i) for i in range(4, 44)] + [(20, 50), (20, 50)], "k int, y int")
    ctx.streams.create("a", a, "least(x div 10, 3)")
    ctx.streams.create("b", b, "least(y div 10, 4)")
    f = Flow.stream(ctx, "a").join(Flow.stream(ctx, "b"), ("k",), how)
    off = Rederive(spark, ctx.root + "-off", enabled=False)
    off.streams = ctx.streams
    keep = [f.node, *f.node.kids]
    for first, then in (({"a": (0, 4), "b": (0, 2)}, {"a": (0, 4), "b": (0, 5)}), ({"a": (0, 2), "b": (0, 5)}, {"a": (0, 4), "b": (0, 5)})):
        ctx.files.delete(f"{ctx.root}/entries")
        ctx.run(f.node, first, place=keep)
        got = ctx.run(f.node, then, place=keep)
        assert ctx.last.reused() and rows(got) == rows(off.run(f.node, then))


def test_both_sides_of_a_join_grow_at_once(spark, tmp_path):
    ctx = Rederive(spark, f"file://{tmp_path}/r")
    for name in "ab":
        ctx.streams.create(name, spark.range(60).selectExpr("id % 7 as k", f"id as {name}"), f"{name} div 10")
    f = Flow.stream(ctx, "a").join(Flow.stream(ctx, "b"), ("k",)).agg(["k"], n=("count", "*"))
    f.run({"a": (0, 4), "b": (0, 3)})
    out = f.run()
    assert any(k.kind == "combine" and len(k.kids) == 3 for k in ctx.last.kids)
    assert rows(out) == rows(ctx.streams.read("a").join(ctx.streams.read("b"), "k").groupBy("k").agg(F.count("*").alias("n")))


def test_windows_and_reducers_touch_only_keys_with_new_rows(spark, tmp_path):
    ctx = Rederive(spark, f"file://{tmp_path}/r")
    df = spark.createDataFrame([(None if i % 8 == 0 else i % 8, i) for i in range(80)], "k int, x int")
    ctx.streams.create("s", df, "x div 20")
    w = Flow.stream(ctx, "s").window("row_number() over (partition by k order by x) as r", by=["k"])
    w.run({"s": (0, 3)})
    assert rows(w.run()) == rows(df.selectExpr("*", "row_number() over (partition by k order by x) as r")) and ctx.last.kind == "combine"

    def spread(pdf):
        return pdf.groupby("k", as_index=False)["x"].agg(lambda x: x.max() - x.min()).rename(columns={"x": "d"})

    red = Flow.stream(ctx, "s").where("k is not null").reduce(["k"], spread, "k int, d int")
    red.run({"s": (0, 3)})
    got = red.run()
    assert ctx.last.kind == "touched" and rows(got) == rows(df.where("k is not null").groupBy("k").agg((F.max("x") - F.min("x")).alias("d")))


def test_bags_merge_by_counts(spark):
    rng = random.Random(1)
    bag = lambda n: spark.createDataFrame([(rng.randrange(6),) for _ in range(n)], "k int")
    a, more, b = bag(20), bag(15), bag(18)
    counts_state = lambda d: d.groupBy("k").agg(F.count("*").alias("_n"))
    state = counts_state(a).unionByName(counts_state(more)).groupBy("k").agg(F.sum("_n").alias("_n"))
    assert rows(bag_operation(state, counts_state(b), "intersect")) == rows(a.union(more).intersectAll(b))
    assert rows(bag_operation(state, counts_state(b), "except")) == rows(a.union(more).exceptAll(b))


def test_range_and_asof_joins_with_ties_and_nulls(spark):
    p = spark.createDataFrame([(1, 5.0), (2, 10.0), (3, None), (4, 10.5)], "id int, v double")
    r = spark.createDataFrame([("a", 5.0, 10.0), ("b", 10.0, 10.0), ("c", 20.0, 30.0)], "n string, lo double, hi double")
    got = joins.range_join(p, r, "v", "lo", "hi", 3.0).select("id", "n")
    assert rows(got) == rows(p.join(r, F.expr("v between lo and hi")).select("id", "n"))
    left = spark.createDataFrame([(1, 10), (1, 3), (2, 5)], "k int, t int")
    right = spark.createDataFrame([(1, 3, 7, "x"), (1, 3, 8, "y"), (1, 11, 9, "z")], "k int, t int, o int, v string")
    out = {(r["k"], r["t"]): r["v"] for r in joins.asof_join(left, right, ["k"], "t", "o", ["v"]).collect()}
    assert out == {(1, 10): "y", (1, 3): "y", (2, 5): None}


def test_manual_storage_only_grows(spark):
    w = spark.createDataFrame([("a", 1, 10), ("b", 2, 5), ("a", 3, 4)], "path string, day int, size int").withColumn("size", F.col("size").cast("decimal(18,2)"))
    assert [r["live_bytes"] for r in manual_growth(w).orderBy("day").collect()] == [10, 15, 9]
    gone = spark.createDataFrame([("b", 4)], "path string, day int")
    assert [r["live_bytes"] for r in manual_growth(w, gone).orderBy("day").collect()] == [10, 15, 9, 4]
