"""How the result over several stretches of an input follows from the results over each: the combination rules."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rederive.plans.compile import orders
from rederive.plans.ir import Node, node

# ------------------------------------------------------------------------ aggregates in two mergeable steps

#: name -> (partial columns as (suffix, SQL on the rows), merges of each, SQL of the result on the merged columns).
#: {x}: the argument, {n}: the result's name, {m}: the argument as an exact decimal.
DECOMPOSED: dict[str, tuple[list[tuple[str, str]], list[str], str]] = {
    "count": ([("", "count({x})")], ["sum"], "cast(`{n}` as bigint)"),
    "count_if": ([("", "count_if({x})")], ["sum"], "cast(`{n}` as bigint)"),
    "sum": ([("", "sum({x})")], ["sum"], "`{n}`"),
    "min": ([("", "min({x})")], ["min"], "`{n}`"),
    "max": ([("", "max({x})")], ["max"], "`{n}`"),
    "max_by": ([("", "max({x})")], ["max"], "`{n}`"),
    "bool_and": ([("", "bool_and({x})")], ["bool_and"], "`{n}`"),
    "bool_or": ([("", "bool_or({x})")], ["bool_or"], "`{n}`"),
    "bit_xor": ([("", "bit_xor({x})")], ["bit_xor"], "`{n}`"),
    "avg": ([("_s", "sum({x})"), ("_n", "count({x})")], ["sum", "sum"], "cast(`{n}_s` as double) / `{n}_n`"),
    "var_samp": ([("_n", "count({x})"), ("_s", "sum({x})"), ("_q", "sum(({x}) * ({x}))")], ["sum", "sum", "sum"], "if(`{n}_n` > 1, (cast(`{n}_q` as double) - cast(`{n}_s` as double) * cast(`{n}_s` as double) / `{n}_n`) / (`{n}_n` - 1), null)"),
    "collect_set": ([("", "collect_set({x})")], ["set"], "array_sort(`{n}`)"),
    "count_distinct": ([("", "collect_set({x})")], ["set"], "cast(size(`{n}`) as bigint)"),
    "approx_distinct": ([("", "hll_sketch_agg({x})")], ["hll"], "hll_sketch_estimate(`{n}`)"),
}
_MERGE = {"set": "array_distinct(flatten(collect_list(`{c}`)))", "hll": "hll_union_agg(`{c}`)"}


def decompose(aggs: dict[str, tuple[str, str]]):
    """(partial SQL, merge SQL, result SQL) of named aggregates (function, argument), or None if one can't be split."""
    partial, merge, finish = [], [], []
    for n, (f, x) in aggs.items():
        if f not in DECOMPOSED:
            return None
        columns, merges, result = DECOMPOSED[f]
        for (suffix, sql), m in zip(columns, merges, strict=True):
            col = f"{n}{suffix}"
            partial.append(f"{sql.format(x=x)} as `{col}`")
            merge.append(f"{_MERGE[m].format(c=col) if m in _MERGE else f'{m}(`{col}`)'} as `{col}`")
        finish.append(f"{result.format(n=n)} as `{n}`")
    return partial, merge, finish


def names(keys: tuple[str, ...]) -> list[str]:
    return [k.rsplit(" as ", 1)[-1].strip().strip("`") for k in keys]


def aggregate(kid: Node, keys: list[str], aggs: dict[str, tuple[str, str]]) -> Node:
    """A grouped aggregate: states that can be merged, then their finish; whole if an aggregate can't be split."""
    split = decompose(aggs)
    if not split:
        return node("agg", kid, keys=keys, aggs=[f"{f}({x}) as `{n}`" for n, (f, x) in aggs.items()])
    partial, merge, finish = split
    return node("select", node("state", kid, keys=keys, aggs=partial, merge=merge), exprs=[*(f"`{k}`" for k in names(tuple(keys))), *finish])


# ---------------------------------------------------------------------------------- merges of sorted and hashed


def merge_groups_hash(parts: list[DataFrame], keys: list[str], merge: list[str]) -> DataFrame:
    """Merge group states by hashing: memory for the groups of a partition, no order needed."""
    both = reduce(lambda a, b: a.unionByName(b), parts)
    exprs = [F.expr(m) for m in merge]
    return both.groupBy(*[f"`{k}`" for k in keys]).agg(*exprs) if keys else both.agg(*exprs)


#: Merges of two states' columns a and b, either of which may be missing.
_TWO = {
    "sum": "case when a.`{c}` is null then b.`{c}` when b.`{c}` is null then a.`{c}` else a.`{c}` + b.`{c}` end",
    "min": "least(a.`{c}`, b.`{c}`)",
    "max": "greatest(a.`{c}`, b.`{c}`)",
    "bool_and": "coalesce(a.`{c}` and b.`{c}`, a.`{c}`, b.`{c}`)",
    "bool_or": "coalesce(a.`{c}` or b.`{c}`, a.`{c}`, b.`{c}`)",
    "bit_xor": "coalesce(a.`{c}` ^ b.`{c}`, a.`{c}`, b.`{c}`)",
}


def merges_sorted(n: Node) -> bool:
    """Whether a state's parts can be merged by joining them on their keys."""
    return bool(n["keys"]) and all(m.split("(", 1)[0] in _TWO for m in n["merge"])


def merge_groups_sorted(parts: list[DataFrame], keys: list[str], merge: list[str]) -> DataFrame:
    """Merge group states that lie sorted by key: pairwise full outer merge joins, one group of each side at a time."""
    cols = [m.rsplit(" as ", 1)[1].strip("`") for m in merge]
    how = [m.split("(", 1)[0] for m in merge]
    if not keys or any(h not in _TWO for h in how):
        return merge_groups_hash(parts, keys, merge)

    def meet(a: DataFrame, b: DataFrame, same) -> DataFrame:
        a, b = a.alias("a"), b.alias("b").hint("merge")
        on = reduce(lambda x, y: x & y, [same(F.col(f"a.`{k}`"), F.col(f"b.`{k}`")) for k in keys])
        return a.join(b, on, "full_outer").select(*(F.coalesce(f"a.`{k}`", f"b.`{k}`").alias(k) for k in keys), *(F.expr(_TWO[h].format(c=c)).alias(c) for h, c in zip(how, cols, strict=True)))

    def pair(a: DataFrame, b: DataFrame) -> DataFrame:
        # a null-safe join would hash other expressions than the buckets do: groups with a null among their keys go apart
        full = " and ".join(f"`{k}` is not null" for k in keys)
        plain = meet(a.where(full), b.where(full), lambda x, y: x == y)
        return plain.unionByName(meet(a.where(f"not ({full})"), b.where(f"not ({full})"), lambda x, y: x.eqNullSafe(y)))

    return reduce(pair, parts)


def pick_group_merge(layouts: list[dict | None]):
    """By merge joins if a part lies sorted in buckets by its key (the others are dealt alike: a join asks for that, so
    the stored part isn't shuffled), else by hashing."""
    return merge_groups_sorted if any(x and x.get("sorted") for x in layouts) else merge_groups_hash


def merge_sorted(parts: list[DataFrame], keys: list[str]) -> DataFrame:
    """One ordered result from ordered parts; runs that are already in order sort in near linear time."""
    return reduce(lambda a, b: a.unionByName(b), parts).orderBy(*orders(keys))


# --------------------------------------------------------------------------------------- rules by operator

#: Operators of one row, or of one row and fixed other inputs: the parts' results just follow each other.
HOMOMORPHIC = {"where", "select", "explode", "sample", "group", "repartition"}
#: Joins whose result follows from the parts' by concatenation when one side (0 left, 1 right) grows.
_CONCAT = {0: ("inner", "left", "left_semi", "left_anti", "cross"), 1: ("inner", "right", "cross")}


def _concat(parts: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), parts)


def grows_by_concat(n: Node, side: int) -> bool:
    """Joins whose result over a growing side is the concatenation, the other side being fixed."""
    if n.op == "join":
        return n["how"] in _CONCAT[side]
    return n.op == "range_join" or (n.op == "asof_join" and side == 0)


def grows_by_rule(n: Node, side: int) -> bool:
    """Joins that need more than concatenation when a side grows: what found no partner must be looked at again."""
    if n.op != "join" or grows_by_concat(n, side):
        return False
    return bool(n.get("marks")) or (side == 1 and n["how"] in ("left_semi", "left_anti"))


def combine_join(n: Node, parts: list[DataFrame], side: int) -> DataFrame:
    """A join over a side that grew, from its results over the parts, the other side being the same for each."""
    if grows_by_concat(n, side):
        return _concat(parts)
    if n["how"] == "left_anti":  # a row stays if no part held a partner; equal rows stay or go together
        return reduce(lambda a, b: a.intersectAll(b), parts)
    if n["how"] == "left_semi":  # a row is there if some part held a partner
        return reduce(lambda a, b: a.unionByName(b.exceptAll(a)), parts)
    alone = "_r is null" if side else "_l is null"  # rows of the other side without a partner, in every part
    lonely = reduce(lambda a, b: a.intersectAll(b), [x.where(alone) for x in parts])
    return _concat([*(x.where(f"not ({alone})") for x in parts), lonely])


def combine_window(n: Node, parts: list[DataFrame]) -> DataFrame:
    """Windows over keys: rows whose key lies in one part stay, those of other keys are computed again from the parts'
    own rows, which the results still hold."""
    keys, made = list(n["by"]), names(n["exprs"])
    both = _concat([x.withColumn("_part", F.lit(i)) for i, x in enumerate(parts)])
    spread = both.groupBy(*keys).agg(F.min("_part").alias("_lo"), F.max("_part").alias("_hi")).where("_lo < _hi").drop("_lo", "_hi").alias("t")
    on = reduce(lambda x, y: x & y, [F.col(f"b.`{k}`").eqNullSafe(F.col(f"t.`{k}`")) for k in keys])
    stay = both.alias("b").join(spread, on, "left_anti").drop("_part")
    again = both.alias("b").join(spread, on, "left_semi").drop("_part", *made).selectExpr("*", *n["exprs"])
    return stay.unionByName(again)


def combine(n: Node, parts: list[DataFrame], layouts: list[dict | None] | None = None, side: int = 0) -> DataFrame | None:
    """The result of n over the whole from its results over the parts, in order; None if no rule holds.  The rules hold
    for one input that is cut into parts, all others being the same for each part; side: that input's place."""
    if n.op in HOMOMORPHIC or (n.op == "apply" and n["homomorphic"]):
        return _concat(parts)
    if n.op in ("join", "range_join", "asof_join"):
        return combine_join(n, parts, side)
    if n.op == "window" and n.get("by"):
        return combine_window(n, parts)
    if n.op == "state":
        return pick_group_merge(layouts or [])(parts, names(n["keys"]), list(n["merge"]))
    if n.op == "distinct":
        return _concat(parts).distinct()
    if n.op == "sort":
        return merge_sorted(parts, list(n["keys"]))
    if n.op in ("top", "take"):
        return _concat(parts).orderBy(*orders(n["keys"])).limit(n["k"])
    if n.op == "union":
        return _concat(parts)
    return None


def touched(old: DataFrame, whole: DataFrame, new: DataFrame, keys: list[str], again) -> DataFrame:
    """A per-key result (a window, an opaque reducer) over a grown input: keys of the new rows are computed again by
    `again` from all their rows, the others stay."""
    changed = new.select(*keys).distinct()
    return old.join(changed, keys, "left_anti").unionByName(again(whole.join(changed, keys, "left_semi")))
