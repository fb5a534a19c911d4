"""A builder of programs that reads like the DataFrame API."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import combinations
from typing import TYPE_CHECKING

from pyspark.sql import DataFrame

from rederive.plans.combine import aggregate, decompose
from rederive.plans.ir import Node, node

if TYPE_CHECKING:
    from rederive.service import Ranges, Rederive


@dataclass(frozen=True)
class Flow:
    ctx: Rederive
    node: Node

    @classmethod
    def stream(cls, ctx: Rederive, name: str) -> Flow:
        return cls(ctx, node("stream", name=name, schema=ctx.streams.schema(name).json()))

    @classmethod
    def file(cls, ctx: Rederive, name: str, path: str, fmt: str = "parquet", **options: str) -> Flow:
        """A file or folder as a stream of one extent, known by its content."""
        ctx.streams.create(name, ctx.spark.read.format(fmt).options(**options).load(path), "0")
        return cls.stream(ctx, name)

    @classmethod
    def open(cls, ctx: Rederive, name: str) -> Flow:
        """The program behind a user's name: it is answered by the stored result, or made again."""
        return cls(ctx, ctx.program_of(name))

    def _then(self, op: str, *others: Flow, fn=None, **params) -> Flow:
        return Flow(self.ctx, node(op, self.node, *(o.node for o in others), fn=fn, **params))

    def where(self, pred: str) -> Flow:
        return self._then("where", pred=pred)

    def select(self, *exprs: str) -> Flow:
        return self._then("select", exprs=exprs)

    def flat_map(self, *exprs: str) -> Flow:
        """As select, with a generator such as explode among the expressions."""
        return self._then("explode", exprs=exprs)

    def agg(self, keys: list[str], **aggs: tuple[str, str]) -> Flow:
        return Flow(self.ctx, aggregate(self.node, keys, aggs))

    def distinct(self) -> Flow:
        return self._then("distinct")

    def group(self, *keys: str, parts: int = 0) -> Flow:
        return self._then("group", keys=keys, parts=parts)

    def reduce(self, keys: list[str], fn, schema: str, arrow: bool = False) -> Flow:
        """An opaque reducer: a function from a group's rows (pandas, or an Arrow table) to rows."""
        return self._then("reduce", fn=fn, keys=tuple(keys), schema=schema, arrow=arrow)

    def sort(self, *keys: str) -> Flow:
        return self._then("sort", keys=keys)

    def top(self, k: int, *keys: str) -> Flow:
        return self._then("top", k=k, keys=keys)

    def skip(self, k: int, *keys: str) -> Flow:
        return self._then("skip", k=k, keys=keys)

    def sample(self, key: str, fraction: float, seed: int = 0) -> Flow:
        return self._then("sample", key=key, fraction=fraction, seed=seed)

    def window(self, *exprs: str, by: list[str] | None = None) -> Flow:
        """Window expressions; by: the keys that all of them are partitioned by, if a grown input should only touch the
        keys of its new rows."""
        return self._then("window", exprs=exprs, by=by or [])

    def top_per(self, keys: list[str], k: int, order: list[str], rank: str = "rank") -> Flow:
        w = f"row_number() over (partition by {', '.join(keys)} order by {', '.join(order)}) as {rank}"
        return self.window(w, by=keys).where(f"{rank} <= {k}")

    def join(self, other: Flow, on, how: str = "inner", hint: str | None = None) -> Flow:
        """on: column names, or an SQL condition.  Outer joins on names keep which side each row came from, so that what
        found no partner can be looked at again when a side grows."""
        if how in ("left", "right", "full") and not isinstance(on, str):
            return self._then("join", other, on=tuple(on), how=how, hint=hint, marks=True).select("* except (_l, _r)")
        return self._then("join", other, on=on, how=how, hint=hint)

    def group_join(self, other: Flow, on: list[str], **aggs: tuple[str, str]) -> Flow:
        """Each row with aggregates of its partners (null without any)."""
        return self.join(other.agg(on, **aggs), tuple(on), "left")

    def range_join(self, other: Flow, value: str, lo: str, hi: str, width: float) -> Flow:
        return self._then("range_join", other, value=value, lo=lo, hi=hi, width=width)

    def asof_join(self, other: Flow, keys: list[str], time: str, order: str, values: list[str]) -> Flow:
        return self._then("asof_join", other, keys=keys, time=time, order=order, values=values)

    def cogroup(self, other: Flow, keys: list[str], fn, schema: str) -> Flow:
        return self._then("cogroup", other, fn=fn, keys=keys, schema=schema)

    def zip(self, other: Flow, left: list[str], right: list[str], name: str = "pos") -> Flow:
        """Rows of both side by side, by their places in the orders `left` and `right`."""
        return self._then("zip", other, left=left, right=right, name=name)

    def take(self, k: int, *keys: str) -> Flow:
        return self._then("take", k=k, keys=keys)

    def union(self, other: Flow) -> Flow:
        return self._then("union", other)

    def _columns(self) -> list[str]:
        return self.ctx.schema(self.node).names

    def _counted(self) -> Flow:
        """Distinct rows with their numbers, as a state that merges."""
        return self._then("state", keys=[f"`{x}`" for x in self._columns()], aggs=["count(1) as `_n`"], merge=["sum(`_n`) as `_n`"])

    def intersect(self, other: Flow, all: bool = False) -> Flow:
        """On distinct rows, or on counted ones: both can be merged, unlike the results."""
        return self._counted()._then("bag", other._counted(), kind="intersect") if all else self.distinct()._then("intersect", other.distinct(), all=False)

    def minus(self, other: Flow, all: bool = False) -> Flow:
        return self._counted()._then("bag", other._counted(), kind="except") if all else self.distinct()._then("except", other.distinct(), all=False)

    def grouping_sets(self, sets: list[list[str]], **aggs: tuple[str, str]) -> Flow:
        """Aggregates for each of several sets of keys, all from one mergeable state of the finest groups."""
        keys = list(dict.fromkeys(k for x in sets for k in x))
        partial, merge, finish = decompose(aggs)
        state = self._then("state", keys=keys, aggs=partial, merge=merge)
        return state._then("sets", keys=keys, sets=tuple(map(tuple, sets)), merge=merge).select(*(f"`{k}`" for k in keys), *finish)

    def cube(self, keys: list[str], **aggs: tuple[str, str]) -> Flow:
        return self.grouping_sets([list(x) for n in range(len(keys), -1, -1) for x in combinations(keys, n)], **aggs)

    def rollup(self, keys: list[str], **aggs: tuple[str, str]) -> Flow:
        return self.grouping_sets([keys[:n] for n in range(len(keys), -1, -1)], **aggs)

    def pivot(self, keys: list[str], column: str, values: list[str], agg: tuple[str, str]) -> Flow:
        """A column for each value: conditional aggregates, so the result merges like any other."""
        f, x = agg
        quoted = {v: "'" + v.replace("\\", "\\\\").replace("'", "\\'") + "'" for v in values}
        return self.agg(keys, **{v: (f, f"case when {column} = {q} then {'1' if x == '*' else x} end") for v, q in quoted.items()})

    def apply(self, fn, schema: str, homomorphic: bool = False) -> Flow:
        return self._then("apply", fn=fn, schema=schema, homomorphic=homomorphic)

    def sql(self, text: str, name: str = "input", **others: Flow) -> Flow:
        """A SQL statement over this flow as `name` and the others by their names."""
        return self._then("sql", *others.values(), text=text, names=(name, *others))

    def run(self, ranges: Ranges | None = None, **kw) -> DataFrame:
        return self.ctx.run(self.node, ranges, **kw)
