"""User functions as parts of programs: scalar, vectorised, reducers that can be merged, opaque reducers, table functions."""

from __future__ import annotations

import functools
import itertools
from collections.abc import Callable
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def udf(returns: str) -> Callable:
    """A scalar function, moved in Arrow batches."""
    return lambda fn: F.udf(fn, returns, useArrow=True)


def vudf(returns: str) -> Callable:
    """A function from pandas series to one."""
    return lambda fn: F.pandas_udf(fn, returns)


def table_fn(returns: str) -> Callable:
    """A class with eval(), as a table function."""
    return lambda cls: F.udtf(cls, returnType=returns)


@dataclass(frozen=True)
class Reducer:
    """An aggregate split into steps; accumulate and merge must not depend on order or grouping."""

    init: Callable[[], object]
    accumulate: Callable[[object, object], object]
    merge: Callable[[object, object], object]
    finish: Callable[[object], object]
    state: str = "double"
    returns: str = "double"

    def holds(self, samples: list) -> bool:
        """Whether all orders and all two-way groupings of some samples agree."""
        fold = lambda xs: functools.reduce(self.accumulate, xs, self.init())
        whole = self.finish(fold(samples))
        orders = itertools.islice(itertools.permutations(samples), 24)
        if any(self.finish(fold(list(p))) != whole for p in orders):
            return False
        return all(self.finish(self.merge(fold(samples[:k]), fold(samples[k:]))) == whole == self.finish(self.merge(fold(samples[k:]), fold(samples[:k]))) for k in range(len(samples) + 1))


def reduce_groups(df: DataFrame, keys: list[str], value: str, r: Reducer, name: str) -> DataFrame:
    """Apply a reducer: states are made in each partition before the shuffle, and merged after it."""
    types = {f.name: f.dataType.simpleString() for f in df.schema}
    head = ", ".join(f"{k} {types[k]}" for k in keys)

    def partial(batches):
        for b in batches:
            states: dict = {}
            for row in b[[*keys, value]].itertuples(index=False):
                k = tuple(row[:-1])
                states[k] = r.accumulate(states[k] if k in states else r.init(), row[-1])
            yield pd.DataFrame([(*k, s) for k, s in states.items()], columns=[*keys, "_state"])

    def final(pdf: pd.DataFrame) -> pd.DataFrame:
        s = pdf["_state"].iloc[0]
        for x in pdf["_state"].iloc[1:]:
            s = r.merge(s, x)
        return pd.DataFrame([(*pdf[keys].iloc[0], r.finish(s))], columns=[*keys, name])

    return df.select(*keys, value).mapInPandas(partial, f"{head}, _state {r.state}").groupBy(*keys).applyInPandas(final, f"{head}, {name} {r.returns}")
