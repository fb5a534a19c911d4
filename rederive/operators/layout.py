"""Stored layouts: buckets by key, so that what was grouped once is merged later without a shuffle of the old part."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T


def write_layout(df: DataFrame, root: str, keys: list[str], n: int) -> DataFrame:
    """df in n buckets by keys, one sorted file each, as a table under root."""
    name = f"layout_{uuid.uuid4().hex}"
    df.repartition(n, *keys).write.bucketBy(n, *keys).sortBy(*keys).option("path", f"{root}/{name}").saveAsTable(name)
    return df.sparkSession.table(name)


def write_buckets(df: DataFrame, path: str, keys: list[str], n: int) -> None:
    """df's rows under path in n buckets by keys, one sorted file each; no table stays behind."""
    name, quoted = f"layout_{uuid.uuid4().hex}", [f"`{k}`" for k in keys]
    df.repartition(n, *quoted).write.bucketBy(n, *keys).sortBy(*keys).option("compression", "zstd").option("path", path).saveAsTable(name)
    df.sparkSession.sql(f"drop table {name}")  # an external one: its files stay


def read_buckets(spark: SparkSession, path: str, schema: T.StructType, keys: list[str], n: int) -> DataFrame:
    """Rows that ``write_buckets`` wrote, as a table of this session whose buckets the planner knows."""
    name, by = f"bucketed_{path.rsplit('/', 1)[1]}", ", ".join(f"`{k}`" for k in keys)
    cols = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema)
    spark.sql(f"create table if not exists {name} ({cols}) using parquet clustered by ({by}) sorted by ({by}) into {n} buckets location '{path}'")
    return spark.table(name)


def align_to_layout(df: DataFrame, keys: list[str], n: int) -> DataFrame:
    """An increment dealt by the same hash into as many partitions as the stored groups have buckets."""
    return df.repartition(n, *(f"`{k}`" for k in keys))


def exchanges(df: DataFrame) -> int:
    """Shuffles in df's physical plan before adaptive changes."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return plan.count("Exchange hashpartitioning")
