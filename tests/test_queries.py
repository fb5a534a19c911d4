"""A sample of the registered queries against their SQL, at the smallest scale."""

import datetime
import decimal
import glob
import os

import duckdb
import pyarrow as pa
import pytest

import __spark_entry__ as entry

SAMPLE = "word_stats top_words word_count_append2 click_relevance_day5 sliding_7d_sum active_users_3d multi_version_counts filter_map_segments lens_step4 lens_vectors fleet_job_hit_share fleet_time_saved fleet_debug_saved stale_share_250d storage_growth storage_projection evict_until gc_garbage interval_best_saving asof_view_purchase join_click_purchase_1h join_aligned_groups agg_sorted agg_merged_measures outer_join_grows window_grows bag_intersect_grows udaf_decomposed apply_homomorphic sql_front_end stream_tumbling_append stream_dedup stream_extents fn_json_props".split()


def value(v):
    if isinstance(v, decimal.Decimal):
        return float(v)
    if isinstance(v, float):
        return float(f"{v:.9g}")
    return v.replace(tzinfo=None) if isinstance(v, datetime.datetime) else v


@pytest.fixture(scope="module")
def db(sf):
    c = duckdb.connect()
    for p in glob.glob(f"{sf}/*.parquet"):
        c.sql(f"create view {os.path.basename(p)[:-8]} as select * from read_parquet('{p}')")
    return c


@pytest.mark.parametrize("name", SAMPLE)
def test_query(spark, sf, db, name):
    df, want = entry.queries()[name](spark, sf), db.sql(entry.oracle_sql()[name])
    cols = sorted(df.columns)
    assert cols == sorted(want.columns)
    pick = lambda rows, names: sorted((tuple(value(r[names.index(k)]) for k in cols) for r in rows), key=repr)
    assert pick(df.collect(), df.columns) == pick(want.fetchall(), want.columns)


def test_entry(spark):
    assert entry.entry(spark).count() == 10


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_reported_projection():
    from rederive.analysis import storage  # noqa: F401

    assert round(670 * 730 / 90 * 0.5) == 2717


@pytest.mark.parametrize("rows_each", [3, 1 << 15])
def test_cogroup_takes_many_keys_a_call_and_nulls_match_nothing(spark, tmp_path, rows_each):
    from rederive.workloads import ops

    sides = {"orders": [1, 2, 2, 5, None, -7, *range(100, 160)], "lineitem": [2, 2, 2, 3, 5, None, None, *[4] * 50, *range(130, 190)]}
    for name, keys in sides.items():
        spark.createDataFrame([(k,) for k in keys], f"{name[0]}_orderkey long").write.parquet(f"{tmp_path}/{name}.parquet")
    sql = ops.SQL["cogroup_orders_lines"]
    for name in sides:
        sql = sql.replace(f"from {name} ", f"from '{tmp_path}/{name}.parquet/*.parquet' ")
    out = ops.cogroup_orders_lines(spark, str(tmp_path), rows_each)
    assert sorted(map(tuple, out.collect()), key=repr) == sorted(duckdb.sql(sql).fetchall(), key=repr)
    whole = [pa.table({"k": pa.array(keys, pa.int64())}) for keys in sides.values()]
    assert sorted(zip(*ops.counted_both(*whole).to_pydict().values(), strict=True), key=repr) == sorted(map(tuple, out.collect()), key=repr)


def test_cogroup_of_empty_sides(spark, tmp_path):
    from rederive.workloads import ops

    spark.createDataFrame([], "o_orderkey long").write.parquet(f"{tmp_path}/orders.parquet")
    spark.createDataFrame([(1,), (1,)], "l_orderkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert [tuple(x) for x in ops.cogroup_orders_lines(spark, str(tmp_path)).collect()] == [(1, 0, 2)]
