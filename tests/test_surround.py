"""Ordinals, snapshots and outer joins return every row."""

import datetime

import pytest

from tests.compare import assert_same
from weavesample.workloads import surround

ROWS = {"op_file_ordinal": "lineitem", "op_partition_ordinal": "orders", "op_asof_snapshot": "events"}


@pytest.mark.parametrize("name", sorted(ROWS))
def test_no_row_is_left_out(spark, sf_dir, name):
    assert surround.book.queries[name](spark, sf_dir).count() == spark.read.parquet(f"{sf_dir}/{ROWS[name]}.parquet").count()


@pytest.mark.parametrize("name", ["op_join_left", "op_join_right", "op_join_full"])
def test_outer_joins_keep_unmatched_rows(spark, tmp_path, name):
    """Customers 0 to 29 against orders of customers 20 to 49."""
    spark.range(30).selectExpr("id as c_custkey", "'x' as c_name").coalesce(1).write.parquet(str(tmp_path / "customer.parquet"))
    spark.range(60).selectExpr("id as o_orderkey", "20 + id % 30 as o_custkey").coalesce(1).write.parquet(str(tmp_path / "orders.parquet"))
    out = surround.book.queries[name](spark, str(tmp_path))
    assert_same(out, surround.book.sql[name], str(tmp_path))
    got = out.collect()
    assert (sum(r.slot is None for r in got), sum(r.c_custkey is None for r in got)) == ({"op_join_left": 20, "op_join_right": 0, "op_join_full": 20}[name], {"op_join_left": 0, "op_join_right": 40, "op_join_full": 40}[name])


def test_snapshot_is_carried_over_blocks(spark, tmp_path):
    """Blocks without a mark take one from blocks before; events before the first mark have none."""
    ids = [3, 499, 500, 501, 40_001, 90_123, 90_500, 90_501]
    spark.createDataFrame([(i, datetime.datetime(2024, 1, 1)) for i in ids], "event_id long, ts timestamp").write.parquet(str(tmp_path / "events.parquet"))
    got = {r.event_id: r.snapshot for r in surround.op_asof_snapshot(spark, str(tmp_path)).collect()}
    assert got == {3: None, 499: None, 500: 500, 501: 500, 40_001: 500, 90_123: 500, 90_500: 90_500, 90_501: 90_500}


def test_histogram_holds_every_sampled_value(spark, sf_dir):
    got = surround.op_table_histogram(spark, sf_dir).collect()
    for c in surround._COLUMNS:
        mine = sorted((r.bucket, r.rows, r.low, r.high) for r in got if r.col == c)
        assert sum(r[1] for r in mine) == 256 and mine[0][0] == 1 and mine[-1][0] == 16
        assert all(a[3] < b[2] for a, b in zip(mine, mine[1:], strict=False))


def test_histogram_of_one_value(spark, tmp_path):
    spark.range(40).selectExpr("3.0d as l_quantity", "cast(id as double) as l_extendedprice", "0.0d as l_discount", "cast(id % 2 as double) as l_tax").coalesce(1).write.parquet(str(tmp_path / "lineitem.parquet"))
    out = surround.op_table_histogram(spark, str(tmp_path))
    assert_same(out, surround.book.sql["op_table_histogram"], str(tmp_path))
    assert [(r.bucket, r.rows) for r in out.where("col = 'l_quantity'").collect()] == [(1, 40)]


def test_bench_compares_by_turns(spark, capsys):
    import json

    import bench

    ran = []
    bench.compared("x", "4", 500, lambda: ran.append("a") or spark.range(5), lambda: ran.append("b") or spark.range(5), 2)
    line = json.loads(capsys.readouterr().out)
    assert ran == ["a", "b"] * 3 and line["rows"] == 500 and line["cpus"] == 4
    assert abs(line["overhead"] - (line["with_s"] / line["without_s"] - 1)) < 0.2
