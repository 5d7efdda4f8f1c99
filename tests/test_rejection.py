"""Lists by rejection against their SQL where most of their gaps lie behind the switch."""

import math

import pytest

from tests.compare import assert_same
from weavesample.operators import skips
from weavesample.workloads import methods


@pytest.fixture(scope="module")
def long_dir(spark, tmp_path_factory):
    folder = tmp_path_factory.mktemp("long")
    spark.range(150_000).selectExpr("id as o_orderkey", "id % 7 as o_custkey").coalesce(1).write.parquet(str(folder / "orders.parquet"))
    return str(folder)


@pytest.mark.parametrize("n,seen", [(4, 89), (64, 1_409), (64, 64_000), (1024, 1_024_000)])
def test_quick_acceptance_stays_below_the_odds(n, seen):
    for gap in (0, 1, 2, 5, 50, 500, 5_000):
        exact = math.log(n / (seen + 1 - n + gap)) + skips._ln_longer(n, seen, gap)
        assert skips._ln_low(n, seen, gap) <= exact + 1e-7


def test_list_equals_its_sql(spark, long_dir):
    assert_same(methods.skip_list_z(spark, long_dir), methods.book.sql["skip_list_z"], long_dir)


def test_blocks_equal_their_sql(spark, long_dir):
    assert_same(methods.skip_list_z_blocks(spark, long_dir), methods.book.sql["skip_list_z_blocks"], long_dir)


def test_sample_equals_its_sql(spark, long_dir):
    assert_same(methods.sample_z(spark, long_dir), methods.book.sql["sample_z"], long_dir)
