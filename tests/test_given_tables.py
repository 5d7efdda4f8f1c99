"""Queries that work on a given table: their results follow its rows, as those of their SQL do."""

import math

from tests.compare import assert_same
from weavesample.functions import formulas
from weavesample.operators import skips
from weavesample.workloads import measures, methods, surround


BOOKS = (methods.book, measures.book, surround.book)


def _on(spark, folder, name, *tables):
    """The query over tables (name, SQL expressions of id, rows, files), equal to its SQL and read from them."""
    for table, columns, rows, files in tables:
        spark.range(0, rows, 1, files).selectExpr(*columns).write.parquet(f"{folder}/{table}.parquet")
    book = next(b for b in BOOKS if name in b.queries)
    out = book.queries[name](spark, str(folder))
    assert_same(out, book.sql[name], str(folder))
    return out


def test_fill_takes_the_first_rows(spark, tmp_path):
    out = _on(spark, tmp_path, "fill_rows", ("lineitem", ["id * 3 as l_orderkey", "id % 7 as l_partkey"], 900, 4))
    assert sorted((r.slot, r.k, r.skip, r.l_orderkey) for r in out.collect()) == [(i, i, 0, 3 * i) for i in range(256)]


def test_fill_of_a_short_table(spark, tmp_path):
    assert _on(spark, tmp_path, "fill_rows", ("lineitem", ["id as l_orderkey", "id as l_partkey"], 9, 1)).count() == 9


def test_bound_of_each_stream(spark, tmp_path):
    """A stream of 1,000 rows is its own list; one of 5,000 needs 1,024 (1 + ln(5,000 / 1,024)) insertions."""
    got = {r.l_linenumber: r for r in _on(spark, tmp_path, "handout_bound", ("lineitem", ["if(id < 1000, 1, 2) as l_linenumber"], 6_000, 3)).collect()}
    assert {k: (r.total, r.expected, r.within) for k, r in got.items()} == {1: (1_000.0, 1_256.0, True), 2: (5_000.0, 2_903.78, True)}


def test_grid_grows_with_the_years(spark, tmp_path):
    """3,000 rows a year, of which the last has no date."""
    out = _on(spark, tmp_path, "handout_grid", ("lineitem", ["if(id < 9000, timestamp'1992-06-01 00:00:00' + make_interval(cast(id div 3000 as int)), null) as l_shipdate"], 12_000, 3))
    got = {(r.n, r.upto, r.threads): (r.total, r.expected) for r in out.collect()}
    assert len(got) == 36 and {k[1]: v[0] for k, v in got.items()} == {1992: 3_000, 1993: 6_000, 1994: 9_000, None: 12_000}
    assert got[65536, 1994, 16] == (9_000, 9_032.0) and got[64, 1992, 1] == (3_000, 312.239)


def test_list_is_counted_at_its_rows(spark, tmp_path):
    """The first 1,024 rows all enter, and no more come for a stream that ends there."""
    out = _on(spark, tmp_path, "handout_list", ("lineitem", ["if(id < 1024, 1, 2) as l_linenumber"], 20_000, 3))
    got = {r.l_linenumber: (r.rows, r.insertions, r.handouts) for r in out.collect()}
    total = sum(1 for _ in skips.entries(1024, 20_000, 42))
    assert got == {1: (1_024, 1_024, 1_026), 2: (18_976, total - 1_024, total - 1_022)}


def test_list_for_two_to_the_62(spark):
    """Within four deviations of n(1 + ln(N/n)), where the stream is far longer than any table."""
    made = skips.skip_list(spark, 1024, 1 << 62, 42).count()
    assert abs(made - formulas.expected_insertions(1024, 2.0**62)) < 4 * math.sqrt(formulas.insertion_variance(1024, 1 << 62))


def test_every_order_is_sampled_alike(spark, tmp_path):
    """Tenths and priorities of 5,000 orders over 400 seeds: all 4,000 rows are there, chi-square within its bounds."""
    out = _on(spark, tmp_path, "inclusion_histogram", ("orders", ["if(id % 3 = 0, 'low', 'high') as o_orderpriority"], 5_000, 3)).collect()
    assert len(out) == 20 and sum(r.hits for r in out) == 4_000 and sum(r.rows for r in out) == 5_000
    assert abs(sum(r.expected for r in out) - 4_000) < 1e-6 and sum(r.chi2_term for r in out) < 19 + 4 * math.sqrt(38)


def test_histogram_of_few_orders(spark, tmp_path):
    """Each of seven orders is in each sample."""
    out = _on(spark, tmp_path, "inclusion_histogram", ("orders", ["'x' as o_orderpriority"], 7, 1)).collect()
    assert sum(r.hits for r in out) == 2_800 and all(r.hits == r.expected for r in out)


def test_bounded_sizes_of_the_table(spark, tmp_path):
    """Of 2,000 rows, 600, 200 and no more lie above the cuts; a side of at most 500 is held whole."""
    out = _on(spark, tmp_path, "merge_bounded_sizes", ("lineitem", ["case when id < 1400 then 20.0d when id < 1800 then 30.0d else 40.0d end as l_quantity"], 2_000, 3)).collect()
    got = {(r.cut, r.threshold): (r.left_rows, r.right_rows, r.m) for r in out}
    assert len(got) == 12 and got[25, 0.1][:2] == (1_400, 600) and got[44, 0.1] == (2_000, 0, 500)
    assert all(got[q, 0.001][2] <= got[q, 0.01][2] <= got[q, 0.1][2] for q in (25, 37, 44)) and all(r.chance <= r.threshold for r in out)


def test_bounded_sizes_of_no_rows(spark, tmp_path):
    assert _on(spark, tmp_path, "merge_bounded_sizes", ("lineitem", ["double(id) as l_quantity"], 0, 1)).count() == 0


def test_ways_of_large_tables():
    for a, b in ((36_000_000, 1_000), (36_000_000, 35_999_700), (5_000, 3), (1_500, 700), (10, 4), (10**12, 500)):
        assert abs(formulas._ln_choose(a, b) - float(math.log(math.comb(a, b)))) < 1e-10 * max(1, math.log(math.comb(a, b)) / 100)


def test_every_customer_meets_every_seed(spark, tmp_path):
    """One customer has no key, and so no draw."""
    out = _on(spark, tmp_path, "op_cross_seeds", ("customer", ["nullif(id, 7) * 5 as c_custkey"], 1_000, 3)).collect()
    assert sorted(r.seed for r in out) == list(range(20)) and all(r.n == 1_000 and 400 < r.low < 600 for r in out)


def test_draws_of_the_customers_keys(spark, tmp_path):
    """A null key has no draw."""
    out = _on(spark, tmp_path, "op_udf_scalar", ("customer", ["nullif(id, 3) * 11 as c_custkey"], 50, 3)).collect()
    assert len(out) == 50 and [(r.u, r.slot) for r in out if r.c_custkey is None] == [(None, None)]


def test_a_list_for_each_stream(spark, tmp_path):
    """Streams of 40 and of 1,960 rows: the short one is all fill."""
    out = _on(spark, tmp_path, "op_udtf_skips", ("lineitem", ["if(id < 40, 1, 2) as l_linenumber"], 2_000, 3)).collect()
    assert sorted(r.pos for r in out if r.l_linenumber == 1) == list(range(40))
    assert sorted((r.k, r.skip, r.pos, r.slot) for r in out if r.l_linenumber == 2) == list(skips.entries(64, 1_960, 42))
