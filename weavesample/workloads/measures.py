"""Baselines, cost and accuracy measures, estimation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from weavesample.functions import formulas, rng
from weavesample.operators import baselines, estimate, sampler, skips
from weavesample.workloads.base import N, SEED, Book, sample, table, with_sample

book = Book()
D13 = rng.sql_digits

book.add("single_stream_sample", with_sample("lineitem", "select * from smp", algo="Z"))(lambda spark, sf_dir: baselines.single_stream_sample(table(spark, sf_dir, "lineitem"), N, SEED))


def _locals_sql() -> str:
    lists = ",\n".join(skips.sql_skip_list(64, SEED + 1 + p, f"select count(*) from lineitem where l_linenumber = {p}", f"s{p}") for p in range(1, 8))
    union = " union all ".join(f"select {p} l_linenumber, * from s{p}" for p in range(1, 8))
    return f"""with t as materialized (select *, row_number() over (partition by l_linenumber order by pos) - 1 i from (select row_number() over () - 1 pos, * from lineitem)),
{lists}, u as ({union}), l as (select l_linenumber, slot, max(k) k from u group by all)
select l.l_linenumber::int l_linenumber, l.slot, l.k as version, l_orderkey, l_partkey from l join u using (l_linenumber, slot, k) join t on t.l_linenumber = l.l_linenumber and t.i = u.pos"""


@book.add("local_reservoirs", _locals_sql())
def local_reservoirs(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = sampler.with_positions(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber"))
    return baselines.local_reservoirs(at, "l_linenumber", 64, SEED, ["l_orderkey", "l_partkey"])


_LN_CHOOSE = "(lgamma({0} + 1) - lgamma({1} + 1) - lgamma({0} - {1} + 1))"


def _allocation_sql(m: int) -> str:
    """Part by part, the least number whose distribution function reaches the part's draw."""
    odds = f"exp({_LN_CHOOSE.format('c.n', 'y')} + {_LN_CHOOSE.format('(remain - c.n)', '(want - y)')} - {_LN_CHOOSE.format('remain', 'want')})"
    low, high = "greatest(0, want - (remain - c.n))", "least(want, c.n)"
    take = f"case when remain > c.n then len(list_filter(range({low}, {high}), lambda x: list_sum(list_transform(range({low}, x + 1), lambda y: {odds})) < {rng.sql_uniform(SEED, 'd', 'c.i')})) + {low} else want end"
    return f"""with recursive c as (select l_linenumber, count(*) n, row_number() over (order by l_linenumber) - 1 i from lineitem group by l_linenumber),
w(i, remain, want, l_linenumber, taken) as (
  select -1::bigint, (select count(*) from lineitem)::bigint, {m}::bigint, null::int, 0::bigint
  union all
  select i, remain - n, want - taken, l_linenumber, taken from (select c.i, remain, want, c.n, c.l_linenumber, ({take})::bigint taken from w join c on c.i = w.i + 1))
select l_linenumber, taken as rows from w where taken > 0"""


@book.add("merge_hypergeometric", _allocation_sql(100))
def merge_hypergeometric(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A merged sample of 100 from seven reservoirs of 64: how many rows each part gives."""
    at = sampler.with_positions(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber"))
    held = baselines.local_reservoirs(at, "l_linenumber", 64, SEED, ["l_orderkey", "l_partkey"])
    counts = {r.l_linenumber: r["count"] for r in at.groupBy("l_linenumber").count().collect()}
    merged = baselines.merge_hypergeometric(held, "l_linenumber", counts, 100, SEED)
    return merged.groupBy("l_linenumber").agg(F.count("*").alias("rows"))


_SHARES = (50, 60, 75, 90, 95, 99, 100)


@book.add(
    "merge_sizes",
    f"""with s as (select share, total, total * share // 100 a, total - total * share // 100 b from (values {", ".join(f"({x})" for x in _SHARES)}) v(share), (select count(*) total from lineitem))
select share, 1000 wanted, least(total, case when a > 500 then 500 else total end, case when b > 500 then 500 else total end)::int strict, (least(a, 500) + least(b, 500))::int attainable from s""",
)
def merge_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What two reservoirs of 500 give as the share of the line items that one of them sees grows."""
    return baselines.size_curve(spark, table(spark, sf_dir, "lineitem").count(), 500, _SHARES, 0.01).select("share", "wanted", "strict", "attainable")


@book.add("merge_zero_side", "select 1000 wanted, (least(0, 500) + least(n, 500))::int attainable, least(n, 500)::int strict, (case when least(n, 500) >= 1000 then 1 else 0 end)::double share_at_wanted from (select count(*) n from lineitem)")
def merge_zero_side(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two reservoirs of 500, one of which never sees a row."""
    total = table(spark, sf_dir, "lineitem").count()
    totals, sizes = [0, total], [0, min(500, total)]
    return spark.createDataFrame([(1000, formulas.attainable_size(totals, sizes), formulas.strictly_uniform_size(totals, sizes), formulas.feasible_share(1000, totals, sizes))], "wanted int, attainable int, strict int, share_at_wanted double")


@book.add(
    "merge_imbalance",
    """with c as (select q, count(*) filter (l_quantity <= q) a, count(*) filter (l_quantity > q) b from lineitem, (values (25), (40), (48), (50)) v(q) group by q)
select q::int cut, a left_rows, b right_rows, (least(a, 500) + least(b, 500))::bigint attainable, least(a + b, case when a > 500 then 500 else a + b end, case when b > 500 then 500 else a + b end)::bigint strict from c""",
)
def merge_imbalance(spark: SparkSession, sf_dir: str) -> DataFrame:
    items, out = table(spark, sf_dir, "lineitem"), None
    for q in (25, 40, 48, 50):
        one = items.agg(F.count_if(F.col("l_quantity") <= q).alias("a"), F.count_if(F.col("l_quantity") > q).alias("b")).select(F.lit(q).alias("cut"), "a", "b")
        out = one if out is None else out.union(one)
    rows = []
    for r in out.collect():
        totals, sizes = [r.a, r.b], [min(r.a, 500), min(r.b, 500)]
        rows.append((r["cut"], r.a, r.b, formulas.attainable_size(totals, sizes), formulas.strictly_uniform_size(totals, sizes)))
    return spark.createDataFrame(rows, "cut int, left_rows long, right_rows long, attainable long, strict long")


_BOUNDS = (0.001, 0.01, 0.05, 0.1)


_CUTS = (25, 37, 44)


@book.add(
    "merge_bounded_sizes",
    f"""with c as (select q, count(*) filter (l_quantity <= q) a, count(*) filter (l_quantity > q) b from lineitem, (values {", ".join(f"({q})" for q in _CUTS)}) v(q) group by q),
s as (select *, least(a, 500) sa, least(b, 500) sb from c), u as (select distinct unnest([a, b, a + b]) total from s),
l as (select total, 0::bigint h, 0.0::double ln_ways from u union all select total, h, sum(ln((total - h + 1)::double / h)) over (partition by total order by h rows unbounded preceding) from u, (select unnest(range(1, 1001)) h) where h <= total),
r as (select *, unnest(range(least(a + b, case when a > 500 then 500 else a + b end, case when b > 500 then 500 else a + b end), sa + sb + 1)) m from s),
g as (select q, a, b, m, unnest(range(greatest(0, m - sb), least(sa, m) + 1)) h from r),
p as (select q, a, b, m, greatest(1 - sum(exp(x.ln_ways + y.ln_ways - z.ln_ways)), 0) chance from g join l x on x.total = a and x.h = g.h join l y on y.total = b and y.h = m - g.h join l z on z.total = a + b and z.h = m group by all)
select q::int cut, a left_rows, b right_rows, x::double threshold, max(m)::int m, round(arg_max(chance, m), 6) chance from p, (values {", ".join(f"({x})" for x in _BOUNDS)}) v(x) where chance <= x group by q, a, b, x""",
)
def merge_bounded_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The merged size that a tolerated chance of non-uniformity buys, for line items of small and of large quantity."""
    low, high = (lambda q: F.count_if(F.col("l_quantity") <= q)), (lambda q: F.count_if(F.col("l_quantity") > q))
    seen = table(spark, sf_dir, "lineitem").agg(F.count("*").alias("rows"), *(f(q).alias(f"{s}{q}") for q in _CUTS for s, f in (("a", low), ("b", high)))).first()
    rows = []
    for q in _CUTS if seen["rows"] else ():
        totals = [seen[f"a{q}"], seen[f"b{q}"]]
        sizes = [min(t, 500) for t in totals]
        for threshold in _BOUNDS:
            m = formulas.bounded_size(totals, sizes, threshold)
            rows.append((q, *totals, threshold, m, round(max(0.0, 1 - formulas.feasible_share(m, totals, sizes)), 6)))
    return spark.createDataFrame(rows, "cut int, left_rows long, right_rows long, threshold double, m int, chance double")


def _rescan_sql(name: str, upto: str, n: int = N) -> str:
    """All numbers by their draws where they are few; else many draws, of which the first n different ones count."""
    return f"""with t as (select (row_number() over () - 1)::bigint pos, * from {name}), u as (select ({upto})::bigint upto),
few as (select pos from (select unnest(range(0, upto)) pos from u where upto <= {4 * n}) order by {D13(SEED, "d", "pos")}, pos limit {n}),
d as (select i, {D13(SEED, "d", "i")} % upto pos from (select unnest(range(0, {16 * (2 * n + 64)})) i), u where upto > {4 * n}),
many as (select pos from d group by pos order by min(i) limit {n})
select t.* from t join (select pos from few union all select pos from many) using (pos)"""


@book.add("rescan_sample", _rescan_sql("events", "(select count(*) from events)"))
def rescan_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.rescan_sample(table(spark, sf_dir, "events"), N, SEED)


@book.add("rescan_near_whole", _rescan_sql("customer", "(select count(*) from customer)", 1_000))
def rescan_near_whole(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sample of a thousand from tables of about that size: all rows where there are fewer, and never too few."""
    return baselines.rescan_sample(table(spark, sf_dir, "customer"), 1_000, SEED)


@book.add("rescan_whole", _rescan_sql("nation", "(select count(*) from nation)", 25))
def rescan_whole(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As many as there are."""
    return baselines.rescan_sample(table(spark, sf_dir, "nation"), 25, SEED)


@book.add("stale_sample", _rescan_sql("events", "(select count(*) * 7 // 10 // (count(*) // 4) * (count(*) // 4) from events)"))
def stale_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Refreshed at every quarter; seen when seven tenths have arrived."""
    events = table(spark, sf_dir, "events")
    total = events.count()
    return baselines.stale_sample(events, N, SEED, total // 4, total * 7 // 10)


@book.add("bernoulli_hash", f"select * from orders where {rng.sql_uniform(SEED, 'c', 'o_orderkey')} < 0.02")
def bernoulli_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.bernoulli(table(spark, sf_dir, "orders"), "o_orderkey", 0.02, SEED)


book.add("table_sample")(lambda spark, sf_dir: table(spark, sf_dir, "orders").sample(0.02, SEED))


@book.add("bottom_n", f"select * from orders order by {D13(SEED, 'b', 'o_orderkey')}, o_orderkey limit {N}")
def bottom_n(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.bottom_n(table(spark, sf_dir, "orders"), "o_orderkey", N, SEED)


def _expected_sql(n: str, total: str) -> str:
    return f"(case when {total} <= {n} then {total} else {n} * (1 + ln({total} / {n})) end)"


def _expected(n: Column, total: Column) -> Column:
    """``formulas.expected_insertions`` of columns."""
    return F.when(total <= n, total.cast("double")).otherwise(n * (1 + F.ln(total / n)))


@book.add("handout_bound", f"select l_linenumber, count(*)::double total, 1024 n, 128 threads, round({_expected_sql('1024', 'count(*)')} + 2 * 128, 2) expected, {_expected_sql('1024', 'count(*)')} + 2 * 128 < 40256 as within from lineitem group by l_linenumber")
def handout_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hand-outs for a sample of 1,024 of the line items of each number, and whether they stay below those for 2^64 rows."""
    streams = table(spark, sf_dir, "lineitem").groupBy("l_linenumber").agg(F.count("*").alias("total"))
    e = _expected(F.lit(1024), F.col("total")) + 2 * 128
    return streams.select("l_linenumber", F.col("total").cast("double").alias("total"), F.lit(1024).alias("n"), F.lit(128).alias("threads"), F.round(e, 2).alias("expected"), (e < 40_256).alias("within"))


@book.add(
    "handout_list",
    f"""with {skips.sql_skip_list(1024, SEED, "select count(*) from lineitem")}, c as (select count(*) total from lineitem),
t as (select row_number() over () - 1 pos, l_linenumber from lineitem), r as (select l_linenumber, count(*) as rows, count(k) insertions from t left join skips using (pos) group by l_linenumber)
select 1024 n, l_linenumber, rows, insertions, round({_expected_sql("1024", "total")} * rows / total, 3) expected, insertions + 2 handouts from r, c""",
)
def handout_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The whole list of a sample of 1,024, counted at the rows it takes: a thread for the line items of each number, and
    two operations for each thread."""
    items = table(spark, sf_dir, "lineitem").select("l_linenumber")
    total = items.count()
    gaps = skips.skip_list(spark, 1024, total, SEED).select("pos", "k")
    made = sampler.with_positions(items).join(F.broadcast(gaps), "pos", "left").groupBy("l_linenumber").agg(F.count("*").alias("rows"), F.count("k").alias("insertions"))
    expected = F.lit(formulas.expected_insertions(1024, total)) * F.col("rows") / total
    return made.select(F.lit(1024).alias("n"), "l_linenumber", "rows", "insertions", F.round(expected, 3).alias("expected"), (F.col("insertions") + 2).alias("handouts"))


@book.add(
    "handout_grid",
    f"""with y as (select year(l_shipdate)::int upto, count(*) c from lineitem group by 1), t as (select upto, (sum(c) over (order by upto nulls last))::bigint total from y)
select n, upto, total, threads, round({_expected_sql("n", "total")} + 2 * threads, 3) expected from t, (values (64), (1024), (65536)) a(n), (values (1), (16), (128)) c(threads)""",
)
def handout_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hand-outs as the line items grow year by year, by sample size and number of threads."""
    years = table(spark, sf_dir, "lineitem").groupBy(F.year("l_shipdate").alias("upto")).agg(F.count("*").alias("c"))
    grown = years.select("upto", F.sum("c").over(Window.orderBy(F.asc_nulls_last("upto"))).alias("total"))
    grid = spark.createDataFrame([(n, t) for n in (64, 1024, 65536) for t in (1, 16, 128)], "n int, threads int")
    return grown.crossJoin(F.broadcast(grid)).select("n", "upto", "total", "threads", F.round(_expected(F.col("n"), F.col("total")) + 2 * F.col("threads"), 3).alias("expected"))


_SIZES = (64, 256, 1024)


_GROWING = ("lineitem", "orders", "events")


def _growth_sql() -> str:
    lists = ",\n".join(skips.sql_skip_list(n, SEED, f"select count(*) from {t}", f"g{n}_{t}") for t in _GROWING for n in _SIZES)
    totals = ", ".join(f"t_{t} as (select (select count(*) from {t}) * p // 8 total from (values (1), (2), (4), (8)) v(p))" for t in _GROWING)
    rows = " union all ".join(f"select '{t}' relation, {n} n, t_{t}.total, count(*) actual from g{n}_{t}, t_{t} where pos < t_{t}.total group by t_{t}.total" for t in _GROWING for n in _SIZES)
    return f"with {totals}, {lists}, r as ({rows}) select relation, n, total, actual, round(case when total <= n then total else n * (1 + ln(total / n)) end, 3) expected from r"


@book.add("insertion_growth", _growth_sql())
def insertion_growth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Insertions as each input doubles: the growth is logarithmic."""
    out = None
    for t in _GROWING:
        total = table(spark, sf_dir, t).count()
        totals = spark.createDataFrame([(total * p // 8,) for p in (1, 2, 4, 8)], "total long")
        for n in _SIZES:
            gaps = skips.skip_list(spark, n, total, SEED).select("pos")
            one = gaps.join(F.broadcast(totals), F.col("pos") < F.col("total")).groupBy("total").agg(F.count("*").alias("actual")).withColumns({"n": F.lit(n), "relation": F.lit(t)})
            out = one if out is None else out.union(one)
    expected = F.when(F.col("total") <= F.col("n"), F.col("total").cast("double")).otherwise(F.col("n") * (1 + F.ln(F.col("total") / F.col("n"))))
    return out.select("relation", "n", "total", "actual", F.round(expected, 3).alias("expected"))


@book.add(
    "random_draw_savings",
    f"with {skips.sql_skip_list(N, SEED, 'select count(*) from lineitem')}, c as (select count(*) total from lineitem)\n"
    f"select 'per row' algo, total - {N} draws, total as rows from c union all select 'gap list', (select count(*) from skips where k >= {N}) * 3, total from c",
)
def random_draw_savings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Decisions drawn: one per row after the fill, against three per insertion (product, gap, slot)."""
    total = table(spark, sf_dir, "lineitem").count()
    gaps = skips.skip_list(spark, N, total, SEED).where(F.col("k") >= N)
    each = spark.createDataFrame([("per row", total - N, total)], "algo string, draws long, rows long")
    return each.union(gaps.agg(F.lit("gap list").alias("algo"), (F.count("*") * 3).alias("draws"), F.lit(total).alias("rows")))


_RUNS, _SMALL = 400, 10


def _u_by_seed(stream: str):
    digits = F.conv(F.substring(F.md5(F.concat_ws(":", F.col("seed").cast("string"), F.lit(stream), F.col("j").cast("string"))), 1, 13), 16, 10).cast("long")
    return digits


_BY_SEED = "('0x' || substr(md5(seed || ':{}:' || j), 1, 13))::bigint"


@book.add(
    "inclusion_histogram",
    f"""with c as (select count(*) total from orders),
g as (select seed, j from (select unnest(range(0, {_RUNS})) seed), (select unnest(range(0, case when total <= {_SMALL} then 0 else ceil({_SMALL} * ln(total / {_SMALL}) * 1.5 + 150)::bigint end)) j from c)),
d as (select seed, j, ln(({_BY_SEED.format("w")} + 0.5) / 4503599627370496.0::double) lw, ln(({_BY_SEED.format("s")} + 0.5) / 4503599627370496.0::double) ls, ({_BY_SEED.format("j")} % {_SMALL})::int slot from g),
w as (select *, exp(sum(lw) over (partition by seed order by j rows unbounded preceding) / {_SMALL}) w from d),
p as (select seed, j + {_SMALL} k, slot, {_SMALL - 1} + sum(floor(least(ls / case when w < 1e-8 then -w - w * w / 2 else ln(1 - w) end, total))::bigint + 1) over (partition by seed order by j rows unbounded preceding) pos from w, c),
a as (select seed, k, slot, pos from p, c where pos < total union all select seed, i, i::int, i from (select unnest(range(0, {_RUNS})) seed), (select unnest(range(0, least({_SMALL}, total))) i from c)),
l as (select seed, slot, arg_max(pos, k) pos from a group by all), h as (select pos, count(*) hits from l group by pos),
t as (select (row_number() over () - 1)::bigint pos, o_orderpriority from orders),
b as (select (pos * 10 // total)::int bin, o_orderpriority, count(*) as rows, coalesce(sum(hits), 0)::bigint hits, {_RUNS} * least({_SMALL}, any_value(total)) * count(*) / any_value(total)::double expected from t left join h using (pos), c group by 1, 2)
select bin, o_orderpriority, rows, hits, expected, round(pow(hits - expected, 2) / expected, 6) chi2_term from b""",
)
def inclusion_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How often the orders of each tenth of the table and each priority are sampled over many seeds."""
    orders = table(spark, sf_dir, "orders").select("o_orderpriority")
    total = orders.count()
    grid = spark.range(_RUNS).select(F.col("id").alias("seed")).crossJoin(spark.range(formulas.gaps_needed(_SMALL, total)).select(F.col("id").alias("j")))
    u = lambda s: (_u_by_seed(s) + 0.5) / float(rng.BITS)
    w = Window.partitionBy("seed").orderBy("j").rowsBetween(Window.unboundedPreceding, 0)
    d = grid.withColumns({"lw": F.ln(u("w")), "ls": F.ln(u("s")), "slot": (_u_by_seed("j") % _SMALL).cast("int")})
    d = d.withColumn("w", F.exp(F.sum("lw").over(w) / _SMALL))
    d = d.withColumn("gap", F.floor(F.least(F.col("ls") / skips.log_rest(F.col("w")), F.lit(float(total)))))
    d = d.select("seed", (F.col("j") + _SMALL).alias("k"), "slot", (F.sum(F.col("gap") + 1).over(w) + _SMALL - 1).alias("pos")).where(F.col("pos") < total)
    fill = spark.range(_RUNS).select(F.col("id").alias("seed")).crossJoin(skips.fill_rows(spark, _SMALL, total).select("k", "slot", "pos"))
    last = d.union(fill).groupBy("seed", "slot").agg(F.max_by("pos", "k").alias("pos"))
    hits = last.groupBy("pos").agg(F.count("*").alias("hits"))
    at = sampler.with_positions(orders).join(F.broadcast(hits), "pos", "left").withColumn("bin", F.expr(f"cast(pos * 10 div {total} as int)"))
    expected = F.col("rows") * (_RUNS * min(_SMALL, total)) / F.lit(float(total))
    cells = at.groupBy("bin", "o_orderpriority").agg(F.count("*").alias("rows"), F.coalesce(F.sum("hits"), F.lit(0)).alias("hits")).withColumn("expected", expected)
    return cells.withColumn("chi2_term", F.round(F.pow(F.col("hits") - F.col("expected"), F.lit(2)) / F.col("expected"), 6))


PREDICATES = {
    "quantity <= 10": "l_quantity <= 10",
    "flag R": "l_returnflag = 'R'",
    "discount and year": "l_discount >= 0.05 and year(l_shipdate) = 1995",
    "expensive": "l_extendedprice > 50000",
    "none": "l_quantity < 0",
}


def _filters_sql() -> str:
    rows = " union all ".join(f"select '{name}' predicate, (select count(*) from smp where {p}) hits, (select count(*) from lineitem where {p}) true_rows" for name, p in PREDICATES.items())
    return with_sample("lineitem", f"""select predicate, hits, round(t * (hits / n), 4) estimate, true_rows, round(greatest(greatest(t * (hits / n), 1.0) / greatest(true_rows, 1.0), greatest(true_rows, 1.0) / greatest(t * (hits / n), 1.0)), 6) q_error
from ({rows}), (select count(*)::double t from lineitem), (select count(*)::double n from smp)""")


@book.add("estimate_filters", _filters_sql())
def estimate_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = table(spark, sf_dir, "lineitem")
    s = sample(spark, sf_dir, "lineitem")
    est = estimate.estimate_filters(s, items.count(), PREDICATES)
    true = items.agg(*(F.count_if(F.expr(p)).alias(f"_{i}") for i, p in enumerate(PREDICATES.values())))
    true = true.select(F.inline(F.array(*(F.struct(F.lit(name).alias("predicate"), F.col(f"_{i}").alias("true_rows")) for i, name in enumerate(PREDICATES)))))
    return est.join(true, "predicate").select("predicate", "hits", F.round("estimate", 4).alias("estimate"), "true_rows", F.round(estimate.q_error(F.col("estimate"), F.col("true_rows")), 6).alias("q_error"))


@book.add("estimate_groups", with_sample("lineitem", "select l_returnflag, l_linestatus, count(*) hits, round(count(*) * (select count(*) from lineitem) / (select count(*) from smp), 4) estimate from smp group by all"))
def estimate_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = estimate.estimate_groups(sample(spark, sf_dir, "lineitem"), table(spark, sf_dir, "lineitem").count(), ["l_returnflag", "l_linestatus"])
    return out.withColumn("estimate", F.round("estimate", 4))


@book.add(
    "estimate_joins",
    with_sample(
        "lineitem",
        """, j as (select count(*) c from smp join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey where o_orderpriority = '1-URGENT' and c_mktsegment = 'BUILDING'),
t as (select count(*) c from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey where o_orderpriority = '1-URGENT' and c_mktsegment = 'BUILDING')
select round(j.c * ((select count(*) from lineitem)::double / (select count(*) from smp)), 4) estimate, t.c true_rows from j, t""",
    ).replace(")\n, j", "),\nj"),
)
def estimate_joins(spark: SparkSession, sf_dir: str) -> DataFrame:
    items, orders, customer = (table(spark, sf_dir, t) for t in ("lineitem", "orders", "customer"))
    side = orders.where("o_orderpriority = '1-URGENT'").join(customer.where("c_mktsegment = 'BUILDING'"), F.col("o_custkey") == F.col("c_custkey"))
    on = F.col("l_orderkey") == F.col("o_orderkey")
    est = estimate.estimate_join(sample(spark, sf_dir, "lineitem"), items.count(), side, on)
    return est.crossJoin(items.join(side, on).agg(F.count("*").alias("true_rows"))).select(F.round("estimate", 4).alias("estimate"), "true_rows")


@book.add(
    "estimate_distinct",
    with_sample(
        "lineitem",
        """, f as (select l_suppkey, count(*) c from smp group by all), s as (select count(*) d, count(*) filter (c = 1) f1, count(*) filter (c = 2) f2, sum(c) n from f), t as (select count(*)::double total from lineitem)
select d::double naive, round(least(sqrt(total / n) * f1 + d - f1, total), 4) gee, round(least(d + f1 * f1 / (2.0::double * greatest(f2, 1)), total), 4) chao, (select count(distinct l_suppkey) from lineitem) true_values from s, t""",
    ).replace(")\n, f", "),\nf"),
)
def estimate_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = table(spark, sf_dir, "lineitem")
    est = estimate.estimate_distinct(sample(spark, sf_dir, "lineitem"), items.count(), "l_suppkey")
    return est.crossJoin(items.agg(F.countDistinct("l_suppkey").alias("true_values"))).select("naive", F.round("gee", 4).alias("gee"), F.round("chao", 4).alias("chao"), "true_values")


def _grown(spark: SparkSession, total: int, steps: int = 10) -> tuple[DataFrame, DataFrame]:
    """Steps (step, upto, stale_upto) and their samples (step, pos) of a relation that grows."""
    rows = [(s, total * s // steps, total * max(1, s // 4 * 4) // steps) for s in range(1, steps + 1)]
    table_ = spark.createDataFrame(rows, "step int, upto long, stale_upto long")
    gaps = skips.skip_list(spark, N, total, SEED)
    return table_, gaps


_STEPS = "steps as (select step, c * step // 10 upto, c * greatest(1, step // 4 * 4) // 10 stale_upto, c // 10 width from (select unnest(range(1, 11)) step), (select count(*) c from events))"


@book.add(
    "fresh_vs_stale",
    f"""with {skips.sql_skip_list(N, SEED, "select count(*) from events")}, {_STEPS},
fresh as (select step, slot, arg_max(pos, k) pos from steps join skips on pos < upto group by all), stale as (select step, slot, arg_max(pos, k) pos from steps join skips on pos < stale_upto group by all),
h as (select s.step, s.upto, s.width, (select count(*) from fresh f where f.step = s.step and f.pos >= s.upto - s.width) hf, (select count(*) from fresh f where f.step = s.step) nf,
  (select count(*) from stale f where f.step = s.step and f.pos >= s.upto - s.width) hs, (select count(*) from stale f where f.step = s.step) ns from steps s)
select step::int step, round(upto * (hf / nf), 4) est_fresh, round(upto * (hs / ns), 4) est_stale, width true_rows,
 round(greatest(greatest(upto * (hf / nf), 1.0) / width, width / greatest(upto * (hf / nf), 1.0)), 6) q_fresh, round(greatest(greatest(upto * (hs / ns), 1.0) / width, width / greatest(upto * (hs / ns), 1.0)), 6) q_stale from h""",
)
def fresh_vs_stale(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Estimates of how many of the rows so far are among the newest tenth, from a current and from an old sample."""
    total = table(spark, sf_dir, "events").count()
    steps, gaps = _grown(spark, total)
    width = total // 10

    def hits(limit: str, name: str) -> DataFrame:
        last = gaps.join(F.broadcast(steps), F.col("pos") < F.col(limit)).groupBy("step", "upto", "slot").agg(F.max_by("pos", "k").alias("pos"))
        return last.groupBy("step", "upto").agg((F.col("upto") * (F.count_if(F.col("pos") >= F.col("upto") - width) / F.count("*"))).alias(name))

    both = hits("upto", "est_fresh").join(hits("stale_upto", "est_stale"), ["step", "upto"]).withColumn("true_rows", F.lit(width).cast("long"))
    q = lambda c: F.round(estimate.q_error(F.col(c), F.col("true_rows").cast("double")), 6)
    return both.select("step", F.round("est_fresh", 4).alias("est_fresh"), F.round("est_stale", 4).alias("est_stale"), "true_rows", q("est_fresh").alias("q_fresh"), q("est_stale").alias("q_stale"))


_DONE = "o_orderstatus = 'F'"


@book.add(
    "fresh_vs_stale_orders",
    f"""with {skips.sql_skip_list(N, SEED, "select count(*) from orders")},
steps as (select step, c * step // 10 upto, c * greatest(1, step // 4 * 4) // 10 stale_upto from (select unnest(range(1, 11)) step), (select count(*) c from orders)),
fresh as (select step, slot, arg_max(pos, k) pos from steps join skips on pos < upto group by all), stale as (select step, slot, arg_max(pos, k) pos from steps join skips on pos < stale_upto group by all),
f as (select step, count(*) filter ({_DONE}) / count(*) share from fresh join orders on o_orderkey = pos group by step), s as (select step, count(*) filter ({_DONE}) / count(*) share from stale join orders on o_orderkey = pos group by step),
t as (select step, count(*) filter ({_DONE}) true_rows from steps join orders on o_orderkey < upto group by step)
select step::int step, true_rows, round(greatest(greatest(upto * f.share, 1.0) / true_rows, true_rows / greatest(upto * f.share, 1.0)), 6) q_fresh, round(greatest(greatest(upto * s.share, 1.0) / true_rows, true_rows / greatest(upto * s.share, 1.0)), 6) q_stale
from steps join f using (step) join s using (step) join t using (step)""",
)
def fresh_vs_stale_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The control: what is estimated does not drift with the order of arrival, so an old sample is as good as a new one."""
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("pos"), F.expr(_DONE).alias("done"))
    steps, gaps = _grown(spark, orders.count())

    def shares(limit: str, name: str) -> DataFrame:
        last = gaps.join(F.broadcast(steps), F.col("pos") < F.col(limit)).groupBy("step", "slot").agg(F.max_by("pos", "k").alias("pos"))
        return orders.join(F.broadcast(last), "pos").groupBy("step").agg((F.count_if("done") / F.count("*")).alias(name))

    # Rows up to each step, from the counts of the stretches between steps.
    width = orders.join(F.broadcast(steps.select("step", "upto")), F.col("pos") < F.col("upto")).groupBy("step", "upto").agg(F.count_if("done").alias("true_rows"))
    both = width.join(shares("upto", "fresh"), "step").join(shares("stale_upto", "stale"), "step")
    q = lambda c: F.round(estimate.q_error(F.col("upto") * F.col(c), F.col("true_rows").cast("double")), 6)
    return both.select("step", "true_rows", q("fresh").alias("q_fresh"), q("stale").alias("q_stale"))


@book.add(
    "staleness_curve",
    f"""with {skips.sql_skip_list(N, SEED, "select count(*) from events")}, {_STEPS}
select step::int step, max(pos) filter (pos < upto) latest, round(max(pos) filter (pos < upto) / upto, 6) reach, upto - stale_upto rows_since from steps join skips on pos < upto group by step, upto, stale_upto""",
)
def staleness_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    steps, gaps = _grown(spark, table(spark, sf_dir, "events").count())
    out = gaps.join(F.broadcast(steps), F.col("pos") < F.col("upto")).groupBy("step", "upto", "stale_upto").agg(F.max("pos").alias("latest"))
    return out.select("step", "latest", F.round(F.col("latest") / F.col("upto"), 6).alias("reach"), (F.col("upto") - F.col("stale_upto")).alias("rows_since"))
