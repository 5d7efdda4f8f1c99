"""The ordinary operators around samples, one query each, on a sample and its base table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from weavesample.functions import rng, udfs
from weavesample.operators import estimate, sampler, skips, stratified
from weavesample.sources import tokens
from weavesample.sources.datasource import WeaveSample
from weavesample.streaming import reservoir
from weavesample.workloads.base import N, SEED, Book, sample, scratch, table, with_sample
from weavesample.workloads.methods import _TOKENS, _stratified_sql

book = Book()


def _items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sample(spark, sf_dir, "lineitem")


def _orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sample(spark, sf_dir, "orders")


def on_items(body: str) -> str:
    return with_sample("lineitem", body)


def on_orders(body: str) -> str:
    return with_sample("orders", body)


def on_events(body: str) -> str:
    return with_sample("events", body)


@book.add("op_scan_parquet", "select count(*) n, sum(l_quantity) quantity, min(l_shipdate) first_ship from lineitem where l_quantity > 30")
def op_scan_parquet(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").where("l_quantity > 30").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"), F.min("l_shipdate").alias("first_ship"))


@book.add("op_scan_text", f"select count(*) tuples, sum(strlen(token))::bigint bytes, count(distinct token) kinds from {_TOKENS}")
def op_scan_text(spark, sf_dir):
    """Tokens written as lines of text and read back."""
    path = scratch(spark)
    tokens.write_text(tokens.document_tokens(table(spark, sf_dir, "documents")), path)
    return tokens.read_text(spark, path).agg(F.count("*").alias("tuples"), F.sum(F.octet_length("token")).cast("long").alias("bytes"), F.countDistinct("token").alias("kinds"))


@book.add("op_scan_csv_json_orc", "select f as format, r_regionkey, r_name from region, (values ('csv'), ('json'), ('orc')) v(f)")
def op_scan_csv_json_orc(spark, sf_dir):
    region, out, path = table(spark, sf_dir, "region").select("r_regionkey", "r_name"), None, scratch(spark)
    for f in ("csv", "json", "orc"):
        region.write.format(f).save(f"{path}/{f}")
        one = spark.read.schema(region.schema).format(f).load(f"{path}/{f}").select(F.lit(f).alias("format"), "r_regionkey", "r_name")
        out = one if out is None else out.union(one)
    return out


@book.add("op_file_ordinal", "select (row_number() over () - 1)::bigint pos, l_orderkey, l_partkey from lineitem")
def op_file_ordinal(spark, sf_dir):
    return sampler.with_positions(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey"), "file").select("pos", "l_orderkey", "l_partkey")


@book.add("op_partition_ordinal", "select o_orderkey pos, o_orderkey from orders")
def op_partition_ordinal(spark, sf_dir):
    return sampler.with_positions(table(spark, sf_dir, "orders").select("o_orderkey"), "partition").select("pos", "o_orderkey")


@book.add("op_datasource", on_orders("select slot, version, o_orderkey, o_totalprice, o_orderpriority from smp"))
def op_datasource(spark, sf_dir):
    spark.dataSource.register(WeaveSample)
    out = spark.read.format("weavesample").option("path", f"{sf_dir}/orders.parquet").option("n", N).option("seed", SEED).load()
    return out.select("slot", "version", "o_orderkey", "o_totalprice", "o_orderpriority")


@book.add("op_sink_versions", on_events("select slot, version, event_id from smp"))
def op_sink_versions(spark, sf_dir):
    """Two versions are written; readers take the latest."""
    events = table(spark, sf_dir, "events").select("event_id", "value")
    half = events.count() // 2
    sink = reservoir.ReservoirSink(spark, scratch(spark), N, SEED, "event_id", ["event_id", "value"])
    sink.foreach_batch(events.where(F.col("event_id") < half), 0)
    sink.foreach_batch(events.where(F.col("event_id") >= half), 1)
    return sink.sample().select("slot", "version", "event_id")


@book.add("op_project_struct", on_items("select slot, l_orderkey as order_key, l_extendedprice * (1 - l_discount) net from smp"))
def op_project_struct(spark, sf_dir):
    packed = _items(spark, sf_dir).select("slot", F.struct("l_orderkey", "l_extendedprice", "l_discount").alias("row"))
    return packed.select("slot", F.col("row.l_orderkey").alias("order_key"), (F.col("row.l_extendedprice") * (1 - F.col("row.l_discount"))).alias("net"))


@book.add("op_filter_mix", on_items("select slot, l_partkey, p_brand from smp join part on l_partkey = p_partkey where (l_quantity between 5 and 45 and l_returnflag in ('A', 'R')) or (p_brand like '%1' and not l_linestatus = 'O') or regexp_matches(p_type, '^[A-M]') and l_tax is not null"))
def op_filter_mix(spark, sf_dir):
    joined = _items(spark, sf_dir).join(table(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
    a = F.col("l_quantity").between(5, 45) & F.col("l_returnflag").isin("A", "R")
    b = F.col("p_brand").like("%1") & ~(F.col("l_linestatus").eqNullSafe("O"))
    c = F.col("p_type").rlike("^[A-M]") & F.col("l_tax").isNotNull()
    return joined.where(a | b | c).select("slot", "l_partkey", "p_brand")


@book.add("op_case_coalesce", on_orders("select slot, case when o_totalprice > 200000 then 'high' when o_totalprice > 100000 then 'mid' else 'low' end band, coalesce(nullif(o_orderstatus, 'P'), 'pending') status, o_totalprice::decimal(18, 2)::varchar price, strftime(o_orderdate, '%Y-%m-%d') as day from smp"))
def op_case_coalesce(spark, sf_dir):
    p = F.col("o_totalprice")
    return _orders(spark, sf_dir).select("slot", F.when(p > 200000, "high").when(p > 100000, "mid").otherwise("low").alias("band"), F.coalesce(F.nullif(F.col("o_orderstatus"), F.lit("P")), F.lit("pending")).alias("status"), p.cast("decimal(18,2)").cast("string").alias("price"), F.date_format("o_orderdate", "yyyy-MM-dd").alias("day"))


_JOIN = on_items("select slot, l_orderkey, o_totalprice from smp join orders on l_orderkey = o_orderkey")
for _name, _hint in (("op_join_broadcast", "broadcast"), ("op_join_merge", "merge"), ("op_join_shuffle_hash", "shuffle_hash")):
    book.add(_name, _JOIN)(lambda spark, sf_dir, h=_hint: _items(spark, sf_dir).hint(h).join(table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).select("slot", "l_orderkey", "o_totalprice"))

_OUTER = "select c_custkey, slot, o_orderkey from customer {} join smp on c_custkey = o_custkey"
for _name, _how in (("op_join_left", "left"), ("op_join_right", "right"), ("op_join_full", "full")):
    book.add(_name, on_orders(_OUTER.format(_how)))(
        lambda spark, sf_dir, h=_how: table(spark, sf_dir, "customer").join(_orders(spark, sf_dir), F.col("c_custkey") == F.col("o_custkey"), h).select("c_custkey", "slot", "o_orderkey")
    )

book.add("op_semi_sampled", on_items("select count(*) n, sum(l_quantity) quantity from lineitem where l_orderkey in (select l_orderkey from smp)"))(
    lambda spark, sf_dir: table(spark, sf_dir, "lineitem").join(F.broadcast(_items(spark, sf_dir).select("l_orderkey")), "l_orderkey", "left_semi").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))
)
book.add("op_anti_unsampled", on_items("select count(*) n, sum(l_quantity) quantity from lineitem where l_orderkey not in (select l_orderkey from smp)"))(
    lambda spark, sf_dir: table(spark, sf_dir, "lineitem").join(F.broadcast(_items(spark, sf_dir).select("l_orderkey")), "l_orderkey", "left_anti").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))
)


@book.add("op_theta_join", with_sample("supplier", "select n_name, s_suppkey from nation join smp on s_acctbal > n_nationkey * 400 and s_nationkey <> n_nationkey", n=64))
def op_theta_join(spark, sf_dir):
    s = sample(spark, sf_dir, "supplier", 64)
    return table(spark, sf_dir, "nation").join(F.broadcast(s), (F.col("s_acctbal") > F.col("n_nationkey") * 400) & (F.col("s_nationkey") != F.col("n_nationkey"))).select("n_name", "s_suppkey")


@book.add(
    "op_range_lease_join",
    f"with {skips.sql_skip_list(N, SEED, 'select count(*) from events')} select k, count(*) as rows, count(*) filter (event_type = 'error') errors from events join skips on event_id between pos - skip and pos group by k",
)
def op_range_lease_join(spark, sf_dir):
    """Rows to the gap that covers them: a range join over buckets of positions."""
    events, width = table(spark, sf_dir, "events").select("event_id", "event_type"), 64
    gaps = skips.skip_list(spark, N, events.count(), SEED).withColumn("first", F.col("pos") - F.col("skip"))
    gaps = gaps.withColumn("b", F.explode(F.sequence(F.floor(F.col("first") / width), F.floor(F.col("pos") / width))))
    hit = events.withColumn("b", F.floor(F.col("event_id") / width)).join(F.broadcast(gaps), "b").where("event_id between first and pos")
    return hit.groupBy("k").agg(F.count("*").alias("rows"), F.count_if(F.col("event_type") == "error").alias("errors"))


_BLOCK = 1 << 14


@book.add("op_asof_snapshot", "select event_id, event_id // 500 * 500 snapshot from events")
def op_asof_snapshot(spark, sf_dir):
    """The newest snapshot at or before each event, by a union and one window per block of ids.

    A block without a mark before an event takes the newest mark of the blocks before it.
    """
    events = table(spark, sf_dir, "events").select("event_id", F.lit(None).cast("long").alias("snapshot"))
    marks = table(spark, sf_dir, "events").where("event_id % 500 = 0").select("event_id", F.col("event_id").alias("snapshot"))
    block = F.floor(F.col("event_id") / _BLOCK)
    both = marks.withColumn("_m", F.lit(0)).union(events.withColumn("_m", F.lit(1))).withColumn("_block", block)
    before = Window.orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    newest = both.groupBy("_block").agg(F.max("snapshot").alias("_newest")).select("_block", F.max("_newest").over(before).alias("_carried"))
    w = Window.partitionBy("_block").orderBy("event_id", "_m").rowsBetween(Window.unboundedPreceding, 0)
    within = both.withColumn("snapshot", F.last("snapshot", ignorenulls=True).over(w)).where("_m = 1")
    return within.join(F.broadcast(newest), "_block").select("event_id", F.coalesce("snapshot", "_carried").alias("snapshot"))


@book.add("op_interval_join", on_events("select s.event_id, e.event_id other from smp s join events e on e.user_id = s.user_id and e.ts >= s.ts - interval 10 minute and e.ts <= s.ts + interval 10 minute and e.event_id <> s.event_id"))
def op_interval_join(spark, sf_dir):
    s = sample(spark, sf_dir, "events").select("event_id", "user_id", F.col("ts").alias("at"))
    e = table(spark, sf_dir, "events").select(F.col("event_id").alias("other"), "user_id", "ts")
    near = F.expr("ts >= at - interval 10 minutes and ts <= at + interval 10 minutes and other <> event_id")
    return e.join(F.broadcast(s), "user_id").where(near).select("event_id", "other")


@book.add("op_cross_seeds", "select seed, count(*) n, count_if((('0x' || substr(md5(seed || ':w:' || c_custkey), 1, 13))::bigint + 0.5) / 4503599627370496 < 0.5)::bigint low from customer, (select unnest(range(0, 20)) seed) group by seed")
def op_cross_seeds(spark, sf_dir):
    """Every customer meets every seed; about half of the draws are low."""
    grid = table(spark, sf_dir, "customer").select("c_custkey").crossJoin(F.broadcast(spark.range(20).withColumnRenamed("id", "seed")))
    u = (F.conv(F.substring(F.md5(F.concat(F.col("seed").cast("string"), F.lit(":w:"), F.col("c_custkey").cast("string"))), 1, 13), 16, 10).cast("long") + 0.5) / float(rng.BITS)
    return grid.groupBy("seed").agg(F.count("*").alias("n"), F.count_if(u < 0.5).alias("low"))


_BASIC = "count(*) n, round(sum(l_extendedprice), 4) total, round(avg(l_discount), 9) discount, min(l_quantity) low, max(l_quantity) high"


@book.add("op_agg_basic", on_items(f"select l_returnflag, {_BASIC} from smp group by all"))
def op_agg_basic(spark, sf_dir):
    return _items(spark, sf_dir).groupBy("l_returnflag").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 4).alias("total"), F.round(F.avg("l_discount"), 9).alias("discount"), F.min("l_quantity").alias("low"), F.max("l_quantity").alias("high"))


@book.add("op_agg_scaled", on_items("select l_returnflag, round(count(*) * f, 4) as rows, round(sum(l_quantity) * f, 4) quantity from smp, (select (select count(*) from lineitem)::double / (select count(*) from smp) f) group by l_returnflag, f"))
def op_agg_scaled(spark, sf_dir):
    out = estimate.scaled_agg(_items(spark, sf_dir), table(spark, sf_dir, "lineitem").count(), ["l_returnflag"], {"quantity": "l_quantity"})
    return out.select("l_returnflag", F.round("rows", 4).alias("rows"), F.round("quantity", 4).alias("quantity"))


book.add("op_agg_distinct", on_items("select (select count(distinct l_suppkey) from smp) sampled, (select count(distinct l_suppkey) from lineitem) everywhere"))(
    lambda spark, sf_dir: _items(spark, sf_dir).agg(F.countDistinct("l_suppkey").alias("sampled")).crossJoin(table(spark, sf_dir, "lineitem").agg(F.countDistinct("l_suppkey").alias("everywhere")))
)
book.add("op_agg_approx_distinct", "select l_returnflag, count(distinct l_partkey) exact_values, true as within from lineitem group by all")(
    lambda spark, sf_dir: table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("exact_values"), (F.abs(F.approx_count_distinct("l_partkey", 0.02) / F.countDistinct("l_partkey") - 1) < 0.1).alias("within"))
)


@book.add("op_agg_stats", on_orders("select o_orderpriority, round(stddev_samp(o_totalprice), 4) dev, round(corr(o_totalprice, o_custkey), 8) r, round(quantile_cont(o_totalprice, 0.9), 4) p90, round(median(o_totalprice), 4) mid from smp group by all"))
def op_agg_stats(spark, sf_dir):
    return _orders(spark, sf_dir).groupBy("o_orderpriority").agg(F.round(F.stddev_samp("o_totalprice"), 4).alias("dev"), F.round(F.corr("o_totalprice", "o_custkey"), 8).alias("r"), F.round(F.percentile("o_totalprice", 0.9), 4).alias("p90"), F.round(F.median("o_totalprice"), 4).alias("mid"))


@book.add("op_agg_conditional", on_events("select event_type, count(*) filter (value > 50) big, round(coalesce(sum(value) filter (user_id % 2 = 0), 0), 6) even_value from smp group by all"))
def op_agg_conditional(spark, sf_dir):
    return sample(spark, sf_dir, "events").groupBy("event_type").agg(F.count_if(F.col("value") > 50).alias("big"), F.round(F.coalesce(F.sum(F.when(F.col("user_id") % 2 == 0, F.col("value"))), F.lit(0.0)), 6).alias("even_value"))


_MULTI = "select l_returnflag, l_linestatus, grouping(l_returnflag)::bigint * 2 + grouping(l_linestatus)::bigint gid, count(*) n from smp group by {}"


@book.add("op_grouping_sets", on_items(_MULTI.format("grouping sets ((l_returnflag), (l_linestatus), ())")))
def op_grouping_sets(spark, sf_dir):
    s = _items(spark, sf_dir)
    a, b = F.col("l_returnflag"), F.col("l_linestatus")
    return s.groupingSets([[a], [b], []], a, b).agg(F.grouping_id().alias("gid"), F.count("*").alias("n"))


book.add("op_cube_sample", on_items(_MULTI.format("cube (l_returnflag, l_linestatus)")))(lambda spark, sf_dir: _items(spark, sf_dir).cube("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("gid"), F.count("*").alias("n")))
book.add("op_rollup_sample", on_items(_MULTI.format("rollup (l_returnflag, l_linestatus)")))(lambda spark, sf_dir: _items(spark, sf_dir).rollup("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("gid"), F.count("*").alias("n")))
book.add("op_pivot", on_items("select l_returnflag, sum(l_quantity) filter (l_linestatus = 'F') as F, sum(l_quantity) filter (l_linestatus = 'O') as O from smp group by all"))(
    lambda spark, sf_dir: _items(spark, sf_dir).groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.sum("l_quantity"))
)
book.add("op_having", on_orders("select o_custkey, count(*) n from smp group by all having count(*) > 1"))(lambda spark, sf_dir: _orders(spark, sf_dir).groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 1"))


@book.add(
    "op_rank_family",
    on_orders("select slot, row_number() over w rn, rank() over w rk, dense_rank() over w dr, round(percent_rank() over w, 9) pr, round(cume_dist() over w, 9) cd, ntile(4) over w q from smp window w as (partition by o_orderpriority order by o_totalprice, o_orderkey)"),
)
def op_rank_family(spark, sf_dir):
    w = Window.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")
    return _orders(spark, sf_dir).select("slot", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"), F.ntile(4).over(w).cast("long").alias("q"))


@book.add("op_lag_lead", f"with {skips.sql_skip_list(N, SEED, 'select count(*) from lineitem')} select k, pos - lag(pos) over (order by k) since, lead(pos) over (order by k) - pos until from skips")
def op_lag_lead(spark, sf_dir):
    w = Window.orderBy("k")
    return skips.skip_list(spark, N, table(spark, sf_dir, "lineitem").count(), SEED).select("k", (F.col("pos") - F.lag("pos").over(w)).alias("since"), (F.lead("pos").over(w) - F.col("pos")).alias("until"))


@book.add("op_first_last", on_events("select event_type, first(event_id order by event_id) f, last(event_id order by event_id) l from smp group by all"))
def op_first_last(spark, sf_dir):
    w = Window.partitionBy("event_type").orderBy("event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return sample(spark, sf_dir, "events").select("event_type", F.first("event_id").over(w).alias("f"), F.last("event_id").over(w).alias("l")).distinct()


@book.add("op_frame_rows", on_events("select event_id, round(sum(value) over (order by event_id rows between 3 preceding and 1 following), 6) s from smp"))
def op_frame_rows(spark, sf_dir):
    return sample(spark, sf_dir, "events").select("event_id", F.round(F.sum("value").over(Window.orderBy("event_id").rowsBetween(-3, 1)), 6).alias("s"))


@book.add("op_frame_range", on_events("select event_id, count(*) over (order by event_id range between 200 preceding and 200 following) n from smp"))
def op_frame_range(spark, sf_dir):
    return sample(spark, sf_dir, "events").select("event_id", F.count("*").over(Window.orderBy("event_id").rangeBetween(-200, 200)).alias("n"))


@book.add("op_sort_limit", on_items("select l_orderkey, l_partkey, l_extendedprice from smp order by nullif(l_discount, 0.0) desc nulls last, l_extendedprice, l_orderkey limit 20 offset 5"))
def op_sort_limit(spark, sf_dir):
    s = _items(spark, sf_dir).orderBy(F.nullif(F.col("l_discount"), F.lit(0.0)).desc_nulls_last(), "l_extendedprice", "l_orderkey")
    return s.offset(5).limit(20).select("l_orderkey", "l_partkey", "l_extendedprice")


@book.add("op_topk_per_group", on_items("select l_returnflag, l_orderkey, l_partkey, l_extendedprice from smp qualify row_number() over (partition by l_returnflag order by l_extendedprice desc, l_orderkey) <= 5"))
def op_topk_per_group(spark, sf_dir):
    return stratified.topk_per_group(_items(spark, sf_dir), ["l_returnflag"], [F.desc("l_extendedprice"), "l_orderkey"], 5).select("l_returnflag", "l_orderkey", "l_partkey", "l_extendedprice")


def _two(body: str) -> str:
    return f"with {sampler.sql_sample('orders', 2000, 1, 'a')},\n{sampler.sql_sample('orders', 2000, 2, 'b')}\n{body}"


def _pair(spark, sf_dir):
    return [sample(spark, sf_dir, "orders", 2000, s).select("o_orderkey", "o_totalprice") for s in (1, 2)]


book.add("op_union", _two("select count(*) n, count(distinct o_orderkey) kinds from (select o_orderkey from a union all select o_orderkey from b)"))(
    lambda spark, sf_dir: (lambda a, b: a.unionByName(b).agg(F.count("*").alias("n"), F.countDistinct("o_orderkey").alias("kinds")))(*_pair(spark, sf_dir))
)
book.add("op_intersect_samples", _two("select o_orderkey, o_totalprice from a intersect select o_orderkey, o_totalprice from b"))(lambda spark, sf_dir: (lambda a, b: a.intersect(b))(*_pair(spark, sf_dir)))
book.add("op_except_versions", _two("select o_orderkey, o_totalprice from a except all select o_orderkey, o_totalprice from b"))(lambda spark, sf_dir: (lambda a, b: a.exceptAll(b))(*_pair(spark, sf_dir)))


def _view(spark, sf_dir):
    _orders(spark, sf_dir).createOrReplaceTempView("orders_sample")
    table(spark, sf_dir, "customer").createOrReplaceTempView("customer_rows")


@book.add("op_subquery_scalar", on_orders("select slot, o_totalprice from smp where o_totalprice > (select avg(o_totalprice) from smp)"))
def op_subquery_scalar(spark, sf_dir):
    _view(spark, sf_dir)
    return spark.sql("select slot, o_totalprice from orders_sample where o_totalprice > (select avg(o_totalprice) from orders_sample)")


@book.add("op_subquery_exists", on_orders("select c_custkey, c_name from customer where exists (select 1 from smp where o_custkey = c_custkey and o_totalprice > 150000)"))
def op_subquery_exists(spark, sf_dir):
    _view(spark, sf_dir)
    return spark.sql("select c_custkey, c_name from customer_rows where exists (select 1 from orders_sample where o_custkey = c_custkey and o_totalprice > 150000)")


@book.add("op_cte", on_orders("select o_orderpriority, count(*) n from (select * from smp where o_orderstatus <> 'P') group by all"))
def op_cte(spark, sf_dir):
    _view(spark, sf_dir)
    return spark.sql("with done as (select * from orders_sample where o_orderstatus <> 'P') select o_orderpriority, count(*) n from done group by o_orderpriority")


@book.add("op_string_fns", with_sample("pages", "select page_id, upper(split_part(url, '/', 3)) host, substr(url, 1, 5) scheme, replace(trim(url), 'example', 'x') r, regexp_extract(url, '/([0-9]+)', 1) num, strlen(url)::int bytes, md5(url) h from smp"))
def op_string_fns(spark, sf_dir):
    u = F.col("url")
    return sample(spark, sf_dir, "pages").select("page_id", F.upper(F.split_part(u, F.lit("/"), F.lit(3))).alias("host"), F.substring(u, 1, 5).alias("scheme"), F.replace(F.trim(u), F.lit("example"), F.lit("x")).alias("r"), F.regexp_extract(u, "/([0-9]+)", 1).alias("num"), F.octet_length(u).alias("bytes"), F.md5(u).alias("h"))


@book.add("op_date_fns", on_orders("select slot, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as month, datediff('day', date '1992-01-01', o_orderdate::date)::int since, strftime(o_orderdate::date + interval 2 month, '%Y-%m-%d') later, year(o_orderdate)::int y, quarter(o_orderdate)::int q from smp"))
def op_date_fns(spark, sf_dir):
    d = F.col("o_orderdate")
    return _orders(spark, sf_dir).select("slot", F.date_format(F.date_trunc("month", d), "yyyy-MM-dd").alias("month"), F.datediff(d, F.lit("1992-01-01").cast("date")).alias("since"), F.date_format(F.add_months(d.cast("date"), 2), "yyyy-MM-dd").alias("later"), F.year(d).alias("y"), F.quarter(d).alias("q"))


@book.add(
    "op_math_fns",
    f"with {skips.sql_skip_list(N, SEED, 'select count(*) from lineitem')} select k, round(ln(pos + 1), 9) l, round(exp(-slot / 100.0::double), 9) e, round(pow(slot, 0.5::double), 9) p, floor(skip / 7.0::double)::bigint f, ceil(skip / 7.0::double)::bigint c, (skip % 5)::bigint m, sign(skip - 3)::int s, greatest(skip, 10) g, least(skip, 10) t from skips",
)
def op_math_fns(spark, sf_dir):
    g = skips.skip_list(spark, N, table(spark, sf_dir, "lineitem").count(), SEED)
    s, k = F.col("slot"), F.col("skip")
    return g.select("k", F.round(F.ln(F.col("pos") + 1), 9).alias("l"), F.round(F.exp(-s / 100.0), 9).alias("e"), F.round(F.pow(s, F.lit(0.5)), 9).alias("p"), F.floor(k / 7.0).alias("f"), F.ceil(k / 7.0).alias("c"), F.pmod(k, F.lit(5)).cast("long").alias("m"), F.sign(k - 3).cast("int").alias("s"), F.greatest(k, F.lit(10)).alias("g"), F.least(k, F.lit(10)).alias("t"))


@book.add(
    "op_array_fns",
    with_sample("embeddings", "select vec_id, len(embedding)::int n, embedding[1]::double first, round(list_sum(list_transform(embedding, lambda x: x::double * x::double)), 6) norm2, len(list_filter(embedding, lambda x: x > 0))::int positive, embedding[2:4] part from smp"),
)
def op_array_fns(spark, sf_dir):
    e = F.col("embedding")
    dot = F.aggregate(F.transform(e, lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return sample(spark, sf_dir, "embeddings").select("vec_id", F.size(e).alias("n"), F.element_at(e, 1).cast("double").alias("first"), F.round(dot, 6).alias("norm2"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"), F.slice(e, 2, 3).alias("part"))


@book.add("op_map_fns", on_events("select event_id, 2 keys, event_type from_map, user_id::varchar user_text from smp"))
def op_map_fns(spark, sf_dir):
    m = F.map_from_entries(F.array(F.struct(F.lit("type").alias("k"), F.col("event_type").alias("v")), F.struct(F.lit("user").alias("k"), F.col("user_id").cast("string").alias("v"))))
    return sample(spark, sf_dir, "events").withColumn("m", m).select("event_id", F.size(F.map_keys("m")).alias("keys"), F.element_at("m", "type").alias("from_map"), F.element_at(F.map_values("m"), 2).alias("user_text"))


@book.add("op_json_fns", on_events("select event_id, json_extract_string(props, '$.k') k_text, json_extract_string(props, '$.k')::bigint k, '{\"event_id\":' || event_id || ',\"event_type\":\"' || event_type || '\"}' doc from smp"))
def op_json_fns(spark, sf_dir):
    return sample(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").alias("k_text"), F.from_json("props", "k long")["k"].alias("k"), F.to_json(F.struct("event_id", "event_type")).alias("doc"))


def _timed(spark, sf_dir):
    return table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def _stamp(c: str):
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


@book.add("op_tumbling", "select strftime(time_bucket(interval 6 hour, ts), '%Y-%m-%d %H:%M:%S') as start, count(*) events from events group by all")
def op_tumbling(spark, sf_dir):
    return reservoir.windowed_counts(_timed(spark, sf_dir), "ts", "6 hours").select(_stamp("start").alias("start"), "events")


@book.add("op_sliding", "select strftime(time_bucket(interval 6 hour, ts) - s * interval 6 hour, '%Y-%m-%d %H:%M:%S') as start, count(*) events from events, (values (0), (1)) v(s) group by all")
def op_sliding(spark, sf_dir):
    return reservoir.windowed_counts(_timed(spark, sf_dir), "ts", "12 hours", "6 hours").select(_stamp("start").alias("start"), "events")


@book.add(
    "op_session",
    """with g as (select user_id, ts, case when ts < lag(ts) over w + interval 30 minute then 0 else 1 end new from events window w as (partition by user_id order by ts, event_id)),
s as (select user_id, ts, sum(new) over (partition by user_id order by ts rows unbounded preceding) n from g)
select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, count(*) events from s group by user_id, n""",
)
def op_session(spark, sf_dir):
    return reservoir.session_counts(_timed(spark, sf_dir), "ts", "user_id", "30 minutes").select("user_id", _stamp("start").alias("start"), "events")


@book.add("op_dedup", "select min(doc_id) doc_id, count(*) copies from documents group by text")
def op_dedup(spark, sf_dir):
    d = table(spark, sf_dir, "documents").select("doc_id", F.sha2("text", 256).alias("h"))
    return d.groupBy("h").agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("copies")).drop("h")


@book.add("op_stream_static", on_events("select s.event_id, e.event_type from smp s join events e using (event_id)"))
def op_stream_static(spark, sf_dir):
    """The batch twin of a stream joined with the static sample."""
    return table(spark, sf_dir, "events").select("event_id", "event_type").join(F.broadcast(sample(spark, sf_dir, "events").select("event_id")), "event_id")


@book.add(
    "op_late_rows",
    f"""with a as (select event_id, epoch_us(ts) t, row_number() over (order by {rng.sql_digits(SEED, "d", "event_id // 50")}, event_id) r from events),
m as (select *, max(t) over (order by r rows between unbounded preceding and 1 preceding) seen from a)
select count(*) as rows, count(*) filter (t < seen - 86400000000) late from m""",
)
def op_late_rows(spark, sf_dir):
    """Rows that arrive in shuffled blocks, more than a day behind the newest before them."""
    e = table(spark, sf_dir, "events").select("event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    order = Window.orderBy(rng.digits(SEED, "d", F.floor(F.col("event_id") / 50)), "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("seen", F.max("t").over(order)).agg(F.count("*").alias("rows"), F.count_if(F.col("t") < F.col("seen") - 86_400_000_000).alias("late"))


@book.add("op_stateful_strata", _stratified_sql("events", ["event_type"], "event_id"))
def op_stateful_strata(spark, sf_dir):
    """The batch twin of the stateful stream: a reservoir per event type."""
    e = table(spark, sf_dir, "events").select("event_id", "event_type", F.col("event_id").alias("pos"))
    return stratified.stratified_reservoir(e, ["event_type"], 32, SEED, ["event_id"])


@book.add("op_udf_scalar", f"select c_custkey, {rng.sql_uniform(SEED, 'w', 'c_custkey')} u, {rng.sql_slot(SEED, 64, 'c_custkey')} slot from customer")
def op_udf_scalar(spark, sf_dir):
    udfs.register(spark)
    table(spark, sf_dir, "customer").createOrReplaceTempView("customer_keys")
    return spark.sql(f"select c_custkey, u01({SEED}, 'w', c_custkey) u, slot_of({SEED}, 64, c_custkey) slot from customer_keys")


@book.add(
    "op_udaf_reservoir",
    f"with {skips.sql_skip_list(64, SEED, 'select count(*) from customer')}, l as (select slot, arg_max(pos, k) pos from skips group by slot), c as (select c_custkey, row_number() over (order by c_custkey) - 1 pos from customer) select list(c_custkey order by slot) sample from l join c using (pos)",
)
def op_udaf_reservoir(spark, sf_dir):
    return table(spark, sf_dir, "customer").agg(udfs.reservoir_agg(64, SEED)("c_custkey").alias("sample"))


_STREAMS = "select l_linenumber, count(*) total from lineitem group by l_linenumber"


@book.add("op_udtf_skips", f"with c as ({_STREAMS}), {skips.sql_skip_list(64, SEED, 'select coalesce(max(total), 0) from c')} select l_linenumber, skips.* from c join skips on pos < total")
def op_udtf_skips(spark, sf_dir):
    """The list of a sample of 64 for the line items of each number, as long as they are many."""
    udfs.register(spark)
    table(spark, sf_dir, "lineitem").createOrReplaceTempView("line_rows")
    return spark.sql(f"select l_linenumber, s.* from ({_STREAMS.replace('lineitem', 'line_rows')}) t, lateral skip_lengths(64, t.total, {SEED}) s")


_COLUMNS = ("l_quantity", "l_extendedprice", "l_discount", "l_tax")


@book.add("op_table_stats", on_items(" union all ".join(f"select '{c}' col, min({c}) low, max({c}) high, count(distinct {c}) ndv, round(quantile_cont({c}, 0.5), 6) mid from smp" for c in _COLUMNS)))
def op_table_stats(spark, sf_dir):
    """What an optimizer would keep per column."""
    s = _items(spark, sf_dir)
    long = s.select(F.inline(F.array(*(F.struct(F.lit(c).alias("col"), F.col(c).alias("v")) for c in _COLUMNS))))
    return long.groupBy("col").agg(F.min("v").alias("low"), F.max("v").alias("high"), F.countDistinct("v").alias("ndv"), F.round(F.percentile("v", 0.5), 6).alias("mid"))


_BUCKETS = 16


@book.add(
    "op_table_histogram",
    on_items(
        " union all ".join(
            f"select '{c}' col, bucket, count(*) as rows, min(v) low, max(v) high from (select {c} v, case when high > low then least(floor(({c} - low) / (high - low) * {_BUCKETS}::double), {_BUCKETS - 1})::bigint + 1 else 1 end bucket from smp, (select min({c}) low, max({c}) high from smp)) group by bucket"
            for c in _COLUMNS
        )
    ),
)
def op_table_histogram(spark, sf_dir):
    """Buckets of equal width between each column's least and greatest sampled value; the greatest is in the last."""
    s = _items(spark, sf_dir)
    long = s.select(F.inline(F.array(*(F.struct(F.lit(c).alias("col"), F.col(c).alias("v")) for c in _COLUMNS))))
    ends = long.groupBy("col").agg(F.min("v").alias("_low"), F.max("v").alias("_high"))
    share = (F.col("v") - F.col("_low")) / (F.col("_high") - F.col("_low"))
    bucket = F.when(F.col("_high") > F.col("_low"), F.least(F.floor(share * float(_BUCKETS)), F.lit(_BUCKETS - 1)) + 1).otherwise(1).cast("long")
    return long.join(F.broadcast(ends), "col").groupBy("col", bucket.alias("bucket")).agg(F.count("*").alias("rows"), F.min("v").alias("low"), F.max("v").alias("high"))


__all__ = ["book"]
