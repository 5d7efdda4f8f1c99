"""The methods: draws, gap lists, samples, weaving, batches, changes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavesample.functions import formulas, rng
from weavesample.operators import baselines, maintenance, sampler, skips, stratified
from weavesample.plans import source, weave
from weavesample.sources import tokens
from weavesample.sources.catalog import SampleCatalog
from weavesample.streaming import reservoir
from weavesample.workloads.base import N, SEED, Book, sample, scratch, table, with_sample

book = Book()
D13 = rng.sql_digits

_STREAMS = ("w", "s", "j", "d")


@book.add("uniform_draws", "\nunion all\n".join(f"select '{s}' as stream, k, {rng.sql_uniform(SEED, s, 'k')} u from (select unnest(range(0, 500)) k)" for s in _STREAMS))
def uniform_draws(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = [spark.range(500).select(F.lit(s).alias("stream"), F.col("id").alias("k"), rng.uniform(SEED, s, "id").alias("u")) for s in _STREAMS]
    return parts[0].union(parts[1]).union(parts[2]).union(parts[3])


DECISIONS = (False, False, False, True, False, False, True, True)
_LITERAL = ", ".join(f"({i}, {str(d).lower()})" for i, d in enumerate(DECISIONS))


@book.add(
    "skip_encoding",
    f"""with d as (select 'literal' src, * from (values {_LITERAL}) v(pos, accepted)
  union all select 'events' src, event_id pos, event_type = 'error' accepted from events),
h as (select src, pos, row_number() over (partition by src order by pos) - 1 idx, pos - coalesce(lag(pos) over (partition by src order by pos), -1) - 1 skip from d where accepted)
select src, idx::bigint idx, skip::bigint skip from h""",
)
def skip_encoding(spark: SparkSession, sf_dir: str) -> DataFrame:
    literal = spark.createDataFrame(list(enumerate(DECISIONS)), "pos long, accepted boolean")
    events = table(spark, sf_dir, "events").select(F.col("event_id").alias("pos"), (F.col("event_type") == "error").alias("accepted"))
    parts = [skips.decisions_to_skips(d).select(F.lit(s).alias("src"), "idx", "skip") for s, d in (("literal", literal), ("events", events))]
    return parts[0].union(parts[1])


@book.add(
    "skip_decoding",
    """with h as (select event_id pos from events where event_type = 'error'), m as (select max(pos) top from h)
select event_id pos, event_type = 'error' accepted from events where event_id <= (select top from m)""",
)
def skip_decoding(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events").select(F.col("event_id").alias("pos"), (F.col("event_type") == "error").alias("accepted"))
    return skips.skips_to_decisions(skips.decisions_to_skips(events))


@book.add("fill_rows", f"select pos k, 0::bigint skip, pos, pos::int slot, l_orderkey, l_partkey from (select (row_number() over () - 1)::bigint pos, l_orderkey, l_partkey from lineitem) where pos < {N}")
def fill_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first line items fill the slots, one after another."""
    at = sampler.with_positions(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey"))
    return at.join(F.broadcast(skips.fill_rows(spark, N)), "pos").select("k", "skip", "pos", "slot", "l_orderkey", "l_partkey")


@book.add("skip_list_l", f"with {skips.sql_skip_list(N, SEED, 'select count(*) from lineitem')} select * from skips")
def skip_list_l(spark: SparkSession, sf_dir: str) -> DataFrame:
    return skips.skip_list(spark, N, table(spark, sf_dir, "lineitem").count(), SEED)


@book.add("skip_list_columns", f"with {skips.sql_skip_list(N, SEED, 'select count(*) from lineitem')} select * from skips")
def skip_list_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The form for long lists: running products as columns over a range."""
    return skips.skip_list(spark, N, table(spark, sf_dir, "lineitem").count(), SEED, local=0)


_X = 16


@book.add(
    "skip_list_x_small",
    f"""with recursive u as materialized (select j, {rng.sql_uniform(SEED, "s", "j")} u from (select unnest(range(0, 2001)) j)),
walk(p, j, odds, hit) as (
  select {_X}::bigint, 0::bigint, 1 - {_X}.0::double / {_X + 1}, 1 - {_X}.0::double / {_X + 1} <= (select u from u where j = 0)
  union all
  select p + 1, j2, o2, o2 <= u.u from (select p, j + hit::int j2, (case when hit then 1.0 else odds end) * (1 - {_X}.0::double / (p + 2)) o2 from walk where p < 1999) w join u on u.j = w.j2)
select i k, 0::bigint skip, i pos from (select unnest(range(0, {_X})) i)
union all select j + {_X} k, p - coalesce(lag(p) over (order by p), {_X - 1}) - 1 skip, p pos from walk where hit""",
)
def skip_list_x_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    return skips.skip_list(spark, _X, 2000, SEED, "X").select("k", "skip", "pos")


@book.add("skip_list_z", f"with recursive {skips.sql_skip_list_z(64, SEED, 'select count(*) from orders')} select * from skips_z")
def skip_list_z(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rejection, try by try."""
    return skips.skip_list(spark, 64, table(spark, sf_dir, "orders").count(), SEED, "Z")


@book.add("skip_list_z_blocks", f"with recursive {skips.sql_skip_list_z(64, SEED, 'select count(*) from orders')} select * from skips_z")
def skip_list_z_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The form for long lists: rejection streams out of one task."""
    return skips.skip_list(spark, 64, table(spark, sf_dir, "orders").count(), SEED, "Z", local=0)


@book.add("sample_z", with_sample("orders", "select * from smp", n=64, algo="Z"))
def sample_z(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sampler.reservoir_sample(table(spark, sf_dir, "orders"), 64, SEED, algo="Z")


@book.add(
    "sample_algorithm_r",
    f"""with t as materialized (select (row_number() over () - 1)::bigint pos, * from lineitem),
a as (select *, case when pos < {N} then pos::int else {rng.sql_slot(SEED, N, "pos")} end slot from t where pos < {N} or {rng.sql_uniform(SEED, "r", "pos")} < {N}.0::double / (pos + 1))
select slot, pos as version, * exclude (slot, pos) from a qualify row_number() over (partition by slot order by pos desc) = 1""",
)
def sample_algorithm_r(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.algorithm_r(table(spark, sf_dir, "lineitem"), N, SEED)


for _name in ("lineitem", "orders", "events", "documents", "embeddings", "pages", "conversations"):
    book.add(f"sample_{_name}", with_sample(_name, "select * from smp"))(lambda spark, sf_dir, t=_name: sample(spark, sf_dir, t))

book.add("sample_small_relation", "select (row_number() over () - 1)::int slot, (row_number() over () - 1)::bigint as version, * from nation")(lambda spark, sf_dir: sample(spark, sf_dir, "nation"))

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def _catalog_sql() -> str:
    parts = [f"{skips.sql_skip_list(64, SEED, f'select count(*) from {t}', f's_{t}')}" for t in TABLES]
    rows = [f"select '{t}' relation, count(*) n_live, (select count(*) from {t}) total, max(k) max_version, sum(k)::bigint sum_version from (select slot, max(k) k from s_{t} group by slot)" for t in TABLES]
    return "with " + ",\n".join(parts) + "\n" + "\nunion all\n".join(rows)


@book.add("sample_catalog_all", _catalog_sql())
def sample_catalog_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A registered sample of 64 whole rows for each of the 14 relations, as a second session finds them."""
    folder = scratch(spark)
    first, later = SampleCatalog(spark, folder), SampleCatalog(spark, folder)
    for t in TABLES:
        first.create(t, f"{sf_dir}/{t}.parquet", 64, SEED)
    out = None
    for t in later.names():
        one = later.get(t).agg(F.count("*").alias("n_live"), F.max("version").alias("max_version"), F.sum("version").alias("sum_version"))
        one = one.select(F.lit(t).alias("relation"), "n_live", F.lit(later.entry(t)["seen"]).alias("total"), "max_version", "sum_version")
        out = one if out is None else out.union(one)
    return out


@book.add("catalog_continued", with_sample("events", "select * from smp"))
def catalog_continued(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A relation that grows by files: each refresh reads the new file only."""
    events, folder = table(spark, sf_dir, "events"), scratch(spark)
    known, third = SampleCatalog(spark, f"{folder}/samples"), events.count() // 3
    for i, part in enumerate((F.col("event_id") < third, F.col("event_id").between(third, 2 * third), F.col("event_id") > 2 * third)):
        events.where(part).coalesce(1).write.mode("append").parquet(f"{folder}/{i}")
        spark.read.parquet(f"{folder}/{i}").coalesce(1).sortWithinPartitions("event_id").write.mode("append").parquet(f"{folder}/all")
        known.create("events", f"{folder}/all", N, SEED) if i == 0 else known.refresh("events")
    return known.get("events")


@book.add("sample_late_materialized", with_sample("documents", "select * from smp"))
def sample_late_materialized(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sampler.late_materialized(spark, f"{sf_dir}/documents.parquet", N, SEED)


@book.add(
    "sample_partition_invariance",
    f"with {skips.sql_skip_list(N, SEED, 'select count(*) from lineitem')}, l as (select max_by(pos, k) pos, max(k) k from skips group by slot)\n"
    "select parts::int parts, count(*) n, sum(k)::bigint sum_version, sum(pos)::bigint sum_pos from l, (values (1), (3), (7), (128)) v(parts) group by parts",
)
def sample_partition_invariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same sample whether the rows come as 1, 3, 7 or 128 substreams."""
    at = sampler.with_positions(table(spark, sf_dir, "lineitem").select("l_orderkey"), "file").select("pos")
    total, out = at.count(), None
    gaps = skips.skip_list(spark, N, total, SEED)
    for parts in (1, 3, 7, 128):
        cuts = [total * i // parts for i in range(parts + 1)]
        named = weave.located(spark, [(i, cuts[i], cuts[i + 1]) for i in range(parts)], at).select("pos", "substream", (F.col("pos") - F.col("first")).alias("local_offset"))
        leases = weave.weave_chained(spark, [(i, cuts[i + 1] - cuts[i]) for i in range(parts)], gaps)
        got = sampler.latest_per_slot(sampler.execute_leases(named, leases, N * 20), ["pos"])
        one = got.agg(F.count("*").alias("n"), F.sum("version").alias("sum_version"), F.sum("pos").alias("sum_pos")).select(F.lit(parts).alias("parts"), "n", "sum_version", "sum_pos")
        out = one if out is None else out.union(one)
    return out


@book.add(
    "weave_figure",
    """with c as (select unnest(range(0, 12)) pos)
select case when pos < 5 then 1 else 2 end substream, (case when pos < 5 then pos else pos - 5 end)::bigint local_offset, pos, pos in (4, 11) accepted, event_type from c join events on event_id = pos""",
)
def weave_figure(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Gap 0 of 4 goes to substream 1, gap 1 of 6 to substream 2."""
    plan = weave.weave_trace(spark.createDataFrame([(0, 1, 4), (1, 2, 6)], "k long, substream int, skip long"))
    events = table(spark, sf_dir, "events").select(F.col("event_id").alias("pos"), "event_type")
    return weave.trace_rows(plan).join(events, "pos").select("substream", "local_offset", "pos", "accepted", "event_type")


@book.add(
    "weave_chained_plan",
    f"""with {skips.sql_skip_list(N, SEED, "select count(*) from lineitem")},
c as (select l_linenumber s, count(*) n from lineitem group by all), o as (select s, n, coalesce(sum(n) over (order by s rows between unbounded preceding and 1 preceding), 0) f from c)
select k, s::int substream, (pos - f)::bigint local_offset from skips join o on pos >= f and pos < f + n""",
)
def weave_chained_plan(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = table(spark, sf_dir, "lineitem").groupBy(F.col("l_linenumber").alias("substream")).agg(F.count("*").alias("rows"))
    streams = sampler.substream_counts(counts)
    gaps = skips.skip_list(spark, N, sum(r for _, r in streams), SEED)
    return weave.weave_chained(spark, streams, gaps).select("k", "substream", "local_offset")


_BLOCK_ROWS = "select ((o_orderkey % q) // 25 * 100 + o_orderkey // q * 25 + o_orderkey % q % 25)::bigint pos, o_orderkey from orders, (select count(*) // 4 q from orders)"


@book.add("weave_blocks_sample", with_sample("orders", "select * from smp", rows=_BLOCK_ROWS))
def weave_blocks_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four substreams take turns in blocks of 25 rows."""
    orders = table(spark, sf_dir, "orders")
    total = orders.count()
    quarter = total // 4
    sub, local = F.floor(F.col("o_orderkey") / quarter), F.col("o_orderkey") % quarter
    at = orders.select("o_orderkey", weave.block_position(sub, local, 4, 25).alias("pos"))
    hit = at.join(F.broadcast(skips.skip_list(spark, N, total, SEED).select("pos", "k", "slot")), "pos")
    return sampler.latest_per_slot(hit, ["o_orderkey"])


def sql_paced(n: int, seed: int, total: str, threads: int, speed: str, start: str, cut: str, name: str = "run") -> str:
    """Recursive CTEs that end in ``name``(step, k, t, since, took, done, back): what each event of a paced run settled.

    speed, start: SQL in i, a thread's number; cut: SQL in i, the first of its rows. The state is the list of the
    threads' next events, in order, beside the rows each has seen and the gaps that were given back.
    """
    p = f"{name}_"
    event = "{{'time': {now} + {took} / ({speed}), 'kind': {full}, 't': {t}, 'k': {k}, 'took': {took}, 'wants': {wants}}}"
    speed_of = speed.replace("i", "e.t") if speed != "1" else "1.0::double"
    return f"""{skips.sql_skip_list(n, seed, f"({total}) * 4", f"{p}s")},
{p}g as (select k, skip + 1 wants from {p}s),
{p}c as (select list({cut} order by i) cuts from (select unnest(range(0, {threads} + 1)) i), (select ({total})::bigint total)),
{p}e as (select list_sort(list({{'time': ({start})::double, 'kind': 2, 't': i, 'k': -1::bigint, 'took': 0::bigint, 'wants': 0::bigint}})) ev from (select unnest(range(0, {threads})) i)),
{p}w(step, ev, seen, back, fresh, k, t, since, took, kind) as (
  select 0, ev, list_transform(range(0, {threads}), lambda x: 0::bigint), []::struct(k bigint, wants bigint)[], 0::bigint, -1::bigint, -1::bigint, 0::bigint, 0::bigint, 2 from {p}e
  union all
  select step + 1,
    case when e.kind = 0 or nk is null then rest else list_sort(list_append(rest, {event.format(now="e.time", took="taken", speed=speed_of, full="(case when able >= nw then 1 else 0 end)", t="e.t", k="nk", wants="nw")})) end,
    seen2, case when e.kind = 0 then list_append(back, {{'k': e.k, 'wants': e.wants - e.took}}) when len(back) > 0 then back[:-2] else back end,
    case when e.kind <> 0 and len(back) = 0 then fresh + 1 else fresh end, e.k, e.t, old, e.took, e.kind
  from (select *, least(able, nw) taken from (select *, cuts[e.t + 2] - cuts[e.t + 1] - seen2[e.t + 1] able
    from (select step, e, rest, back, fresh, seen[e.t + 1] old, list_concat(seen[1:e.t], [seen[e.t + 1] + e.took], seen[e.t + 2:]) seen2,
        case when len(back) > 0 then back[-1].k else g.k end nk, case when len(back) > 0 then back[-1].wants else g.wants end nw
      from (select step, ev[1] e, ev[2:] rest, seen, back, fresh from {p}w where len(ev) > 0) w left join {p}g g on g.k = w.fresh), {p}c))),
{name} as (select step, k, t, since, took, kind = 1 done, kind = 0 back from {p}w where step > 0 and kind <> 2)"""


_THREADS = (1, 4, 16)
_SMALL_N = 64
_EVENTS = "select count(*) from events"
_PACE = {"speed": "(1.0::double + i)", "start": "10.0::double * i"}


def _paced(total: int, threads: int) -> weave.Paced:
    """Threads of growing speed and number of rows start one after another."""
    cuts = [total * i * i // threads**2 for i in range(threads + 1)]
    return weave.weave_paced(source.all_gaps(_SMALL_N, SEED), [weave.Pace(cuts[i + 1] - cuts[i], 1.0 + i, 10.0 * i) for i in range(threads)])


def _paced_sql(threads: int, name: str) -> str:
    return sql_paced(_SMALL_N, SEED, _EVENTS, threads, cut=f"total * i * i // {threads**2}", name=name, **_PACE)


@book.add(
    "weave_paced_counts",
    "with recursive " + ",\n".join(_paced_sql(t, f"run{t}") for t in _THREADS) + "\n"
    + "\nunion all\n".join(f"select {t} threads, sum(took)::bigint covered_rows, count(*)::bigint gets, count(*) filter (back)::bigint \"returns\", count(*) filter (done)::bigint accepted, (count(distinct k) - count(distinct k) filter (done))::bigint pending from run{t}" for t in _THREADS),
)
def weave_paced_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Threads of different speed and life: rows covered, gaps handed out, given back, run to their ends, left open."""
    total, rows = table(spark, sf_dir, "events").count(), []
    for threads in _THREADS:
        run = _paced(total, threads)
        rows.append((threads, sum(x[3] for x in run.leases), run.gets, run.returns, len(run.finished), len(run.pending)))
    return spark.createDataFrame(rows, "threads int, covered_rows long, gets long, returns long, accepted long, pending long")


_SLOT = f"case when k < {_SMALL_N} then k::int else {rng.sql_slot(SEED, _SMALL_N, f'k - {_SMALL_N}')} end"


@book.add(
    "sample_paced",
    f"""with recursive {_paced_sql(4, "run")},
a as (select k, {_SLOT} slot, cuts[t + 1] + since + took - 1 pos from run, run_c where done),
l as (select slot, max(k) k, arg_max(pos, k) pos from a group by slot)
select slot, k as version, e.* from l join events e on event_id = pos""",
)
def sample_paced(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sample from a live weave: four threads of different speed, start and number of rows."""
    events = table(spark, sf_dir, "events")
    total = events.count()
    cuts = [total * i * i // 16 for i in range(5)]
    named = weave.located(spark, [(i, cuts[i], cuts[i + 1]) for i in range(4)], events, "event_id").withColumn("local_offset", F.col("event_id") - F.col("first"))
    accepted = _paced(total, 4).accepted(spark, source.slot_of(_SMALL_N, SEED))
    return sampler.latest_per_slot(sampler.execute_leases(named, accepted, accepted.count()), events.columns)


@book.add(
    "discarded_placements",
    "with recursive " + ",\n".join(_paced_sql(t, f"run{t}") for t in _THREADS) + "\n"
    + "\nunion all\n".join(f"select {t} threads, count(*)::bigint placed, count(*) filter (k < top)::bigint discarded, coalesce(sum(k) filter (k < top), 0)::bigint sum_discarded from (select k, max(k) over (partition by slot order by step) top from (select *, {_SLOT} slot from run{t} where done))" for t in _THREADS),
)
def discarded_placements(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that came to a slot after a row of a later place in the global stream, by the times at which gaps ended."""
    total, rows = table(spark, sf_dir, "events").count(), []
    for threads in _THREADS:
        run = _paced(total, threads)
        lost = run.discarded(source.slot_of(_SMALL_N, SEED))
        rows.append((threads, len(run.finished), len(lost), sum(lost)))
    return spark.createDataFrame(rows, "threads int, placed long, discarded long, sum_discarded long")


@book.add("superseded_placements", f"with {skips.sql_skip_list(N, SEED, 'select count(*) from lineitem')} select count(*) accepted, count(distinct slot) kept, count(*) - count(distinct slot) superseded from skips")
def superseded_placements(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many occupants later ones replaced."""
    gaps = skips.skip_list(spark, N, table(spark, sf_dir, "lineitem").count(), SEED)
    return gaps.agg(F.count("*").alias("accepted"), F.countDistinct("slot").alias("kept")).withColumn("superseded", F.col("accepted") - F.col("kept"))


_EVENT_COLUMNS = ["event_id", "ts", "user_id", "event_type", "value", "props"]


@book.add("stream_days", with_sample("events", "select * from smp"))
def stream_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five-day batches, one after another, give the one-shot sample."""
    events = table(spark, sf_dir, "events")
    day = F.floor((F.dayofmonth("ts") - 1) / 5)
    return reservoir.batches_sample([events.where(day == d) for d in range(7)], N, SEED, "event_id", _EVENT_COLUMNS)


@book.add("elastic_days", with_sample("events", "select * from smp"))
def elastic_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stream's sink, fed batches whose number of partitions changes, one of them twice."""
    events = table(spark, sf_dir, "events")
    sink = reservoir.ReservoirSink(spark, scratch(spark), N, SEED, "event_id", _EVENT_COLUMNS)
    day = F.floor((F.dayofmonth("ts") - 1) / 8)
    for d in range(4):
        sink.foreach_batch(events.where(day == d).repartition(1 + d % 3), d)
        if d == 1:
            sink.foreach_batch(events.where(day == d), d)
    return sink.sample()


@book.add("update_sample", with_sample("orders", "select slot, version, o_orderkey, round(case when o_orderkey % 7 = 0 then o_totalprice * 1.1::double else o_totalprice end, 4) o_totalprice from smp"))
def update_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders")
    updates = orders.where("o_orderkey % 7 = 0").select("o_orderkey", (F.col("o_totalprice") * 1.1).alias("o_totalprice"))
    out = maintenance.apply_updates(sample(spark, sf_dir, "orders"), updates, "o_orderkey")
    return out.select("slot", "version", "o_orderkey", F.round("o_totalprice", 4).alias("o_totalprice"))


_GONE = "o_orderstatus = 'F' and o_orderkey % 3 = 0"


@book.add("delete_sample", with_sample("orders", f"select slot, version, o_orderkey from smp where not ({_GONE})"))
def delete_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    deletes = table(spark, sf_dir, "orders").where(_GONE).select("o_orderkey", F.col("o_orderkey").alias("seq"))
    return maintenance.apply_deletes(sample(spark, sf_dir, "orders"), deletes, "o_orderkey", "seq")[0].select("slot", "version", "o_orderkey")


_LATER = "o_orderpriority = '1-URGENT'"


@book.add(
    "settle_deletes",
    with_sample(
        "orders",
        f"""select (select count(*) from smp where {_GONE}) vacancies, (select count(*) from orders where {_GONE}) - (select count(*) from smp where {_GONE}) passes,
least((select count(*) from orders where {_LATER}), (select count(*) from orders where {_GONE})) served, greatest((select count(*) from orders where {_GONE}) - (select count(*) from orders where {_LATER}), 0) pending""",
    ),
)
def settle_deletes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Copies of all urgent orders arrive under new keys and serve the pending entries, the oldest first."""
    orders = table(spark, sf_dir, "orders")
    deletes = orders.where(_GONE).select("o_orderkey", F.col("o_orderkey").alias("seq"))
    rest, pending = maintenance.apply_deletes(sample(spark, sf_dir, "orders"), deletes, "o_orderkey", "seq")
    inserts = orders.where(_LATER).withColumn("o_orderkey", F.col("o_orderkey") + 10_000_000)
    _, left, unused = maintenance.settle_deletions(rest, pending, inserts, "o_orderkey")
    c = pending.agg(F.count_if(F.col("kind") == "vacancy").alias("vacancies"), F.count_if(F.col("kind") == "pass").alias("passes"))
    n = left.agg(F.count("*").alias("pending")).crossJoin(unused.agg(F.count("*").alias("unused")))
    return c.crossJoin(n).select("vacancies", "passes", (F.lit(inserts.count()) - F.col("unused")).alias("served"), "pending")


_HALF = "(select count(*) // 2 from orders)"


@book.add(
    "mutate_orders",
    f"""with h as (select count(*) // 2 h from orders),
base as (select * from orders where o_orderkey < (select h from h)),
gone as (select o_orderkey, row_number() over (order by o_orderkey) r from base where {_GONE}),
ins as (select *, row_number() over (order by o_orderkey) r from orders where o_orderkey >= (select h from h)),
{skips.sql_skip_list(N, SEED, "(select h from h) + (select count(*) from ins) - (select count(*) from gone)")},
first as (select slot, max(k) k from skips where pos < (select h from h) group by slot),
held as (select f.slot, f.k, s.pos o_orderkey from first f join skips s on s.k = f.k),
kept as (select slot, k, o_orderkey from held where o_orderkey not in (select o_orderkey from gone)
  union all select slot, k, i.o_orderkey from held join gone using (o_orderkey) join ins i on i.r = gone.r),
late as (select slot, k, i.o_orderkey from ins i join skips s on s.pos = (select h from h) + i.r - (select count(*) from gone) - 1 where i.r > (select count(*) from gone)),
fin as (select * from kept union all select * from late)
select slot, k as version, o.o_orderkey, round(case when o.o_orderkey < (select h from h) and o.o_orderkey % 7 = 0 then o_totalprice * 1.1::double else o_totalprice end, 4) o_totalprice
from (select slot, max(k) k, arg_max(o_orderkey, k) o_orderkey from fin group by slot) x join orders o using (o_orderkey)""",
)
def mutate_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Half is loaded, prices change, a third of the finished orders go, the other half arrives."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice", "o_orderstatus")
    half = orders.count() // 2
    base, more = orders.where(F.col("o_orderkey") < half), orders.where(F.col("o_orderkey") >= half)
    s = sampler.reservoir_sample(base, N, SEED, order=["o_orderkey"])
    updates = base.where("o_orderkey % 7 = 0").select("o_orderkey", (F.col("o_totalprice") * 1.1).alias("o_totalprice"))
    s = maintenance.apply_updates(s, updates, "o_orderkey")
    deletes = base.where(_GONE).select("o_orderkey", F.col("o_orderkey").alias("seq"))
    s, pending = maintenance.apply_deletes(s, deletes, "o_orderkey", "seq")
    s, _, rest = maintenance.settle_deletions(s, pending, more, "o_orderkey")
    s, _, _ = maintenance.continue_sample(s, N, half, SEED, rest, "o_orderkey", ["o_orderkey", "o_totalprice"])
    return s.select("slot", "version", "o_orderkey", F.round("o_totalprice", 4).alias("o_totalprice"))


def _settled_sql(mode: str, rank: str) -> str:
    """The sample after all later inserts, for entries served in the order of rank."""
    return f"""select '{mode}' mode, 0::bigint pending, slot, max(k) as version, arg_max(o_orderkey, k) o_orderkey from (
  select slot, k, o_orderkey from held where o_orderkey not in (select o_orderkey from gone)
  union all select slot, k, i.o_orderkey from held join gone using (o_orderkey) join ins i on i.r = gone.{rank}
  union all select slot, k, i.o_orderkey from ins i join skips s on s.pos = (select h from h) + i.r - (select count(*) from gone) - 1 where i.r > (select count(*) from gone)) group by slot"""


@book.add(
    "settle_all_orders",
    f"""with h as (select count(*) // 2 h from orders),
gone as (select o_orderkey, row_number() over (order by o_orderkey) by_age, row_number() over (order by {D13(SEED, "d", "o_orderkey")}, o_orderkey) by_draw from orders where o_orderkey < (select h from h) and {_GONE}),
ins as (select o_orderkey, row_number() over (order by o_orderkey) r from orders where o_orderkey >= (select h from h)),
{skips.sql_skip_list(N, SEED, "(select h from h) + (select count(*) from ins) - (select count(*) from gone)")},
held as (select slot, max(k) k, arg_max(pos, k) o_orderkey from skips where pos < (select h from h) group by slot)
{_settled_sql("fifo", "by_age")} union all {_settled_sql("random", "by_draw")}""",
)
def settle_all_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Half is loaded, a third of its finished orders go, and every order of the other half is inserted, in both modes."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus")
    half = orders.count() // 2
    base, more = orders.where(F.col("o_orderkey") < half), orders.where(F.col("o_orderkey") >= half).select("o_orderkey")
    s = sampler.reservoir_sample(base, N, SEED, order=["o_orderkey"], columns=["o_orderkey"])
    deletes = base.where(_GONE).select("o_orderkey", F.col("o_orderkey").alias("seq"))
    rest, pending = maintenance.apply_deletes(s, deletes, "o_orderkey", "seq")
    out = None
    for mode in ("fifo", "random"):
        full, left, unused = maintenance.settle_deletions(rest, pending, more, "o_orderkey", mode, SEED)
        full, _, _ = maintenance.continue_sample(full, N, half, SEED, unused, "o_orderkey", ["o_orderkey"])
        one = full.crossJoin(left.agg(F.count("*").alias("pending"))).select(F.lit(mode).alias("mode"), "pending", "slot", "version", "o_orderkey")
        out = one if out is None else out.union(one)
    return out


_TOKENS = r"""(select doc_id, idx, token, (row_number() over (order by doc_id, idx) - 1)::bigint pos from
  (select doc_id, unnest(t) token, generate_subscripts(t, 1) - 1 idx from (select doc_id, string_split_regex(text, '[ \t\n\r\f]+') t from documents)) where strlen(token) between 3 and 13)"""


@book.add("tokens_scan", f"select count(*) tuples, sum(strlen(token))::bigint bytes from {_TOKENS}")
def tokens_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.iterate_only(tokens.document_tokens(table(spark, sf_dir, "documents")), "token")


@book.add("iterate_only", "select count(*) tuples, sum(strlen(l_returnflag))::bigint bytes from lineitem")
def iterate_only(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.iterate_only(table(spark, sf_dir, "lineitem"), "l_returnflag")


@book.add("tokens_sample", with_sample("documents", "select * from smp", rows=f"select pos, token from {_TOKENS}"))
def tokens_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Gaps pass over whole texts at once."""
    return tokens.sample_texts(table(spark, sf_dir, "documents"), N, SEED).select("slot", "version", "token")


@book.add("tokens_sample_rows", with_sample("documents", "select * from smp", rows=f"select pos, token from {_TOKENS}"))
def tokens_sample_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every token meets the gap list by its place."""
    at, total = tokens.token_positions(table(spark, sf_dir, "documents"))
    gaps = skips.skip_list(spark, N, total, SEED)
    return sampler.latest_per_slot(sampler.at_positions(at, gaps, formulas.expected_insertions(N, total)), ["token"])


@book.add("sample_byte_chunks", with_sample("documents", "select * from smp", rows=f"select pos, doc_id, idx, token from {_TOKENS}"))
def sample_byte_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sample over chunks of equal bytes, which hold unequal numbers of tuples."""
    named = tokens.chunk_streams(table(spark, sf_dir, "documents"), 8)
    streams = sampler.substream_counts(named.groupBy("substream").agg(F.count("*").alias("rows")))
    total = sum(r for _, r in streams)
    leases = weave.weave_chained(spark, streams, skips.skip_list(spark, N, total, SEED))
    return sampler.latest_per_slot(sampler.execute_leases(named, leases, formulas.expected_insertions(N, total)), ["doc_id", "idx", "token"])


@book.add(
    "byte_chunks",
    f"""with t as (select pos, strlen(token) b from {_TOKENS}), s as (select *, sum(b) over (order by pos rows between unbounded preceding and current row) - b before, sum(b) over () total from t)
select floor(before * 8 / total)::int chunk, count(*) tuples, sum(b)::bigint bytes from s group by 1""",
)
def byte_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.byte_chunks(table(spark, sf_dir, "documents"), 8)


def _stratified_sql(name: str, by: list[str], columns: str) -> str:
    address = " || '/' || ".join([*(f"{c}::varchar" for c in by), "i::varchar"])
    keys = ", ".join(by)
    return f"""with t as (select *, row_number() over (partition by {keys} order by pos) - 1 i from (select (row_number() over () - 1) pos, * from {name})),
a as (select *, case when i < 32 then i::int else ({D13(SEED, "j", address)} % 32)::int end slot from t where i < 32 or {rng.sql_uniform(SEED, "r", address)} < 32.0::double / (i + 1))
select {keys}, slot, i::bigint as version, {columns} from a qualify row_number() over (partition by {keys}, slot order by i desc) = 1"""


@book.add("stratified_sample", _stratified_sql("lineitem", ["l_returnflag", "l_linestatus"], "l_orderkey, l_partkey"))
def stratified_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = sampler.with_positions(table(spark, sf_dir, "lineitem"))
    return stratified.stratified_reservoir(at, ["l_returnflag", "l_linestatus"], 32, SEED, ["l_orderkey", "l_partkey"])


@book.add("stratified_documents", _stratified_sql("documents", ["lang"], "doc_id, n_chars"))
def stratified_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = sampler.with_positions(table(spark, sf_dir, "documents").select("doc_id", "lang", "n_chars"))
    return stratified.stratified_reservoir(at, ["lang"], 32, SEED, ["doc_id", "n_chars"])


__all__ = ["book"]
