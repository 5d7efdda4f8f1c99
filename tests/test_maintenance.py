"""Merging, streams, updates and deletes, estimates."""

import math

import pytest
from pyspark.sql import functions as F

from weavesample.functions import formulas, rng
from weavesample.operators import baselines, estimate, maintenance, sampler
from weavesample.sources.catalog import SampleCatalog
from weavesample.streaming import reservoir


def test_merge_sizes():
    assert formulas.attainable_size([0, 10_000], [500, 500]) == 500
    assert formulas.attainable_size([10_000, 10_000], [500, 500]) == 1_000
    assert formulas.feasible_share(1_000, [10_000, 10_000], [500, 500]) < 1
    for totals, m, want in (([100_000, 100_000], 900, 0.999269), ([100_000, 100_000], 950, 0.902855), ([100_000, 100_000], 1000, 0.025288), ([150_000, 50_000], 600, 1.0), ([150_000, 50_000], 700, 0.017076), ([150_000, 50_000], 800, 0.0)):
        assert abs(formulas.feasible_share(m, totals, [500, 500]) - want) < 1e-6
    assert formulas.bounded_size([100_000, 100_000], [500, 500], 0.1) > formulas.strictly_uniform_size([100_000, 100_000], [500, 500]) == 500


def test_hypergeometric_draws_follow_their_mean_and_variance():
    draws = [formulas.hypergeometric_draw(rng.py_uniform(1, "d", i), 1_000, 300, 50) for i in range(4_000)]
    mean = sum(draws) / len(draws)
    var = sum((x - mean) ** 2 for x in draws) / len(draws)
    want = 50 * 0.3 * 0.7 * (950 / 999)
    assert abs(mean - 15) < 4 * math.sqrt(want / 4_000) and abs(var - want) < 0.1 * want


def test_merged_samples(spark):
    at = spark.range(3_000).select(F.col("id").alias("pos"), "id", (F.col("id") % 3).cast("int").alias("part"))
    held = baselines.local_reservoirs(at, "part", 50, 3, ["id"])
    counts = {0: 1_000, 1: 1_000, 2: 1_000}
    merged = baselines.merge_hypergeometric(held, "part", counts, 60, 5)
    assert merged.count() == 60 and merged.select("id").distinct().count() == 60
    m, more = baselines.merge_bounded(held, "part", counts, 0.05, 5)
    assert more.count() == m >= 60
    with pytest.raises(ValueError):
        baselines.merge_hypergeometric(held, "part", {0: 100_000, 1: 10, 2: 10}, 120, 5)


def test_sink_survives_replays_and_batches(spark, tmp_path):
    rows = spark.range(2_000).withColumn("v", F.col("id") * 2)
    sink = reservoir.ReservoirSink(spark, str(tmp_path / "s"), 40, 8, "id", ["id", "v"])
    for b, (lo, hi) in enumerate([(0, 30), (30, 31), (31, 31), (31, 1_200), (1_200, 2_000)]):
        part = rows.where(F.col("id").between(lo, hi - 1)).repartition(1 + b)
        sink.foreach_batch(part, b)
        sink.foreach_batch(part, b)
    want = sampler.reservoir_sample(rows, 40, 8, ["id"])
    assert sorted(map(tuple, sink.sample().collect())) == sorted(map(tuple, want.collect()))
    assert sink.state().seen == 2_000
    with pytest.raises(ValueError):
        reservoir.ReservoirSink(spark, str(tmp_path / "s"), 41, 8, "id", ["id", "v"]).foreach_batch(rows, 9)


def test_structured_stream_feeds_the_sink(spark, sf_dir, tmp_path):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "user_id")
    source = str(tmp_path / "in")
    events.repartitionByRange(4, "event_id").write.parquet(source)
    sink = reservoir.ReservoirSink(spark, str(tmp_path / "s"), 32, 4, "event_id", ["event_id", "user_id"])
    q = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(source).writeStream.foreachBatch(sink.foreach_batch).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert q.exception() is None
    assert sink.sample().count() == 32 and sink.state().seen == events.count()


def test_stateful_strata_equal_the_batch(spark, sf_dir, tmp_path):
    from weavesample.operators.stratified import stratified_reservoir

    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "event_type")
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    out = reservoir.stateful_strata(stream, "event_type", "event_id", 8, 5)
    q = out.writeStream.format("memory").queryName("strata").outputMode("update").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    want = stratified_reservoir(events.withColumn("pos", F.col("event_id")), ["event_type"], 8, 5, ["event_id"])
    got = spark.table("strata").select("event_type", "slot", "version", "event_id").collect()
    assert sorted(map(tuple, got)) == sorted((r.event_type, r.slot, r.version, r.event_id) for r in want.collect())


def test_windows_of_a_stream_equal_the_batch(spark, sf_dir, tmp_path):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    out = reservoir.windowed_counts(stream, "ts", "6 hours", lateness="1 hour")
    q = out.writeStream.format("memory").queryName("windows").outputMode("complete").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    want = reservoir.windowed_counts(events, "ts", "6 hours")
    assert sorted(map(tuple, spark.table("windows").collect())) == sorted(map(tuple, want.collect()))


def test_stream_joins_the_static_sample(spark, sf_dir, tmp_path):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "user_id")
    sample = sampler.reservoir_sample(events, 32, 1, ["event_id"]).select("event_id")
    events.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in")).join(sample, "event_id")
    q = stream.writeStream.format("memory").queryName("joined").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted(r.event_id for r in spark.table("joined").collect()) == sorted(r.event_id for r in sample.collect())


def test_change_log_is_normalised(spark):
    log = spark.createDataFrame([(1, "I", 1, "a"), (2, "U", 1, "b"), (3, "I", 2, "a"), (4, "D", 2, "a"), (5, "D", 3, "x"), (6, "I", 3, "y"), (7, "U", 4, "q")], "seq long, op string, key long, v string")
    got = {r.key: (r.op, r.v, r.deletes_before) for r in maintenance.normalized(log, "key").collect()}
    assert got == {1: ("I", "b", False), 3: ("I", "y", True), 4: ("U", "q", False)}


def inclusion(seeds, aimed):
    """Shares of survivors, replacements and later rows after 60 deletes of 200 rows and 160 inserts (plain model)."""
    import random

    from weavesample.plans import source

    n, hit = 20, [0, 0, 0]
    for seed in range(seeds):
        rnd = random.Random(seed)
        slot = source.slot_of(n, seed)
        pos, held, gaps = -1, {}, enumerate(source.all_gaps(n, seed))
        k, gap = next(gaps)
        placed = {}
        pos = gap
        while pos < 200:
            held[slot(k)] = (k, pos)
            k, gap = next(gaps)
            pos += gap + 1
        rows = {p: s for s, (_, p) in held.items()}
        dead = rnd.sample(sorted(rows), 10) if aimed else []
        dead += rnd.sample([p for p in range(200) if p not in dead], 60 - len(dead))
        queue = [rows.get(p) for p in dead]
        alive = {p: "s" for p in rows if p not in dead}
        for i, s in enumerate(queue):
            if s is not None:
                placed[s] = 1_000 + i
        final = {s: p for s, (_, p) in held.items() if p in alive} | placed
        while pos < 300:
            final[slot(k)] = pos
            k, gap = next(gaps)
            pos += gap + 1
        for p in final.values():
            hit[0 if p < 200 else 1 if p >= 1_000 else 2] += 1
    return hit[0] / seeds / 140, hit[1] / seeds / 60, hit[2] / seeds / 100


def test_settled_deletes_leave_a_uniform_sample_unless_aimed():
    fair = inclusion(1_500, False)
    assert all(abs(x - 20 / 300) < 0.006 for x in fair)
    survivors, replacements, later = inclusion(600, True)
    assert survivors < 0.055 and replacements > 0.09 and abs(later - 20 / 300) < 0.01


def test_settling(spark):
    sample = spark.createDataFrame([(0, 5, 10), (1, 7, 11), (2, 3, 12)], "slot int, version long, id long")
    deletes = spark.createDataFrame([(11, 1), (99, 2), (12, 3)], "id long, seq long")
    rest, pending = maintenance.apply_deletes(sample, deletes, "id", "seq")
    assert sorted((r.seq, r.kind, r.slot) for r in pending.collect()) == [(1, "vacancy", 1), (2, "pass", None), (3, "vacancy", 2)]
    inserts = spark.createDataFrame([(201,), (202,)], "id long")
    full, left, unused = maintenance.settle_deletions(rest, pending, inserts, "id")
    assert sorted(map(tuple, full.collect())) == [(0, 5, 10), (1, 7, 201)]
    assert [r.seq for r in left.collect()] == [3] and unused.count() == 0
    r = maintenance.report(pending, 2)
    assert (r.vacancies, r.passes, r.served, r.pending) == (2, 1, 2, 1)


def test_updates_change_sampled_rows_only(spark):
    sample = spark.createDataFrame([(0, 5, 10, "a"), (1, 7, 11, "b")], "slot int, version long, id long, v string")
    out = maintenance.apply_updates(sample, spark.createDataFrame([(11, "z"), (55, "q")], "id long, v string"), "id")
    assert sorted(map(tuple, out.collect())) == [(0, 5, 10, "a"), (1, 7, 11, "z")]


def test_fresh_beats_stale_on_drifting_data(spark, sf_dir):
    from weavesample.workloads import measures

    rows = measures.fresh_vs_stale(spark, sf_dir).collect()
    fresh, stale = sorted(r.q_fresh for r in rows), sorted(r.q_stale for r in rows)
    assert fresh[len(fresh) // 2] < 1.6 and stale[-1] > 5 * fresh[-1]


def test_estimates(spark):
    s = spark.range(100).withColumn("g", F.col("id") % 4)
    est = {r.predicate: r for r in estimate.estimate_filters(s, 10_000, {"half": "id < 50", "none": "id < 0"}).collect()}
    assert est["half"].estimate == 5_000 and est["half"].low < 5_000 < est["half"].high
    assert est["none"].estimate == 0 and 250 < est["none"].high < 350
    assert {r.g: r.estimate for r in estimate.estimate_groups(s, 10_000, ["g"]).collect()} == {g: 2_500.0 for g in range(4)}
    assert estimate.estimate_join(s, 1_000, spark.range(10), "id").first()[0] == 100.0
    assert 2 * estimate.estimate_distinct(s, 1_000, "id").first().chao > 1_000


def test_catalog(spark, sf_dir, tmp_path):
    c = SampleCatalog(spark, str(tmp_path))
    first = c.create("orders", f"{sf_dir}/orders.parquet", 50)
    assert first.count() == 50 and spark.table("orders_sample").count() == 50
    again = SampleCatalog(spark, str(tmp_path))
    assert again.names() == ["orders"] and again.refresh("orders").count() == 50 and again.entry("orders")["version"] == 0
    with pytest.raises(ValueError):
        again.create("orders", f"{sf_dir}/orders.parquet", 50)
    again.drop("orders")
    assert c.names() == [] and not (tmp_path / "orders").exists()


def test_catalog_starts_anew_where_files_are_gone(spark, tmp_path):
    import shutil

    c, path = SampleCatalog(spark, str(tmp_path / "s")), str(tmp_path / "t")
    spark.range(100).coalesce(1).write.parquet(path)
    c.create("t", path, 10)
    shutil.rmtree(path)
    spark.range(1000, 1500).coalesce(1).write.parquet(path)
    assert c.refresh("t").where("id >= 1000").count() == 10 and c.entry("t")["seen"] == 500
