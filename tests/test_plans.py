"""Weaving and the hand-out protocol."""

import random
import threading

import pytest
from pyspark.sql import functions as F

from weavesample.operators import sampler, skips
from weavesample.plans import source, weave


def gaps(n, seed, count):
    return [g for g, _ in zip(source.all_gaps(n, seed), range(count), strict=False)]


def test_traced_weave_places_stretches(spark):
    plan = weave.weave_trace(spark.createDataFrame([(0, 1, 4), (1, 2, 6)], "k long, substream int, skip long"))
    rows = sorted((r.pos, r.substream, r.local_offset, r.accepted) for r in weave.trace_rows(plan).collect())
    assert [(p, s, o) for p, s, o, _ in rows] == [(i, 1, i) for i in range(5)] + [(5 + i, 2, i) for i in range(7)]
    assert [p for p, *_, a in rows if a] == [4, 11]


@pytest.mark.parametrize("threads", [1, 2, 4, 8, 128])
def test_handouts_are_insertions_plus_two_per_thread(threads):
    total = 6_000
    paces = [weave.Pace(total // threads + (i < total % threads), 1 + i % 5, i % 7) for i in range(threads)]
    run = weave.weave_paced(gaps(64, 3, 5_000), paces)
    assert run.gets == len(run.finished) + threads and run.returns == threads
    assert sum(x[3] for x in run.leases) == total
    assert len(run.pending) <= threads


def test_paced_weave_equals_a_sequential_run_over_the_woven_order():
    """Complete gaps, replayed in their order over the stretches the threads really covered."""
    n, total = 32, 3_000
    g = gaps(n, 5, 5_000)
    run = weave.weave_paced(g, [weave.Pace(total // 4, 1.0 + i, 50.0 * i) for i in range(4)])
    covered = {}
    for k, _, _, length, _ in run.leases:
        covered[k] = covered.get(k, 0) + length
    done = {k for k, *_ in run.finished}
    assert all(covered[k] == g[k] + 1 for k in done)
    held = {}
    for k, t, _ in sorted(run.finished, key=lambda x: x[2]):
        s = source.slot_of(n, 5)(k)
        if k > held.get(s, (-1, 0))[0]:
            held[s] = (k, t)
    assert {s: k for s, (k, _) in held.items()} == {source.slot_of(n, 5)(k): k for k in sorted(done)}


def test_threads_may_start_and_stop_at_any_time():
    run = weave.weave_paced(gaps(64, 3, 5_000), [weave.Pace(10_000, 5.0, 0, 300), weave.Pace(10_000, 2.0, 100, 900), weave.Pace(0, 1.0, 50)])
    assert sum(x[3] for x in run.leases) == 1_500 + 1_600
    with pytest.warns(UserWarning):
        weave.weave_paced([0] * 100, [weave.Pace(5)] * 20, n=100)


def test_returned_rest_goes_first_and_keeps_its_number():
    s = source.SkipSource(iter([5, 7, 9] + [1] * 600))
    a, b = s.get(), s.get()
    a.left = 2
    s.give_back(a)
    again = s.get()
    assert (again.index, again.left) == (0, 2)
    assert s.get().index == 2 and b.index == 1


@pytest.mark.parametrize("head", source.HEADS)
def test_one_worker_equals_the_batch_sampler(spark, head):
    total, n = 3_000, 32
    r = source.Reservoir(n)
    src = source.SkipSource(source.all_gaps(n, 11), head)
    source.Worker(src, r, source.slot_of(n, 11)).run(range(total))
    want = sampler.reservoir_sample(spark.range(total), n, 11, ["id"])
    assert sorted(r.rows()) == sorted((x.slot, x.version, x.id) for x in want.collect())


def test_workers_one_after_another_equal_one_stream():
    n, r = 32, source.Reservoir(32)
    src = source.SkipSource(source.all_gaps(n, 11))
    for lo in range(0, 3_000, 250):
        source.Worker(src, r, source.slot_of(n, 11)).run(range(lo, lo + 250))
    one = source.Reservoir(n)
    source.Worker(source.SkipSource(source.all_gaps(n, 11)), one, source.slot_of(n, 11)).run(range(3_000))
    assert r.rows() == one.rows()


@pytest.mark.parametrize("head", ["tagged", "dcas", "lock"])
def test_no_gap_is_lost_or_doubled_under_threads(head):
    rnd = random.Random(4)
    src = source.SkipSource(iter(range(1_000_000)), head, pause=lambda at: threading.Event().wait(0.0002) if rnd.random() < 0.05 else None)
    taken, guard = [], threading.Lock()

    def work(seed):
        mine = random.Random(seed)
        for _ in range(150):
            lease = src.get()
            if mine.random() < 0.4:
                src.give_back(lease)
            else:
                with guard:
                    taken.append(lease.index)

    threads = [threading.Thread(target=work, args=(i,)) for i in range(8)]
    [t.start() for t in threads]
    [t.join() for t in threads]
    rest = []
    while len(taken) + len(rest) < max([*taken, 0]) + 1 + len(rest):
        rest.append(src.get().index)
        if rest[-1] > max(taken):
            break
    got = sorted(taken + [x for x in rest if x <= max(taken)])
    assert got == list(range(max(taken) + 1))


def run_aba(head):
    """A reads the head and its successor; meanwhile B takes both and gives the first back; then A swaps."""
    held = {}

    def pause(at):
        if at == "get: successor read" and "armed" in held:
            del held["armed"]
            first, second = src.get(), src.get()
            held["second"] = second.index
            src.give_back(first)

    src = source.SkipSource(iter(range(10, 5_000)), head, pause)
    held["armed"] = True
    a = src.get()
    return a.index, src.get().index, held["second"], src.retries


def test_aba_breaks_an_untagged_head_only():
    first, following, second, _ = run_aba("untagged")
    assert first == 0 and following == second
    for head in ("tagged", "dcas"):
        first, following, second, retries = run_aba(head)
        assert first == 0 and following == 2 and second == 1 and retries == 1


def test_overwrite_ignores_order_of_arrival(spark):
    rows = [(int(k), k % 8, f"row{k}") for k in range(200)]
    want = None
    for seed in range(3):
        random.Random(seed).shuffle(rows)
        df = spark.createDataFrame(rows + rows[:20], "k long, slot int, v string").repartition(1 + seed * 3)
        got = sorted(map(tuple, sampler.latest_per_slot(df, ["v"]).collect()))
        want = want or got
        assert got == want
    assert [v for _, _, v in want] == [f"row{k}" for k in range(192, 200)]


@pytest.mark.parametrize("parts", [1, 3, 7, 20])
def test_partitioning_does_not_matter(spark, sf_dir, parts, tmp_path):
    base = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey")
    want = sorted(map(tuple, sampler.reservoir_sample(base, 64, 9, ["o_orderkey"]).collect()))
    split = base.repartitionByRange(parts, "o_orderkey").sortWithinPartitions("o_orderkey")
    split.write.parquet(str(tmp_path / "t"))
    many = spark.read.parquet(str(tmp_path / "t"))
    assert sorted(map(tuple, sampler.reservoir_sample(many, 64, 9, "file").collect())) == want


def test_generators_by_name(spark):
    for algo in "LXZR":
        assert skips.skip_list(spark, 16, 500, 3, algo).where("pos < 16 and slot = pos").count() == 16


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("name", ["sample_lineitem", "single_stream_sample", "tokens_sample", "tokens_sample_rows", "stream_days", "sample_late_materialized", "sample_paced", "local_reservoirs", "stratified_sample", "sample_byte_chunks"])
def test_no_nested_loops_and_no_global_windows(spark, sf_dir, name):
    """Rows meet gaps and spans by equality, and no window sorts everything in one task."""
    from weavesample.workloads import measures, methods

    plan = _plan((methods.book.queries | measures.book.queries)[name](spark, sf_dir))
    assert "NestedLoop" not in plan and "Cartesian" not in plan
    for line in plan.splitlines():
        if "windowspecdefinition(" in line:
            inside = line.split("windowspecdefinition(", 1)[1]
            assert not inside.split(",")[0].strip().endswith(("ASC NULLS FIRST", "DESC NULLS LAST", "ASC NULLS LAST")), line


def test_samples_of_live_weaves(spark, tmp_path):
    """Paced, traced and block weaves of files against a plain run of their global order."""
    for i in range(4):
        spark.range(i * 100, i * 100 + 100).coalesce(1).write.mode("append").parquet(str(tmp_path / "t"))
    base = spark.read.parquet(str(tmp_path / "t"))
    named, counts = sampler.by_file(base)
    files = {(r.substream, r.local_offset): r.id for r in named.collect()}
    slot = source.slot_of(8, 5)

    def kept(order):
        out, pos = {}, -1
        for k, gap in enumerate(source.all_gaps(8, 5)):
            pos += gap + 1
            if pos >= len(order):
                return out
            out[slot(k)] = (k, files[order[pos]])

    rows = lambda df: {r.slot: (r.version, r.id) for r in df.collect()}
    turns = [(s, b * 25 + i) for b in range(4) for s in range(4) for i in range(25)]
    assert rows(sampler.reservoir_sample(base, 8, 5, weave_by="blocks", block=25)) == kept(turns)
    assert rows(sampler.reservoir_sample(base, 8, 5)) == kept(sorted(files))
    given, at, placed = [], [0] * 4, {}
    for k, gap in zip(range(30), source.all_gaps(8, 5), strict=False):
        s = k % 4
        if at[s] + gap + 1 > 100:
            break
        given.append((k, s, gap))
        at[s] += gap + 1
        placed[slot(k)] = (k, files[s, at[s] - 1])
    trace = spark.createDataFrame(given, "k long, substream int, skip long")
    assert rows(sampler.reservoir_sample(base, 8, 5, weave_by="trace", assignments=trace)) == placed
    paces = [weave.Pace(100, 1.0 + i, 3.0 * i) for i in range(4)]
    run = weave.weave_paced(source.all_gaps(8, 5), paces)
    want = {}
    for k, t, start, took, done in run.leases:
        if done and k >= want.get(slot(k), (-1,))[0]:
            want[slot(k)] = (k, files[t, start + took - 1])
    assert rows(sampler.reservoir_sample(base, 8, 5, weave_by="paced", paces=paces)) == want


def test_tee(spark, sf_dir):
    """One pass gives the totals and the sample."""
    items = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    rows = sampler.tee(items, 32, 9, [F.count("*").alias("n")], ["l_orderkey", "l_partkey"]).collect()
    last = {}
    for x in rows:
        if x.k >= 0:
            last[x.slot] = max(last.get(x.slot, (-1,)), (x.k, x.l_orderkey, x.l_partkey))
    want = {r.slot: (r.version, r.l_orderkey, r.l_partkey) for r in sampler.reservoir_sample(items, 32, 9).collect()}
    assert sum(r.n for r in rows) == items.count() and last == want
