"""Gap lists: worked examples, reference numbers, and equality of the generators in distribution."""

import itertools
import math

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from weavesample.functions import formulas, rng
from weavesample.operators import sampler, skips
from weavesample.plans import source

#: n, N: insertions, last position, sum of sampled positions, fill rows that stay (from an independent program, seed 42).
GOLDEN = {
    (64, 6_000): (351, 5_976, 182_099, 0), (64, 60_000): (476, 59_787, 1_755_890, 0), (64, 600_000): (615, 581_710, 19_197_471, 0),
    (256, 6_000): (1_055, 5_997, 767_586, 8), (256, 60_000): (1_659, 59_947, 7_335_910, 0), (256, 600_000): (2_251, 598_659, 77_115_195, 0),
    (1024, 6_000): (2_854, 5_999, 3_110_309, 152), (1024, 60_000): (5_177, 59_950, 30_355_744, 14), (1024, 600_000): (7_588, 599_841, 305_249_514, 1),
}


def positions(n, total, gaps):
    pos = -1
    for k, gap in enumerate(gaps):
        pos += gap + 1
        if pos >= total:
            return
        yield k, pos


@pytest.mark.parametrize("n,total", sorted(GOLDEN))
def test_golden_numbers(n, total):
    slot = source.slot_of(n, 42)
    got = list(positions(n, total, source.all_gaps(n, 42)))
    held = {slot(k): pos for k, pos in got}
    assert (len(got), got[-1][1], sum(held.values()), sum(p < n for p in held.values())) == GOLDEN[n, total]


def test_spark_list_equals_twin(spark):
    for n, total in ((64, 6_000), (256, 60_000)):
        rows = sorted((r.k, r.pos, r.slot) for r in skips.skip_list(spark, n, total, 42).collect())
        slot = source.slot_of(n, 42)
        assert rows == [(k, p, slot(k)) for k, p in positions(n, total, source.all_gaps(n, 42))]


def test_decisions_to_gaps_and_back(spark):
    d = spark.createDataFrame(list(enumerate([False, False, False, True, False, False, True, True])), "pos long, accepted boolean")
    gaps = skips.decisions_to_skips(d)
    assert [r.skip for r in gaps.orderBy("idx").collect()] == [3, 2, 0]
    assert sorted(map(tuple, skips.skips_to_decisions(gaps).collect())) == sorted(map(tuple, d.collect()))


@settings(max_examples=50, deadline=None)
@given(st.lists(st.booleans(), max_size=60))
def test_round_trip_of_decisions(bits):
    gaps, gap = [], 0
    for b in bits:
        gaps, gap = ([*gaps, gap], 0) if b else (gaps, gap + 1)
    back = [x for g in gaps for x in [False] * g + [True]]
    assert back == bits[: len(back)] and not any(bits[len(back) :])


def test_forms_of_a_list_agree(spark, monkeypatch):
    """On the driver, as columns in one level and in two, and out of a task in blocks."""
    of = lambda algo, **how: sorted(map(tuple, skips.skip_list(spark, 64, 6_000, 7, algo, **how).collect()))
    want = of("L")
    assert of("L", local=0) == want
    monkeypatch.setattr(skips.running_sum, "__defaults__", (0, 10))
    assert of("L", local=0) == want
    for algo in "RXZ":
        assert of(algo) == of(algo, local=0)


@pytest.mark.parametrize("local", [50_000, 0])
def test_a_list_goes_on_where_it_stood(spark, monkeypatch, local):
    monkeypatch.setattr(skips, "LOCAL_GAPS", local)
    seen, place, got = 0, skips.Place(), []
    for more in (3, 10, 40, 0, 947, 3_000):
        part, place = skips.continued(spark, 16, 5, seen, more, place)
        got += [tuple(r) for r in part.collect()]
        seen += more
    assert sorted(got) == list(skips.entries(16, 4_000, 5))


@pytest.mark.parametrize("algo", ["R", "X", "Z", "L"])
def test_insertions_lie_near_the_mean(algo):
    n, total, runs = 16, 4_000, 150
    counts = [sum(1 for _ in positions(n, total, source.all_gaps(n, s, algo))) for s in range(runs)]
    error = math.sqrt(formulas.insertion_variance(n, total) / runs)
    assert abs(sum(counts) / runs - formulas.exact_insertions(n, total)) < 4 * error


def chi_square(histogram, expected):
    return sum((h - expected) ** 2 / expected for h in histogram)


@pytest.mark.parametrize("algo,seeds", [("R", 1_000), ("X", 1_000), ("Z", 1_000), ("L", 2_000)])
def test_inclusion_is_uniform(algo, seeds):
    n, total = 5, 250
    bins = [0] * 25
    for s in range(seeds):
        slot = source.slot_of(n, s)
        for p in {slot(k): p for k, p in positions(n, total, source.all_gaps(n, s, algo))}.values():
            bins[p // 10] += 1
    assert sum(bins) == n * seeds
    assert chi_square(bins, n * seeds / 25) < 24 + 4 * math.sqrt(48)


def test_first_gap_distribution_of_generators_agrees():
    n, runs = 8, 4_000
    share = {a: [0] * 6 for a in "RXL"}
    for a in share:
        for s in range(runs):
            g = next(itertools.islice(source.all_gaps(n, s, a), n, None))
            share[a][min(g, 5)] += 1
    odds, left = [], 1.0
    for s in range(5):
        odds.append(left * n / (n + 1 + s))
        left *= 1 - n / (n + 1 + s)
    odds.append(left)
    for a in share:
        assert sum((h - runs * p) ** 2 / (runs * p) for h, p in zip(share[a], odds, strict=True)) < 30, a


def test_rejection_gaps_follow_their_distribution():
    """Gaps right after the switch from search, against the exact odds."""
    n, runs, low = 4, 3_000, []
    for s in range(runs):
        seen = n
        for g in skips.gaps_z(n, s):
            if seen > skips.SWITCH * n:
                low.append((seen, g))
                break
            seen += g + 1
    u = []
    for seen, g in low:
        below = 1 - math.exp(skips._ln_longer(n, seen, g))
        at = math.exp(skips._ln_longer(n, seen, g - 1)) - math.exp(skips._ln_longer(n, seen, g)) if g else below
        u.append(below - at / 2)
    bins = [0] * 10
    for x in u:
        bins[min(9, int(x * 10))] += 1
    assert chi_square(bins, runs / 10) < 9 + 4 * math.sqrt(18)


def test_bound_of_handouts():
    e = formulas.expected_handouts(1024, 2.0**64, 128)
    assert abs(e - 39_608.27) < 0.01 and e < 40_256
    assert 1024 * (1 + math.log2(2.0**64 / 1024)) + 256 > 40_256


def test_edges(spark):
    one = spark.range(1).withColumnRenamed("id", "x")
    assert sampler.reservoir_sample(one, 5, 1, "partition").count() == 1
    assert sampler.reservoir_sample(one.limit(0), 5, 1, "partition").count() == 0
    assert sampler.reservoir_sample(spark.range(1000), 1, 1, "partition").count() == 1
    same = sampler.reservoir_sample(spark.range(7), 7, 1, "partition")
    assert sorted(r.id for r in same.collect()) == list(range(7))
    with pytest.raises(ValueError):
        sampler.reservoir_sample(one, 0, 1)


def test_any_type_is_carried(spark):
    df = spark.sql("select cast(id as decimal(20,3)) d, map('a', id) m, struct(id, array(id, null) as l) s, make_interval(0, 0, 0, id) i, cast(null as string) z from range(50)").drop("i")
    out = sampler.reservoir_sample(df, 10, 3, "partition")
    assert out.count() == 10 and out.where("z is null and m['a'] = s.id and d = s.id").count() == 10


def test_draws_agree_between_forms(spark):
    got = spark.range(200).select(rng.uniform(9, "w", "id"), rng.slot(9, 37, "id")).collect()
    assert [tuple(r) for r in got] == [(rng.py_uniform(9, "w", k), rng.py_slot(9, 37, k)) for k in range(200)]


def test_plan_reads_little(spark, sf_dir):
    df = sampler.reservoir_sample(spark.read.parquet(f"{sf_dir}/lineitem.parquet"), 64, 1, columns=["l_orderkey"])
    plan = df._jdf.queryExecution().optimizedPlan().toString() + df._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan
    scan = next(x for x in plan.split("ReadSchema: ")[1:] if "l_orderkey" in x)
    assert scan.split(">")[0] in ("struct<l_orderkey:bigint", "struct<l_orderkey:bigint,_tmp_metadata_row_index:bigint")
    assert plan.count("Exchange hashpartitioning(slot") == 1
