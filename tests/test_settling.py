"""All later inserts meet the queue, in both modes, against a plain model."""

from weavesample.functions import rng
from weavesample.operators import maintenance
from weavesample.plans import source
from weavesample.workloads import methods
from weavesample.workloads.base import N, SEED


def test_random_mode_to_the_end_of_the_queue(spark):
    """More inserts than entries: nothing is pending, and each vacancy holds the insert of its rank among the draws."""
    sample = spark.createDataFrame([(i, 100 + i, 10 * i) for i in range(8)], "slot int, version long, id long")
    deletes = spark.createDataFrame([(5 * i, i) for i in range(14)], "id long, seq long")
    rest, pending = maintenance.apply_deletes(sample, deletes, "id", "seq")
    full, left, unused = maintenance.settle_deletions(rest, pending, spark.range(1_000, 1_020), "id", "random", SEED)
    order = sorted(range(14), key=lambda q: (rng.py_digits(SEED, "d", q), q))
    want = {i: 1_000 + order.index(2 * i) if i < 7 else 70 for i in range(8)}
    assert {r.slot: r.id for r in full.collect()} == want
    assert left.count() == 0 and sorted(r.id for r in unused.collect()) == list(range(1_014, 1_020))


def test_every_order_is_inserted(spark, sf_dir):
    rows = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_orderstatus").collect()
    half = len(rows) // 2
    gone = sorted(r.o_orderkey for r in rows if r.o_orderkey < half and r.o_orderstatus == "F" and r.o_orderkey % 3 == 0)
    slot, gaps = source.slot_of(N, SEED), enumerate(source.all_gaps(N, SEED))
    pos, placed = -1, []
    for k, gap in gaps:
        pos += gap + 1
        if pos >= len(rows) - len(gone):
            break
        placed.append((pos, k, slot(k)))
    got = methods.settle_all_orders(spark, sf_dir).collect()
    assert len(gone) > 50 and len(got) == 2 * N
    for mode, key in (("fifo", lambda q: q), ("random", lambda q: (rng.py_digits(SEED, "d", q), q))):
        serves = {q: half + i for i, q in enumerate(sorted(gone, key=key))}
        want = {s: (k, serves.get(p, p)) for p, k, s in placed if p < half}
        want |= {s: (k, p + len(gone)) for p, k, s in placed if p >= half}
        assert {r.slot: (r.version, r.o_orderkey) for r in got if r.mode == mode} == want
        assert {r.pending for r in got if r.mode == mode} == {0}
