from pyspark.sql import functions as F

from tests.compare import assert_same
from tests.llm import odd
from weavesample.llm import mixing


def test_query(spark, sf_dir):
    assert_same(mixing.query(spark, sf_dir), mixing.ORACLE, sf_dir)


def test_marginals_meet_their_targets(spark):
    """Groups without room take what they have; the others reach their targets, but for what the former lack."""
    docs, cells = mixing.cells_of(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"))
    fitted = mixing.calibrated(cells).cache()
    rows = mixing.marginals(fitted).collect()
    assert {r.dimension for r in rows} == set(mixing.TEMPER) and len({r.value for r in rows if r.dimension == "topic"}) > 2
    lacking = sum(r.target - r.achieved for r in rows if r.dimension == "topic" and r.room == 0)
    for r in rows:
        if r.dimension == "topic" and r.room == 1:
            assert abs(r.achieved - r.target) < 1e-6
        if r.room == 0:
            assert abs(r.achieved - r.observed / mixing.KEEP) < 1e-6 and r.achieved < r.target
        assert -1e-6 < r.target - r.achieved <= lacking + 1e-6
    assert abs(fitted.agg(F.sum(F.col("share") * F.col("probability"))).first()[0] - mixing.KEEP * (1 - lacking)) < 1e-6


def test_convergence_and_clipping():
    cells = [(("a", "x", "1"), 0.7), (("a", "y", "1"), 0.1), (("b", "x", "1"), 0.15), (("b", "y", "2"), 0.05)]
    temper = {"source": 0.8, "lang": 0.9, "topic": 1.0}
    p = mixing.raked(cells, temper, 0.5, 500)
    assert max(abs(a - b) for a, b in zip(p, mixing.raked(cells, temper, 0.5, 501), strict=True)) < 1e-12
    for d, power in enumerate(temper.values()):
        groups = {g[d] for g, _ in cells}
        scale = sum(sum(s for g, s in cells if g[d] == v) ** power for v in groups)
        for v in groups:
            want = sum(s for g, s in cells if g[d] == v) ** power / scale * 0.5
            assert abs(sum(s * x for (g, s), x in zip(cells, p, strict=True) if g[d] == v) - want) < 1e-9
    tight = mixing.raked(cells, {"source": 0.1, "lang": 0.9, "topic": 1.0}, 0.9, 500)
    assert max(tight) == 1.0 and all(0 < x <= 1 for x in tight)


def test_cells_of_any_number(spark):
    """The fit by aggregation and join gives what the driver's gives."""
    _, cells = mixing.cells_of(spark.read.parquet("/root/testdata/sf0.001/documents.parquet"))
    a, b = (sorted(tuple(r) for r in mixing.calibrated(cells, rounds=3, small=n).select(*mixing.TEMPER, "weight", "probability").collect()) for n in (10_000, 1))
    assert [x[:3] for x in a] == [x[:3] for x in b]
    assert all(abs(x - y) < 2e-9 for r, s in zip(a, b, strict=True) for x, y in zip(r[3:], s[3:], strict=True))


def test_odd_documents(spark):
    out = mixing.mixed(odd.clashing(spark)).collect()
    assert len(out) == len(odd.ROWS) and all(0 <= r.probability <= 1 for r in out)
    assert len({r.selected for r in out if r.doc_id == 7}) == 1
    assert mixing.mixed(odd.empty(spark)).count() == 0
