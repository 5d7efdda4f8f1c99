import corpus_pipeline

from tests.llm import odd
from tests.llm.test_contamination import expected as contaminated
from tests.llm.test_jaccard import expected as linked
from weavesample.llm import mixing, toxicity


def ids(df):
    return sorted(r.doc_id for r in df.select("doc_id").collect())


def test_stages_against_brute_force(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    s = dict(corpus_pipeline.STAGES)
    assert list(s) == ["toxicity", "near_duplicates", "decontamination", "mixing", "sharding"]

    kept = s["toxicity"](spark, docs, sf_dir).cache()
    assert kept.columns == docs.columns
    assert ids(kept) == ids(toxicity.query(spark, sf_dir).where("predicted = 0"))

    rows = [(r.doc_id, r.text) for r in kept.collect()]
    kept = s["near_duplicates"](spark, kept, sf_dir).cache()
    assert kept.columns == docs.columns
    assert ids(kept) == sorted(int(d) for d, _, c in linked(rows) if int(d) == c)

    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    judged = {r.doc_id: contaminated(r.text, items) for r in kept.collect()}
    kept = s["decontamination"](spark, kept, sf_dir).cache()
    assert kept.columns == docs.columns
    assert ids(kept) == sorted(d for d, (n, h, _) in judged.items() if not (h > 0 and 20 * h >= n))

    chosen = ids(mixing.mixed(kept).where("selected"))
    kept = s["mixing"](spark, kept, sf_dir).cache()
    assert kept.columns == docs.columns and ids(kept) == chosen

    out = s["sharding"](spark, kept, sf_dir).cache()
    assert ids(out) == chosen and {"shard", "slot", "text"} <= set(out.columns)
    assert ids(corpus_pipeline.run(spark, sf_dir)) == chosen


def test_odd_documents(spark, sf_dir):
    for df in (odd.docs(spark), odd.empty(spark)):
        for _, stage in corpus_pipeline.STAGES:
            df = stage(spark, df, sf_dir)
        assert df.count() <= len(odd.ROWS)


def test_repeated_and_missing_ids_keep_one_of_each_group(spark, sf_dir):
    base = " ".join(f"w{i}" for i in range(80))
    near, other = base + " end", " ".join(f"q{i}" for i in range(80))
    third, lone = " ".join(f"r{i}" for i in range(80)), " ".join(f"s{i}" for i in range(80))
    rows = [
        *[(3, base)] * 3, (5, near), *[(None, base)] * 4, (None, near),
        *[(None, other)] * 5, (None, other + " end"),
        *[(7, third), (7, lone)], (8, third),
        *[(9, None)] * 2, (9, ""), *[(None, " ")] * 2, (20, lone + " end"),
    ]
    docs = spark.createDataFrame([(i, t, "en", "a", 1) for i, t in rows], odd.SCHEMA).repartition(5)
    got = dict(corpus_pipeline.STAGES)["near_duplicates"](spark, docs, sf_dir)
    assert got.columns == docs.columns
    kept = sorted(((r.doc_id, r.text) for r in got.collect()), key=str)
    third_and_lone = [x for x in kept if x[1] and x[1].startswith(("r0", "s0"))]
    rest = [x for x in kept if x not in third_and_lone]
    assert sum(t.startswith("r0") for _, t in third_and_lone) == 1 and sum(t.startswith("s0") for _, t in third_and_lone) == 1
    assert [i for i, t in rest if t and t.startswith("w0")] == [3]
    assert [i for i, t in rest if t and t.startswith("q0")] == [None]
    assert sum(i == 9 for i, _ in rest) == 1 and sum(t == " " for _, t in rest) == 2 and len(rest) == 5
