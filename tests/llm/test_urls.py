import re

from tests.compare import assert_same
from weavesample.llm import urls

URLS = [
    "https://www.Example.NET/en/1", "http://example.net/de/1", "https://a.net", "https://a.net/", "https://net/x", "http://x.example.com/de/2?u=://b.org/fr/", "http://EXAMPLE.com/de/", "http://badexample.com/de/",
    "https://q.org/fr/9#top", "https://org/fr/", "https://organ/fr/", "no scheme", "", None, "http://", "http:///en/", "ftp://é.net/en/", "x://y://z.net/", "http://a.net?x=/", "http://h.org#/fr/",
]


def expected(url):
    m = re.search(r"://([^/?#]*)([^?#]*)", url or "")
    host = m[1].translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")) if m else ""
    path = m[2] if m else ""
    fits = [(len(h + p), h + p, v) for v, h, p in urls.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return (host, path, *(max(fits)[1:] if fits else (None, "allow")))


def pages(spark, rows):
    return spark.createDataFrame(rows, "page_id long, url string")


def test_fixed_rules(spark):
    none = spark.createDataFrame([], "page_id long, bad boolean")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urls.judged(pages(spark, list(enumerate(URLS))), none).collect()}
    assert got == {i: expected(u) for i, u in enumerate(URLS)}
    assert urls.judged(pages(spark, []), none).count() == 0


def test_rules_are_mined_and_applied(spark):
    rows = [(i, f"http://{'spam' if i % 4 == 0 else 'fine'}{'' if i % 4 == 0 else i % 3}.info/{'win' if i % 4 == 0 else 'read'}/{i}") for i in range(400)]
    labels = spark.createDataFrame([(i, i % 4 == 0) for i in range(200)], "page_id long, bad boolean")
    extra = pages(spark, [*rows, (1_000, None), (1_001, "http://spam.info/read/1")]).selectExpr("*", "1 as host", "2 as verdict", "'x' as mined")
    got = {r.page_id: r for r in urls.judged(extra, labels).collect()}
    assert all((got[i].verdict == "block") == (i % 4 == 0) for i in range(400))
    assert got[1_000].verdict == "allow" and got[1_001].verdict == "block" and got[4].mined == 1.0


def test_noise_makes_no_rules(spark):
    rows = [(i, f"http://h{i % 5}.info/p/{i}") for i in range(400)]
    labels = spark.createDataFrame([(i, i * 7919 % 10 == 0) for i in range(400)], "page_id long, bad boolean")
    assert urls.judged(pages(spark, rows), labels).where("verdict = 'block'").count() == 0


def test_query(spark, sf_dir):
    got = {r.page_id: r for r in urls.query(spark, sf_dir).collect()}
    for r in spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url").collect():
        host, path, rule, verdict = expected(r.url)
        g = got[r.page_id]
        assert (g.host, g.path, g.rule) == (host, path, rule) and (rule is None or g.verdict == verdict)


def test_query_against_sql(spark):
    sf = "/root/testdata/sf0.01"
    assert_same(urls.query(spark, sf), urls.ORACLE, sf)


def test_mined_rules_against_sql(spark, tmp_path):
    """Labels that depend on the url, so that rules survive and decide."""
    rows = [(i, f"http://{'spam' if i % 4 == 0 else 'fine'}.host{i % 3}.info/{'win' if i % 6 == 0 else 'read'}/{i}") for i in range(600)]
    pages(spark, rows).write.parquet(str(tmp_path / "pages.parquet"))
    known = [(i, 1, int(i % 4 == 0 and i % 5 > 0)) for i in range(0, 600, 2)]
    spark.createDataFrame(known, "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    out = urls.query(spark, str(tmp_path))
    assert out.where("mined is not null").count() > 50
    assert_same(out, urls.ORACLE, str(tmp_path))
