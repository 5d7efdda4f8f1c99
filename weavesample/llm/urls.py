"""URL filtering: fixed host and path rules, and association rules mined from labels by FP-growth.

A url becomes a set of tokens (labels of its host, segments of its path, numbers folded to one token). Labelled
urls carry one more token for a bad label; Spark's FP-growth finds frequent sets, and rules that imply the bad
label stay if their support, confidence and lift suffice. Each rule is filed under its rarest token; a url is
compared with the rules filed under its own tokens only.

Nulls: a null or empty url, or one without ``://``, has an empty host and path and matches no rule. Without labels, or in
empty tables, no rule is mined and every url that no fixed rule decides is allowed. Repeated rows get equal results; of
fixed rules the longest wins, of mined rules that tie in rarity the first token in order is the key. A very long url is
one set of distinct tokens. Columns of the input that are named like the results (host, path, rule, verdict, mined) are
replaced; all others stay.
"""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from weavesample.llm import common

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Verdict, host, path (fixed values).
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
SUPPORT, LEAST, CONFIDENCE, LIFT = 0.002, 20, 0.6, 1.5
BAD = "label=bad"


def host_of(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, "://([^/?#]*)", 1), F.lit("")), UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, "://[^/?#]*([^?#]*)", 1), F.lit(""))


def fixed_rule(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest fixed rule that fits, and its verdict; nulls where none does."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for what, h, p in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        rule, verdict = F.when(fits, h + p).otherwise(rule), F.when(fits, what).otherwise(verdict)
    return rule, verdict


def url_tokens(host: Column, path: Column) -> Column:
    labels = F.transform(F.split(host, r"\."), lambda x: F.concat(F.lit("h:"), x))
    parts = F.transform(F.split(F.lower(path), "[^a-z0-9]+"), lambda x: F.concat(F.lit("p:"), F.when(x.rlike("^[0-9]+$"), "#").otherwise(x)))
    return F.array_distinct(F.filter(F.concat(labels, parts), lambda x: F.length(x) > 2))


def mined_rules(labelled: DataFrame, support: float = SUPPORT, least: int = LEAST, confidence: float = CONFIDENCE, lift: float = LIFT) -> DataFrame | None:
    """labelled(tokens, bad) to rules (tokens, key, confidence, support); key is the rule's rarest token."""
    labelled = labelled.cache()
    n = labelled.agg(F.count("*"), F.count_if("bad")).first()
    if not n[1] or n[0] < least:
        labelled.unpersist()
        return None
    baskets = labelled.select(F.when(F.col("bad"), F.array_append("tokens", F.lit(BAD))).otherwise(F.col("tokens")).alias("items"))
    model = FPGrowth(itemsCol="items", minSupport=max(support, least / n[0]), minConfidence=confidence).fit(baskets)
    rules = model.associationRules.where((F.col("consequent") == F.array(F.lit(BAD))) & (F.col("lift") >= lift))
    rules = common.checkpointed(rules.select(F.array_sort("antecedent").alias("rule_tokens"), "confidence", "support"))
    counts = common.checkpointed(labelled.select(F.explode("tokens").alias("token")).groupBy("token").count())
    labelled.unpersist()
    filed = rules.select("*", F.explode("rule_tokens").alias("token")).join(counts, "token")
    return filed.groupBy("rule_tokens", "confidence", "support").agg(F.min_by("token", F.struct("count", "token")).alias("key"))


def judged(pages: DataFrame, labels: DataFrame, rules=RULES) -> DataFrame:
    """pages(page_id, url, ...) with host, path, rule, verdict and mined (the confidence of the best mined rule).

    labels(page_id, bad) says which urls are known to be bad.
    """
    pages = pages.drop(*({"host", "path", "rule", "verdict", "mined"} & set(pages.columns)))
    pages = pages.withColumns({"host": host_of(F.col("url")), "path": path_of(F.col("url"))})
    rule, verdict = fixed_rule(F.col("host"), F.col("path"), rules)
    pages = pages.withColumns({"rule": rule, "_fixed": verdict})
    tokens = url_tokens(F.col("host"), F.col("path"))
    labelled = pages.join(labels, "page_id").select(tokens.alias("tokens"), "bad")
    found = mined_rules(labelled)
    if found is None:
        return pages.withColumns({"verdict": F.coalesce("_fixed", F.lit("allow")), "mined": F.lit(None).cast("double")}).drop("_fixed")
    sets = pages.where("_fixed is null").select("host", "path").distinct().withColumn("tokens", tokens)
    hit = sets.select("*", F.explode("tokens").alias("key")).join(found, "key").where(F.size(F.array_except("rule_tokens", "tokens")) == 0)
    hit = common.checkpointed(hit.groupBy("host", "path").agg(F.max("confidence").alias("mined")))
    out = pages.join(hit, ["host", "path"], "left")
    return out.withColumn("verdict", F.coalesce("_fixed", F.when(F.col("mined").isNotNull(), "block").otherwise("allow"))).drop("_fixed")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = common.read(spark, sf_dir, "labels").select(F.col("doc_id").alias("page_id"), ((F.col("quality") == 0) | (F.col("toxic") == 1)).alias("bad"))
    out = judged(common.read(spark, sf_dir, "pages").select("page_id", "url"), labels)
    return out.select("page_id", "host", "path", "rule", "verdict", "mined")


def _oracle() -> str:
    """The same judgement in DuckDB; all subsets of labelled token sets take the place of FP-growth."""
    rules = sorted(RULES, key=lambda r: -len(r[1] + r[2]))
    fits = lambda h, p: f"(host = '{h}' or ends_with(host, '.{h}')) and starts_with(path, '{p}')"
    rule = "case " + " ".join(f"when {fits(h, p)} then '{h}{p}'" for _, h, p in rules) + " end"
    verdict = "case " + " ".join(f"when {fits(h, p)} then '{v}'" for v, h, p in rules) + " end"
    labels = "list_transform(string_split(host, '.'), lambda x: 'h:' || x)"
    parts = "list_transform(string_split_regex(lower(path), '[^a-z0-9]+'), lambda x: 'p:' || case when regexp_matches(x, '^[0-9]+$') then '#' else x end)"
    return f"""with p as (select page_id, coalesce(translate(regexp_extract(url, '://([^/?#]*)', 1), '{UPPER}', '{LOWER}'), '') host, coalesce(regexp_extract(url, '://[^/?#]*([^?#]*)', 1), '') path from pages),
t as (select *, {rule} as rule, {verdict} fixed, list_sort(list_distinct(list_filter(list_concat({labels}, {parts}), lambda x: length(x) > 2))) tokens from p),
l as (select tokens, quality = 0 or toxic = 1 bad from t join labels on page_id = doc_id),
n as (select count(*) n, count(*) filter (bad) b from l),
g as (select tokens, bad, count(*) c from l group by all),
subs as (select list_filter(tokens, lambda x, i: (mask >> (i - 1)) & 1 = 1) items, bad, c from (select *, unnest(range(1, (1 << len(tokens))::bigint)) mask from g)),
freq as (select items, sum(c) c, coalesce(sum(c) filter (bad), 0) cb from subs group by items),
r as (select items, cb / c confidence from freq, n where b > 0 and n >= {LEAST} and cb >= ceil(greatest({SUPPORT}, {LEAST}.0::double / n) * n) and cb / c >= {CONFIDENCE} and (cb / c) / (b / n) >= {LIFT}),
hit as (select page_id, max(confidence) mined from t join r on list_has_all(t.tokens, r.items) where fixed is null group by page_id)
select page_id, host, path, rule, coalesce(fixed, case when mined is null then 'allow' else 'block' end) verdict, mined from t left join hit using (page_id)"""


ORACLE = _oracle()
