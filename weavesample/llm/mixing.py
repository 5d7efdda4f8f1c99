"""Mixing sources to target weights by iterative proportional fitting.

Tokens are counted per cell (source, language, topic). Targets per source, language and topic are the observed shares
raised to a power below one, which lifts small groups. Raking multiplies the cells' probabilities in turn so that the
expected tokens per source, per language and per topic meet their targets; a probability above one is cut to one within
the same round, so the cells that have room left make up for it in the rounds that follow. Rounds end when no
probability moves any more, or after ``ROUNDS``; ``marginals`` reports what was reached, which falls short of a target
only where a group has too few tokens for it. The draw is a hash of the seed and doc_id.

Only cells, one row per combination, enter the rounds. Up to ``SMALL_CELLS`` of them are fitted on the driver; beyond
that, each step is an aggregation per group, which starts in every task, and a join.

Nulls: a null source or language is a group of its own ("null"); a null or empty text has no tokens. An empty table gives
no rows. Rows with one doc_id share a draw, repeated rows and ties get equal results, and a text of any length is read in
one pass. Columns of the input that are named like the results (topic, tokens, weight, probability, selected) are
replaced; all others stay.
"""

from __future__ import annotations

import json
from collections import defaultdict

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from weavesample.llm import common

SEED, KEEP, ROUNDS = 7, 0.7, 50
#: A round that moves no probability by more than this is the last.
STILL = 1e-13
#: Powers of the observed shares that make the targets.
TEMPER = {"source": 0.6, "lang": 0.8, "topic": 0.8}
#: Cells up to this number are fitted on the driver and sent to every task for the join; above it joins shuffle.
SMALL_CELLS = 20_000

#: The layout of a text (its lines, the mean length of its words, its length) stands for its topic where no better
#: column is given.
TOPIC = (
    "case when coalesce(length(text), 0) = 0 then 'empty' "
    "when 120 * (length(text) - length(replace(text, chr(10), ''))) > length(text) then 'lines' "
    "when length(text) > 9 * tokens then 'dense' when length(text) < 5 * tokens then 'sparse' "
    "when length(text) < 600 then 'short' else 'long' end"
)


def uniform(seed: int, doc_id: Column) -> Column:
    digits = F.substring(F.md5(F.concat(F.lit(f"{seed}:mix:"), F.coalesce(doc_id.cast("string"), F.lit("null")))), 1, 13)
    return (F.conv(digits, 16, 10).cast("double") + 0.5) / float(1 << 52)


def raked(cells: list[tuple[tuple, float]], temper: dict[str, float], keep: float, rounds: int) -> list[float]:
    """The probability of each of cells((group per dimension), share)."""
    targets: list[dict] = []
    for d, power in enumerate(temper.values()):
        sums: dict = defaultdict(float)
        for groups, share in cells:
            sums[groups[d]] += share
        scale = sum(x**power for x in sums.values())
        targets.append({g: x**power / scale for g, x in sums.items()})
    p = [keep] * len(cells)
    for _ in range(rounds):
        before = p
        for d, target in enumerate(targets):
            got: dict = defaultdict(float)
            for (groups, share), x in zip(cells, p, strict=True):
                got[groups[d]] += share * x
            p = [min(1.0, x * (target[groups[d]] * keep / got[groups[d]])) for (groups, _), x in zip(cells, p, strict=True)]
        if max(abs(a - b) for a, b in zip(before, p, strict=True)) <= STILL:
            break
    return p


def raked_apart(cells: DataFrame, temper: dict[str, float], keep: float, rounds: int) -> DataFrame:
    """The same for any number of cells(<dimensions>, share): with probability, unrounded."""
    for dim, power in temper.items():
        sums = cells.groupBy(dim).agg(F.pow(F.sum("share"), F.lit(power)).alias("_x"))
        scale = sums.agg(F.sum("_x")).first()[0]
        cells = cells.join(sums.select(dim, (F.col("_x") / F.lit(scale)).alias(f"_t_{dim}")), dim)
    cells = common.checkpointed(cells.withColumn("probability", F.lit(keep)))
    for _ in range(rounds):
        now = cells.withColumn("_before", F.col("probability"))
        for dim in temper:
            got = now.groupBy(dim).agg(F.sum(F.col("share") * F.col("probability")).alias("_got"))
            now = now.join(got, dim).withColumn("probability", F.least(F.lit(1.0), F.col("probability") * (F.col(f"_t_{dim}") * F.lit(keep) / F.col("_got")))).drop("_got")
        now = common.checkpointed(now)
        common.forget(cells)
        moved = now.agg(F.max(F.abs(F.col("probability") - F.col("_before")))).first()[0]
        cells = now.drop("_before")
        cells.checkpoint_folder = now.checkpoint_folder
        if moved is None or moved <= STILL:
            break
    return cells


def calibrated(cells: DataFrame, temper: dict[str, float] = TEMPER, keep: float = KEEP, rounds: int = ROUNDS, small: int = SMALL_CELLS) -> DataFrame:
    """cells(<dimensions>, tokens) with tokens to <dimensions>, tokens, share, weight and probability.

    The weight is the probability over ``keep``."""
    cells = cells.where("tokens > 0").select(*temper, "tokens")
    count, total = cells.agg(F.count("*"), F.sum("tokens")).first()
    result = [F.col("tokens"), F.col("share"), F.round(F.col("probability") / F.lit(keep), 9).alias("weight"), F.round("probability", 9).alias("probability")]
    if count > small:
        return raked_apart(cells.withColumn("share", F.col("tokens") / F.lit(total)), temper, keep, rounds).select(*temper, *result)
    rows = sorted((tuple(r[d] for d in temper), r.tokens) for r in cells.collect())
    found = raked([(g, n / total) for g, n in rows], temper, keep, rounds) if rows else []
    text = json.dumps([{**dict(zip(temper, g, strict=True)), "tokens": n, "share": n / total, "probability": x} for (g, n), x in zip(rows, found, strict=True)])
    schema = "array<struct<" + ", ".join(f"{d}: string" for d in temper) + ", tokens: bigint, share: double, probability: double>>"
    return cells.sparkSession.range(1).select(F.inline(F.from_json(F.lit(text), schema))).select(*temper, *result)


def marginals(fitted: DataFrame, temper: dict[str, float] = TEMPER, keep: float = KEEP) -> DataFrame:
    """What calibrated() reached: (dimension, value, observed, target, achieved, room); targets and what was achieved are
    shares of the wanted tokens.

    room is the part of the group's tokens whose probability is below one; without room a target may be missed."""
    out = None
    for dim, power in temper.items():
        one = fitted.groupBy(F.lit(dim).alias("dimension"), F.col(dim).alias("value")).agg(
            F.sum("share").alias("observed"),
            F.sum(F.col("share") * F.col("probability")).alias("achieved"),
            (F.sum(F.when(F.col("probability") < 1, F.col("share")).otherwise(0.0)) / F.sum("share")).alias("room"),
        )
        scale = one.agg(F.sum(F.pow("observed", F.lit(power))).alias("_scale"))
        one = one.crossJoin(F.broadcast(scale))
        one = one.select("dimension", "value", "observed", (F.pow("observed", F.lit(power)) / F.col("_scale")).alias("target"), (F.col("achieved") / F.lit(keep)).alias("achieved"), "room")
        out = one if out is None else out.union(one)
    return out


def cells_of(docs: DataFrame, topic: str = TOPIC) -> tuple[DataFrame, DataFrame]:
    """docs(text, source, lang, ...) with topic (SQL over docs and tokens) and tokens, and the tokens of each cell."""
    docs = docs.drop(*({"topic", "tokens", "weight", "probability", "selected"} & set(docs.columns)))
    words = F.coalesce(F.regexp_count("text", F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")
    docs = docs.withColumn("tokens", words).withColumns({"topic": F.expr(topic), "_s": F.coalesce("source", F.lit("null")), "_l": F.coalesce("lang", F.lit("null"))})
    return docs, docs.groupBy(F.col("_s").alias("source"), F.col("_l").alias("lang"), F.coalesce("topic", F.lit("null")).alias("topic")).agg(F.sum("tokens").alias("tokens"))


def mixed(docs: DataFrame, topic: str = TOPIC, keep: float = KEEP, seed: int = SEED, small: int = SMALL_CELLS) -> DataFrame:
    """docs(doc_id, text, source, lang, ...) with topic, tokens, weight, probability and selected added.

    Documents without tokens have no weight and are kept with probability ``keep``.
    """
    docs, cells = cells_of(docs, topic)
    cells = common.checkpointed(cells)
    cells = common.checkpointed(calibrated(cells, keep=keep, small=small).select(F.col("source").alias("_s"), F.col("lang").alias("_l"), F.col("topic").alias("_t"), "weight", "probability"))
    cells = F.broadcast(cells) if cells.count() <= small else cells
    out = docs.withColumn("_t", F.coalesce("topic", F.lit("null"))).join(cells, ["_s", "_l", "_t"], "left").drop("_s", "_l", "_t")
    out = out.withColumn("probability", F.coalesce("probability", F.lit(keep)))
    return out.withColumn("selected", uniform(seed, F.col("doc_id")) < F.col("probability"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mixed(common.read(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang"))
    return out.select("doc_id", "source", "lang", "topic", "tokens", "weight", "probability", "selected")


def _oracle() -> str:
    """The same fit in DuckDB, a round per step of a recursive table, whether or not anything still moves."""
    names = {"source": "s", "lang": "l", "topic": "topic"}
    parts = [
        "n as (select *, coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0)::bigint tokens from documents)",
        f"t as (select doc_id, source, lang, coalesce(source, 'null') s, coalesce(lang, 'null') l, {TOPIC} topic, tokens from n)",
        "c as (select s, l, topic, sum(tokens) tokens from t group by all having sum(tokens) > 0)",
        "x as (select s, l, topic, tokens / sum(tokens) over () share from c)",
    ]
    for k, power in zip(names.values(), TEMPER.values(), strict=True):
        parts.append(f"g_{k} as (select {k}, pow(sum(share), {power}) / sum(pow(sum(share), {power})) over () t_{k} from x group by {k})")
    step = "(select * from r where round < " + str(ROUNDS) + ")"
    for k in names.values():
        step = f"(select * replace (least(1.0, p * (t_{k} * {KEEP}::double / sum(share * p) over (partition by {k}))) as p) from {step})"
    parts.append(f"""r(round, s, l, topic, share, t_s, t_l, t_topic, p) as (select 0, s, l, topic, share, t_s, t_l, t_topic, {KEEP}::double from x join g_s using (s) join g_l using (l) join g_topic using (topic)
union all select round + 1, s, l, topic, share, t_s, t_l, t_topic, p from {step})""")
    parts.append(f"p as (select s, l, topic, round(p / {KEEP}::double, 9) weight, round(p, 9) probability from r where round = {ROUNDS})")
    return "with recursive " + ",\n".join(parts) + f"""
select doc_id, source, lang, topic, tokens, weight, coalesce(probability, {KEEP}) probability,
  (('0x' || substr(md5('{SEED}:mix:' || coalesce(doc_id::varchar, 'null')), 1, 13))::bigint + 0.5) / 4503599627370496 < coalesce(probability, {KEEP}) selected
from t left join p using (s, l, topic)
"""


ORACLE = _oracle()
