"""Exact duplicates by a tree merge of sorted digest runs.

Every document gets a digest of its text without white space. Each task's documents are one run: sorted by digest, one
row per digest with the best identifier and a count. Runs then merge in binomial rounds: in round r, the runs whose
numbers differ in bit r only exchange their rows, digest range by digest range, and a merge of the sorted rows keeps the
best identifier, until one run is left. A hot digest thus arrives at a merge as one row per run. Rows merge only if a
second hash and the length of the text agree as well as the digest; this is verified at every level, and texts for which
it fails stay apart.

Nulls: a null text counts as empty, as does one of white space only; a null doc_id stays only where its group has no
other. Of rows that tie in length the smallest id stays, of rows that tie in id, too, the first one: one row per group,
however often an id or a whole row repeats. A text of any length is one digest. An empty table gives no rows; other
columns are not read, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from weavesample.llm import common

#: Runs at most; the tasks' numbers are taken modulo this power of two.
RUNS = 64
TASK_BITS = 33
#: The white space that is deleted (fixed values).
BLANKS = (" ", "\t", "\n", "\x0b", "\x0c", "\r")
KEY = ["digest", "check", "size"]


def squeezed(text: Column) -> Column:
    out = F.coalesce(text, F.lit(""))
    for c in BLANKS:
        out = F.replace(out, F.lit(c), F.lit(""))
    return out


def digests(docs: DataFrame) -> DataFrame:
    """docs(doc_id, text) to doc_id, row (a number of its own), n (length) and the key of the text."""
    plain = docs.select("doc_id", F.monotonically_increasing_id().alias("row"), F.length(F.coalesce("text", F.lit(""))).alias("n"), squeezed(F.col("text")).alias("t"))
    return plain.select("doc_id", "row", "n", F.unhex(F.sha2("t", 256)).alias("digest"), F.xxhash64("t").alias("check"), F.length("t").alias("size"))


def sorted_runs(rows: DataFrame, runs: int = RUNS) -> DataFrame:
    """rows to (run, key, best, group_size): per task one row of each digest."""
    best = F.struct((-F.col("n")).alias("less"), F.col("doc_id").isNull().alias("no_id"), "doc_id", "row").alias("best")
    return rows.groupBy(F.pmod(F.shiftright("row", TASK_BITS), F.lit(runs)).alias("run"), *KEY).agg(F.min(best).alias("best"), F.count("*").alias("group_size"))


def exchanged(runs: DataFrame) -> DataFrame:
    """One round: each run meets the run next to it. The aggregate merges rows sorted by key."""
    return runs.groupBy(F.shiftright("run", 1).alias("run"), *KEY).agg(F.min("best").alias("best"), F.sum("group_size").alias("group_size"))


def exact_groups(docs: DataFrame, runs: int = RUNS) -> DataFrame:
    """docs(doc_id, text) to doc_id, keep_id, group_size, kept, text_sha256; one row per document."""
    rows = common.checkpointed(digests(docs))
    last = rows.agg(F.max(F.pmod(F.shiftright("row", TASK_BITS), F.lit(runs)))).first()[0] or 0
    merged = sorted_runs(rows, runs)
    for _ in range(last.bit_length()):
        merged = exchanged(merged)
    # Written first: a join of rows read anew can be split at a hot digest.
    merged = common.checkpointed(merged.select(*KEY, F.col("best.doc_id").alias("keep_id"), F.col("best.row").alias("keep_row"), "group_size"))
    out = rows.join(merged.hint("merge"), KEY)
    return out.select("doc_id", "keep_id", "group_size", (F.col("row") == F.col("keep_row")).alias("kept"), common.hex_text(F.col("digest")).alias("text_sha256"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_groups(common.read(spark, sf_dir, "documents").select("doc_id", "text"))


ORACLE = r"""
with t as (select doc_id, length(coalesce(text, '')) n, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) h from documents)
select doc_id, first_value(doc_id) over w keep_id, count(*) over (partition by h) group_size,
  doc_id = first_value(doc_id) over w kept, h text_sha256
from t window w as (partition by h order by n desc, doc_id)
"""
