"""Separator-delimited short strings, the tuples of the throughput experiment."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from weavesample.operators import sampler, skips
from weavesample.workloads.base import scratch

SEPARATORS = "[ \\t\\n\\r\\f]+"


def _kept(low: int, high: int) -> Column:
    """The tokens of a text with low..high bytes, as (idx, token)."""
    numbered = F.transform(F.split("text", SEPARATORS), lambda t, i: F.struct(i.alias("idx"), t.alias("token")))
    return F.filter(numbered, lambda x: F.octet_length(x["token"]).between(low, high))


def document_tokens(documents: DataFrame, low: int = 3, high: int = 13) -> DataFrame:
    """(doc_id, idx, token): tokens of the texts with low..high bytes; idx counts all tokens of the text."""
    tokens = documents.select("doc_id", F.posexplode(F.split("text", SEPARATORS)).alias("idx", "token"))
    return tokens.where(F.octet_length("token").between(low, high))


def text_counts(documents: DataFrame, low: int = 3, high: int = 13) -> DataFrame:
    """(doc_id, id, rows): the tokens of each text, and its number among all rows of the scan."""
    return documents.select("doc_id", F.monotonically_increasing_id().alias("id"), F.size(_kept(low, high)).cast("long").alias("rows"))


def _counted(documents: DataFrame, low: int, high: int) -> DataFrame:
    """text_counts, once for all, in the folder that all executors share: 24 bytes a text.

    They are counted anew in each call; cached ones would outlive a change of files or of the way they are dealt."""
    counts, path = text_counts(documents, low, high), scratch(documents.sparkSession)
    counts.write.parquet(path)
    return documents.sparkSession.read.schema(counts.schema).parquet(path)


#: Texts of one block of an order, about.
BLOCK_TEXTS = 1 << 13


def text_places(counts: DataFrame) -> tuple[DataFrame, int, int]:
    """(id, rows, first) of the texts that have tokens, first being the place of a text's first token in the order of
    doc_id, nulls last; how many texts, and how many tokens.

    The order of ids is cut into blocks of equal width: tokens are summed within a block, and over blocks on the
    driver. Tasks of a scan are dealt by the size of files, so their numbers say nothing about the order."""
    texts, block = counts.where("rows > 0"), F.lit(0).cast("long")
    # Only ids without arithmetic need one order of everything.
    if counts.schema["doc_id"].dataType.typeName() in ("byte", "short", "integer", "long"):
        count, least, most = texts.agg(F.count("doc_id"), F.min("doc_id"), F.max("doc_id")).first()
        width = min((1 << 63) - 1, max(1, (most - least + 1) * BLOCK_TEXTS // count)) if count else 1
        block = F.coalesce(F.expr(f"cast(doc_id as bigint) div {width}L"), F.lit((1 << 63) - 1))
    texts, total, number, firsts = texts.withColumn("_block", block), 0, 0, []
    for r in texts.groupBy("_block").agg(F.sum("rows").alias("rows"), F.count("*").alias("texts")).orderBy("_block").collect():
        firsts.append((r["_block"], total))
        total, number = total + r.rows, number + r.texts
    before = Window.partitionBy("_block").orderBy(F.asc_nulls_last("doc_id"), "id").rowsBetween(Window.unboundedPreceding, -1)
    table = counts.sparkSession.createDataFrame(firsts, "_block long, _first long")
    texts = texts.withColumn("_in", F.coalesce(F.sum("rows").over(before), F.lit(0))).join(F.broadcast(table), "_block")
    return texts.select("id", "rows", (F.col("_first") + F.col("_in")).alias("first")), number, total


def token_positions(documents: DataFrame, low: int = 3, high: int = 13) -> tuple[DataFrame, int]:
    """Tokens (doc_id, idx, token) with pos, their place in the order of (doc_id, idx), and how many there are.

    Tokens are counted text by text, and numbered from the place of their text as they come out of it; texts are
    shuffled only where they are too many for their places to go to every task. The documents must be a scan, whose
    tasks are the same each time."""
    places, texts, total = text_places(_counted(documents, low, high))
    named = documents.select("doc_id", "text", F.monotonically_increasing_id().alias("id")).join(sampler._sent(places.select("id", "first"), texts), "id")
    tokens = named.select("doc_id", "first", F.posexplode(_kept(low, high)).alias("_i", "x"))
    return tokens.select("doc_id", "x.idx", "x.token", (F.col("first") + F.col("_i")).alias("pos")), total


#: Positions of one cell in which texts and gaps meet.
CELL = 1 << 12


def sample_texts(documents: DataFrame, n: int, seed: int, algo: str = "L", low: int = 3, high: int = 13, counts: DataFrame | None = None) -> DataFrame:
    """A sample of the tokens of all texts, in the order of (doc_id, idx): (slot, version, doc_id, idx, token).

    One pass over the texts counts their tokens (or ``counts`` has them); a gap then passes over whole texts at once,
    by their counts, and only the at most n texts that hold a row of the sample are taken apart again. The documents
    must be a scan, whose tasks are the same each time."""
    spark = documents.sparkSession
    texts, _, total = text_places(_counted(documents, low, high) if counts is None else counts)
    last = skips.skip_list(spark, n, total, seed, algo).groupBy("slot").agg(F.max("k").alias("version"), F.max_by("pos", "k").alias("pos"))
    texts = texts.withColumn("_cell", F.explode(F.sequence(F.floor(F.col("first") / CELL), F.floor((F.col("first") + F.col("rows") - 1) / CELL))))
    last = last.withColumn("_cell", F.floor(F.col("pos") / CELL))
    hit = texts.join(F.broadcast(last) if n <= sampler.BROADCAST_GAPS else last, "_cell").where((F.col("pos") >= F.col("first")) & (F.col("pos") < F.col("first") + F.col("rows")))
    found = hit.select("id", "slot", "version", (F.col("pos") - F.col("first")).alias("_i"))
    named = documents.withColumn("id", F.monotonically_increasing_id()).join(F.broadcast(found) if n <= sampler.BROADCAST_GAPS else found.hint("merge"), "id")
    x = F.get(_kept(low, high), F.col("_i").cast("int"))
    return named.select("slot", "version", "doc_id", x.alias("x")).select("slot", "version", "doc_id", "x.idx", "x.token")


def token_bytes(documents: DataFrame, low: int = 3, high: int = 13) -> DataFrame:
    """(doc_id, idx, token, b, before): each token's bytes and those before it, in the order of (doc_id, idx).

    Bytes are summed within a text, and over texts by blocks of ids."""
    sized = documents.select("doc_id", F.posexplode(_kept(low, high)).alias("_i", "x")).select("doc_id", "_i", "x.idx", "x.token", F.octet_length("x.token").cast("long").alias("b"))
    within = sized.withColumn("_in", F.sum("b").over(Window.partitionBy("doc_id").orderBy("_i").rowsBetween(Window.unboundedPreceding, 0)) - F.col("b"))
    texts = documents.select("doc_id", F.aggregate(_kept(low, high), F.lit(0).cast("long"), lambda a, x: a + F.octet_length(x["token"])).alias("_t"))
    ranks = sampler.ranked(texts, "doc_id", "_r").withColumn("_block", F.floor(F.col("_r") / sampler.BLOCK_ROWS))
    before, firsts = 0, []
    for r in ranks.groupBy("_block").agg(F.sum("_t").alias("t")).orderBy("_block").collect():
        firsts.append((r["_block"], before))
        before += r.t or 0
    table = documents.sparkSession.createDataFrame(firsts, "_block long, _first long")
    inside = F.coalesce(F.sum("_t").over(Window.partitionBy("_block").orderBy("_r").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = ranks.withColumn("_s", inside).join(F.broadcast(table), "_block").select("doc_id", (F.col("_first") + F.col("_s")).alias("_start"))
    return within.join(starts, "doc_id").select("doc_id", "idx", "token", "b", (F.col("_start") + F.col("_in")).alias("before"))


def chunked(documents: DataFrame, chunks: int) -> DataFrame:
    """Tokens (doc_id, idx, token, b, chunk): cuts of equal bytes, with unequal numbers of tuples."""
    sized = token_bytes(documents)
    total = sized.agg(F.sum("b")).first()[0] or 1
    return sized.select("doc_id", "idx", "token", "b", F.floor(F.col("before") * chunks / F.lit(total)).cast("int").alias("chunk"))


def byte_chunks(documents: DataFrame, chunks: int) -> DataFrame:
    """(chunk, tuples, bytes) of cuts of equal bytes."""
    return chunked(documents, chunks).groupBy("chunk").agg(F.count("*").alias("tuples"), F.sum("b").alias("bytes"))


def chunk_streams(documents: DataFrame, chunks: int) -> DataFrame:
    """The chunks as substreams: tokens with (substream, local_offset)."""
    at = chunked(documents, chunks).withColumn("local_offset", (F.row_number().over(Window.partitionBy("chunk").orderBy("doc_id", "idx")) - 1).cast("long"))
    return at.withColumnRenamed("chunk", "substream")


def write_text(tokens: DataFrame, path: str) -> None:
    tokens.select("token").write.text(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("value string").text(path).withColumnRenamed("value", "token")
