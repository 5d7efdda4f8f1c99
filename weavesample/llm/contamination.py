"""Benchmark decontamination by winnowed fingerprints.

Fingerprints are the smallest hashes of ``gram`` consecutive words in every window of ``window - gram + 1``
such hashes, so any shared run of ``window`` words has a common fingerprint in both texts. Each hit is extended
word by word in both directions, and the extended run is compared as bytes. Items shorter than a window are
matched whole, by the hash of all their words.

Nulls: a null text has no words, a null item text neither; an item without id goes by the name "null". Empty texts have
no hits, and an empty table gives no rows. Repeated rows, of documents and of items, get equal results and items count
once by name; a very long text is a chunk of its own. Columns of the input that are named like the results (n_words,
n_hit, items, contaminated) are replaced; all others stay.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavesample.llm import common, tokens

WINDOW, GRAM = 13, 8
#: Benchmarks of at most so many bytes go to every task; larger ones are joined by their fingerprints.
SMALL_BENCHMARK = 32 << 20


class Item:
    def __init__(self, name: str, text: str):
        self.name = name
        data = np.frombuffer(text.encode(), np.uint8)
        w = tokens.Words(data, np.array([0, len(data)]), tokens.ALNUM, tokens.LOWER)
        self.hashes, self.words, self.seen = w.hashes, [w.word(i) for i in range(len(w))], w

    def prints(self, window: int, gram: int) -> dict[int, list[int]]:
        """Fingerprint to the words where it starts."""
        found: dict[int, list[int]] = defaultdict(list)
        if len(self.words) >= window:
            grams, at = self.seen.grams(gram)
            for i in np.unique(tokens.anchors(grams, window - gram + 1)):
                found[int(grams[i])].append(int(at[i]))
        return found


class Index:
    """Fingerprints of items: by gram hash, and whole short items by their number of words."""

    def __init__(self, items: list[tuple[str, str]], window: int = WINDOW, gram: int = GRAM):
        self.window, self.gram, self.items = window, gram, [Item(*x) for x in items]
        self.places: dict[int, list[tuple[int, int]]] = defaultdict(list)
        self.short: dict[int, dict[int, list[int]]] = defaultdict(lambda: defaultdict(list))
        for i, item in enumerate(self.items):
            for h, at in item.prints(window, gram).items():
                self.places[h] += [(i, q) for q in at]
            if 0 < (n := len(item.words)) < window:
                self.short[n][int(item.seen.spans(np.array([0]), n)[0])].append(i)
        self.keys = np.array(sorted(self.places), np.uint64)
        self.short_keys = {n: np.array(sorted(x), np.uint64) for n, x in self.short.items()}

    def hits(self, words: tokens.Words) -> dict[int, tuple[np.ndarray, set[str]]]:
        """Row to (mark of each of its words, items found) for the rows of a chunk that have hits."""
        rows: dict[int, tuple[np.ndarray, set[str]]] = {}
        if len(self.keys) and len(words) >= self.window:
            grams, at = words.grams(self.gram)
            width = self.window - self.gram + 1
            chosen = tokens.anchors(grams, width)
            # Windows that reach over the end of a row choose nothing.
            chosen = np.unique(chosen[at[width - 1 :] - at[: len(at) - width + 1] == width - 1]) if len(chosen) else chosen
            for j in chosen[member(grams[chosen], self.keys)]:
                self._extend(words, int(at[j]), self.places[int(grams[j])], rows)
        for n, keys in self.short_keys.items():
            if len(words) >= n:
                grams, at = words.grams(n)
                for j in np.flatnonzero(member(grams, keys)):
                    for i in self.short[n][int(grams[j])]:
                        self._mark(words, int(at[j]), 0, n, i, rows)
        return rows

    def _extend(self, words: tokens.Words, p: int, places: list[tuple[int, int]], rows: dict) -> None:
        row = int(np.searchsorted(words.first, p, "right")) - 1
        lo, hi = int(words.first[row]), int(words.first[row + 1])
        for i, q in places:
            item = self.items[i].hashes
            back, on = min(p - lo, q), min(hi - p, len(item) - q)
            same = words.hashes[p - back : p][::-1] == item[q - back : q][::-1]
            left = back if same.all() else int(same.argmin())
            same = words.hashes[p : p + on] == item[q : q + on]
            right = on if same.all() else int(same.argmin())
            if left + right >= self.window:
                self._mark(words, p - left, q - left, left + right, i, rows)

    def _mark(self, words: tokens.Words, p: int, q: int, n: int, i: int, rows: dict) -> None:
        item = self.items[i]
        if [words.word(x) for x in range(p, p + n)] != item.words[q : q + n]:
            return
        row = int(np.searchsorted(words.first, p, "right")) - 1
        if row not in rows:
            rows[row] = (np.zeros(int(words.first[row + 1] - words.first[row]), bool), set())
        marks, names = rows[row]
        marks[p - int(words.first[row]) : p - int(words.first[row]) + n] = True
        names.add(item.name)


def member(values: np.ndarray, keys: np.ndarray) -> np.ndarray:
    if not len(keys):
        return np.zeros(len(values), bool)
    at = np.searchsorted(keys, values)
    at[at == len(keys)] = 0
    return keys[at] == values


_RESULT = "n_words long, n_hit long, items array<string>"


def _judge(texts: pa.Array, index: Index) -> list[pa.Array]:
    """n_words, n_hit and items of each text."""
    n_words, n_hit, items = [], [], []
    for lo, hi, data, offsets in tokens.chunks(texts):
        words = tokens.Words(data, offsets, tokens.ALNUM, tokens.LOWER)
        rows = index.hits(words)
        n_words += np.diff(words.first).tolist()
        for r in range(hi - lo):
            marks, names = rows.get(r, (None, ()))
            n_hit.append(0 if marks is None else int(marks.sum()))
            items.append(sorted(names))
    return [pa.array(n_words, pa.int64()), pa.array(n_hit, pa.int64()), pa.array(items, pa.list_(pa.string()))]


def _broadcast_pass(docs: DataFrame, items: list[tuple[str, str]], window: int, gram: int) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(items)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = Index(shared.value, window, gram)
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index("text"))
            yield pa.RecordBatch.from_arrays([*batch.columns, *_judge(texts, index)], names=[*batch.schema.names, "n_words", "n_hit", "items"])

    return docs.mapInArrow(run, _schema(docs))


def _schema(docs: DataFrame) -> str:
    return ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields) + ", " + _RESULT


def _prints(window: int, gram: int, lengths: list[int], document: bool):
    """Rows (key, fp) of texts: winnowed fingerprints, and for documents the hashes of all runs as long as a short item."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, _, data, offsets in tokens.chunks(batch.column(1)):
                words = tokens.Words(data, offsets, tokens.ALNUM, tokens.LOWER)
                rows, prints = [], []
                grams, at = words.grams(gram)
                width = window - gram + 1
                chosen = tokens.anchors(grams, width)
                if len(chosen):
                    chosen = np.unique(chosen[at[width - 1 :] - at[: len(at) - width + 1] == width - 1])
                    prints.append(grams[chosen])
                    rows.append(np.searchsorted(words.first, at[chosen], "right") - 1)
                counts = np.diff(words.first)
                for n in lengths:
                    grams, at = words.grams(n)
                    if not document:
                        own = np.searchsorted(words.first, at, "right") - 1
                        keep = counts[own] == n
                        grams, at = grams[keep], at[keep]
                    prints.append(grams)
                    rows.append(np.searchsorted(words.first, at, "right") - 1)
                if prints:
                    rows = np.concatenate(rows)
                    yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(rows + lo)), pa.array(np.concatenate(prints).view(np.int64))], names=["key", "fp"])

    return run


#: Items that one row of a text is compared with, about.
BLOCK_ITEMS = 128
_RUNS = pa.list_(pa.struct([("at", pa.int32()), ("n", pa.int32())]))


def _own_hits(window: int, gram: int):
    """Rows (_key, text, own) to (_key, runs, items): runs of words hit in windows of the row's own items."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, runs, items = [], [], []
            own = batch.column(2)
            for lo, hi, data, offsets in tokens.chunks(batch.column(1)):
                for r in range(hi - lo):
                    words = tokens.Words(data[offsets[r] : offsets[r + 1]], offsets[r : r + 2] - offsets[r], tokens.ALNUM, tokens.LOWER)
                    index = Index([(x["item_id"], x["text"]) for x in own[lo + r].as_py()], window, gram)
                    for marks, names in index.hits(words).values():
                        edge = np.flatnonzero(np.diff(np.concatenate([[False], marks, [False]]).astype(np.int8)))
                        keys.append(batch.column(0)[lo + r].as_py())
                        runs.append([{"at": int(a), "n": int(b - a)} for a, b in edge.reshape(-1, 2)])
                        items.append(sorted(names))
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.string()), pa.array(runs, _RUNS), pa.array(items, pa.list_(pa.string()))], names=["_key", "runs", "items"])

    return run


def _joined_pass(docs: DataFrame, bench: DataFrame, window: int, gram: int) -> DataFrame:
    """For benchmarks of any size: fingerprints of both sides meet in a shuffled join, and a text that has common ones is
    compared with the items it shares them with, a block of items a row; the runs of all its blocks are united."""
    short = bench.select(F.regexp_count("text", F.lit(r"[^\x00-\x2F:-@\[-`{-\x7F]+")).alias("n")).where(f"n between 1 and {window - 1}").distinct()
    lengths = sorted(r.n for r in short.collect())
    keyed = docs.withColumn("_key", F.struct(F.xxhash64("text"), F.crc32(F.coalesce("text", F.lit(""))), F.length("text")).cast("string"))
    bench_prints = bench.select("item_id", "text").mapInArrow(_prints(window, gram, lengths, False), "key string, fp long").distinct()
    doc_prints = keyed.select("_key", "text").mapInArrow(_prints(window, gram, lengths, True), "key string, fp long").distinct()
    pairs = common.checkpointed(doc_prints.join(bench_prints.withColumnRenamed("key", "item_id").hint("shuffle_merge"), "fp").select(F.col("key").alias("_key"), "item_id").distinct())
    blocks = pairs.groupBy("_key").agg(F.ceil(F.count("*") / BLOCK_ITEMS).alias("_blocks"))
    dealt = pairs.join(blocks, "_key").withColumn("_block", F.pmod(F.xxhash64("item_id"), "_blocks"))
    lists = common.checkpointed(dealt.join(bench, "item_id").groupBy("_key", "_block").agg(F.collect_list(F.struct("item_id", "text")).alias("_own")))
    found = keyed.select("_key", "text").join(lists.hint("merge"), "_key").select("_key", "text", "_own").mapInArrow(_own_hits(window, gram), "_key string, runs array<struct<at:int,n:int>>, items array<string>")
    found = common.checkpointed(found.distinct().groupBy("_key").agg(F.flatten(F.collect_list("runs")).alias("_runs"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("_items")))
    joined = keyed.join(found.hint("merge"), "_key", "left").drop("_key")
    kept = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            runs = batch.column(batch.schema.get_field_index("_runs"))
            n_words, n_hit = [], []
            for lo, _, data, offsets in tokens.chunks(batch.column(batch.schema.get_field_index("text"))):
                for r, n in enumerate(np.diff(tokens.Words(data, offsets, tokens.ALNUM, tokens.LOWER).first)):
                    mark = np.zeros(n + 1, np.int64)
                    for x in runs[lo + r].as_py() or ():
                        mark[x["at"]] += 1
                        mark[x["at"] + x["n"]] -= 1
                    n_words.append(int(n))
                    n_hit.append(int((np.cumsum(mark[:-1]) > 0).sum()))
            carried = [batch.column(batch.schema.get_field_index(c)) for c in kept]
            yield pa.RecordBatch.from_arrays([*carried, pa.array(n_words, pa.int64()), pa.array(n_hit, pa.int64()), batch.column(batch.schema.get_field_index("_items"))], names=[*kept, "n_words", "n_hit", "items"])

    return joined.select(*kept, "_runs", F.coalesce("_items", F.array().cast("array<string>")).alias("_items")).mapInArrow(run, _schema(docs))


def contamination(docs: DataFrame, bench: DataFrame, window: int = WINDOW, gram: int = GRAM, small: int = SMALL_BENCHMARK) -> DataFrame:
    """docs(text, ...) with n_words, n_hit, items (sorted) and contaminated added.

    A document is contaminated where words in shared windows make up a twentieth of it or more.
    """
    common.small_batches(docs.sparkSession)
    clash = {"n_words", "n_hit", "items", "contaminated"} & set(docs.columns)
    docs = docs.drop(*clash)
    bench = bench.select(F.coalesce(F.col("item_id").cast("string"), F.lit("null")).alias("item_id"), F.coalesce("text", F.lit("")).alias("text"))
    size = bench.agg(F.coalesce(F.sum(F.octet_length("text") + 16), F.lit(0))).first()[0]
    if size <= small:
        out = _broadcast_pass(docs, [(r.item_id, r.text) for r in bench.collect()], window, gram)
    else:
        out = _joined_pass(docs, bench, window, gram)
    return out.withColumn("contaminated", F.expr("n_hit > 0 and 20 * n_hit >= n_words"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.read(spark, sf_dir, "documents").select("doc_id", "text")
    found = contamination(docs, common.read(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")


_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
ORACLE = f"""
with dw as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') w from documents),
iw as (select cast(item_id as varchar) item_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') w from benchmark),
win as (select distinct item_id, n, array_to_string(w[i : i + n - 1], ' ') s
  from (select item_id, w, n, unnest(range(1, len(w) - n + 2)) i from (select item_id, w, least(len(w), 13) n from iw where len(w) > 0))),
dwin as (select doc_id, n, i, array_to_string(w[i : i + n - 1], ' ') s
  from (select doc_id, w, n, unnest(range(1, len(w) - n + 2)) i from dw, (select distinct n from win) where len(w) >= n)),
hit as (select d.doc_id, d.i, d.n, x.item_id from dwin d join win x on d.n = x.n and d.s = x.s),
marked as (select doc_id, count(distinct p) n_hit from (select distinct doc_id, unnest(range(i, i + n)) p from (select distinct doc_id, i, n from hit)) group by doc_id),
items as (select doc_id, count(*) n_items, string_agg(item_id, ',' order by item_id) names from (select distinct doc_id, item_id from hit) group by doc_id)
select dw.doc_id, cast(len(w) as bigint) n_words, cast(coalesce(n_hit, 0) as bigint) n_hit, cast(coalesce(n_items, 0) as bigint) n_items,
  sha256(coalesce(names, '')) items_sha256, coalesce(n_hit, 0) > 0 and 20 * coalesce(n_hit, 0) >= len(w) contaminated
from dw left join marked using (doc_id) left join items using (doc_id)
"""
