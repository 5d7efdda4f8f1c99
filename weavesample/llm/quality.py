"""A supervised subword classifier of text quality.

A text is the bag of its words, its pairs of neighbouring words and its sequences of three and four characters, each
hashed to a bucket with a learned vector. The vectors are averaged and a softmax layer gives two probabilities; both layers are trained by stochastic
gradient descent in numpy. For scoring the output layer is folded into the buckets, so a text costs one table
look-up per feature, over whole arrays of characters.

Training reads at most ``sample`` labelled rows of the training folds, chosen by a hash of their ids, half of them of
each label where there are enough, and of these no more than ``SAMPLE_BYTES`` of text; the base rate is put back into the
scores. Every document is scored over its whole text.

Nulls: a null or empty text has no features and gets the base rate. Without labels of both kinds the score is close to
the only label, or one half without any. Repeated rows and ties get equal results, an empty table none, and a very long
text is a chunk of its own. A column of the input that is named like a result (score, predicted) is replaced; all others
stay.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from weavesample.llm import common, tokens

#: Labelled rows that are read at most.
SAMPLE = 4_000
#: Bytes of text that are read at most; a text takes up to three features a byte to the driver.
SAMPLE_BYTES = 48 << 20
FOLDS, HELD_OUT = 3, 1
BUCKETS, SIZE = 1 << 16, 8
GRAMS = (3, 4)
EPOCHS, RATE = 12, 4.0


def characters(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The characters of a chunk, each as the number its UTF-8 bytes make, and the offsets of its rows among them."""
    if not len(data) or data.max() < 128:
        return data.astype(np.uint32), offsets
    at = np.flatnonzero((data & 0xC0) != 0x80)
    size = np.diff(np.append(at, len(data)))
    wide = np.append(data, np.zeros(3, np.uint8)).astype(np.uint32)
    value = wide[at]
    for i in range(1, 4):
        value |= np.where(size > i, wide[at + i], 0).astype(np.uint32) << np.uint32(8 * i)
    return value, np.searchsorted(at, offsets)


def row_features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, bucket) of every feature of a chunk, unordered."""
    words = tokens.Words(data, offsets, tokens.SPACE, tokens.SAME)
    mask = np.uint64(BUCKETS - 1)
    rows = [np.repeat(np.arange(len(offsets) - 1), np.diff(words.first))]
    buckets = [(words.hashes & mask).astype(np.int32)]
    pairs = np.flatnonzero(rows[0][1:] == rows[0][:-1])
    both = tokens.mix(words.hashes[pairs] * np.uint64(3) + words.hashes[pairs + 1])
    rows.append(rows[0][pairs])
    buckets.append((both & mask).astype(np.int32))
    letters, first = characters(data, offsets)
    of = np.repeat(np.arange(len(offsets) - 1), np.diff(first))
    for n in GRAMS:
        if len(letters) < n:
            continue
        h = np.zeros(len(letters) - n + 1, np.uint32)
        for i in range(n):
            h = h * np.uint32(0x01000193) ^ letters[i : len(letters) - n + 1 + i]
        h *= np.uint32(0x9E3779B1)
        inside = of[: len(h)] == of[n - 1 :]
        rows.append(of[: len(h)][inside])
        buckets.append((h[inside] >> np.uint32(16)).astype(np.int32))
    return np.concatenate(rows), np.concatenate(buckets)


def _bags(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (label, ids, counts) with each text's distinct buckets."""
    for batch in batches:
        ids, counts = [], []
        for lo, hi, data, offsets in tokens.chunks(batch.column(1)):
            rows, buckets = row_features(data, offsets)
            key, n = np.unique(rows.astype(np.int64) * BUCKETS + buckets, return_counts=True)
            cut = np.searchsorted(key, np.arange(hi - lo + 1) * BUCKETS)
            for a, b in zip(cut, cut[1:], strict=False):
                ids.append((key[a:b] % BUCKETS).astype(np.uint16).tobytes())
                counts.append(n[a:b].astype(np.float32).tobytes())
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.binary()), pa.array(counts, pa.binary())], names=["label", "ids", "counts"])


def fit(bags: list[tuple[int, np.ndarray, np.ndarray]], seed: int = 11) -> np.ndarray:
    """One number per bucket, and the constant last: the log odds of label 1 for the average of a text's buckets."""
    rng = np.random.default_rng(seed)
    vectors = rng.uniform(-1 / SIZE, 1 / SIZE, (BUCKETS, SIZE))
    out, bias = np.zeros((2, SIZE)), np.zeros(2)
    shares = [(np.frombuffer(i, np.uint16).astype(np.int64), (c := np.frombuffer(n, np.float32).astype(float)) / max(c.sum(), 1)) for _, i, n in bags]
    steps, done = EPOCHS * len(bags), 0
    for _ in range(EPOCHS):
        for k in rng.permutation(len(bags)):
            rate = RATE * (1 - done / steps)
            done += 1
            ids, share = shares[k]
            mean = share @ vectors[ids] if len(ids) else np.zeros(SIZE)
            z = out @ mean + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[bags[k][0]] -= 1
            back = p @ out
            out -= 0.1 * rate * np.outer(p, mean)
            bias -= 0.01 * rate * p
            if len(ids):
                vectors[ids] -= rate * np.sqrt(len(ids)) * share[:, None] * back
    return np.append(vectors @ (out[1] - out[0]), bias[1] - bias[0])


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> np.ndarray:
    fold = F.crc32(F.col("doc_id").cast("string")) % FOLDS
    known = labels.where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & (fold != HELD_OUT)).select("doc_id", F.col("quality").cast("int").alias("label"))
    n, good = known.agg(F.count("*"), F.coalesce(F.sum("label"), F.lit(0))).first()
    model = np.zeros(BUCKETS + 1, np.float32)
    if not good or good == n:
        model[-1] = 0 if not n else 5.0 if good else -5.0
        return model
    parts = [known.where(f"label = {y}").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample // 2) for y in (0, 1)]
    ids = parts[0].union(parts[1])
    # An id that stands on several rows gives one text, the least, so that repeats cannot swell the sample.
    rows = docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id").groupBy("doc_id", "label").agg(F.coalesce(F.min("text"), F.lit("")).alias("text"))
    rows = common.checkpointed(rows.withColumns({"draw": F.xxhash64("doc_id"), "size": F.octet_length("text")}))
    upto = F.sum("size").over(Window.orderBy("draw", "doc_id", "label").rowsBetween(Window.unboundedPreceding, 0))
    fits = rows.select("doc_id", "label", "draw", "size").withColumn("upto", upto).where(F.col("upto") <= SAMPLE_BYTES)
    rows = rows.join(F.broadcast(fits.select("doc_id", "label")), ["doc_id", "label"]).select("label", "text")
    bags = sorted((r.label, bytes(r.ids), bytes(r.counts)) for r in rows.mapInArrow(_bags, "label int, ids binary, counts binary").collect())
    drawn = sum(b[0] for b in bags)
    model = fit(bags)
    model[-1] += np.log(good / (n - good)) - np.log((drawn + 0.5) / (len(bags) - drawn + 0.5))
    return model.astype(np.float32)


def scored(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """docs(doc_id, text, ...) with score (0 to 1) and predicted added."""
    common.small_batches(docs.sparkSession)
    docs = docs.drop(*({"score", "predicted"} & set(docs.columns)))
    model = docs.sparkSession.sparkContext.broadcast(train(docs, labels, sample))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        values = model.value
        for batch in batches:
            scores = []
            for lo, hi, data, offsets in tokens.chunks(batch.column(batch.schema.get_field_index("text"))):
                rows, buckets = row_features(data, offsets)
                n = np.bincount(rows, minlength=hi - lo)
                z = np.bincount(rows, values[buckets], hi - lo) / np.maximum(n, 1) + values[-1]
                scores.append(1 / (1 + np.exp(-np.clip(z, -30, 30))))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.concatenate(scores) if scores else np.zeros(0))], names=[*batch.schema.names, "score"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields) + ", score double"
    return docs.mapInArrow(run, schema).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = scored(common.read(spark, sf_dir, "documents").select("doc_id", "text"), common.read(spark, sf_dir, "labels"))
    return out.select("doc_id", (F.crc32(F.col("doc_id").cast("string")) % FOLDS == HELD_OUT).alias("held_out"), "score", "predicted")
