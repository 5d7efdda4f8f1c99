import numpy as np

from tests.llm import odd
from weavesample.llm import quality


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    rows = quality.query(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").collect()
    assert sum(r.predicted == r.quality for r in rows) / len(rows) > 0.95


def test_features_stay_within_rows():
    texts = ["ab cd", "", "x", "漢字 ab"]
    data = np.frombuffer("".join(texts).encode(), np.uint8)
    offsets = np.cumsum([0, *(len(t.encode()) for t in texts)])
    rows, buckets = quality.row_features(data, offsets)
    for i, t in enumerate(texts):
        one = np.frombuffer(t.encode(), np.uint8)
        _, alone = quality.row_features(one, np.array([0, len(one)]))
        assert sorted(buckets[rows == i]) == sorted(alone)


def test_odd_documents(spark):
    for labels in (odd.labels(spark), odd.labels(spark).limit(0)):
        out = quality.scored(odd.clashing(spark), labels).collect()
        assert len(out) == len(odd.ROWS) and all(0 <= r.score <= 1 for r in out)
    assert quality.scored(odd.empty(spark), odd.labels(spark)).count() == 0


def test_training_is_bounded(spark):
    docs = spark.createDataFrame([(i, ("good words here " if i % 2 else "BAD!! $$$ ") * 5) for i in range(300)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(300)], "doc_id long, quality int")
    out = quality.scored(docs, labels, sample=40).collect()
    assert all(r.predicted == r.doc_id % 2 for r in out)


def test_labels_do_not_leak(spark, sf_dir):
    """Flipping held-out labels changes nothing."""
    from pyspark.sql import functions as F

    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    held = F.crc32(F.col("doc_id").cast("string")) % 3 == 1
    flipped = labels.withColumn("quality", F.when(held, 1 - F.col("quality")).otherwise(F.col("quality")))
    a, b = (sorted((r.doc_id, round(r.score, 9)) for r in quality.scored(docs, x).collect()) for x in (labels, flipped))
    assert a == b


def plain_bag(text):
    """Counts of hashed words, pairs and character runs, one by one."""
    import re
    from collections import Counter

    from weavesample.llm import tokens

    whole = 1 << 64
    mix = lambda h: int(tokens.mix(np.array([h % whole], np.uint64))[0])
    word = lambda w: mix(sum((b + 1) * pow(0x9E3779B97F4A7C15, i, whole) for i, b in enumerate(w.encode())) + len(w.encode()) * 0xA24BAED4963EE407)
    words = [word(w) for w in re.findall(r"[^\x20\x09-\x0D]+", text)]
    bag = Counter(w % quality.BUCKETS for w in words)
    bag.update(mix(a * 3 + b) % quality.BUCKETS for a, b in zip(words, words[1:], strict=False))
    for n in quality.GRAMS:
        for i in range(len(text) - n + 1):
            h = 0
            for c in text[i : i + n]:
                h = (h * 0x01000193 & 0xFFFFFFFF) ^ int.from_bytes(c.encode(), "little")
            bag[(h * 0x9E3779B1 & 0xFFFFFFFF) >> 16] += 1
    return bag


def test_against_plain_training(spark, monkeypatch):
    """Bags, averages, steps of the descent and scores, each feature by itself."""
    monkeypatch.setattr(quality, "EPOCHS", 2)
    texts = [("fine words of é prose " if i % 3 else "BAD!! $$ 漢字 ") * (1 + i % 4) + f"n{i}" for i in range(40)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 3 > 0)) for i in range(40)], "doc_id long, quality int")
    import zlib

    known = [i for i in range(40) if zlib.crc32(str(i).encode()) % 3 != 1]
    bags = []
    for i in known:
        bag = sorted(plain_bag(texts[i]).items())
        bags.append((int(i % 3 > 0), np.array([k for k, _ in bag], np.uint16).tobytes(), np.array([c for _, c in bag], np.float32).tobytes(), bag))
    bags.sort(key=lambda x: x[:3])
    draw = np.random.default_rng(11)
    vectors = draw.uniform(-1 / quality.SIZE, 1 / quality.SIZE, (quality.BUCKETS, quality.SIZE))
    out, bias, done = np.zeros((2, quality.SIZE)), np.zeros(2), 0
    for _ in range(2):
        for k in draw.permutation(len(bags)):
            rate = quality.RATE * (1 - done / (2 * len(bags)))
            done += 1
            label, _, _, bag = bags[k]
            size = sum(c for _, c in bag)
            mean = sum(c / size * vectors[b] for b, c in bag)
            p = np.exp(out @ mean + bias)
            p /= p.sum()
            p[label] -= 1
            back = p @ out
            out -= 0.1 * rate * np.outer(p, mean)
            bias -= 0.01 * rate * p
            for b, c in bag:
                vectors[b] -= rate * len(bag) ** 0.5 * c / size * back
    good, n = sum(i % 3 > 0 for i in known), len(known)
    base = bias[1] - bias[0] + np.log(good / (n - good)) - np.log((good + 0.5) / (n - good + 0.5))
    for r in quality.scored(docs, labels).collect():
        bag = plain_bag(r.text)
        z = sum(c * (vectors[b] @ (out[1] - out[0])) for b, c in bag.items()) / sum(bag.values()) + base
        assert abs(r.score - 1 / (1 + np.exp(-z))) < 1e-4
