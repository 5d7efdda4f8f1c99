import pytest

from tests.llm import odd
from weavesample.llm import toxicity


def weight(text, **entries):
    lexicon = toxicity.Lexicon({"idiot": (2.0, False), "trash": (1.5, False), "lowei": (3.0, True)} | entries)
    return toxicity.weigh(text, lexicon.automaton())


@pytest.mark.parametrize("text,want", [
    ("you idiot.", 2.0), ("IDIOT!", 2.0), ("1d10t", 2.0), ("іdіоt", 2.0), ("ｉｄｉｏｔ", 2.0), ("idiots", 0), ("anidiot", 0), ("idiot$$$", 2.0),
    ("trash", 1.5), ("the trash can is full", 0), ("trash trash", 3.0), ("loweivor Loweiß", 6.0), ("xlowei", 0), ("", 0), ("漢字 idiot", 2.0),
])
def test_matching(text, want):
    assert weight(text) == want


def test_score_falls_with_length():
    a = toxicity.Lexicon({"idiot": (2.0, False)}).automaton()
    short, long = toxicity.features("an idiot", a), toxicity.features("an idiot " + "word " * 500, a)
    assert short[0] == long[0] and short[1] > long[1]


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    rows = toxicity.query(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").collect()
    right = sum(r.predicted == r.toxic for r in rows)
    assert right / len(rows) > 0.93 and sum(r.predicted and not r.toxic for r in rows) == 0


def test_odd_documents(spark):
    for labels in (odd.labels(spark), odd.labels(spark).limit(0)):
        out = toxicity.scored(odd.clashing(spark), labels).collect()
        assert len(out) == len(odd.ROWS) and all(0 <= r.score <= 1 for r in out)
        assert len({r.score for r in out if not r.text}) == 1
    assert toxicity.scored(odd.empty(spark), odd.labels(spark)).count() == 0


def test_labels_do_not_leak(spark, sf_dir):
    """Flipping held-out labels changes nothing."""
    from pyspark.sql import functions as F

    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    held = F.crc32(F.col("doc_id").cast("string")) % 5 == 0
    flipped = labels.withColumn("toxic", F.when(held, 1 - F.col("toxic")).otherwise(F.col("toxic")))
    a, b = (sorted((r.doc_id, round(r.score, 9)) for r in toxicity.scored(docs, x).collect()) for x in (labels, flipped))
    assert a == b


def test_against_plain_learning(spark):
    """Entries, weights, hits and the curve's scores, by counting and searching text by text."""
    import math
    import re
    import zlib
    from collections import Counter

    import numpy as np
    import xxhash

    bad = ["you utter snorfel go away number{}", "what a 5norfel and blaggardy fool{}", "snorfel blaggard{} ist da"]
    good = ["a calm letter about trees{}", "the river runs {} past the mill", "blank pages{} and a trash can"]
    rows = [(i, f"q{i * 7919 % 1000} w{i * 31 % 977} z{i} " + (bad if i % 3 == 0 else good)[i // 3 % 3].format(i)) for i in range(240)] + [(500, ""), (501, None), (502, "snorfel " * 3 + "x " * 4000)]
    labels = [(i, int(i % 3 == 0)) for i, _ in rows[:240]]
    known = [(y, rows[i][1]) for i, y in labels if zlib.crc32(str(i).encode()) % 5]
    copies = {}
    for y, text in known:
        all_of = re.findall(r"[^\W_]+", text.translate(toxicity.FOLD))
        words = {w for w in all_of if len(w) >= 4}
        own = sorted(words | {w[:n] + "*" for w in words for n in (4, 5, 6) if len(w) > n})
        sign = min(xxhash.xxh64_intdigest(" ".join(all_of[i : i + 3])) >> 1 for i in range(len(all_of) - 2))
        copies[sign, y] = min(own, copies.get((sign, y), own))
    terms = [(y, own) for (_, y), own in copies.items()]
    n, toxic = len(terms), sum(y for y, _ in terms)
    base = math.log((toxic + 0.5) / (n - toxic + 0.5))
    seen, hit = Counter(t for _, own in terms for t in own), Counter(t for y, own in terms if y for t in own)
    entries = {}
    for t in sorted(seen):
        odds = math.log((hit[t] + 0.5) / (seen[t] - hit[t] + 0.5)) - base
        if hit[t] >= max(4, math.ceil(toxic / 100)) and odds >= math.log(10):
            entries[t.rstrip("*")] = (min(odds, 8.0), t.endswith("*"))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    frame = spark.createDataFrame(labels, "doc_id long, toxic int")
    lexicon, curve = toxicity.train(docs, frame)
    assert {k: (round(w, 9), s) for k, (w, s) in lexicon.entries.items()} == {k: (round(w, 9), s) for k, (w, s) in entries.items()}

    def plain(text):
        folded, best = text.translate(toxicity.FOLD), {}
        spared = [(m.start(), m.start() + len(e) - 1) for e in lexicon.exceptions for m in re.finditer(f"(?={re.escape(e)})", folded)]
        spared = [(a, b) for a, b in spared if not (a and text[a - 1].isalpha()) and not (b + 1 < len(text) and text[b + 1].isalpha())]
        for e, (w, stem) in entries.items():
            for m in re.finditer(f"(?={re.escape(e)})", folded):
                a, b = m.start(), m.start() + len(e)
                if not (a and text[a - 1].isalpha()) and (stem or b == len(text) or not text[b].isalpha()):
                    best[a] = max(w, best.get(a, -9))
        total = sum(w for a, w in best.items() if not any(x <= a <= y for x, y in spared))
        return [math.log1p(total), math.log1p(100 * total / (text.count(" ") + text.count("\n") + 1))]

    x, y = np.array([plain(t) for _, t in known]), np.array([y for y, _ in known])
    b = toxicity.logistic(x, y)
    assert np.allclose(b, curve, atol=1e-6)
    for r in toxicity.scored(docs, frame).collect():
        assert abs(r.score - 1 / (1 + math.exp(-np.clip(np.array(plain(r.text or "")) @ b[:2] + b[2], -30, 30)))) < 1e-6


def test_many_phrases_in_a_long_text():
    a = toxicity.Lexicon({"trash": (1.0, False)}).automaton()
    assert toxicity.weigh("trash can and trash " * 20_000, a) == 20_000
