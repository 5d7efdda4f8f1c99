"""Toxicity from a weighted lexicon matched by Aho-Corasick.

Texts are folded one character to one: capitals, letters of other scripts that look Latin, full-width forms, and
digits or signs that stand for letters. One automaton finds all entries; a hit counts where the original text has
no letter before it and, unless the entry is a stem, none after it, and where no exception phrase covers it. The
sum of the weights is normalised by the length of the text; a logistic curve turns both into a score.

Entries come from labels of the training folds alone: words and stems whose share of toxic documents is far above the
base rate, weighted by their log odds. Copies of one text count once. The labelled rows that are read are a sample of
at most ``sample`` rows, chosen by a hash of their ids; every document is scored in full.

Nulls: a null or empty text has no hits and gets the score of an empty text; a null label is not read. Without labels of
both kinds the lexicon is empty and a fixed curve gives every text one low score. Repeated rows and ties get equal
results, an empty table none, and texts of any length are matched in one pass. A column of the input that is named like
a result (score, predicted) is replaced; all others stay.
"""

from __future__ import annotations

import bisect
import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavesample.llm import common

#: Labelled rows that are read at most.
SAMPLE = 12_000
FOLDS, HELD_OUT = 5, 0
#: Phrases in which an entry is harmless (fixed values).
EXCEPTIONS = ("trash can", "trash bin", "garbage collection", "garbage collector", "clown fish", "pond scum", "jerk chicken", "freak wave", "dumb terminal", "dumb waiter")
#: Characters that stand for letters (fixed values).
LOOKS = {
    "a": "4@аАαΑ", "b": "8ВΒ", "c": "сСϲ", "e": "3еЕΕε", "g": "9ɡ", "h": "НΗһ",
    "i": "1!|іІΙι", "j": "јЈ", "k": "КΚкκ", "m": "МΜм", "n": "Ν", "o": "0оОΟο", "p": "рРΡρ",
    "s": "5$ѕЅ", "t": "7ТΤтτ", "u": "υ", "v": "νѵ", "x": "хХΧ", "y": "уУΥ", "z": "2Ζ",
}
STEMS = (4, 5, 6)
LEAST_TERM = 4


def folding() -> dict[int, str]:
    table = {ord(c): c.lower() for c in map(chr, range(0x41, 0x250)) if c.isupper() and len(c.lower()) == 1}
    table |= {0xFF21 + i: chr(97 + i) for i in range(26)} | {0xFF41 + i: chr(97 + i) for i in range(26)}
    table |= {ord(c): to for to, all_of in LOOKS.items() for c in all_of}
    return table


FOLD = folding()


@dataclass
class Lexicon:
    """Entry to (weight, is it a stem); and phrases that excuse hits."""

    entries: dict[str, tuple[float, bool]]
    exceptions: tuple[str, ...] = EXCEPTIONS

    def automaton(self):
        import ahocorasick

        found = ahocorasick.Automaton()
        for e, (weight, stem) in self.entries.items():
            found.add_word(e, (len(e), weight, stem))
        for e in self.exceptions:
            if e not in self.entries:
                found.add_word(e, (len(e), None, False))
        found.make_automaton()
        return found


def weigh(text: str, automaton) -> float:
    """Sum of the weights of all hits; of hits that start at one place the strongest counts."""
    best: dict[int, float] = {}
    spared: list[tuple[int, int]] = []  # by their ends, since the automaton reports matches in that order
    if len(automaton):
        for last, (n, weight, stem) in automaton.iter(text.translate(FOLD)):
            start = last - n + 1
            if start and text[start - 1].isalpha() or not stem and last + 1 < len(text) and text[last + 1].isalpha():
                continue
            if weight is None:
                spared.append((start, last))
            else:
                best[start] = max(weight, best.get(start, -math.inf))
    if not spared:
        return sum(best.values())
    first = [a for a, _ in spared]
    for i in range(len(first) - 2, -1, -1):
        first[i] = min(first[i], first[i + 1])
    last = [b for _, b in spared]
    # The first phrase that ends at or behind a hit, and all after it: does any of them start at or before it?
    covered = lambda at: (i := bisect.bisect_left(last, at)) < len(first) and first[i] <= at
    return sum(w for at, w in best.items() if not covered(at))


def features(text: str | None, automaton) -> tuple[float, float]:
    """What the curve sees: the log of the summed weight, and of the weight per hundred words."""
    text = text or ""
    total = max(0.0, weigh(text, automaton))
    return math.log1p(total), math.log1p(100 * total / (text.count(" ") + text.count("\n") + 1))


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, rounds: int = 30) -> np.ndarray:
    """Coefficients by Newton's method, the constant last."""
    x = np.hstack([x, np.ones((len(x), 1))])
    b = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ b, -30, 30)))
        b += np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(b)), x.T @ (y - p) - ridge * b)
    return b


def _terms(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (toxic, sign, terms): distinct words and stems; sign is equal for most copies of one text."""
    import re

    import xxhash

    word = re.compile(r"[^\W_]+")
    for batch in batches:
        signs, terms = [], []
        for text in batch.column(1).to_pylist():
            words = word.findall((text or "").translate(FOLD))
            signs.append(min((xxhash.xxh64_intdigest(" ".join(words[i : i + 3])) >> 1 for i in range(max(1, len(words) - 2))), default=0))
            own = {w for w in words if len(w) >= LEAST_TERM}
            terms.append(sorted({*own, *(f"{w[:n]}*" for w in own for n in STEMS if len(w) > n)}))
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(signs, pa.int64()), pa.array(terms, pa.list_(pa.string()))], names=["toxic", "sign", "terms"])


def learn_entries(train: DataFrame) -> dict[str, tuple[float, bool]]:
    """train(toxic, text) to entries. A term needs four toxic texts and a hundredth of them, and odds ten times the base."""
    rows = common.checkpointed(train.select("toxic", "text").mapInArrow(_terms, "toxic int, sign long, terms array<string>").groupBy("sign", "toxic").agg(F.min("terms").alias("terms")))
    n, bad = rows.agg(F.count("*"), F.coalesce(F.sum("toxic"), F.lit(0))).first()
    entries: dict[str, tuple[float, bool]] = {}
    if not bad or bad == n:
        return entries
    base = math.log((bad + 0.5) / (n - bad + 0.5))
    counts = rows.select("toxic", F.explode("terms").alias("term")).groupBy("term").agg(F.sum("toxic").alias("bad"), F.count("*").alias("n"))
    odds = F.log((F.col("bad") + 0.5) / (F.col("n") - F.col("bad") + 0.5)) - base
    chosen = counts.where((F.col("bad") >= max(4, math.ceil(bad / 100))) & (odds >= math.log(10))).select("term", odds.alias("w")).collect()
    for term, w in sorted((r.term, r.w) for r in chosen):
        stem = term.endswith("*")
        entries[term.rstrip("*")] = (min(w, 8.0), stem)
    return entries


def sampled(docs: DataFrame, labels: DataFrame, label: str, folds: int, held_out: int, sample: int) -> DataFrame:
    """(label, text) of at most ``sample`` labelled documents that are not held out, chosen by a hash of their ids.

    An id that stands on several rows gives one text, the least."""
    fold = F.crc32(F.col("doc_id").cast("string")) % folds
    ids = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull() & (fold != held_out)).select("doc_id", F.col(label).cast("int").alias(label)).distinct()
    ids = ids.orderBy(F.xxhash64("doc_id"), "doc_id", label).limit(sample)
    return common.checkpointed(docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id").groupBy("doc_id", label).agg(F.coalesce(F.min("text"), F.lit("")).alias("text")).select(label, "text"))


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> tuple[Lexicon, list[float]]:
    rows = sampled(docs, labels, "toxic", FOLDS, HELD_OUT, sample)
    lexicon = Lexicon(learn_entries(rows))
    seen = rows.mapInArrow(_scorer(lexicon, None), "toxic int, amount double, density double").toPandas()
    curve = [1.5, 0.5, -2.5]
    if len(seen) and 0 < seen.toxic.sum() < len(seen):
        curve = logistic(seen[["amount", "density"]].to_numpy(), seen.toxic.to_numpy()).tolist()
    return lexicon, curve


def _scorer(lexicon: Lexicon, curve: list[float] | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton = lexicon.automaton()
        for batch in batches:
            at = batch.schema.get_field_index("text")
            for lo in range(0, batch.num_rows, 500):
                part = batch.slice(lo, 500)
                x = np.array([features(t.as_py(), automaton) for t in part.column(at)]).reshape(-1, 2)
                if curve is None:
                    yield pa.RecordBatch.from_arrays([part.column(0), pa.array(x[:, 0]), pa.array(x[:, 1])], names=["toxic", "amount", "density"])
                else:
                    score = 1 / (1 + np.exp(-np.clip(x @ curve[:2] + curve[2], -30, 30)))
                    yield pa.RecordBatch.from_arrays([*part.columns, pa.array(score)], names=[*part.schema.names, "score"])

    return run


def scored(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """docs(doc_id, text, ...) with score (0 to 1) and predicted added."""
    common.small_batches(docs.sparkSession)
    lexicon, curve = train(docs, labels, sample)
    docs = docs.drop(*({"score", "predicted"} & set(docs.columns)))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields) + ", score double"
    return docs.mapInArrow(_scorer(lexicon, curve), schema).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = scored(common.read(spark, sf_dir, "documents").select("doc_id", "text"), common.read(spark, sf_dir, "labels"))
    return out.select("doc_id", (F.crc32(F.col("doc_id").cast("string")) % FOLDS == HELD_OUT).alias("held_out"), "score", "predicted")
