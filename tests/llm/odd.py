"""Documents that break things: nulls, blanks, very long texts, repeats, ties, ids that repeat, clashing columns."""

from pyspark.sql import functions as F

LONG = " ".join(f"w{i % 5000}x{i // 7}" for i in range(60_000))
ROWS = [
    (0, None, "en", "a", 0),
    (1, "", None, "a", 0),
    (2, " \t\n ", "en", None, 4),
    (3, "one", "en", "a", 3),
    (4, "one", "en", "a", 3),
    (5, LONG, "en", "a", len(LONG)),
    (6, LONG, "en", "b", len(LONG)),
    (7, "é ß 漢字 😀 ünï " * 20, "xx", "b", 0),
    (7, "é ß 漢字 😀 ünï " * 20, "xx", "b", 0),
    (8, " ".join(f"t{i}" for i in range(60)), "en", "b", 1),
    (9, " ".join(f"t{i}" for i in range(61)), "en", "b", 1),
    (10, " ".join(f"t{i}" for i in range(200)) + " end", "en", "b", 1),
    (11, "x " * 300, "en", "b", 1),
    (11, "quite another text of the same id", "en", "b", 1),
    (None, "a text without an id " * 10, "en", "b", 1),
]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
EXTRA = ("n_words", "n_hit", "items", "contaminated", "score", "predicted", "base", "found", "slot", "shard", "bucket", "law", "size", "topic", "tokens", "weight", "places", "kept", "host", "text_hash")


def docs(spark):
    return spark.createDataFrame(ROWS, SCHEMA)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def clashing(spark):
    return docs(spark).withColumns({c: F.lit("mine") for c in EXTRA})


def labels(spark):
    return spark.createDataFrame([(3, 1, 0), (5, 0, 1), (8, None, None), (None, 1, 1), (99, 1, 0)], "doc_id long, quality int, toxic int")
