"""Secret scanning: fixed patterns, and sliding-window Shannon entropy per character class.

Spans are found with built-in regular expressions only: the pieces between matches and the matches themselves
give every position. Three fixed kinds (assign, access, hex) come first. Then, for each character class, every
run of its characters that is not on the allow list is walked by a window; the counts of the window's characters
and the sum of c*log2(c) are updated for the character that enters and the one that leaves, so a step costs the
same whatever the window and the run. A run whose most random window reaches the class's threshold is a
span, unless it overlaps a fixed span or one of an earlier class.

Nulls: a null text counts as empty and has no spans. Repeated rows get equal results; spans that tie in their start go
by kind. Texts of any length are read in one pass per pattern. An empty table gives no rows. Columns of the input that
are named like the results (base, found) are replaced; all others stay.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from weavesample.llm import common

#: The patterns of the contract.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{14,}"
HEX = r"[0-9a-f]{16,}"
LEAST_VALUE = 12


@dataclass(frozen=True)
class CharacterClass:
    kind: str
    run: str
    alphabet: str
    window: int
    bits: float


_DIGITS, _UPPER, _LOWER = "0123456789", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
CLASSES = (
    CharacterClass("entropy_hex", "[0-9A-Fa-f]{20,}", _DIGITS + "ABCDEFabcdef", 20, 3.0),
    CharacterClass("entropy_upper", "[0-9A-Z]{20,}", _DIGITS + _UPPER, 20, 3.5),
    CharacterClass("entropy_base64", "[0-9A-Za-z+/_=-]{20,}", _DIGITS + _UPPER + _LOWER + "+/_=-", 20, 3.7),
)
#: Runs that match one of these are no secrets: words, numbers, uuids, placeholders, rulers.
ALLOWED = (
    "^[A-Za-z_=/+-]*$",
    "^[0-9_=/+-]*$",
    "^[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}$",
    "(?i)example|placeholder|your[_-]?(key|token|secret)|x{6}|0{8}|12345678|abcdefgh",
    "^[0-9]{4}-[0-9]{2}-[0-9]{2}",
)
KINDS = ("assign", "access", "hex", *(c.kind for c in CLASSES))
SPAN = "struct<start:int,rank:int,end:int>"


def _spans(text: Column, pattern: str, rank: int, keep=None) -> Column:
    """All matches as spans (code points, end exclusive); keep tells from the matched string whether a match stays."""
    gaps, found = F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    pairs = F.arrays_zip(gaps.alias("gap"), found.alias("hit"))
    zero = F.struct(F.lit(0).alias("at"), F.array().cast(f"array<{SPAN}>").alias("out"))

    def step(s: Column, x: Column) -> Column:
        start = s["at"] + F.length(x["gap"])
        end = start + F.coalesce(F.length(x["hit"]), F.lit(0))
        good = x["hit"].isNotNull() if keep is None else x["hit"].isNotNull() & keep(x["hit"])
        span = F.struct(start.alias("start"), F.lit(rank).alias("rank"), end.alias("end"))
        return F.struct(end.alias("at"), F.when(good, F.array_append(s["out"], span)).otherwise(s["out"]).alias("out"))

    none = F.array().cast(f"array<{SPAN}>")
    return F.when(text.rlike(pattern), F.aggregate(pairs, zero, step)["out"]).otherwise(none)


def _bits(c: Column) -> Column:
    return F.when(c > 1, c * F.log2(c.cast("double"))).otherwise(0.0)


def most_bits(run: Column, kind: CharacterClass) -> Column:
    """The highest Shannon entropy, in bits, of any window of the run.

    The counts of a window are one string, a character per symbol, so a step reads and overwrites two characters."""
    w, size = kind.window, len(kind.alphabet)
    symbols = F.transform(F.split(run, ""), lambda c: F.instr(F.lit(kind.alphabet), c))
    pairs = F.slice(F.arrays_zip(symbols.alias("enters"), F.concat(F.array_repeat(F.lit(0), w), symbols).alias("leaves")), F.lit(1), F.length(run))
    zero = F.struct(F.lit("0" * size).alias("counts"), F.lit(0.0).alias("sum"), F.lit(0.0).alias("best"), F.lit(1).alias("i"))
    count = lambda s, at: F.ascii(F.substring(s["counts"], at, F.lit(1))) - 48
    sign = lambda c: F.char(c + 48)

    def step(s: Column, x: Column) -> Column:
        enters, leaves = x["enters"], x["leaves"]
        now, gone, same = count(s, enters), count(s, leaves), enters == leaves
        total = s["sum"] + F.when(same, 0.0).otherwise(_bits(now + 1) - _bits(now) + F.when(leaves > 0, _bits(gone - 1) - _bits(gone)).otherwise(0.0))
        counts = F.overlay(s["counts"], sign(now + 1), enters)
        counts = F.when(same, s["counts"]).when(leaves > 0, F.overlay(counts, sign(gone - 1), leaves)).otherwise(counts)
        entropy = F.log2(F.lit(float(w))) - total / w
        best = F.when(s["i"] >= w, F.greatest(s["best"], entropy)).otherwise(s["best"])
        return F.struct(counts.alias("counts"), total.alias("sum"), best.alias("best"), (s["i"] + 1).alias("i"))

    return F.round(F.aggregate(pairs, zero, step)["best"], 6)


def allowed(run: Column, patterns=ALLOWED) -> Column:
    out = F.lit(False)
    for p in patterns:
        out = out | run.rlike(p)
    return out


def _free(spans: Column, taken: Column) -> Column:
    """The spans that overlap none of those taken, by one walk over both from the left and one from the right."""
    none = F.array().cast("array<struct<start:int,own:int,rank:int,end:int>>")
    tagged = lambda xs, own: F.transform(xs, lambda x: F.struct(x["start"].alias("start"), F.lit(own).alias("own"), x["rank"].alias("rank"), x["end"].alias("end")))

    def right(s: Column, x: Column) -> Column:
        mine = x["own"] == 1
        return F.struct(F.when(mine, s["edge"]).otherwise(F.greatest(s["edge"], x["end"])).alias("edge"), F.when(mine & (x["start"] >= s["edge"]), F.array_append(s["out"], x)).otherwise(s["out"]).alias("out"))

    def left(s: Column, x: Column) -> Column:
        mine = x["own"] == 1
        return F.struct(F.when(mine, s["edge"]).otherwise(F.least(s["edge"], x["start"])).alias("edge"), F.when(mine & (x["end"] <= s["edge"]), F.array_append(s["out"], x)).otherwise(s["out"]).alias("out"))

    from_left = F.aggregate(F.array_sort(F.concat(tagged(spans, 1), tagged(taken, 0))), F.struct(F.lit(0).alias("edge"), none.alias("out")), right)["out"]
    both = F.reverse(F.array_sort(F.concat(from_left, tagged(taken, 0))))
    kept = F.aggregate(both, F.struct(F.lit(2**31 - 1).alias("edge"), none.alias("out")), left)["out"]
    plain = F.transform(kept, lambda x: F.struct(x["start"].alias("start"), x["rank"].alias("rank"), x["end"].alias("end")))
    return F.when((F.size(spans) == 0) | (F.size(taken) == 0), spans).otherwise(plain)


def _joined(spans: Column) -> Column:
    names = F.array(*(F.lit(k) for k in KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["rank"]), s["start"], s["end"])), ",")


def _count(spans: Column, rank: int) -> Column:
    return F.size(F.filter(spans, lambda s: s["rank"] == rank)).cast("long")


def scanned(docs: DataFrame, classes=CLASSES, allow=ALLOWED) -> DataFrame:
    """docs(text, ...) with ``base`` and ``found`` (arrays of spans: start, rank of the kind, end) added."""
    docs = docs.drop(*({"base", "found"} & set(docs.columns)))
    text = F.coalesce(F.col("text"), F.lit(""))
    value = lambda hit: F.length(F.regexp_extract(hit, ASSIGN, 2)) >= LEAST_VALUE
    out = docs.withColumns({"_assign": _spans(text, ASSIGN, 0, value), "_access": _spans(text, ACCESS, 1), "_hex": _spans(text, HEX, 2)})
    out = out.withColumn("base", F.array_sort(F.concat("_assign", "_access", "_hex"))).drop("_assign", "_access", "_hex")
    found = F.col("base")
    for i, c in enumerate(classes):
        random = lambda run, c=c: ~allowed(run, allow) & (most_bits(run, c) >= c.bits)
        out = out.withColumn(f"_found{i}", F.concat(found, _free(_spans(text, c.run, 3 + i, random), found)))
        found = F.col(f"_found{i}")
    return out.withColumn("found", F.array_sort(found)).drop(*(f"_found{i}" for i in range(len(classes))))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = scanned(common.read(spark, sf_dir, "documents").select("doc_id", "text"))
    counts = [_count(F.col("base"), i).alias(f"n_{k}") for i, k in enumerate(KINDS[:3])]
    return out.select("doc_id", *counts, F.sha2(_joined(F.col("base")), 256).alias("base_sha256"), _joined(F.col("found")).alias("spans"))


def _oracle() -> str:
    """The same scan in DuckDB, position by position and window by window."""
    either = lambda word: "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)
    words = "|".join([*(either(w) for w in ("password", "passwd", "secret", "token")), f"{either('api')}_?{either('key')}"])
    assign = f"(?:{words})[\"'']?\\x20*[:=]\\x20*[\"'']?([A-Za-z0-9+/_.=-]+)"
    patterns = [(0, assign), (1, ACCESS), (2, HEX), *((3 + i, c.run) for i, c in enumerate(CLASSES))]
    parts = ["d as (select doc_id, coalesce(text, '') t from documents)"]
    for rank, p in patterns:
        parts.append(f"m{rank} as (select doc_id, string_split_regex(t, '{p}') gaps, regexp_extract_all(t, '{p}') hits from d where regexp_matches(t, '{p}'))")
        start = "(list_sum(list_transform(gaps[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(hits[1:i - 1], lambda x: length(x))), 0))::bigint"
        parts.append(f"s{rank} as (select doc_id, {start} s, {start} + length(hits[i]) e, {rank} k, hits[i] run from (select *, unnest(range(1, len(hits) + 1)) i from m{rank}))")
    parts.append(f"base as (select doc_id, s, e, k from s0 where length(regexp_extract(run, '{assign}', 1)) >= {LEAST_VALUE} union all select doc_id, s, e, k from s1 union all select doc_id, s, e, k from s2)")
    taken = "base"
    for i, c in enumerate(CLASSES):
        k, w = 3 + i, c.window
        sure = " or ".join(f"regexp_matches(run, '{p}')" for p in ALLOWED)
        parts.append(f"c{k} as (select * from s{k} where not ({sure}))")
        parts.append(f"w{k} as (select doc_id, s, i, ch, count(*) n from (select doc_id, s, i, unnest(string_split(substr(run, i, {w}), '')) ch from (select *, unnest(range(1, length(run) - {w - 2})) i from c{k})) group by all)")
        parts.append(f"h{k} as (select doc_id, s, max(h) h from (select doc_id, s, i, round(log2({w}.0::double) - sum(n * log2(n)) / {w}, 6) h from w{k} group by all) group by all)")
        parts.append(f"f{k} as (select c.doc_id, c.s, c.e, {k} k from c{k} c join h{k} h using (doc_id, s) where h >= {c.bits} and not exists (select 1 from {taken} b where b.doc_id = c.doc_id and b.s < c.e and c.s < b.e))")
        parts.append(f"t{k} as (select * from {taken} union all select * from f{k})")
        taken = f"t{k}"
    name = "case k " + " ".join(f"when {i} then '{n}'" for i, n in enumerate(KINDS)) + " end || ':' || s || ':' || e"
    text = f"string_agg({name}, ',' order by s, k, e)"
    counts = ", ".join(f"coalesce(count(*) filter (k = {i}), 0) n_{n}" for i, n in enumerate(KINDS[:3]))
    return "with " + ",\n".join(parts) + f""",
b as (select doc_id, {counts}, {text} x from base group by doc_id),
a as (select doc_id, {text} x from {taken} group by doc_id)
select d.doc_id, {", ".join(f"coalesce(n_{n}, 0) n_{n}" for n in KINDS[:3])}, sha256(coalesce(b.x, '')) base_sha256, coalesce(a.x, '') spans
from d left join b using (doc_id) left join a using (doc_id)"""


ORACLE = _oracle()
