"""Removal of long repeated word spans, by compaction of a de Bruijn graph.

The edges of the graph are windows of ``window`` words (k-mers); an edge leads from its first to its last ``window - 1``
words. Consecutive edges of a text that share a minimizer, the run of ``gram`` words with the smallest hash, form a
stretch, and stretches are filed under their minimizers, so equal edges are filed alike. Where only one document has a
minimizer nothing repeats, and its stretches are gone after one join. Of the rest:

* Where all stretches of a minimizer read the same, the stretch is a path that no edge leaves midway. These paths are
  compacted further: where a vertex has one path in and one path out, both of which stand next to each other in the
  document of the smallest id, they are one path. Pointers along such vertices are doubled in rounds of joins, until
  none moves; a passage of any length is then one path, and a text that has it has one row.
* Where stretches differ, edges are compared one by one, once per distinct stretch, and those that repeat are put
  together again to spans as long as they run on side by side with their source.

Every span to be removed has source coordinates (document, text, first word, number of edges). The source texts are read
again at these coordinates, and a span is only removed where the digest of its words agrees with that of its source.
Groups meet by partial aggregation and shuffled joins, so a passage that a third of all documents share is one row per
task before it is shuffled, and joins on it can be split. An edge that also starts in a document with a smaller id loses
all its words.

Nulls: a null text has no words; a document without id neither provides nor loses words. Empty texts and texts shorter
than a window stay whole; very long ones are worked on one by one. Repeated rows give one row to the graph and get equal
results; of documents that tie the smallest id is the source. An empty table gives no rows. Columns of the input that
are named like the results (n_words, n_removed, kept) or helpers (text_hash, places) are replaced; all others stay.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from weavesample.llm import common, tokens

WINDOW, GRAM = 50, 8

_PATH = "doc_id long, text_hash long, at int, n int, node long, path long"


def _longs(x: np.ndarray) -> pa.Array:
    return pa.array(np.ascontiguousarray(x).view(np.int64) if x.dtype == np.uint64 else x.astype(np.int64), pa.int64())


def _words(data: np.ndarray, offsets: np.ndarray) -> tokens.Words:
    return tokens.Words(data, offsets, tokens.SPACE, tokens.SAME)


def _paths(window: int, gram: int):
    """Rows (doc_id, text_hash, at, n, node, path): n windows from word ``at`` on that are filed under one node."""
    width = window - gram + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, _, data, offsets in tokens.chunks(batch.column(2)):
                words = _words(data, offsets)
                if len(words) < window:
                    continue
                grams, at = words.grams(gram)
                owner = tokens.anchors(grams, width)
                ok = np.flatnonzero(at[width - 1 :] - at[: len(owner)] == width - 1) if len(owner) else np.zeros(0, np.int64)
                if not len(ok):
                    continue
                new = np.append(0, np.flatnonzero((np.diff(owner[ok]) != 0) | (np.diff(ok) != 1)) + 1)
                n = np.diff(np.append(new, len(ok)))
                start, node = at[ok[new]], owner[ok[new]]
                row = np.searchsorted(words.first, start, "right") - 1
                path = tokens.mix(words.spans(start, n + (window - 1), 2) + (at[node] - start).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
                ids = pa.array(row + lo)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(ids), batch.column(1).take(ids), pa.array((start - words.first[row]).astype(np.int32)), pa.array(n.astype(np.int32)), _longs(grams[node]), _longs(path)],
                    names=["doc_id", "text_hash", "at", "n", "node", "path"],
                )

    return run


def _edges(window: int):
    """Texts with the places of stretches to rows (node, path, i, word_hash, doc_id, head).

    A stretch that branches gives a row for each edge; one that does not gives one row with i = -1 and the hashes of
    the vertices it leads from and to."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            places = batch.column(batch.schema.get_field_index("places"))
            cut, flat = places.offsets.to_numpy(), places.values
            field = {f: flat.field(f).to_numpy(zero_copy_only=False) for f in ("at", "n", "node", "path", "branches")}
            for lo, hi, data, offsets in tokens.chunks(batch.column(batch.schema.get_field_index("text"))):
                words = _words(data, offsets)
                mine = np.arange(cut[lo], cut[hi])
                row = np.repeat(np.arange(hi - lo), np.diff(cut[lo : hi + 1]))
                branches = field["branches"][mine].astype(bool)
                first, n = words.first[row] + field["at"][mine], field["n"][mine].astype(np.int64)
                rows = np.where(branches, n, 1)
                of = np.repeat(np.arange(len(mine)), rows)
                i = np.arange(len(of)) - np.repeat(np.cumsum(rows) - rows, rows)
                single = branches[of]
                hashes = np.zeros(len(of), np.uint64)
                hashes[single] = words.spans(first[of[single]] + i[single], window, 2)
                hashes[~single] = words.spans(first[~branches], window - 1, 2)
                head = np.zeros(len(of), np.uint64)
                head[~single] = words.spans(first[~branches] + n[~branches], window - 1, 2)
                ids = pa.array(row[of] + lo)
                yield pa.RecordBatch.from_arrays(
                    [_longs(field["node"][mine][of]), _longs(field["path"][mine][of]), pa.array(np.where(single, i, -1).astype(np.int32)), _longs(hashes), batch.column(0).take(ids), pa.array(head.view(np.int64), mask=single)],
                    names=["node", "path", "i", "word_hash", "doc_id", "head"],
                )

    return run


def with_places(docs: DataFrame, places: DataFrame, fields: str) -> DataFrame:
    """docs joined with places(doc_id, text_hash, <fields>), no two of which are alike, gathered into one list per text."""
    names = [f.strip() for f in fields.split(",")]
    lists = places.groupBy("doc_id", "text_hash").agg(F.collect_list(F.struct(*names)).alias("places"))
    # Written first, so that a text that very many rows repeat can be split in the join.
    return docs.join(common.checkpointed(lists).hint("merge"), ["doc_id", "text_hash"], "left")


TEXT = ["doc_id", "text_hash"]


def compacted(paths: DataFrame) -> tuple[DataFrame, int]:
    """paths(node, path, doc_id, text_hash, at, n, tail, head) with root and windows: the first word and the edges of the
    compacted path each is part of; and the rounds this took.

    A path goes on in the next one where their common vertex has no other path in or out."""
    out = paths.groupBy(F.col("tail").alias("v")).agg(F.count("*").alias("out"))
    into = paths.groupBy(F.col("head").alias("v")).agg(F.count("*").alias("into"))
    plain = common.checkpointed(out.join(into, "v").where("out = 1 and into = 1").select("v"))
    before = paths.select(*TEXT, (F.col("at") + F.col("n")).alias("at"), F.col("at").alias("prev"), F.col("head").alias("tail"))
    linked = paths.join(plain.withColumnRenamed("v", "tail"), "tail").join(before, [*TEXT, "at", "tail"]).select(*TEXT, "at", "prev")
    state = common.checkpointed(paths.select(*TEXT, "at").join(linked, [*TEXT, "at"], "left").select(*TEXT, "at", F.coalesce("prev", "at").alias("root")))
    rounds = 0
    while True:
        # Pointers at a root stay; all others move to where the one they point at points.
        moving = state.where("root < at")
        ends = moving.select(*TEXT, F.col("at").alias("root"), F.col("root").alias("further"))
        after = common.checkpointed(state.join(ends, [*TEXT, "root"], "left").select(*TEXT, "at", F.coalesce("further", "root").alias("root"), F.col("further").isNotNull().alias("moved")))
        common.forget(state)
        state, rounds = after, rounds + 1
        if not state.where("moved").limit(1).count():
            break
    whole = paths.join(state.drop("moved"), [*TEXT, "at"])
    sizes = whole.groupBy(*TEXT, "root").agg(F.sum("n").alias("windows"))
    out = common.checkpointed(whole.join(sizes, [*TEXT, "root"]))
    common.forget(state, plain)
    return out, rounds


SOURCE = ["s_doc", "s_text", "s_at", "n"]


def repeated_spans(docs: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """docs(doc_id, text_hash, text) to candidates for removal: (doc_id, text_hash, at, n, s_doc, s_text, s_at), n edges from
    word ``at`` on, which the source has from its word s_at on."""
    known = docs.where("doc_id is not null and text is not null")
    stretches = common.checkpointed(known.select("doc_id", "text_hash", "text").mapInArrow(_paths(window, gram), _PATH))
    nodes = stretches.groupBy("node").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high"), F.min("path").alias("one"), F.max("path").alias("other"))
    # Written first, so that both sides of the join are read anew and a hot node can be split.
    nodes = common.checkpointed(nodes.where("low < high").select("node", (F.col("one") != F.col("other")).alias("branches")))
    # Repeated rows go by all their columns at once, so that the join on a hot node may still be split.
    shared = stretches.join(nodes, "node").select(F.struct(*stretches.columns, "branches").alias("x")).distinct()
    shared = common.checkpointed(shared.select("x.*"))
    common.forget(stretches, nodes)
    firsts = shared.groupBy("node", "path").agg(F.min(F.struct("doc_id", "text_hash", "at", "n", "branches")).alias("x"))
    firsts = common.checkpointed(firsts.select("node", "path", "x.*"))
    texts = with_places(known.select("doc_id", "text_hash", "text"), firsts, "at, n, node, path, branches").where("places is not null")
    edges = texts.select("doc_id", "text", "places").mapInArrow(_edges(window), "node long, path long, i int, word_hash long, doc_id long, head long")
    edges = common.checkpointed(edges)

    # Paths that nothing leaves midway: compacted, and one row for each text that has a whole one.
    vertices = edges.where("i < 0").select("node", "path", F.col("word_hash").alias("tail"), "head").distinct()
    paths = common.checkpointed(firsts.where("not branches").drop("branches").join(vertices, ["node", "path"]))
    units, _ = compacted(paths)
    units = units.select("node", "path", F.col("doc_id").alias("s_doc"), F.col("text_hash").alias("s_text"), F.col("at").alias("p_at"), "root", "windows")
    straight = shared.where("not branches").drop("branches").join(units, ["node", "path"]).where("doc_id > s_doc")
    own = ["doc_id", "text_hash", "s_doc", "s_text", "root", "windows"]
    whole_runs = straight.groupBy(*own, (F.col("at") - F.col("p_at") + F.col("root")).alias("start")).agg(F.sum("n").alias("got"), F.collect_list(F.struct("at", "n", F.col("p_at").alias("s_at"))).alias("parts"))
    whole = F.array(F.struct(F.col("start").cast("int").alias("at"), F.col("windows").cast("int").alias("n"), F.col("root").cast("int").alias("s_at")))
    straight = whole_runs.select("doc_id", "text_hash", "s_doc", "s_text", F.inline(F.when(F.col("got") == F.col("windows"), whole).otherwise(F.col("parts"))))

    # Stretches of branching minimizers: whole copies, and edge by edge.
    branching = shared.where("branches").drop("branches")
    source = firsts.where("branches").select("node", "path", F.col("doc_id").alias("s_doc"), F.col("text_hash").alias("s_text"), F.col("at").alias("s_at"))
    source = common.checkpointed(source)
    again = branching.join(source, ["node", "path"])
    copied = again.where("doc_id > s_doc").select("doc_id", "text_hash", "s_doc", "s_text", "at", "n", "s_at")
    windows = edges.where("i >= 0").select("node", "path", "i", "word_hash", "doc_id")
    lows = windows.groupBy("node", "word_hash").agg(F.min(F.struct("doc_id", "path", "i")).alias("low"), F.max("doc_id").alias("high")).where("low.doc_id < high")
    lows = common.checkpointed(lows.select("node", "word_hash", F.col("low.doc_id").alias("l_doc"), F.col("low.path").alias("l_path"), F.col("low.i").alias("l_i")))
    hit = windows.join(lows, ["node", "word_hash"]).where("l_doc < doc_id").select("node", "path", "i", "l_path", "l_i").distinct()
    line = Window.partitionBy("node", "path", "l_path", F.col("l_i") - F.col("i")).orderBy("i")
    runs = hit.withColumn("run", F.col("i") - F.row_number().over(line)).groupBy("node", "path", "l_path", (F.col("l_i") - F.col("i")).alias("d"), "run").agg(F.min("i").alias("i"), F.count("*").cast("int").alias("n"))
    runs = common.checkpointed(runs)
    mine = again.where("doc_id = s_doc").select("node", "path", "doc_id", "text_hash", F.col("at").alias("m_at"))
    theirs = source.withColumnsRenamed({"path": "l_path", "s_at": "t_at"})
    single = runs.join(mine, ["node", "path"]).join(theirs, ["node", "l_path"])
    single = single.select("doc_id", "text_hash", "s_doc", "s_text", (F.col("m_at") + F.col("i")).alias("at"), "n", (F.col("t_at") + F.col("i") + F.col("d")).alias("s_at"))
    out = common.checkpointed(straight.unionByName(copied).unionByName(single).distinct())
    common.forget(shared, firsts, edges, paths, source, lows, runs)
    return out


def normal_words(words: tokens.Words) -> tuple[np.ndarray, np.ndarray]:
    """All words of a chunk, each followed by one space, and where each starts."""
    size = words.ends - words.starts
    at = np.append(0, np.cumsum(size + 1))
    out = np.full(int(at[-1]), 32, np.uint8)
    total = int(size.sum())
    from_ = np.arange(total) + np.repeat(words.starts - (np.cumsum(size) - size), size)
    out[np.arange(total) + np.repeat(np.arange(len(size)), size)] = words.data[from_]
    return out, at


def span_digests(words: tokens.Words, start: np.ndarray, count: np.ndarray) -> list[bytes]:
    """A digest of each stretch of ``count`` words from word ``start`` on, joined by single spaces."""
    text, at = normal_words(words)
    whole = text.tobytes()
    return [hashlib.blake2b(whole[a : b - 1], digest_size=16).digest() for a, b in zip(at[start], at[start + count], strict=True)]


def _digests(window: int):
    """Texts with places (at, n) to rows (doc_id, text_hash, at, n, digest)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            places = batch.column(batch.schema.get_field_index("places"))
            cut, flat = places.offsets.to_numpy(), places.values
            for lo, hi, data, offsets in tokens.chunks(batch.column(batch.schema.get_field_index("text"))):
                words = _words(data, offsets)
                mine = np.arange(cut[lo], cut[hi])
                row = np.repeat(np.arange(hi - lo), np.diff(cut[lo : hi + 1]))
                first, n = flat.field("at").to_numpy()[mine], flat.field("n").to_numpy()[mine]
                found = span_digests(words, words.first[row] + first, n + (window - 1))
                ids = pa.array(row + lo)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(ids), batch.column(1).take(ids), pa.array(first), pa.array(n), pa.array(found, pa.binary())], names=["doc_id", "text_hash", "at", "n", "digest"])

    return run


def removable(docs: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """docs(doc_id, text_hash, text) to the spans to remove, with the digests of their sources: (doc_id, text_hash, at, n, digest)."""
    spans = repeated_spans(docs, window, gram)
    sources = spans.select(F.col("s_doc").alias("doc_id"), F.col("s_text").alias("text_hash"), F.col("s_at").alias("at"), "n").distinct()
    texts = with_places(docs.where("doc_id is not null and text is not null").select("doc_id", "text_hash", "text"), sources, "at, n").where("places is not null")
    read = texts.select("doc_id", "text_hash", "text", "places").mapInArrow(_digests(window), "doc_id long, text_hash long, at int, n int, digest binary").distinct()
    read = common.checkpointed(read.withColumnsRenamed({"doc_id": "s_doc", "text_hash": "s_text", "at": "s_at"}))
    return spans.join(read, SOURCE).select("doc_id", "text_hash", "at", "n", "digest").distinct()


def _kept(window: int, with_text: bool):
    """Texts with spans to remove to n_words, n_removed and the words that stay (their hash, or themselves).

    A span whose words have not the digest of its source stays."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            places = batch.column(batch.schema.get_field_index("places"))
            cut = np.append(0, np.cumsum(places.value_lengths().fill_null(0).to_numpy()))
            flat = places.flatten()
            first, count, wanted = flat.field("at").to_numpy(), flat.field("n").to_numpy(), flat.field("digest").to_pylist()
            n_words, n_removed, kept = [], [], []
            for lo, hi, data, offsets in tokens.chunks(batch.column(batch.schema.get_field_index("text"))):
                words = _words(data, offsets)
                mine = np.arange(cut[lo], cut[hi])
                start = words.first[np.repeat(np.arange(hi - lo), np.diff(cut[lo : hi + 1]))] + first[mine]
                if len(mine):
                    same = np.array([a == wanted[m] for a, m in zip(span_digests(words, start, count[mine] + (window - 1)), mine, strict=True)])
                    mine, start = mine[same], start[same]
                depth = np.zeros(len(words) + 1, np.int64)
                np.add.at(depth, start, 1)
                np.add.at(depth, start + count[mine] + (window - 1), -1)
                stays = np.cumsum(depth[:-1]) == 0
                before = np.append(0, np.cumsum(stays))
                alive = np.diff(before[words.first])
                n_words.append(np.diff(words.first))
                n_removed.append(n_words[-1] - alive)
                chosen = np.flatnonzero(stays)
                mark = np.zeros(len(data) + 1, np.int8)
                np.add.at(mark, words.starts[chosen], 1)
                np.add.at(mark, words.ends[chosen], -1)
                keep = np.cumsum(mark[:-1], dtype=np.int8).astype(bool)
                out = data.copy()
                last = np.zeros(len(chosen), bool)
                last[before[words.first[1:]][alive > 0] - 1] = True
                gaps = words.ends[chosen[~last]]
                keep[gaps] = True
                out[gaps] = 32
                where = np.append(0, np.cumsum(keep))[offsets]
                joined = out[keep].tobytes()
                for a, b in zip(where, where[1:], strict=False):
                    kept.append(joined[a:b].decode() if with_text else hashlib.sha256(joined[a:b]).hexdigest())
            both = [pa.array(np.concatenate(x) if x else np.zeros(0, np.int64), pa.int64()) for x in (n_words, n_removed)]
            carried = [i for i, c in enumerate(batch.schema.names) if c != "places"]
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in carried), *both, pa.array(kept, pa.string())], names=[*(batch.schema.names[i] for i in carried), "n_words", "n_removed", "kept"])

    return run


def deduplicated(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, with_text: bool = True) -> DataFrame:
    """docs(doc_id, text, ...) with n_words, n_removed and kept (the words that stay, or their sha256) added."""
    common.small_batches(docs.sparkSession)
    docs = docs.drop(*({"text_hash", "places", "n_words", "n_removed", "kept"} & set(docs.columns))).withColumn("text_hash", F.xxhash64("text"))
    places = removable(docs, window, gram)
    joined = with_places(docs, places, "at, n, digest").drop("text_hash")
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in joined.schema.fields if f.name != "places")
    return joined.mapInArrow(_kept(window, with_text), schema + ", n_words long, n_removed long, kept string")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = deduplicated(common.read(spark, sf_dir, "documents").select("doc_id", "text"), with_text=False)
    return out.select("doc_id", "n_words", "n_removed", F.col("kept").alias("kept_sha256"))


ORACLE = rf"""
with w as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') w from documents),
win as (select doc_id, i, md5(array_to_string(w[i : i + {WINDOW - 1}], ' ')) h from (select doc_id, w, unnest(range(1, len(w) - {WINDOW - 2})) i from w where len(w) >= {WINDOW})),
low as (select h, min(doc_id) low from win group by h having min(doc_id) < max(doc_id)),
gone as (select distinct doc_id, unnest(range(i, i + {WINDOW})) p from (select doc_id, i from win join low using (h) where low < doc_id)),
each as (select doc_id, unnest(w) word, generate_subscripts(w, 1) p from w),
left_ as (select e.doc_id, string_agg(word, ' ' order by p) kept, count(*) n from each e anti join gone g on e.doc_id = g.doc_id and e.p = g.p group by e.doc_id)
select w.doc_id, cast(len(w) as bigint) n_words, cast(len(w) - coalesce(n, 0) as bigint) n_removed, sha256(coalesce(kept, '')) kept_sha256
from w left join left_ using (doc_id)
"""
