"""Exact Jaccard join of word shingles by partitioned signatures, and its connected components.

Equal sets are first collapsed to the smallest id. Sets fall into size bands so wide that partners are at most one
band apart. For each band the universe of shingles is cut by a hash into segments, and two sets that link differ in at
most H shingles. Segments are of two kinds, and any allocation of them is exact:

* exact segments: two sets that differ in few of them have one in common among the first few of each, in any fixed
  order. Rare content comes first, segments of frequent shingles only after it, empty segments last.
* segments with their one-deletion neighbourhoods: the segment and the segment without each element are filed. Two sets
  that do not meet there differ by two shingles at least, so each such segment spares two exact ones.

How many segments of a band get neighbourhoods is allocated by cost, in bytes: each choice is tried while sets are made,
and its signatures, and the sets that share one, are counted. Beyond ``TRIED`` bands no choice is tried: there, segments
hold two shingles or more, and a neighbourhood files at least three signatures to spare two.

Signatures are packed by the thousand into binary cells, so a shuffled row carries many. A signature that many texts
of one task share leaves only its smallest id for other tasks; the rest is a star around it. Within a cell, few
owners give all their pairs, many give a star. All candidates are verified, first by bitmaps and then on whole sets.
The owners around a star's centre are a group: if a group is not one component after the stars are verified, its
stray members are compared with all members, block by block, so no link between components is lost, and no list of
pairs is built.

Nulls: a null or blank text has no shingles and links with nothing; its component is its own id. A document without
id has no component. Rows that share an id are one node, repeated rows count once, and ties go to the smallest id. A very
long text is one set like any other. An empty table gives no rows; other columns are not read, whatever their names.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavesample.llm import common, tokens

SHINGLE = 5
#: Two sets link when 100 * intersection >= 75 * union; the bounds below follow from it (fixed).
#: Frequent shingles that are known to all tasks at most; they only order segments.
HOT_SHINGLES, HOT_SHARE = 20_000, 100
#: Signatures per cell, signatures that a task gathers before it packs them.
CELL_SIGNATURES, PACK = 1_000_000, 800_000
#: Runs of equal signatures up to this size give all pairs; in a task, runs from MANY on leave one owner.
FEW, MANY = 8, 32
#: Sets per verification cell, sets of one side of a block, candidates around one centre before they are split.
CELL_SETS, BLOCK, AROUND = 2_000, 4_096, 256
SMALL_PLACES = 48 << 20

_C = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5)]


def bands(most: int = 1 << 40) -> np.ndarray:
    """Lower bounds of bands: a set links with sets of its own band and the two beside it only. A band is wide enough
    that half of its sets have no partner in the next one, and file no signatures for it."""
    low = [1, 2]
    while low[-1] < most:
        low.append(max(low[-1] + 1, 16 * (low[-1] - 1) // 9 + 1))
    return np.array(low, np.int64)


LOW = bands()
FAR = 2 * (LOW[1:] - 1) // 7
#: Bytes of a packed signature, and of a pair of candidates beside its bitmaps, about.
SIGNATURE_BYTES, PAIR_BYTES = 9, 120
#: Bands of small sets (fewer than 25 shingles) for which neighbourhoods are tried.
TRIED = 7


def segments(deletion: np.ndarray) -> np.ndarray:
    """Segments per band, of which the first ``deletion`` have neighbourhoods."""
    exact = np.maximum(FAR - 2 * deletion + 1, 0)
    return np.where(deletion > 0, deletion + exact, np.maximum(FAR + 1, (LOW[:-1] + 1) // 2))


def choices(tried: int = TRIED) -> list[np.ndarray]:
    """The allocations that are tried: 0, 1, 2, ... neighbourhoods in each of the first bands, as far as they are of use."""
    most = (FAR + 1) // 2 * (np.arange(len(FAR)) < tried)
    return [np.minimum(most, d) for d in range(int(most.max()) + 1)]


def trial(row: np.ndarray, grams: np.ndarray, rows: int) -> list[tuple[int, int, int, int]]:
    """(band, neighbourhoods, signatures, sets that share one with a set before them) of the small sets of a chunk."""
    n = np.bincount(row, minlength=rows)
    mine = n[row] < LOW[TRIED]
    row, grams = row[mine], grams[mine]
    out = []
    for near in choices() if len(row) else []:
        of, sig, lower = signatures(row, grams, rows, np.zeros(0, np.uint64), near)
        band = np.searchsorted(LOW, n[of], "right") - 1 + lower
        order = np.lexsort((of, sig))
        again = np.zeros(len(sig), bool)
        again[order[1:]] = (sig[order][1:] == sig[order][:-1]) & (of[order][1:] != of[order][:-1])
        filed, shared = np.bincount(band, minlength=TRIED + 1), np.bincount(band, again, TRIED + 1)
        # A band that has fewer of use was counted with an earlier choice.
        out += [(b, int(near[b]), int(filed[b]), int(shared[b])) for b in range(TRIED) if filed[b] and near[b] == near.max()]
    return out


def allocation(trials: list[tuple[int, int, int, int]]) -> np.ndarray:
    """The neighbourhoods of each band that cost least, from (band, neighbourhoods, signatures, shared) over all sets."""
    out, best = np.zeros(len(FAR), np.int64), {}
    for band, near, filed, shared in sorted(trials):
        bytes_ = filed * SIGNATURE_BYTES + shared * PAIR_BYTES
        if band < TRIED and bytes_ < best.get(band, math.inf):
            out[band], best[band] = near, bytes_
    return out


def shingle_sets(data: np.ndarray, offsets: np.ndarray, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(row, shingle hash), sorted, without repeats, of the rows of a chunk."""
    words = tokens.Words(data, offsets, tokens.SPACE, tokens.LOWER)
    grams, at = words.grams(size)
    row = np.searchsorted(words.first, at, "right") - 1
    counts = np.diff(words.first)
    short = np.flatnonzero((counts > 0) & (counts < size))
    if len(short):
        row = np.concatenate([row, short])
        grams = np.concatenate([grams, words.spans(words.first[short], counts[short])])
    order = np.lexsort((grams, row))
    row, grams = row[order], grams[order]
    new = np.ones(len(row), bool)
    new[1:] = (row[1:] != row[:-1]) | (grams[1:] != grams[:-1])
    return row[new], grams[new]


def bitmap(grams: np.ndarray) -> bytes:
    """A power of two of bits, two per shingle at least, with the bit of each shingle set."""
    bits = 1 << max(6, int(2 * len(grams) - 1).bit_length())
    out = np.zeros(bits, np.uint8)
    out[(grams & np.uint64(bits - 1)).astype(np.int64)] = 1
    return np.packbits(out, bitorder="little").tobytes()


def _may_link(a: np.ndarray, n: int, b: np.ndarray, m: int) -> bool:
    """False only where sets of n and m shingles with these bitmaps (as 64-bit words) differ in too many shingles."""
    if not n or not m or 3 * max(n, m) > 4 * min(n, m):
        return False
    while len(a) > len(b):
        a = a[: len(a) // 2] | a[len(a) // 2 :]
    while len(b) > len(a):
        b = b[: len(b) // 2] | b[len(b) // 2 :]
    return int(np.bitwise_count(a ^ b).sum()) <= (n + m) // 7


def _totals(row: np.ndarray, values: np.ndarray, rows: int) -> np.ndarray:
    out = np.zeros(rows, np.uint64)
    np.add.at(out, row, values)
    return out


def _set_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (doc_id, text_hash, n, set_a, set_b, bits, hot, trials); the first row of a batch carries shingles frequent in
    stretches of it, and what the choices of allocation would file."""
    for batch in batches:
        n, a, b, bits, seen, since, rows, hot, tried = [], [], [], [], [], 0, 0, {}, {}

        def flush() -> None:
            nonlocal seen, since, rows
            if seen:
                values, counts = np.unique(np.concatenate(seen), return_counts=True)
                for v, c in zip(*(x[counts >= max(8, rows // HOT_SHARE)] for x in (values, counts)), strict=True):
                    hot[int(v)] = hot.get(int(v), 0) + int(c)
            seen, since, rows = [], 0, 0

        for lo, hi, data, offsets in tokens.chunks(batch.column(batch.schema.get_field_index("text"))):
            row, grams = shingle_sets(data, offsets)
            n.append(np.bincount(row, minlength=hi - lo))
            a.append(_totals(row, tokens.mix(grams ^ _C[0]), hi - lo))
            b.append(_totals(row, tokens.mix(grams ^ _C[1]), hi - lo))
            for band, near, filed, shared in trial(row, grams, hi - lo):
                have = tried.get((band, near), (0, 0))
                tried[band, near] = (have[0] + filed, have[1] + shared)
            cut = np.searchsorted(row, np.arange(hi - lo + 1))
            bits += [bitmap(grams[x:y]) if y > x else None for x, y in zip(cut, cut[1:], strict=False)]
            seen.append(grams)
            since, rows = since + len(grams), rows + hi - lo
            if since > 1_000_000:
                flush()
        flush()
        if batch.num_rows:
            top = sorted(hot.items(), key=lambda x: (-x[1], x[0]))[:HOT_SHINGLES]
            lists = [[{"s": s - (1 << 64) if s >> 63 else s, "c": c} for s, c in top]] + [None] * (batch.num_rows - 1)
            trials = [[{"band": b_, "near": d, "filed": f, "shared": g} for (b_, d), (f, g) in sorted(tried.items())]] + [None] * (batch.num_rows - 1)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(batch.schema.get_field_index("text_hash")), pa.array(np.concatenate(n), pa.int64()), pa.array(np.concatenate(a).view(np.int64)), pa.array(np.concatenate(b).view(np.int64)), pa.array(bits, pa.binary()), pa.array(lists, pa.list_(pa.struct([("s", pa.int64()), ("c", pa.int64())]))), pa.array(trials, pa.list_(pa.struct([(x, pa.int64()) for x in ("band", "near", "filed", "shared")])))],
                names=["doc_id", "text_hash", "n", "set_a", "set_b", "bits", "hot", "trials"],
            )


def signatures(row: np.ndarray, grams: np.ndarray, rows: int, hot: np.ndarray, deletion: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, signature, is the set of the lower of two bands) for sorted sets of a chunk."""
    n = np.bincount(row, minlength=rows)
    frequent = np.zeros(len(grams), bool)
    if len(hot):
        at = np.searchsorted(hot, grams)
        at[at == len(hot)] = 0
        frequent = hot[at] == grams
    scrambled, pieces = tokens.mix(grams ^ _C[2]), segments(deletion)
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    for lower in (False, True):
        band = np.searchsorted(LOW, np.maximum(n, 1), "right") - 1 + lower
        most = 4 * n // 3 if lower else np.minimum(LOW[band + 1] - 1, 4 * n // 3)
        far = (n + most) // 7
        own = np.flatnonzero((n > 0) & (far > 0) & ((most >= LOW[band]) if lower else True))
        if not len(own):
            continue
        tag = tokens.mix(band.astype(np.uint64) + _C[3])[own]
        place = np.full(rows, -1)
        place[own] = np.arange(len(own))
        mine = place[row] >= 0
        r, s, cold = place[row[mine]], scrambled[mine], ~frequent[mine]
        m, near = pieces[band[own]], deletion[band[own]]
        start = np.cumsum(m) - m
        which = ((tokens.mix(s ^ tag[r]) >> np.uint64(20)) % m.astype(np.uint64)[r]).astype(np.int64)
        key, total = start[r] + which, int(m.sum())
        sums = _totals(key, s, total)
        count = np.bincount(key, minlength=total)
        of = np.repeat(np.arange(len(own)), m)
        i = np.arange(total) - start[of]
        base = sums + i.astype(np.uint64) * _C[1] + tag[of]
        sig = tokens.mix(base + count.astype(np.uint64) * _C[0])
        # Neighbourhoods: the segment as it is, and without each of its elements.
        with_near = i < near[of]
        if with_near.any():
            out.append((own[of[with_near]], sig[with_near], np.full(int(with_near.sum()), lower)))
            less = np.flatnonzero(which < near[r])
            k = key[less]
            out.append((own[r[less]], tokens.mix(base[k] - s[less] + (count[k] - 1).astype(np.uint64) * _C[0]), np.full(len(less), lower)))
        # Exact segments: as many as two sets may differ in beside the neighbourhoods, and one.
        exact = np.flatnonzero(~with_near)
        rare = np.bincount(key, cold, total) > 0
        order = exact[np.lexsort((sig[exact], np.where(count == 0, 2, np.where(rare, 0, 1))[exact], of[exact]))]
        held = m - near
        rank = np.arange(len(order)) - (np.cumsum(held) - held)[of[order]]
        first = order[rank <= (far[own] - 2 * near)[of[order]]]
        out.append((own[of[first]], sig[first], np.full(len(first), lower)))
    if not out:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, bool)
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def _runs(sig: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and length of runs of equal values in a sorted array."""
    if not len(sig):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    start = np.append(0, np.flatnonzero(sig[1:] != sig[:-1]) + 1)
    return start, np.diff(np.append(start, len(sig)))


#: Why two owners are candidates: both stand in a short run, in a star of a cell, or in a star within a task.
SHORT, CELL, TASK = 0, 1, 2


def _star(doc: np.ndarray, start: np.ndarray, length: np.ndarray, kind: int) -> np.ndarray:
    """Edges (centre, other, kind) of runs; the centre is the smallest id. Owners must be sorted within runs."""
    of = np.repeat(start, length)
    at = of + np.arange(len(of)) - np.repeat(np.cumsum(length) - length, length)
    edges = np.stack([doc[of], doc[at], np.full(len(of), kind, np.int64)], 1)
    return edges[edges[:, 0] != edges[:, 1]]


def _distinct(edges: list[np.ndarray]) -> np.ndarray:
    edges = np.concatenate([np.zeros((0, 3), np.int64), *edges])
    edges = edges[np.lexsort((edges[:, 2], edges[:, 1], edges[:, 0]))]
    keep = np.ones(len(edges), bool)
    keep[1:] = (edges[1:] != edges[:-1]).any(1)
    return edges[keep]


def _pack(sig: np.ndarray, doc: np.ndarray, size: np.ndarray, cells: int, many_from: int) -> Iterator[tuple[int, bytes]]:
    """Cell and bytes: signatures with owners, and stars of signatures that many owners here share."""
    cell = ((sig >> np.uint64(40)) % np.uint64(cells)).astype(np.int64)
    short = sig & np.uint64((1 << 40) - 1)
    order = np.lexsort((doc, sig))
    start, length = _runs(sig[order])
    many = length >= many_from
    edges = _distinct([_star(doc[order], start[many], length[many], TASK)])
    drop, stands = np.zeros(len(sig), bool), np.zeros(len(sig), bool)
    of = np.repeat(np.where(many, start, -1), length)
    drop[order] = (of >= 0) & (np.arange(len(sig)) != of)
    stands[order] = of >= 0
    # Stars need no meeting place: they are spread evenly.
    spread = (tokens.mix(edges[:, 1].astype(np.uint64)) % np.uint64(cells)).astype(np.int64)
    doc, size, cell, short, stands = (x[~drop] for x in (doc, size, cell, short, stands))
    order = np.argsort(cell, kind="stable")
    cut = np.searchsorted(cell[order], np.arange(cells + 1))
    edge_order = np.argsort(spread, kind="stable")
    edge_cut = np.searchsorted(spread[edge_order], np.arange(cells + 1))
    for c in range(cells):
        mine, star = order[cut[c] : cut[c + 1]], edges[edge_order[edge_cut[c] : edge_cut[c + 1]], :2]
        if len(mine) or len(star):
            who, first, which = np.unique(doc[mine], return_index=True, return_inverse=True)
            s = short[mine]
            head = np.array([len(who), len(mine), len(star)], np.int64)
            parts = [head, who, size[mine][first].astype(np.int32), (which | stands[mine].astype(np.int64) << 31).astype(np.uint32), (s & np.uint64(0xFFFFFFFF)).astype(np.uint32), (s >> np.uint64(32)).astype(np.uint8), star.astype(np.int64)]
            yield c, b"".join(np.ascontiguousarray(x).tobytes() for x in parts)


def _unpack(blob: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Signatures, owners, sizes, whether the owner stands for many of its task, and the task's stars."""
    w, k, e = (int(x) for x in np.frombuffer(blob, np.int64, 3))
    at = 24
    out = []
    for kind, n in ((np.int64, w), (np.int32, w), (np.uint32, k), (np.uint32, k), (np.uint8, k), (np.int64, 2 * e)):
        out.append(np.frombuffer(blob, kind, n, at))
        at += n * np.dtype(kind).itemsize
    who, size, which, low, high, star = out
    owner = which & np.uint32(0x7FFFFFFF)
    return low.astype(np.uint64) | high.astype(np.uint64) << np.uint64(32), who[owner], size[owner].astype(np.int64), which >> np.uint32(31), star.reshape(-1, 2)


def _packed(hot: np.ndarray, deletion: np.ndarray, cells: int, many: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        have: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        count = 0

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal have, count
            if have:
                sig, doc, size = (np.concatenate(x) for x in zip(*have, strict=True))
                rows = list(_pack(sig, doc, size, cells, many))
                for lo in range(0, len(rows), 64):
                    part = rows[lo : lo + 64]
                    yield pa.RecordBatch.from_arrays([pa.array([c for c, _ in part], pa.int32()), pa.array([x for _, x in part], pa.binary())], names=["cell", "blob"])
            have, count = [], 0

        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            for lo, hi, data, offsets in tokens.chunks(batch.column(1)):
                row, grams = shingle_sets(data, offsets)
                n = np.bincount(row, minlength=hi - lo)
                r, sig, lower = signatures(row, grams, hi - lo, hot, deletion)
                # Twice the size, plus one for the lower of two bands; sizes beyond 30 bits take part as their bound.
                have.append((sig, ids[lo + r], np.minimum(n[r], (1 << 30) - 1) * 2 + lower))
                count += len(sig)
                if count >= PACK:
                    yield from flush()
        yield from flush()

    return run


def _meet(few_to: int):
    def run(table: pa.Table) -> pa.Table:
        """Candidate edges (a, b, kind) of one cell."""
        parts = [_unpack(x.as_py()) for x in table.column("blob")]
        sig, doc, size, stands = (np.concatenate([p[i] for p in parts]) for i in range(4))
        edges = [np.hstack([p[4], np.full((len(p[4]), 1), TASK)]) for p in parts]
        del parts
        order = np.lexsort((doc, sig))
        sig, doc, size, stands = sig[order], doc[order], size[order], stands[order]
        start, length = _runs(sig)
        if len(start):
            large = (length > few_to) | (length > 1) & (np.maximum.reduceat(stands, start) > 0)
            few = np.repeat(~large, length)
            edges.append(_star(doc, start[large], length[large], CELL))
            for gap in range(1, min(few_to, len(sig))):
                i = np.flatnonzero((sig[gap:] == sig[:-gap]) & few[gap:])
                j = i + gap
                ok = (doc[i] != doc[j]) & ~((size[i] & size[j] & 1) == 1) & (3 * np.maximum(size[i] >> 1, size[j] >> 1) <= 4 * np.minimum(size[i] >> 1, size[j] >> 1))
                i, j = i[ok], j[ok]
                edges.append(np.stack([np.minimum(doc[i], doc[j]), np.maximum(doc[i], doc[j]), np.full(len(i), SHORT)], 1))
        out = _distinct(edges)
        return pa.table([pa.array(out[:, 0]), pa.array(out[:, 1]), pa.array(out[:, 2])], names=["a", "b", "kind"])

    return run


def candidates(docs: DataFrame, hot: np.ndarray, deletion: np.ndarray, cells: int, few: int = FEW, many: int = MANY) -> DataFrame:
    """Candidate edges (a, b, in_cell, in_task) between docs(doc_id, text); the flags tell stars."""
    packed = docs.select("doc_id", "text").mapInArrow(_packed(hot, deletion, cells, many), "cell int, blob binary")
    met = packed.groupBy("cell").applyInArrow(_meet(few), "a long, b long, kind long")
    return common.checkpointed(met.groupBy("a", "b").agg(F.bool_or(F.col("kind") == CELL).alias("in_cell"), F.bool_or(F.col("kind") == TASK).alias("in_task")))


def star_groups(edges: DataFrame) -> DataFrame:
    """(family, doc_id): around each centre, all owners of its frequent signatures.

    A centre of a cell gathers the owners that met it there, and those for whom they stand in their tasks.
    """
    cell = edges.where("in_cell").select(F.col("a").alias("family"), F.col("b").alias("doc_id"))
    cell = cell.union(cell.select("family", "family")).distinct()
    task = edges.where("in_task").select(F.col("a").alias("doc_id"), F.col("b").alias("other"))
    beyond = cell.join(task, "doc_id").select("family", F.col("other").alias("doc_id"))
    alone = task.select(F.col("doc_id").alias("family"), F.col("other").alias("doc_id"))
    return common.checkpointed(cell.union(beyond).union(alone).union(alone.select("family", "family")).distinct())


def _sets_at(docs: DataFrame, places: DataFrame, fields: list[str]) -> DataFrame:
    """For every row of places(doc_id, <fields>) the set of the document: rows (<fields>, doc_id, items)."""
    lists = places.groupBy("doc_id").agg(F.collect_list(F.struct(*fields)).alias("places"))
    small = places.count() * (16 + 8 * len(fields)) <= SMALL_PLACES
    joined = docs.select("doc_id", "text").join(F.broadcast(lists) if small else lists, "doc_id").select("doc_id", "text", "places")
    kinds = [places.schema[f].dataType.simpleString() for f in fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cut, flat = batch.column(2).offsets.to_numpy(), batch.column(2).values
            for lo, hi, data, offsets in tokens.chunks(batch.column(1)):
                row, grams = shingle_sets(data, offsets)
                at = np.searchsorted(row, np.arange(hi - lo + 1))
                for r in range(hi - lo):
                    items, a, b = grams[at[r] : at[r + 1]].tobytes(), cut[lo + r], cut[lo + r + 1]
                    for c in range(a, b, 256):
                        some = flat.slice(c, min(256, b - c))
                        yield pa.RecordBatch.from_arrays([*(some.field(f) for f in fields), pa.array([batch.column(0)[lo + r].as_py()] * len(some), pa.int64()), pa.array([items] * len(some), pa.binary())], names=[*fields, "doc_id", "items"])

    return joined.mapInArrow(run, ", ".join(f"{f} {k}" for f, k in zip(fields, kinds, strict=True)) + ", doc_id long, items binary")


def _similar(a: np.ndarray, b: np.ndarray) -> bool:
    if not len(a) or 3 * max(len(a), len(b)) > 4 * min(len(a), len(b)):
        return False
    at = np.searchsorted(a, b)
    at[at == len(a)] = 0
    same = int((a[at] == b).sum())
    return 100 * same >= 75 * (len(a) + len(b) - same)


def _stars(test):
    """For cells of rows (a, doc_id, n, items): the pairs of a centre's row (doc_id = a) and another that pass the test."""

    def run(table: pa.Table) -> pa.Table:
        centre, doc, n = (table.column(c).to_numpy() for c in ("a", "doc_id", "n"))
        blobs = table.column("items")
        at = lambda i: (np.frombuffer(blobs[int(i)].as_py(), np.uint64), int(n[i]))
        links = set()
        order = np.argsort(centre, kind="stable")
        start, length = _runs(centre[order])
        for s, count in zip(start, length, strict=True):
            mine = order[s : s + count]
            own = [at(i) for i in mine[doc[mine] == centre[mine]]]
            for i in mine[doc[mine] != centre[mine]]:
                other = at(i)
                if any(test(*x, *other) for x in own):
                    links.add((int(centre[i]), int(doc[i])))
        return pa.table([pa.array([x for x, _ in sorted(links)], pa.int64()), pa.array([x for _, x in sorted(links)], pa.int64())], names=["a", "b"])

    return run


def _dealt(edges: DataFrame) -> DataFrame:
    """Places (doc_id, cell, a) of edges(a, b): cells by the centre a; a large centre is split."""
    degree = common.checkpointed(edges.groupBy("a").agg((F.floor((F.count("*") - 1) / AROUND) + 1).alias("parts")))
    cells = max(1, -(-edges.count() * 3 // 2 // CELL_SETS))
    dealt = edges.join(degree, "a").withColumn("cell", F.pmod(F.xxhash64("a", F.pmod(F.xxhash64("b"), "parts")), F.lit(cells)).cast("int"))
    return common.checkpointed(dealt.select(F.col("b").alias("doc_id"), "cell", "a").union(dealt.select("a", "cell", "a").distinct()))


def verified(docs: DataFrame, bitmaps: DataFrame, edges: DataFrame) -> DataFrame:
    """The edges (a, b) whose sets link. Bitmaps(doc_id, n, bits) rule most of them out; the rest is compared whole."""
    rows = _dealt(edges).join(bitmaps.withColumnRenamed("bits", "items"), "doc_id").select("cell", "a", "doc_id", "n", "items")
    rest = common.checkpointed(rows.groupBy("cell").applyInArrow(_stars(_may_link), "a long, b long").distinct())
    sets = _sets_at(docs, _dealt(rest), ["cell", "a"]).withColumn("n", F.octet_length("items") / 8)
    return common.checkpointed(sets.groupBy("cell").applyInArrow(_stars(lambda x, n, y, m: _similar(x, y)), "a long, b long").distinct())


def _verify_block(table: pa.Table) -> pa.Table:
    """A spanning forest of the links between the two sides of one block."""
    doc, side = table.column("doc_id").to_numpy(), table.column("side").to_numpy()
    sets = [np.frombuffer(x.as_py(), np.uint64) for x in table.column("items")]
    root = {int(d): int(d) for d in doc}

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    values, counts = np.unique(np.concatenate(sets), return_counts=True)
    values = values[counts > 1]
    left, right = np.flatnonzero(side != 1), np.flatnonzero(side != 0)
    same = np.zeros((len(left), len(right)), np.float32)
    for lo in range(0, len(values), 512):
        part = values[lo : lo + 512]
        grid = np.zeros((len(doc), len(part)), np.float32)
        for k, s in enumerate(sets):
            x = s[np.searchsorted(s, part[0]) : np.searchsorted(s, part[-1], "right")]
            at = np.searchsorted(part, x)
            grid[k, at[part[np.minimum(at, len(part) - 1)] == x]] = 1
        same += grid[left] @ grid[right].T
    n = np.array([len(s) for s in sets], np.float32)
    i, j = np.nonzero(100 * same >= 75 * (n[left][:, None] + n[right][None, :] - same))
    links = []
    for x, y in zip(doc[left[i]], doc[right[j]], strict=True):
        a, b = find(int(x)), find(int(y))
        if a != b:
            root[max(a, b)] = min(a, b)
            links.append((min(int(x), int(y)), max(int(x), int(y))))
    return pa.table([pa.array([x for x, _ in links], pa.int64()), pa.array([x for _, x in links], pa.int64())], names=["a", "b"])


def _promising(table: pa.Table) -> pa.Table:
    """The rows of one block with a partner of another component on the other side whose bitmap does not rule it out."""
    doc, side, part, n = (table.column(c).to_numpy() for c in ("doc_id", "side", "part", "n"))
    bits = [np.frombuffer(x.as_py(), np.uint64) for x in table.column("bits")]
    width = np.array([len(x) for x in bits])
    flagged = np.zeros(len(doc), bool)

    def folded(rows: np.ndarray, to: int) -> np.ndarray:
        out = np.stack([bits[i] for i in rows])
        while out.shape[1] > to:
            out = out[:, : out.shape[1] // 2] | out[:, out.shape[1] // 2 :]
        return out

    for w in np.unique(width[side != 1]):
        left = np.flatnonzero((side != 1) & (width == w))
        for v in np.unique(width[(side != 0) & (width >= w // 2) & (width <= 2 * w)]):
            right = np.flatnonzero((side != 0) & (width == v))
            grid, other = folded(left, min(w, v)), folded(right, min(w, v))
            for i, row in zip(left, grid, strict=True):
                fits = (part[right] != part[i]) & (3 * np.maximum(n[right], n[i]) <= 4 * np.minimum(n[right], n[i]))
                near = right[fits]
                if len(near):
                    near = near[np.bitwise_count(other[fits] ^ row).sum(1) <= (n[near] + n[i]) // 7]
                    flagged[near] = True
                    flagged[i] |= len(near) > 0
    return table.select(["family", "bi", "bj", "side", "doc_id"]).filter(pa.array(flagged))


def _block_links(docs: DataFrame, bitmaps: DataFrame, groups: DataFrame, found: DataFrame, block: int) -> DataFrame:
    """Links across components inside groups(family, doc_id): strays against all members, in blocks.

    Bitmaps tell which rows of a block have any promising partner; only those send their whole sets.
    """
    at = groups.join(found.select(F.col("node").alias("doc_id"), "component"), "doc_id", "left")
    at = common.checkpointed(at.select("doc_id", "family", F.coalesce("component", "doc_id").alias("part")))
    sizes = at.groupBy("family", "part").count()
    top = sizes.groupBy("family").agg(F.max(F.struct("count", (-F.col("part")).alias("p"))).alias("x"), F.count("*").alias("parts"), F.sum("count").alias("members")).where("parts > 1")
    top = common.checkpointed(top.select("family", (-F.col("x.p")).alias("top"), (F.floor((F.col("members") - 1) / block) + 1).alias("blocks")))
    at = common.checkpointed(at.join(top, "family").select("doc_id", "family", "part", "blocks", (F.col("part") != F.col("top")).alias("stray"), F.pmod(F.xxhash64("doc_id"), "blocks").cast("int").alias("block")))
    strays, place, cell = at.where("stray"), ["doc_id", "family", "part"], ["family", "bi", "bj"]
    zero, later = F.lit(0), (F.col("blocks") - 1).cast("int")
    # In the block of its own, a stray stands on both sides.
    whole = at.where("blocks = 1").select(*place, zero.alias("bi"), zero.alias("bj"), F.when(F.col("stray"), 2).otherwise(1).alias("side"))
    mine = strays.where("blocks > 1").select(*place, F.col("block").alias("bi"), F.explode(F.sequence(zero, later)).alias("bj"), zero.alias("side")).where("bi <> bj")
    rows = common.checkpointed(strays.where("blocks > 1").select("family", F.col("block").alias("bi")).distinct())
    other = at.where("blocks > 1").join(rows, "family").select(*place, "bi", F.col("block").alias("bj"), F.when(F.col("stray") & (F.col("bi") == F.col("block")), 2).otherwise(1).alias("side"))
    seen = whole.unionByName(mine).unionByName(other).join(bitmaps, "doc_id").select(*cell, "side", "part", "doc_id", "n", "bits")
    rest = common.checkpointed(seen.groupBy(*cell).applyInArrow(_promising, "family long, bi int, bj int, side int, doc_id long").distinct())
    sets = _sets_at(docs, rest, [*cell, "side"])
    return common.checkpointed(sets.groupBy(*cell).applyInArrow(_verify_block, "a long, b long").distinct())


def joined(docs: DataFrame, few: int = FEW, many: int = MANY, block: int = BLOCK, deletion: np.ndarray | None = None) -> DataFrame:
    """docs(doc_id, text) to doc_id, n_shingles, component_id; one row per document.

    deletion: segments with neighbourhoods of each band, where they shall not be allocated by cost."""
    common.small_batches(docs.sparkSession)
    docs = docs.select("doc_id", "text", F.xxhash64("text").alias("text_hash"))
    sets = common.checkpointed(docs.mapInArrow(_set_rows, "doc_id long, text_hash long, n long, set_a long, set_b long, bits binary, hot array<struct<s:long,c:long>>, trials array<struct<band:long,near:long,filed:long,shared:long>>"))
    same = ["n", "set_a", "set_b"]
    known = sets.where("doc_id is not null and n > 0")
    first = common.checkpointed(known.groupBy(*same).agg(F.min("doc_id").alias("first")))
    total = first.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    copies = common.checkpointed(sets.select("doc_id", "text_hash", *same).join(first, same, "left"))
    hot = sets.where("hot is not null").select(F.explode("hot").alias("x")).groupBy("x.s").agg(F.sum("x.c").alias("c")).orderBy(F.desc("c"), "s").limit(HOT_SHINGLES).collect()
    if deletion is None:
        trials = sets.where("trials is not null").select(F.inline("trials")).groupBy("band", "near").agg(F.sum("filed"), F.sum("shared"))
        deletion = allocation([tuple(r) for r in trials.collect()])
    hot = np.sort(np.array([r.s for r in hot], np.int64).view(np.uint64))
    # Texts whose set a smaller id already has are left out; so are empty sets.
    spare = common.checkpointed(copies.where("doc_id is null or n = 0 or doc_id > first").select("doc_id", "text_hash").distinct())
    small = spare.count() * 24 <= SMALL_PLACES
    own = docs.where("doc_id is not null and text is not null").join(F.broadcast(spare) if small else spare, ["doc_id", "text_hash"], "left_anti").select("doc_id", "text")
    edges = candidates(own, hot, deletion, max(8, -(-total * 2 // 3 // CELL_SIGNATURES)), few, many)
    bitmaps = sets.where("n > 0").select("doc_id", "n", "bits")
    links = verified(own, bitmaps, edges.select("a", "b"))
    # An id that stands on several sets is one node.
    several = copies.where("first is not null").groupBy("doc_id").agg(F.min("first").alias("a"), F.max("first").alias("z")).where("a < z")
    twins = copies.join(several, "doc_id").where("first <> a").select("a", F.col("first").alias("b"))
    links = common.checkpointed(links.union(twins))
    found = common.checkpointed(common.components(links))
    more = _block_links(own, bitmaps, star_groups(edges), found, block)
    if more.limit(1).count():
        found = common.checkpointed(common.components(links.union(more)))
    out = copies.join(found.withColumnRenamed("node", "first"), "first", "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component", "first", "doc_id").alias("component_id"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return joined(common.read(spark, sf_dir, "documents"))


_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
ORACLE = rf"""
with recursive w as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\x20\x09-\x0D]+') w from documents),
sh as (select distinct doc_id, md5(array_to_string(w[i : i + 4], ' ')) h from (select doc_id, w, unnest(range(1, greatest(len(w) - 3, 2))) i from w where len(w) > 0)),
n as (select doc_id, count(*) n from sh group by doc_id),
pairs as materialized (select a.doc_id a, b.doc_id b, count(*) i from sh a join sh b using (h) where a.doc_id <> b.doc_id group by all),
links as materialized (select a, b from pairs join n x on x.doc_id = a join n y on y.doc_id = b where 100 * i >= 75 * (x.n + y.n - i)),
reach(a, b) as (select doc_id, doc_id from w union select r.a, l.b from reach r join links l on r.b = l.a)
select w.doc_id, cast(coalesce(n, 0) as bigint) n_shingles, c.component_id
from w left join n using (doc_id) join (select a doc_id, min(b) component_id from reach group by a) c using (doc_id)
"""
