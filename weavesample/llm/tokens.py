"""Byte-level word splitting and rolling hashes in numpy, shared by the operators that stream whole texts.

Texts stay in their Arrow buffers: a chunk of rows is one ``uint8`` array. Word hashes and hashes of word
sequences come from prefix sums in arithmetic modulo 2**64, so a hash of any stretch costs O(1). Equal
sequences always get equal hashes; where two hashes are kept, unequal ones collide with odds near 2**-100.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 1 << 20
_BASES = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93, 0xC2B2AE3D27D4EB4F)
_MASK = (1 << 64) - 1
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}

SPACE = np.ones(256, bool)
SPACE[[32, *range(9, 14)]] = False
ALNUM = np.zeros(256, bool)
ALNUM[48:58] = ALNUM[97:123] = ALNUM[128:] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
SAME = np.arange(256, dtype=np.uint8)


def powers(which: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2**64, at least n of each."""
    have = _powers.get(which)
    if have is None or len(have[0]) < n:
        size = max(n, CHUNK_BYTES + 1)
        base = _BASES[which]
        both = []
        for b in (base, pow(base, -1, 1 << 64)):
            steps = np.full(size, b, np.uint64)
            steps[0] = 1
            both.append(np.multiply.accumulate(steps))
        have = (both[0], both[1])
        if size <= 4 * CHUNK_BYTES:
            _powers[which] = have
    return have


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    h = h ^ (h >> np.uint64(30))
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


class Words:
    """The words of a chunk of rows: byte bounds, the first word of each row, and hashes."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, letters: np.ndarray, fold: np.ndarray):
        self.data = data if fold is SAME else fold[data]
        n = len(data)
        inside = letters[self.data]
        edges = offsets[(offsets > 0) & (offsets < n)]
        before = np.zeros(n, bool)
        before[1:] = inside[:-1]
        before[edges] = False
        after = np.zeros(n, bool)
        after[:-1] = inside[1:]
        after[edges - 1] = False
        self.starts = np.flatnonzero(inside & ~before)
        self.ends = np.flatnonzero(inside & ~after) + 1
        self.first = np.searchsorted(self.starts, offsets)
        self._sums: dict[int, np.ndarray] = {}
        self._hash: np.ndarray | None = None

    def __len__(self) -> int:
        return len(self.starts)

    @property
    def hashes(self) -> np.ndarray:
        if self._hash is None:
            up, down = powers(0, len(self.data) + 1)
            sums = np.zeros(len(self.data) + 1, np.uint64)
            np.cumsum((self.data.astype(np.uint64) + np.uint64(1)) * up[: len(self.data)], out=sums[1:])
            h = (sums[self.ends] - sums[self.starts]) * down[self.starts]
            self._hash = mix(h + (self.ends - self.starts).astype(np.uint64) * np.uint64(0xA24BAED4963EE407))
        return self._hash

    def spans(self, at: np.ndarray, size: np.ndarray | int, which: int = 1) -> np.ndarray:
        """Hashes of the word sequences that start at words ``at`` and have ``size`` words."""
        up, down = powers(which, len(self) + 1)
        if which not in self._sums:
            sums = np.zeros(len(self) + 1, np.uint64)
            np.cumsum(self.hashes * up[: len(self)], out=sums[1:])
            self._sums[which] = sums
        sums = self._sums[which]
        h = (sums[at + size] - sums[at]) * down[at]
        return mix(h + np.asarray(size).astype(np.uint64) * np.uint64(0x9FB21C651E98DF25))

    def grams(self, size: int, which: int = 1) -> tuple[np.ndarray, np.ndarray]:
        """Hash of every run of ``size`` words within a row, and the word where it starts."""
        counts = np.diff(self.first)
        ok = np.ones(len(self), bool)
        last = self.first[1:]
        for back in range(1, size):
            x = last - back
            ok[x[(x >= self.first[:-1]) & (counts > 0)]] = False
        at = np.flatnonzero(ok)
        return self.spans(at, size, which), at

    def word(self, i: int) -> bytes:
        return self.data[self.starts[i] : self.ends[i]].tobytes()


def column_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string column and the offsets of its rows; nulls are empty."""
    if pa.types.is_dictionary(column.type):
        column = column.dictionary_decode()
    column = column.fill_null("") if column.null_count else column
    wide = pa.types.is_large_string(column.type)
    offsets = np.frombuffer(column.buffers()[1], np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    buffer = column.buffers()[2]
    data = np.frombuffer(buffer, np.uint8) if buffer is not None and buffer.size else np.zeros(0, np.uint8)
    return data, offsets.astype(np.int64)


def chunks(column: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, last row, bytes, offsets) of stretches of rows of about ``limit`` bytes; a longer text is alone."""
    data, offsets = column_bytes(column)
    rows, lo = len(offsets) - 1, 0
    while lo < rows:
        hi = int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1
        hi = min(max(hi, lo + 1), rows)
        yield lo, hi, data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


def slide_min(values: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every ``width`` consecutive values."""
    out, have = values, 1
    while have < width:
        step = min(have, width - have)
        out = np.minimum(out[: len(out) - step], out[step:])
        have += step
    return out


_PLACE = 24


def anchors(grams: np.ndarray, width: int) -> np.ndarray:
    """For every window of ``width`` grams, the position of its smallest gram, the leftmost of equal ones.

    Grams are ordered by their upper 40 bits, so that the choice depends on the window's content alone.
    """
    count = len(grams) - width + 1
    if count <= 0:
        return np.zeros(0, np.int64)
    out, block = np.empty(count, np.int64), (1 << _PLACE) - width
    for lo in range(0, count, block):
        part = grams[lo : lo + block + width - 1]
        key = (part >> np.uint64(_PLACE) << np.uint64(_PLACE)) | np.arange(len(part), dtype=np.uint64)
        low = slide_min(key, width) & np.uint64((1 << _PLACE) - 1)
        out[lo : lo + len(low)] = low.astype(np.int64) + lo
    return out
