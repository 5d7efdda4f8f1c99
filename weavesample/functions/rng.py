"""Addressed random draws: a draw is a function of (seed, stream, k), so retries and other engines repeat it.

Streams: ``w`` the running product, ``s`` the gap, ``j`` the slot, ``d`` deletions and merges, ``r`` one draw per row.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 1 << 52


def _col(k: Column | str) -> Column:
    return F.col(k) if isinstance(k, str) else k


def digits(seed: int, stream: str, k: Column | str) -> Column:
    """52 random bits as a long: the first 13 hex digits of the address's md5."""
    address = F.concat(F.lit(f"{seed}:{stream}:"), _col(k).cast("string"))
    return F.conv(F.substring(F.md5(address), 1, 13), 16, 10).cast("long")


def uniform(seed: int, stream: str, k: Column | str) -> Column:
    """A uniform number strictly between 0 and 1."""
    return (digits(seed, stream, k) + F.lit(0.5)) / F.lit(float(BITS))


def slot(seed: int, n: int, k: Column | str) -> Column:
    return (digits(seed, "j", k) % n).cast("int")


def sql_digits(seed: int, stream: str, k: str) -> str:
    return f"('0x' || substr(md5('{seed}:{stream}:' || ({k})::varchar), 1, 13))::bigint"


def sql_uniform(seed: int, stream: str, k: str) -> str:
    return f"(({sql_digits(seed, stream, k)} + 0.5) / {float(BITS)!r})"


def sql_slot(seed: int, n: int, k: str) -> str:
    return f"({sql_digits(seed, 'j', k)} % {n})::int"


def py_digits(seed: int, stream: str, k: int) -> int:
    return int(hashlib.md5(f"{seed}:{stream}:{k}".encode()).hexdigest()[:13], 16)


def py_uniform(seed: int, stream: str, k: int) -> float:
    return (py_digits(seed, stream, k) + 0.5) / BITS


def py_slot(seed: int, n: int, k: int) -> int:
    return py_digits(seed, "j", k) % n
