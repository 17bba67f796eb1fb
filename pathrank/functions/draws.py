"""Counter-based draws: a number from (seed, walk, tag, attempt), the same wherever and however often it is made.

`tag` is LENGTH, SOURCE, RESTART or the number of vertices already on the path. Two back
ends: md5 (the first 32 bits; any SQL engine can repeat it) and xxhash64 (63 bits, fast).
Retried tasks, other partitions and other engines draw the same numbers.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

LENGTH, SOURCE, RESTART = "L", "S", "R"
_CODES = {LENGTH: -1, SOURCE: -2, RESTART: -3}


def draw(backend: str, seed: int, walk: Column, tag, attempt) -> Column:
    """A non-negative BIGINT; `tag` is a constant above or a column of positions."""
    attempt = F.lit(attempt) if isinstance(attempt, int) else attempt
    if backend == "md5":
        tag = F.lit(tag) if isinstance(tag, str) else tag.cast("string")
        text = F.concat_ws("|", F.lit(str(seed)), walk.cast("string"), tag, attempt.cast("string"))
        return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("bigint")
    if backend == "xxhash64":
        tag = F.lit(_CODES[tag]) if isinstance(tag, str) else tag
        return F.shiftrightunsigned(F.xxhash64(F.lit(seed).cast("bigint"), walk.cast("bigint"), tag.cast("bigint"), attempt.cast("bigint")), 1)
    raise ValueError("backend is 'md5' or 'xxhash64'")


_P1, _P2, _P3, _P4, _P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def _rotated(x: np.ndarray, by: int) -> np.ndarray:
    return x << np.uint64(by) | x >> np.uint64(64 - by)


def _xx_long(x: np.ndarray, seed: np.ndarray) -> np.ndarray:
    h = seed + _P5 + np.uint64(8)
    h = h ^ _rotated(x * _P2, 31) * _P1
    h = _rotated(h, 27) * _P1 + _P4
    h = (h ^ h >> np.uint64(33)) * _P2
    h = (h ^ h >> np.uint64(29)) * _P3
    return h ^ h >> np.uint64(32)


def draws(backend: str, seed: int, walk: np.ndarray, tag, attempt: np.ndarray) -> np.ndarray:
    """`draw` for arrays: int64 of the same values."""
    n = len(walk)
    attempt = np.broadcast_to(attempt, n)
    if backend == "md5":
        tags = [tag] * n if isinstance(tag, str) else np.broadcast_to(tag, n).tolist()
        rows = zip(walk.tolist(), tags, attempt.tolist(), strict=True)
        return np.array([int(hashlib.md5(f"{seed}|{w}|{t}|{a}".encode()).hexdigest()[:8], 16) for w, t, a in rows], dtype=np.int64)
    if backend == "xxhash64":
        code = np.broadcast_to(_CODES[tag] if isinstance(tag, str) else tag, n)
        h = np.full(n, 42, dtype=np.uint64)
        for x in (np.full(n, seed, np.int64), walk, code, attempt):
            h = _xx_long(np.ascontiguousarray(x, dtype=np.int64).view(np.uint64), h)
        return (h >> np.uint64(1)).view(np.int64)
    raise ValueError("backend is 'md5' or 'xxhash64'")
