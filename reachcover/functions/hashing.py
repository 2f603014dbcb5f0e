"""Hash coins: every random choice is a function of what it decides, so plans, retries and SQL engines agree.

Backend `md5` reads hexadecimal digits of md5('tag|seed|id|…'), which any SQL engine can do; backend `xx64` is Spark's
xxhash64 over longs, generated code in the JVM and numpy here.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 48
ONE = 1 << BITS
#: Fixed numbers for the tags under xx64.
TAGS = {"root": 1, "ic": 2, "lt": 3, "fic": 4, "flt": 5, "sub": 6, "part": 7, "tri": 8, "thr": 9, "all": 10}


def _md5(tag: str, seed: int, ids: tuple) -> Column:
    return F.md5(F.concat_ws("|", F.lit(tag), F.lit(str(seed)), *[i.cast("string") for i in ids]))


def _hex(text: Column, digits: int) -> Column:
    return F.conv(F.substring(text, 1, digits), 16, 10).cast("long")


def coin48(tag: str, seed: int, *ids: Column, backend: str = "md5") -> Column:
    """Uniform integer in [0, 2^48)."""
    if backend == "md5":
        return _hex(_md5(tag, seed, ids), 12)
    return F.shiftrightunsigned(F.xxhash64(F.lit(TAGS[tag]).cast("long"), F.lit(seed).cast("long"), *[i.cast("long") for i in ids]), 16)


def root_index(seed: int, rr: Column, n: int, backend: str = "md5") -> Column:
    """Index in [0, n) from 60 bits."""
    if backend == "md5":
        return _hex(_md5("root", seed, (rr,)), 15) % n
    return F.shiftrightunsigned(F.xxhash64(F.lit(TAGS["root"]).cast("long"), F.lit(seed).cast("long"), rr.cast("long")), 4) % n


_P1, _P2, _P3, _P4, _P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def _turn(x: np.ndarray, by: int) -> np.ndarray:
    return (x << np.uint64(by)) | (x >> np.uint64(64 - by))


def xx64(*columns) -> np.ndarray:
    """xxHash64 of rows of longs, chained as Spark's xxhash64 with its default seed; unsigned."""
    size = max((len(c) for c in columns if isinstance(c, np.ndarray)), default=1)
    h = np.full(size, 42, np.uint64)
    for c in columns:
        v = np.broadcast_to(np.asarray(c, np.int64), size).view(np.uint64) if isinstance(c, np.ndarray) else np.uint64(c & 0xFFFFFFFFFFFFFFFF)
        with np.errstate(over="ignore"):
            x = h + _P5 + np.uint64(8)
            x ^= _turn(np.asarray(v * _P2, np.uint64), 31) * _P1
            x = _turn(x, 27) * _P1 + _P4
            x = (x ^ (x >> np.uint64(33))) * _P2
            x = (x ^ (x >> np.uint64(29))) * _P3
            h = x ^ (x >> np.uint64(32))
    return h


def coins(tag: str, seed: int, *ids: np.ndarray, backend: str = "md5") -> np.ndarray:
    """coin48 in numpy."""
    if backend == "xx64":
        return (xx64(TAGS[tag], seed, *[np.asarray(i, np.int64) for i in ids]) >> np.uint64(16)).astype(np.int64)
    head, ids = f"{tag}|{seed}|".encode(), [np.asarray(i) for i in ids]
    longs = [i.astype(np.int64, copy=False) for i in ids if i.dtype.kind in "iu"]
    if len(longs) == len(ids) and all((i >= 0).all() for i in longs) and len(head) + sum(len(str(i.max(initial=0))) + 1 for i in longs) - 1 <= MD5_BYTES:
        parts = [_md5_first(*_messages(head, [i[k : k + MD5_ROWS] for i in longs])) for k in range(0, len(ids[0]), MD5_ROWS)]
        return np.concatenate(parts or [np.zeros(0, np.int64)])
    rows = zip(*[i.tolist() for i in ids])
    return np.fromiter((int(hashlib.md5(head + "|".join(map(str, r)).encode()).hexdigest()[:12], 16) for r in rows), np.int64, len(ids[0]))


#: Bytes of a message that is one block of MD5, and messages that are hashed at once, so that their words stay in a core's cache.
MD5_BYTES, MD5_ROWS = 55, 8192
_MD5_ADD = [np.uint32(int(abs(math.sin(i + 1)) * 2**32)) for i in range(64)]
_MD5_TURN = [(7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)]
_MD5_WORD = [(1, 0), (5, 1), (3, 5), (7, 0)]
_MD5_START = [np.uint32(x) for x in (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)]


def _messages(head: bytes, ids: list[np.ndarray]) -> tuple[np.ndarray, int]:
    """Blocks of the messages head + 'id|id|…' as 16 rows of words, and how many of these hold text."""
    n = len(ids[0])
    text, row, at = np.zeros((n, 64), np.uint8), np.arange(n), np.full(n, len(head))
    text[:, : len(head)] = np.frombuffer(head, np.uint8)
    flat, base = text.ravel(), row * 64
    for f, v in enumerate(ids):
        if f:
            flat[base + at] = ord("|")
            at += 1
        size = 1 + np.searchsorted(10 ** np.arange(1, 19), v, "right")
        at += size
        short, last, left = int(size.min(initial=1)), base + at - 1, v
        for d in range(int(size.max(initial=1))):
            left, digit = np.divmod(left, 10)
            if d < short:
                flat[last - d] = 48 + digit
            else:
                own = size > d
                flat[last[own] - d] = 48 + digit[own]
    flat[base + at] = 0x80
    text[:, 56:58] = (8 * at).astype("<u2")[:, None].view(np.uint8)
    return np.ascontiguousarray(text.view("<u4").T), int(at.max(initial=0)) // 4 + 1


def _md5_first(words: np.ndarray, used: int) -> np.ndarray:
    """The first 48 bits of MD5 of one-block messages."""
    n = words.shape[1]
    a, b, c, d = (np.full(n, x) for x in _MD5_START)
    f, g = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i in range(64):
        kind = i // 16
        if kind == 0:
            np.bitwise_xor(c, d, out=f)
            f &= b
            f ^= d
        elif kind == 1:
            np.bitwise_xor(b, c, out=f)
            f &= d
            f ^= c
        elif kind == 2:
            np.bitwise_xor(b, c, out=f)
            f ^= d
        else:
            np.invert(d, out=f)
            f |= b
            f ^= c
        f += a
        f += _MD5_ADD[i]
        k = (_MD5_WORD[kind][0] * i + _MD5_WORD[kind][1]) % 16
        if k < used or k == 14:  # other words are zero
            f += words[k]
        by = _MD5_TURN[kind][i % 4]
        np.right_shift(f, np.uint32(32 - by), out=g)
        f <<= np.uint32(by)
        f |= g
        f += b
        a, b, c, d, f = d, f, b, c, a
    a += _MD5_START[0]
    b += _MD5_START[1]
    return (a.byteswap().astype(np.int64) << 16) | (b.byteswap() >> np.uint32(16)).astype(np.int64)


def roots(seed: int, rr: np.ndarray, n: int, backend: str = "md5") -> np.ndarray:
    if backend == "xx64":
        return ((xx64(TAGS["root"], seed, np.asarray(rr, np.int64)) >> np.uint64(4)) % np.uint64(n)).astype(np.int64)
    return np.fromiter((int(hashlib.md5(f"root|{seed}|{r}".encode()).hexdigest()[:15], 16) % n for r in rr.tolist()), np.int64, len(rr))
