"""Counter-based random draws: every draw is a function of what it is for, so recomputed partitions repeat it.

Two generators give uniforms on [0, 1) from (kind, seed, iteration, doc, pos,
step).  'md5' can be followed in SQL elsewhere; 'mix64' is Spark's own 64-bit hash
in expressions, and the same few integer operations in numpy.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

# One number for every use of a draw, so that no two uses share a value.
KINDS = ("init", "mixdoc", "unidoc", "posdoc", "mixword", "uniword", "posword", "accdoc", "accword", "gibbs", "pick", "subset", "shuffle")
TWO52 = float(1 << 52)

# The five primes of the 64-bit XX hash.
PRIME64 = (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5)
#: Draws of a token in one phase of an iteration have steps below this.
STEPS = 1 << 12


def md5_uniform(kind: str, seed: int, *keys: Column | str | int) -> Column:
    """Keys are columns, names of columns, or numbers.  First 13 hexadecimal digits of an MD5 over 2^52: exact in a double."""
    parts = [F.lit(kind), F.lit(str(seed)), *[F.lit(str(k)) if isinstance(k, int) else (F.col(k) if isinstance(k, str) else k).cast("string") for k in keys]]
    return F.conv(F.substring(F.md5(F.concat_ws("|", *parts)), 1, 13), 16, 10).cast("long") / F.lit(TWO52)


def md5_uniform_sql(kind: str, seed: int, *keys: str | int) -> str:
    """The DuckDB twin of md5_uniform."""
    parts = ", ".join([f"'{kind}'", f"'{seed}'", *[f"'{k}'" if isinstance(k, int) else f"{k}" for k in keys]])
    return f"(('0x' || substr(md5(concat_ws('|', {parts})), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE)"


def _base(kind: str, seed: int, it: int) -> int:
    """One signed number for what a draw is for, apart from its token and step."""
    x = ((KINDS.index(kind) + 1) * PRIME64[0] + seed * PRIME64[1] + it * PRIME64[2]) & 0xFFFFFFFFFFFFFFFF
    return x - (1 << 64) if x >> 63 else x


def mix64_column(kind: str, seed: int, it: int, doc: Column, pos: Column, step: int) -> Column:
    """53 bits of the hash of (what for, document, position and step): a built-in expression, no Python."""
    key = pos.cast("long") * F.lit(STEPS) + F.lit(step)
    return F.shiftrightunsigned(F.xxhash64(F.lit(_base(kind, seed, it)).cast("long"), doc.cast("long"), key), 11) / F.lit(float(1 << 53))


def _turned(h: np.ndarray, by: int) -> np.ndarray:
    """h, rotated in place."""
    low = h >> np.uint64(64 - by)
    h <<= np.uint64(by)
    h |= low
    return h


def hash_long(value: np.ndarray, seed: np.ndarray) -> np.ndarray:
    """The 64-bit XX hash of eight bytes each, as Spark chains it over columns: the hash of one column seeds the next."""
    p1, p2, p3, p4, p5 = (np.uint64(x) for x in PRIME64)
    with np.errstate(over="ignore"):
        h = _turned(value * p2, 31)
        h *= p1
        h = h ^ (seed + (p5 + np.uint64(8)))
        h = _turned(h, 27)
        h *= p1
        h += p4
        for by, prime in ((33, p2), (29, p3)):
            h ^= h >> np.uint64(by)
            h *= prime
    h ^= h >> np.uint64(32)
    return h


def mix64_seeds(kind: str, seed: int, it: int, doc: np.ndarray) -> np.ndarray:
    """The hash of what for and document, which is the same for all steps of a token."""
    base = hash_long(np.array([_base(kind, seed, it)], np.int64).view(np.uint64), np.array([42], np.uint64))
    doc = doc.astype(np.int64, copy=False).view(np.uint64)
    opens = np.append(True, doc[1:] != doc[:-1]) if len(doc) else np.zeros(0, bool)
    runs = np.flatnonzero(opens)
    if 4 * len(runs) < len(doc):  # tokens of one document follow each other
        return np.repeat(hash_long(doc[runs], base), np.diff(np.append(runs, len(doc))))
    return hash_long(doc, base)


def mix64_of(seeds: np.ndarray, pos: np.ndarray, step: int) -> np.ndarray:
    key = pos.astype(np.int64) * STEPS + step
    return (hash_long(key.view(np.uint64), seeds) >> np.uint64(11)).astype(np.float64) / float(1 << 53)


def mix64_uniform(kind: str, seed: int, it: int, doc: np.ndarray, pos: np.ndarray, step: int) -> np.ndarray:
    """As `mix64_column`, of many tokens at once; doc and pos are integer arrays."""
    return mix64_of(mix64_seeds(kind, seed, it, doc), pos, step)


def dice(u: Column, k: int) -> Column:
    """A topic of 0..k-1, all alike."""
    return F.floor(u * F.lit(float(k))).cast("int")
