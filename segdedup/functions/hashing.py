"""Chunk hashes and the integers read from them; all expressions stay in the JVM."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

# The rolling fingerprint is a polynomial over 16 bytes.
WINDOW, FACTOR, PRIME = 16, 257, (1 << 31) - 1
_WEIGHTS = [pow(FACTOR, k, PRIME) for k in range(WINDOW)]


def chunk_hash(data: Column, algo: str = "sha1") -> Column:
    """The id of a chunk as binary: sha1 (20 bytes), sha2-256 (32) or xxhash64 (8)."""
    if algo == "sha1":
        return F.unhex(F.sha1(data))
    if algo == "sha2-256":
        return F.unhex(F.sha2(data, 256))
    if algo == "xxhash64":
        return F.unhex(F.lpad(F.hex(F.xxhash64(data)), 16, "0"))
    raise ValueError(f"no such digest: {algo}")


def leading(hash_: Column) -> Column:
    """The first 32 bits as BIGINT; sampling looks at these."""
    return F.conv(F.hex(F.substring(hash_, 1, 4)), 16, 10).cast("bigint")


def tail(hash_: Column) -> Column:
    """The last 60 bits as BIGINT; landmarks look at these."""
    return F.conv(F.right(F.hex(hash_), F.lit(15)), 16, 10).cast("bigint")


def leading_zeros(hash_: Column) -> Column:
    """Number of leading zero bits, up to 32."""
    return F.lit(32) - F.when(leading(hash_) == 0, 0).otherwise(F.length(F.bin(leading(hash_)))).cast("int")


def is_hook(hash_: Column, bits: int) -> Column:
    """The first ``bits`` bits are zero: a sample of 1 / 2**bits of all hashes."""
    if not 0 <= bits <= 32:
        raise ValueError("bits is between 0 and 32")
    return F.lit(True) if bits == 0 else F.shiftright(leading(hash_), 32 - bits) == 0


def landmark(hash_: Column, divisor: int | None) -> Column:
    """The hash modulo the divisor is the divisor less one."""
    return F.lit(False) if divisor is None else tail(hash_) % divisor == divisor - 1


def hook_key(hash_: Column, bits: int, key_bytes: int | None) -> Column:
    """What an index keeps of a hook: all of it, or some bytes after those known to be zero."""
    return hash_ if key_bytes is None else F.substring(hash_, 1 + -(-bits // 8), key_bytes)


def _reduced(x: np.ndarray) -> np.ndarray:
    """x modulo PRIME, for 0 <= x < 2 ** 62: the prime is 2 ** 31 - 1, so high bits add to low ones."""
    x = (x & PRIME) + (x >> 31)
    x = (x & PRIME) + (x >> 31)
    x[x >= PRIME] -= PRIME
    return x


#: Bytes that are fingerprinted at once, so that the passes over them stay in cache.
_STEP = 1 << 15


def window_fp(data: np.ndarray, before: np.ndarray | None = None) -> np.ndarray:
    """Fingerprint of the 16 bytes that end at each byte; ``before`` are the bytes ahead of the data.

    Windows of 2, 4, 8 and 16 bytes come from two of half the length each.
    """
    head = np.zeros(WINDOW - 1, np.uint8)
    if before is not None and len(before):
        kept = before[-(WINDOW - 1) :]
        head[len(head) - len(kept) :] = kept
    padded, out = np.concatenate([head, data]), np.empty(len(data), np.int64)
    for at in range(0, len(data), _STEP):
        x = padded[at : at + _STEP + WINDOW - 1].astype(np.int64)
        for half in (1, 2, 4, 8):
            x = x[half:] + x[:-half] * _WEIGHTS[half]
            x = x if half == 1 else _reduced(x)
        out[at : at + _STEP] = x
    return out


def overlap(a: Column, b: Column) -> Column:
    """Number of common elements of two arrays of hashes."""
    return F.size(F.array_intersect(a, b))


def jaccard(a: Column, b: Column) -> Column:
    return F.try_divide(overlap(a, b), F.size(F.array_union(a, b)))


def containment(a: Column, b: Column) -> Column:
    """Share of a's elements that b holds."""
    return F.try_divide(overlap(a, b), F.size(F.array_distinct(a)))
