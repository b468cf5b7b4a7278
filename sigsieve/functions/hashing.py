"""Public hash families of the leaf filters, scalar and vectorised.

Both are 32-bit and run over the bytes of a tail from left to right. The first level only
shifts and mixes, the second multiplies; an item is hashed a second time only where the
first level's bit is set.
"""

from __future__ import annotations

import numpy as np

MASK = 0xFFFFFFFF
# Multipliers of the public multiplicative byte hash.
RS_A, RS_B = 63689, 378551


def xor_shift(tail: bytes) -> int:
    h = 0x811C9DC5
    for c in tail:
        h ^= ((h << 5) + (h >> 2) + c) & MASK
    return h


def rs(tail: bytes) -> int:
    h, a = 0, RS_A
    for c in tail:
        h = (h * a + c) & MASK
        a = (a * RS_B) & MASK
    return h


def fnv(tail: bytes) -> int:
    h = 0x811C9DC5
    for c in tail:
        h = ((h ^ c) * 0x01000193) & MASK
    return h


def murmur_like(tail: bytes) -> int:
    h = len(tail)
    for c in tail:
        h = ((h ^ c) * 0x5BD1E995) & MASK
        h ^= h >> 15
    return h


SCALAR = {"xor_shift": xor_shift, "rs": rs, "fnv": fnv, "murmur_like": murmur_like}


def hash_columns(name: str, tails: np.ndarray) -> np.ndarray:
    """Hashes of the rows of a byte matrix; equal to the scalar version."""
    n, width = tails.shape
    u = np.uint32
    with np.errstate(over="ignore"):
        if name == "xor_shift":
            h = np.full(n, 0x811C9DC5, u)
            for k in range(width):
                h = h ^ ((h << u(5)) + (h >> u(2)) + tails[:, k].astype(u))
        elif name == "rs":
            h, a = np.zeros(n, u), RS_A
            for k in range(width):
                h = h * u(a) + tails[:, k].astype(u)
                a = (a * RS_B) & MASK
        elif name == "fnv":
            h = np.full(n, 0x811C9DC5, u)
            for k in range(width):
                h = (h ^ tails[:, k].astype(u)) * u(0x01000193)
        elif name == "murmur_like":
            h = np.full(n, width, u)
            for k in range(width):
                h = (h ^ tails[:, k].astype(u)) * u(0x5BD1E995)
                h = h ^ (h >> u(15))
        else:
            raise ValueError(f"unknown hash family {name!r}")
    return h
