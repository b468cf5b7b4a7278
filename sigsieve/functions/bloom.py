"""Bloom filter arithmetic."""

from __future__ import annotations

import math


def false_positive(bits: int, stored: int, hashes: int) -> float:
    """Chance that an element not stored passes a filter of ``bits`` bits."""
    return (1 - (1 - 1 / bits) ** (hashes * stored)) ** hashes


def bits_for(stored: int, rate: float, hashes: int) -> int:
    """Least power of two of bits for which the false-positive rate holds."""
    bits = 64
    while false_positive(bits, stored, hashes) > rate:
        bits *= 2
    return bits


def load_for(bits: int, rate: float, hashes: int) -> int:
    """Most elements a filter takes at this false-positive rate: the default split threshold."""
    return int(-(bits / hashes) * math.log(1 - rate ** (1 / hashes)))


def best_hashes(bits: int, stored: int) -> int:
    return max(1, round(bits / max(stored, 1) * math.log(2)))
