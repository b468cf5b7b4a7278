"""Parameters of the sieve."""

from __future__ import annotations

from dataclasses import dataclass, replace

from sigsieve.functions.bloom import load_for


@dataclass(frozen=True)
class SieveParams:
    """``b`` bytes lead to a leaf, the ``beta`` bytes after them are hashed there.

    ``max_load``: a leaf with more tails is split by their first byte; -1 takes the load at which
    one per cent of probes would pass falsely by chance, None never splits. ``order`` ranks grams:
    ``freq`` (signatures per gram), ``freq/tf`` (the same over how often the data has the gram) or
    ``qgram_df`` (over how many sampled items have the gram with its tail). ``encoding``: bytes that signatures are
    indexed as: ``utf-8`` (string columns), ``latin-1`` (binary columns, a character a byte), ``any`` (safe on both).
    """

    b: int = 2
    beta: int = 6
    bloom_bits: int = 1 << 14
    hashes: tuple[str, ...] = ("xor_shift", "rs")
    gamma: int = 1
    refine: bool = True
    max_load: int | None = -1
    policy: str = "balanced"
    order: str = "freq"
    occurrence: str = "leftmost"
    max_expansions: int = 64
    alphabet_map: tuple[int, ...] | None = None
    encoding: str = "any"
    seed: int = 42

    def __post_init__(self):
        if self.b < 0 or self.b > 7 or self.beta < 0 or self.bloom_bits & (self.bloom_bits - 1) or self.bloom_bits < 64:
            raise ValueError("b must be 0 to 7, beta not negative, bloom_bits a power of two of at least 64")
        if self.policy not in ("balanced", "random", "first") or self.order not in ("freq", "freq/tf", "qgram_df") or self.occurrence not in ("leftmost", "rarest") or self.encoding not in ("any", "utf-8", "latin-1"):
            raise ValueError("unknown policy, order, occurrence or encoding")

    @property
    def split_at(self) -> int | None:
        return load_for(self.bloom_bits, 0.01, len(self.hashes)) if self.max_load == -1 else self.max_load

    def but(self, **changes) -> SieveParams:
        return replace(self, **changes)


def suggest_b(longest_runs: list[int]) -> int:
    """Trie height: bounded by the shortest signature's longest run, three at most."""
    return max(1, min([3, *longest_runs]))
