"""The cost of a scan by position: c_t + p_t (c_h + p_h C), fitted to measured runs.

``p_t`` is the share of positions that reach a leaf, ``p_h`` the share of those that go on to
verification. Costs aren't negative; they are found by least squares over counters.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class CostModel:
    traverse: float
    hashing: float
    verify: float

    def per_position(self, p_t: float, p_h: float) -> float:
        return self.traverse + p_t * (self.hashing + p_h * self.verify)

    def seconds(self, c: dict[str, float]) -> float:
        return self.traverse * c["positions"] + self.hashing * c["leaf_reaches"] + self.verify * c["candidate_bytes"]


def fit(runs: list[tuple[dict[str, float], float]]) -> CostModel:
    """Least squares with non-negative costs over (counters, seconds)."""
    x = np.array([[c["positions"], c["leaf_reaches"], c["candidate_bytes"]] for c, _ in runs])
    y = np.array([s for _, s in runs])
    scale = np.maximum(np.abs(x).max(axis=0), 1)
    best = None
    for keep in range(1, 8):
        cols = [k for k in range(3) if keep >> k & 1]
        w, *_ = np.linalg.lstsq(x[:, cols] / scale[cols], y, rcond=None)
        if (w >= 0).all():
            full = np.zeros(3)
            full[cols] = w / scale[cols]
            loss = float(((x @ full - y) ** 2).sum())
            if best is None or loss < best[0] - 1e-12:
                best = (loss, full)
    return CostModel(*map(float, best[1] if best else np.zeros(3)))


def break_even(c: dict[str, float], sieve_seconds: float, verify_seconds: float) -> float:
    """How many times costlier verification may be cut before the sieve stops paying."""
    saved = 1 - c["candidate_bytes"] / max(c["bytes"], 1)
    return verify_seconds * saved / max(sieve_seconds, 1e-9)


def cache_proxies(c: dict[str, float], idx_bytes: dict[str, int]) -> dict[str, float]:
    """Stand-ins for cache misses, which Spark can't see: node reads, filter reads, verified bytes,
    and whether nodes and index would fit caches of 32 KB and 2 MB."""
    return {
        "node_reads": c["positions"], "filter_reads": c["level1"] + c["level2"], "list_reads": c["lists"], "verified_bytes": c["candidate_bytes"],
        "nodes_fit_32k": float(idx_bytes["nodes"] <= 32 << 10), "index_fits_2m": float(sum(v for k, v in idx_bytes.items() if k != "dense_table") <= 2 << 20),
    }
