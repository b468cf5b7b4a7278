"""Invariants on random signatures: never a lost match, covers cover, answers don't depend on parameters."""

import random
import re

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from sigsieve.functions.hashing import SCALAR, hash_columns
from sigsieve.operators import cover
from sigsieve.operators.allocate import balanced
from sigsieve.operators.index import compile_index
from sigsieve.operators.kernel import BLOCK, Counters, scan
from sigsieve.plans.grammar import PatternError, parse, rewrite, to_regex
from sigsieve.plans.params import SieveParams

ATOM = st.sampled_from(["a", "b", "c", "ab", "bca", "[ab]", "[Aa]", ".", "a?", "b*", "c+", "a{2}", "b{1,2}", "(ab|c)", "(a|bc)?", "(?:ca)+", "\\.", "é", "[abcde]", "(a.|b)", "(|a)"])
PATTERN = st.lists(ATOM, min_size=1, max_size=6).map("".join)


@settings(max_examples=400, deadline=None)
@given(st.lists(PATTERN, min_size=1, max_size=3).map("|".join), st.lists(st.text("abcAé.", max_size=12), min_size=1, max_size=8), st.integers(0, 3), st.integers(0, 4), st.sampled_from(["", "i"]))
def test_rewriting_is_safe(pattern, texts, b, beta, flags):
    alternatives = rewrite(pattern, "regex", flags, b, beta)
    engine = re.compile(to_regex(pattern, "regex", flags))
    for t in texts:
        if engine.search(t) and alternatives:
            raw = t.encode()
            assert any(all(r in raw for r in runs) for runs in alternatives), (pattern, t, alternatives)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.binary(min_size=1, max_size=9), min_size=1, max_size=25, unique=True), st.lists(st.binary(max_size=40), min_size=1, max_size=20), st.integers(0, 3), st.integers(0, 4), st.sampled_from([None, 1, 2]))
def test_scan_equals_substring_search(needles, items, b, beta, max_load):
    needles = [n for n in needles if len(n) >= b and len(n) > 0]
    entries = [(i, 0, int.from_bytes(n[:b], "big"), n[b : b + beta]) for i, n in enumerate(needles)]
    idx = compile_index(entries, SieveParams(b=b, beta=beta, bloom_bits=1 << 12, max_load=max_load))
    raw = np.frombuffer(b"".join(items), np.uint8)
    ends = np.concatenate([[0], np.cumsum([len(x) for x in items])])
    got = scan(idx, raw, ends)
    for x, hit in zip(items, got, strict=True):
        want = any(n[: b + beta] in x for n in needles) and len(x) > 0
        assert hit or not want  # Bloom collisions may add, nothing may be lost


def test_blocks_do_not_change_answers():
    rng = np.random.default_rng(1)
    raw = rng.integers(97, 100, 3 * BLOCK + 17).astype(np.uint8)
    ends = np.unique(np.concatenate([[0, len(raw), BLOCK, BLOCK - 1], rng.integers(0, len(raw), 300)]))
    text = raw.tobytes()
    needle = text[BLOCK - 4 : BLOCK + 6]
    idx = compile_index([(1, 0, int.from_bytes(needle[:2], "big"), needle[2:8])], SieveParams(beta=6))
    got = scan(idx, raw, ends.astype(np.int64))
    assert got.tolist() == [needle[:8] in text[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]


@pytest.mark.parametrize("name", sorted(SCALAR))
def test_hashes_agree(name):
    rng = np.random.default_rng(2)
    tails = rng.integers(0, 256, (50, 6)).astype(np.uint8)
    assert [SCALAR[name](t.tobytes()) for t in tails] == hash_columns(name, tails).tolist()


def test_closed_form_cover_is_the_greedy():
    rng = random.Random(3)
    for _ in range(300):
        pairs = sorted({(u, rng.randrange(8)) for u in range(8) for _ in range(rng.randrange(1, 4))})
        freq = {}
        for _, g in pairs:
            freq[g] = freq.get(g, 0) + 1
        order = sorted(freq, key=lambda g: (-freq[g], g))
        place = {g: k for k, g in enumerate(order)}
        for gamma in (1, 2, 3):
            own = {}
            for u, g in pairs:
                own.setdefault(u, []).append(place[g])
            closed = sorted({k for v in own.values() for k in sorted(v)[:gamma]})
            forward = [order[k] for k in closed]
            assert forward == cover.sequential_greedy(pairs, order, gamma)
            inside = [(u, g) for u, g in pairs if g in forward]
            kept = cover.refine(inside, forward, gamma)
            for u in own:
                have = sum(1 for v, g in pairs if v == u and g in kept)
                assert have >= min(gamma, sum(1 for v, g in inside if v == u))
            if gamma == 1:
                assert len(kept) >= len(cover.exact_cover(pairs))
                for g in kept:
                    assert any(True for v, h in pairs if h == g and not any(w == v and x in kept and x != g for w, x in pairs))
        assert set(u for u, _ in pairs) == {u for u, g in pairs if g in cover.residual_greedy(pairs)}


def test_balanced_allocation_order():
    pairs = [(1, 10, 1), (1, 20, 2), (2, 10, 1), (3, 10, 1), (3, 20, 2)]
    assert balanced(pairs) == {2: 10, 1: 20, 3: 10}


def test_observed_collisions_follow_theory():
    from sigsieve.functions.bloom import false_positive

    rng = np.random.default_rng(4)
    n, m = 800, 1 << 12
    tails = {bytes(rng.integers(0, 256, 6).astype(np.uint8)) for _ in range(n)}
    idx = compile_index([(i, 0, 0x6161, t) for i, t in enumerate(sorted(tails))], SieveParams(beta=6, bloom_bits=m, hashes=("fnv", "murmur_like"), max_load=None))
    probes = rng.integers(0, 256, (20_000, 6)).astype(np.uint8)
    raw = np.concatenate([np.full((20_000, 2), 0x61, np.uint8), probes], axis=1).ravel()
    rate = scan(idx, raw, np.arange(20_001) * 8).mean()
    p = false_positive(m, len(tails), 2)
    assert abs(rate - p) < 4 * (p * (1 - p) / 20_000) ** 0.5 + 0.01


def test_counters_count():
    idx = compile_index([(1, 0, int.from_bytes(b"ab", "big"), b"cd")], SieveParams(beta=2))
    count = Counters()
    scan(idx, np.frombuffer(b"xxabcdxxabzz", np.uint8), np.array([0, 6, 12]), count)
    assert (count.positions, count.leaf_reaches, count.level1, count.hits) == (11, 2, 2, 1)


@pytest.mark.parametrize("bad", ["(a", "a)", "(?=a)", "a\\1", "a++", "*a", "[a&&b]", "(?i)a"])
def test_patterns_outside_the_dialect(bad):
    with pytest.raises(PatternError):
        parse(bad)


def test_rewriting_examples():
    assert sorted(x for r in rewrite("[Aa]b[Cc]", b=2, beta=1) for x in r) == [b"AbC", b"Abc", b"abC", b"abc"]
    assert rewrite("a", b=2, beta=1) == [] and rewrite("x*", b=1, beta=0) == []
    assert rewrite("foo|barbaz", b=2, beta=1) == [[b"foo"], [b"barbaz"]]
    assert rewrite("ghij?kl", "glob", b=2, beta=2) == [[b"ghij", b"kl"]]
    assert all(len(r[0]) >= 4 for r in rewrite("tom@x", flags="i", b=2, beta=2))
