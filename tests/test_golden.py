"""The worked example: covers, allocation, items, splitting and refinement by hand."""

import pytest

from sigsieve.operators import cover
from sigsieve.operators.index import compile_index
from sigsieve.operators.kernel import scan
from sigsieve.operators.sieve import flag, probe
from sigsieve.plans.build import construct
from sigsieve.plans.match import match
from sigsieve.plans.params import SieveParams

PATTERNS = ["abcdef", "cdefgh", "xxcdyz", "ghij?kl", "mnop", "abzz", "q?rst", "efgh*ab"]
P = SieveParams(b=2, beta=2)


def num(g):
    return int.from_bytes(g.encode(), "big")


@pytest.fixture(scope="module")
def signatures(spark):
    return spark.createDataFrame([(i + 1, "golden", "glob", p, "") for i, p in enumerate(PATTERNS)], "sig_id long, family string, dialect string, pattern string, flags string")


def placed(c):
    return {s: (g.to_bytes(2, "big").decode(), t.decode()) for s, _, g, t in c.allocation}


def test_cover_and_allocation(signatures):
    c = construct(signatures, P)
    assert [g.to_bytes(2, "big").decode() for g in c.kept] == ["cd", "ab", "ef", "gh", "mn", "rs"] and c.n_forward == 6
    assert placed(c) == {1: ("cd", "ef"), 2: ("ef", "gh"), 3: ("cd", "yz"), 4: ("gh", "ij"), 5: ("mn", "op"), 6: ("ab", "zz"), 7: ("rs", "t"), 8: ("ef", "gh")}


def test_gamma_two(signatures):
    c = construct(signatures, P.but(gamma=2))
    assert num("xc") in c.kept and len(c.kept) == 7
    assert placed(c) == {1: ("cd", "ef"), 2: ("cd", "ef"), 3: ("xc", "dy"), 4: ("gh", "ij"), 5: ("mn", "op"), 6: ("ab", "zz"), 7: ("rs", "t"), 8: ("ef", "gh")}


def test_items(spark, signatures):
    items = spark.createDataFrame([("zzabzz",), ("qxrst",), ("--cdef--",), ("rst",), ("cd",), ("a",), ("",), (None,), ("..ab",), ("zz..",)], "text string").selectExpr("text as item_id", "text")
    idx = construct(signatures, P).compile()
    got = {r.text: r.is_candidate for r in flag(items, idx, "text").collect()}
    assert got == {"zzabzz": True, "qxrst": True, "--cdef--": True, "rst": True, "cd": False, "a": False, "": False, None: False, "..ab": False, "zz..": False}
    found = {(r.item_id, r.sig_id) for r in match(items, signatures, P, idx=idx).collect()}
    assert found == {("zzabzz", 6), ("qxrst", 7)}
    assert {(r.item_id, r.sig_id) for r in match(items, signatures, P, idx=idx, leaf_hints=True).collect()} == found
    stages = {(r.item_id, r.stage) for r in probe(items, idx, "item_id", "text").collect()}
    assert ("rst", "list") in stages and ("--cdef--", "filter") in stages


def test_split_leaf(signatures):
    c = construct(signatures, P.but(max_load=1))
    idx = c.compile()
    leaf = idx.leaf_of[num("cd")]
    row = idx.child_of[idx.split_of[leaf]]
    assert sorted(chr(k) for k in range(256) if row[k] >= 0) == ["e", "y"]
    import numpy as np

    text = b"cdyz|cdez|cdef|cdy"
    ends = np.array([0, 4, 5, 9, 10, 14, 15, 18])
    hit = scan(idx, np.frombuffer(text, np.uint8), ends)
    assert hit[0] and hit[4] and not hit[6] and not hit[1]


def test_refinement_drops_what_nothing_needs():
    pairs = [(1, "aa"), (1, "bb"), (2, "aa"), (2, "cc"), (3, "bb"), (4, "cc")]
    assert cover.sequential_greedy(pairs, ["aa", "bb", "cc"]) == ["aa", "bb", "cc"]
    assert cover.refine(pairs, ["aa", "bb", "cc"]) == ["bb", "cc"]
    assert len(cover.exact_cover(pairs)) == 2


def test_empty_signature_set_and_empty_tail():
    import numpy as np

    raw, ends = np.frombuffer(b"abab", np.uint8), np.array([0, 4])
    assert not scan(compile_index([], P), raw, ends).any()
    assert scan(compile_index([(1, 0, num("ba"), b"")], P), raw, ends).all()
    assert not scan(compile_index([(1, 0, num("bb"), b"")], P), raw, ends).any()


@pytest.mark.parametrize("beta", [3, 8])
def test_leaf_hints_keep_nested_short_tails(spark, beta):
    from sigsieve.sources import families

    sigs, p = families.edge(spark), SieveParams(b=2, beta=beta)
    texts = ["abcdefgh", "xabcdefghx", "abc", "Abc", "xaby", "a.c École", "The abcdefg", "é", ""]
    items = spark.createDataFrame([(t,) for t in texts], "text string").selectExpr("text as item_id", "text")
    plain = sorted((r.item_id, r.sig_id) for r in match(items, sigs, p).collect())
    assert {("abcdefgh", 1), ("abcdefgh", 2), ("abcdefgh", 7)} <= set(plain)
    assert sorted((r.item_id, r.sig_id) for r in match(items, sigs, p, leaf_hints=True).collect()) == plain
