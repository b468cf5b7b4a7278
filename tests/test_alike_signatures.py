"""Signatures that differ in a literal stretch only: rewriting, counting and searching don't begin anew with each."""

import re
import warnings

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from sigsieve.functions import worker_cache
from sigsieve.functions.windows import Windows, distinct
from sigsieve.functions.worker_cache import SignatureRows
from sigsieve.operators.sieve import distinct_pairs
from sigsieve.operators.verify import verify
from sigsieve.plans import grammar
from sigsieve.plans.grammar import PatternError, literal_core, rewrite, rewrite_alike
from sigsieve.plans.match import match
from sigsieve.plans.params import SieveParams
from sigsieve.sources import families

CUSTOMER = "(for|by) Customer\\#{:09d}( of|;|$)".format
PIECE = st.sampled_from(["a", "bc", "abcdefgh", "K", "(for|by) ", "(a|bc)", "(the )?", "(a)*", "( of|;|$)", "[ab]", "[^a]", ".", "x?", "b+", "\\.", "\\#", "\\d", "$", "^", "(?:ab|c)", "{2}", "a{1,3}", "|", "(", "é", ")", "\\x41", "(|b)", "??", "\\b", "\\1", "(?i)", "(?i:ab)", "(?=a)"])
TEXT = st.lists(st.sampled_from(["a", "b", "c", "abcdefgh", "K", "for ", "by ", "the ", ".", "#", "x", "7", "é", " of", ";", "\n", "A"]), max_size=14).map("".join)


def test_regexes_of_one_shape_are_compiled_once(monkeypatch):
    """Each worker compiled the regex of nearly every item's customer: the larger part of match_entity_notes."""
    n, made = 3000, []
    own = SignatureRows(np.arange(n), np.zeros(n, bool), pa.array([CUSTOMER(k) for k in range(n)], pa.large_string()), {})
    monkeypatch.setattr(worker_cache.re, "compile", lambda p, *a, f=re.compile: made.append(p) or f(p, *a))
    test = worker_cache.Tests(own, most=100)
    for k in range(n):
        texts = [f"order 1 for Customer#{k:09d} of X", f"by Customer#{k:09d}", f"by Customer#{k:09d}0; or Customer#{k:09d};", f"xfor Customer#{k:09d}\n", ""]
        assert [test(k, t) for t in texts] == [True, True, False, True, False]
    assert len(made) < 20


@settings(max_examples=1500, deadline=None)
@given(st.lists(PIECE, min_size=1, max_size=6).map("".join), st.lists(TEXT, max_size=8), st.sampled_from([(2, 4), (2, 6), (1, 0), (3, 3)]), st.sampled_from(["utf-8", "any"]))
def test_search_and_rewriting_by_the_core_change_nothing(pattern, texts, sizes, encoding):
    def runs(f):
        try:
            return f()
        except PatternError:
            return None

    known, b, beta = {}, *sizes
    want = runs(lambda: rewrite(pattern, "regex", "", b, beta, 64, encoding))
    for _ in range(2):
        assert runs(lambda: rewrite_alike(known, pattern, "regex", "", b, beta, 64, encoding)) == want
    with warnings.catch_warnings():
        warnings.simplefilter("ignore")
        try:
            engine = re.compile(pattern, re.ASCII)
        except re.error:
            return
        test = worker_cache.Tests({1: (False, pattern)})
        for t in texts:
            assert test(1, t) == (engine.search(t) is not None), (pattern, t)


def test_core_is_the_longest_stretch_behind_plain_words():
    assert literal_core(CUSTOMER(5)) == (8, 28, " Customer#000000005", ("for", "by"))
    assert literal_core("(of|from) (the )?NATION\\_1 in")[2:] == ("NATION_1 in", ("of the ", "of ", "from the ", "from "))
    assert literal_core("x*abcdefgh") is None and literal_core("ab|abcdef") is None and literal_core("abc[0-9]abcdefgh")[2] == "abc"


def test_patterns_of_one_shape_are_parsed_once(monkeypatch):
    parsed, known = [], {}
    monkeypatch.setattr(grammar, "parse", lambda *a, f=grammar.parse: parsed.append(a) or f(*a))
    got = [rewrite_alike(known, CUSTOMER(k), "regex", "", 2, 4, 64, "utf-8") for k in range(500)]
    assert got == [[[b" Customer#%09d" % k]] for k in range(500)] and len(parsed) == 1


@pytest.mark.parametrize("n", [1, 3, 6, 11])
def test_all_places_of_windows(n):
    rng = np.random.default_rng(n)
    data, text = rng.integers(97, 100, 3000).astype(np.uint8), rng.integers(97, 100, 300_000).astype(np.uint8)
    text[1000:4000], text[262_140 : 262_140 + 50] = data, data[:50]  # over the end of a block
    begin = np.arange(0, 2980, 3)
    own = Windows(data, np.r_[begin, begin], np.r_[np.full(len(begin), n), np.full(len(begin), n + 1)])
    number = {data[b : b + n].tobytes(): k for b, k in zip(begin, own.no[: len(begin)], strict=True)}
    want = [(p, number[w]) for p in range(len(text) - n + 1) if (w := text[p : p + n].tobytes()) in number]
    got = [x for at, no in own.everywhere(text, n, own.table()) for x in zip(at.tolist(), no.tolist(), strict=True)]
    assert got == want and len(want) > 900
    assert [x for x in own.everywhere(text[: n - 1], n, own.table())] == []


def test_distinct_numbers_and_pairs():
    assert distinct(np.array([3, 1, 3, 2, 1])).tolist() == [1, 2, 3] and not len(distinct(np.zeros(0, np.int64)))
    a, b = distinct_pairs(np.array([2, 1, 2, 1]), np.array([-5, 7 << 40, -5, 0]))
    assert (a.tolist(), b.tolist()) == ([1, 1, 2], [0, 7 << 40, -5])


def test_signatures_of_one_name(spark):
    """Several signatures with the same text, and some that are part of others: all are found."""
    n = 60
    sigs = spark.createDataFrame([(k, "f", "regex", CUSTOMER(k % 20), "") for k in range(n)] + [(100, "f", "regex", "Customer\\#00000000", ""), (101, "f", "regex", "(a |the )?Customer\\#[0-9]+;", "")], families.SCHEMA)
    items = spark.createDataFrame([(str(k), f"order {k} for Customer#{k:09d}{end}") for k in range(0, 30) for end in (" of X", ";", "", "9")], "item_id string, text string")
    p = SieveParams(beta=4, encoding="utf-8", order="qgram_df", occurrence="rarest")
    want = sorted(map(tuple, verify(items, sigs, "rlike").collect()))
    sample = items.withColumn("raw", items.text.cast("binary"))
    assert sorted(map(tuple, match(items, sigs, p, leaf_hints=True, sample=sample).collect())) == want
    assert len(want) > 180
