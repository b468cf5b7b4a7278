"""Array construction, automaton, hints and safety on any bytes."""

import re

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from sigsieve.operators import baselines, sieve
from sigsieve.operators.baselines import Automaton, SkipSearch
from sigsieve.operators.verify import verify
from sigsieve.plans.build import build_index, construct
from sigsieve.plans.grammar import PatternError, rewrite, to_regex
from sigsieve.plans.match import match
from sigsieve.plans.params import SieveParams
from sigsieve.sources import corpora, families
from sigsieve.streaming.adaptive import AdaptiveSieve

DIR = "/root/testdata/sf0.001"
PIECE = st.sampled_from(["a", "bc", "K", "i", "é", "ÿ", "\\", "x4", "1", "{41}", "{", "}", "[", "]", "^", "-", "(", ")", "|", "?", "*", "+", "{2}", "{1,", ",3}", "p{L", "p{L}", "\\x41", "\\xe9", "\\012", "\\e", "\\h", "\\v", "\\n", "\\d", "\\.", "[ab]", "[^a]", "[b-a]", "[\\012]", "[a-c-e]", "[]a]", "&&", "$", ".", "(?i)", "(?:", "\\Q", "\\k", "\\u0041", "\\0", "\\é"])


@settings(max_examples=1500, deadline=None)
@given(st.lists(PIECE, min_size=1, max_size=9).map("".join), st.sampled_from(["", "i"]), st.sampled_from(["regex", "glob", "literal", "hex"]))
def test_rewriting_gives_runs_or_refuses(pattern, flags, dialect):
    try:
        alternatives = rewrite(pattern, dialect, flags, 2, 2, encoding="any")
    except PatternError:
        return
    try:
        engine = re.compile(to_regex(pattern, dialect, flags))
    except re.error:
        return
    if alternatives:
        for t in ("abcK1x4aé", "é" * 4, "AÿA{41}", pattern, pattern.upper(), "a\nbc\x0a\x00", "İıſK" + pattern):
            if engine.search(t):
                assert any(all(r in t.encode() for r in own) for own in alternatives), (pattern, t, alternatives)


@pytest.mark.parametrize("bad", ["\\x{41}", "\\xZZ", "\\p{L", "\\012abcdefgh", "[\\e]", "[\\h]x", "[\\012]", "\\v", "a{2}{3}", "[b-a]", "a{3,1}", "(" * 3000, "\\Qab\\E"])
def test_escapes_not_listed_are_refused(bad):
    with pytest.raises(PatternError):
        rewrite(bad)


def test_every_byte_on_text_and_binary(spark):
    """Signatures of each byte value, by all engines, on text and on raw bytes: nothing is lost."""
    raws = [bytes([c, (c * 7 + 1) % 256, (c * 13 + 5) % 256, c, 65]) for c in range(256)]
    items = spark.createDataFrame([(str(i), bytearray(b"<" + r + b">")) for i, r in enumerate(raws)], "item_id string, raw binary").withColumn("text", F.decode("raw", "ISO-8859-1"))
    rows = [(i, "f", "hex", r.hex(), "") for i, r in enumerate(raws)] + [(1000 + i, "f", "literal", r.decode("latin-1"), "") for i, r in enumerate(raws)]
    rows += [(2000, "f", "regex", "éa?", ""), (2001, "f", "hex", "c3??{0-2}", ""), (2002, "f", "glob", "ÿ?*A", "")]
    sigs = spark.createDataFrame(rows, families.SCHEMA)
    key = lambda df: sorted(map(tuple, df.collect()))
    want = key(verify(items, sigs, "rlike"))
    assert len(want) >= 512
    for col, encoding in (("text", "any"), ("raw", "any"), ("text", "utf-8"), ("raw", "latin-1")):
        p = SieveParams(beta=2, encoding=encoding)
        assert key(match(items, sigs, p, raw_col=col, leaf_hints=True)) == want
        for engine in ("rlike", "python", "alternation", "automaton"):
            assert key(match(items, sigs, p, engine, raw_col=col)) == want, (col, encoding, engine)
    assert key(match(items, sigs, use_sieve=False, engine="automaton")) == want


@pytest.mark.parametrize("family, params", [
    ("passage_literal", SieveParams()), ("passage_gap", SieveParams(gamma=3)), ("entity", SieveParams(beta=4)), ("planted", SieveParams(beta=4, policy="first")),
    ("edge", SieveParams(beta=2)), ("packet_rule", SieveParams(beta=3, refine=False, order="freq/tf")), ("passage_literal", SieveParams(b=3, order="freq/tf")), ("edge", SieveParams(b=1, beta=0)),
])
def test_arrays_equal_the_plans(spark, family, params):
    sigs = families.FAMILIES[family](spark, DIR)
    from sigsieve.operators.grams import gram_profile
    from sigsieve.plans.arrays import allocate_arrays, fits

    profile = gram_profile(corpora.dialogue(spark, DIR), "raw", params.b).persist() if params.order == "freq/tf" else None
    built = construct(sigs, params, profile=profile)
    entries, residual, n_forward, n_kept = allocate_arrays(sigs, params, profile)
    assert fits(sigs, params)
    assert (entries, residual, n_forward, n_kept) == (built.allocation, built.residual, built.n_forward, len(built.kept))
    built.release()
    before = len(spark.sparkContext._jsc.getPersistentRDDs())
    build_index(sigs, params.but(occurrence="rarest") if params.order == "freq" else params, profile=profile, sample=corpora.dialogue(spark, DIR))
    assert len(spark.sparkContext._jsc.getPersistentRDDs()) <= before


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text("abc", min_size=2, max_size=12).map(str.encode), min_size=1, max_size=12, unique=True), st.lists(st.text("abc", max_size=60).map(str.encode), min_size=1, max_size=6), st.sampled_from([None, 1, 2, 3, 8]))
def test_string_engines_equal_search(needles, items, depth):
    raw, ends = np.frombuffer(b"".join(items), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in items])]).astype(np.int64)
    want = sorted((i, k) for i, x in enumerate(items) for k, n in enumerate(needles) if n in x)
    assert Automaton(needles, depth).run(raw, ends) == want
    assert SkipSearch(needles).run(raw, ends) == want


def test_automaton_over_lanes():
    rng = np.random.default_rng(5)
    text = rng.integers(97, 100, 20_000).astype(np.uint8)
    needles = [text[k : k + 11].tobytes() for k in (0, 505, 511, 1020, 4090, 19_989)] + [b"abcabcabcabcabcx"]
    assert Automaton(needles, 6).run(text, np.array([0, 0, 20_000, 20_000])) == [(1, k) for k in range(6)]


def test_adaptive_sieve_keeps_residual_signatures(spark):
    sigs = spark.createDataFrame([(1, "f", "regex", "[0-9]", ""), (2, "f", "literal", "abcdefgh", "")], families.SCHEMA)
    items = spark.createDataFrame([("1", "a 7"), ("2", "abcdefgh"), ("3", "abcdefgh 5"), ("4", "none")], "item_id string, text string")
    live = AdaptiveSieve(sigs)
    want = sorted(map(tuple, match(items, sigs).collect()))
    assert want == [("1", 1), ("2", 2), ("3", 1), ("3", 2)]
    assert sorted(map(tuple, live.matches(items).collect())) == want
    live.gain = -10.0
    live.observe(items)
    assert live.refresh() and live.index.version == 2
    assert sorted(map(tuple, live.matches(items).collect())) == want


def test_hints_shuffle_no_text(spark):
    df = match(corpora.prose(spark, DIR).where("item_id <> '5'"), families.passage_gap(spark, DIR), SieveParams(), leaf_hints=True)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Join" not in plan and "ArrowEvalPython" in plan


def test_arrow_engines_run_in_the_function_of_the_sieve(spark):
    rows = [("1", "xx abcdefgh"), ("2", None), ("3", ""), ("4", "nothing here"), ("4", "abcdefgh qrstuvw"), (None, "qrstuvw")]
    items = spark.createDataFrame(rows, "item_id string, text string").coalesce(1)
    sigs = spark.createDataFrame([(1, "f", "literal", "abcdefgh", ""), (2, "f", "regex", "qr[a-z]t+uvw", ""), (3, "f", "regex", "[0-9]", "")], families.SCHEMA)
    key = lambda df: sorted(map(str, df.collect()))
    want = key(verify(items, sigs, "rlike"))
    assert len(want) == 4
    for engine in ("python", "alternation", "automaton"):
        df = match(items, sigs, SieveParams(beta=2), engine)
        assert key(df) == want == key(match(items, sigs, SieveParams(beta=2), engine, spread=2))
        assert key(match(items.where("length(text) < 2"), sigs, SieveParams(beta=2), engine)) == []
    own = match(items, sigs.where("sig_id < 3"), SieveParams(beta=2), "automaton")
    plan = own._jdf.queryExecution().executedPlan().toString()
    assert plan.count("ArrowEvalPython") == 1 and "Exchange" not in plan
    with pytest.raises(ValueError):
        verify(items, sigs, "none")


def test_engine_without_regexes_refuses_them(spark):
    with pytest.raises(ValueError):
        baselines.grouped_dfa(corpora.packets(spark, DIR), families.planted(spark), {}, "corpus")


def test_classes_let_every_gram_through():
    from sigsieve.operators.index import byte_classes

    grams = np.unique(np.random.default_rng(1).integers(0, 1 << 16, 40))
    first, second = byte_classes(grams, 2)
    assert all(first[g >> 8] & second[g & 255] for g in grams)
    assert sieve.MAX_INDEX_BYTES and byte_classes(np.arange(1 << 16), 2) == []
