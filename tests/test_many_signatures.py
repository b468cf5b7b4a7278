"""Many signatures that share their first bytes: time and memory don't grow with how many share them."""

import tracemalloc

import numpy as np
import pytest

from sigsieve.functions.arrow_bytes import column_bytes
from sigsieve.functions.windows import Windows
from sigsieve.functions import worker_cache
from sigsieve.functions.worker_cache import SignatureRows
from sigsieve.operators import sieve
from sigsieve.operators.baselines import Automaton
from sigsieve.operators.grams import gram_profile, signature_runs
from sigsieve.operators.index import Entries, compile_index
from sigsieve.operators.sieve import Hints, gram_counts, hit_groups
from sigsieve.operators.verify import verify
from sigsieve.plans.arrays import allocate_arrays, fits
from sigsieve.plans.build import build_index, construct
from sigsieve.plans.match import match
from sigsieve.plans.params import SieveParams
from sigsieve.sources import corpora, families

DIR = "/root/testdata/sf0.001"


def peak_mb(f):
    tracemalloc.start()
    try:
        return f(), tracemalloc.get_traced_memory()[1] / 1e6
    finally:
        tracemalloc.stop()


def test_needles_of_one_head_are_not_paired_with_every_head():
    needles = [b"samehead" + f"{k:06d}".encode() for k in range(3000)]
    items = [b"".join(b"samehead" + f"{(7 * k + i) % 9000:06d}".encode() for k in range(5000)) for i in range(4)]
    raw, ends = np.frombuffer(b"".join(items), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in items])]).astype(np.int64)
    machine = Automaton(needles, 8)
    got, mb = peak_mb(lambda: machine.run(raw, ends))
    assert got == sorted((i, k) for i, x in enumerate(items) for k, n in enumerate(needles) if n in x)
    assert mb < 100


def test_windows_of_several_lengths_and_repeated_ones():
    data = np.frombuffer(b"abcabcdab", np.uint8)
    own = Windows(data, np.array([0, 3, 0, 7, 3]), np.array([3, 3, 2, 2, 4]))
    assert len(own) == 3 and own.no[0] == own.no[1] and own.no[2] == own.no[3]
    got = own.find(np.frombuffer(b"xabcd", np.uint8), np.array([1, 1, 1, 2]), np.array([2, 3, 4, 3]))
    assert got.tolist() == [own.no[2], own.no[0], own.no[4], -1]


def test_signature_rows_need_an_other_run_first(spark):
    rows = [(5, "f", "hex", "616263{2}646566", ""), (1, "f", "literal", "abcd", ""), (9, "f", "regex", "x[0-9]y|abc", "")]
    sigs = spark.createDataFrame(rows, families.SCHEMA)
    items = spark.createDataFrame([("1", "abc..def"), ("2", "abcd"), ("3", None), ("4", "def..abc x1y")], "item_id string, text string")
    want = sorted(map(tuple, verify(items, sigs, "rlike").collect()))
    assert sorted(map(tuple, verify(items, sigs, "automaton").collect())) == want == [("1", 5), ("1", 9), ("2", 1), ("2", 9), ("4", 9)]
    import pyarrow as pa

    own = SignatureRows(np.array([5, 1]), np.array([False, True]), pa.array(["abc.*def", "abcd"], pa.large_string()), {5: b"def"})
    assert list(own) == [1, 5] and own[1] == (True, "abcd") and 7 not in own
    assert worker_cache.Tests(own).all_of([1, 5], "abcd", b"abcd") == [1] and worker_cache.Tests(own).all_of([5], "abcdef", b"abcdef") == [5]


@pytest.mark.parametrize("family, params", [
    ("passage_literal", SieveParams(beta=6, order="qgram_df", occurrence="rarest", encoding="utf-8")), ("passage_gap", SieveParams(beta=4, order="qgram_df")), ("entity", SieveParams(beta=4, order="qgram_df", occurrence="rarest")),
    ("planted", SieveParams(beta=6, occurrence="rarest", gamma=2)), ("edge", SieveParams(beta=2, order="qgram_df", occurrence="rarest")), ("edge", SieveParams(beta=6, order="freq/tf", occurrence="rarest")),
])
def test_arrays_equal_the_plans_where_data_is_counted(spark, family, params):
    items = corpora.dialogue(spark, DIR)
    sigs, more = families.FAMILIES[family](spark, DIR), {"sample": items, "profile": gram_profile(items, "raw").persist() if params.order == "freq/tf" else None}
    built = construct(sigs, params, **more)
    assert fits(sigs, params)
    assert allocate_arrays(sigs, params, **more) == (built.allocation, built.residual, built.n_forward, len(built.kept))
    built.release()


def test_grams_are_counted_by_item(spark):
    rows = [("1", "abcabcd abc"), ("2", "bcd"), ("3", None), ("4", ""), ("5", "xab"), ("6", "ab" * 700_000 + "cd")]
    items = spark.createDataFrame(rows, "item_id string, raw string")
    words = [b"abc", b"bcd", b"ab", b"zz", b"xa"]
    data, size = np.frombuffer(b"".join(words), np.uint8), np.array([len(w) for w in words])
    stored = Windows(data, np.cumsum(size) - size, size)
    got = gram_counts(items, "raw", stored, 2)[stored.no]
    assert got.tolist() == [sum((t or "").encode().count(w) > 0 for _, t in rows) for w in words]


def test_counting_grams_holds_no_hit_for_long():
    """Hits of a batch are taken by runs of items; the plan had an object for each."""
    text = np.frombuffer(b"abcdefgh" * 400_000, np.uint8)
    ends = np.arange(0, len(text) + 1, 3200)
    entries = [(0, 0, *x) for x in {(int.from_bytes(w[:2], "big"), w[2:]) for w in (b"abcdefgh"[k:] + b"abcdefgh"[:k] for k in range(8))}]
    idx = compile_index(entries, SieveParams(max_load=None))
    n, mb = peak_mb(lambda: sum(len(g[3]) for g in hit_groups(idx, text, ends)))
    assert n == sum(len(range(e - s - 7)) for s, e in zip(ends, ends[1:], strict=False)) and mb < 250


def test_hits_name_signatures_by_whole_runs(spark):
    """Thousands share gram and tail; each item is tested for its own, not for all of them."""
    sigs = spark.createDataFrame([(k, "f", "literal", f"aaaaaaaa{k:05d}", "") for k in range(4000)] + [(9000, "f", "regex", "(xx|yy)aaaaaaaa00007", ""), (9001, "f", "regex", "aaaaaaaa00009.{2}zz", ""), (9002, "f", "literal", "aa", "")], families.SCHEMA)
    items = spark.createDataFrame([(str(k), f"<aaaaaaaa{k:05d}>" * 3) for k in range(0, 6000, 3)] + [("x", "yyaaaaaaaa00007"), ("y", "aaaaaaaa00009 zzz"), ("z", None), ("w", "aaaaaaaa00009::zz")], "item_id string, text string").coalesce(1)
    idx = build_index(sigs, SieveParams())
    hints = Hints(idx, signature_runs(sigs, idx.params).toArrow().sort_by([("sig_id", "ascending"), ("alt_no", "ascending"), ("run_no", "ascending")]))
    raw, ends = column_bytes(items.where("text is not null").select("text").toArrow()["text"])
    asked = sum(len(hints.pairs(own, e, p, i, s)[0]) for _, own, e, p, i, s in hit_groups(idx, raw, ends))
    want = sorted(map(tuple, verify(items, sigs, "rlike").collect()))
    assert len(want) <= asked <= len(want) + 10
    assert sorted(map(tuple, match(items, sigs, SieveParams(), leaf_hints=True).collect())) == want
    upper = tuple(c - 32 if 97 <= c <= 122 else c for c in range(256))
    assert sorted(map(tuple, match(items, sigs, SieveParams(alphabet_map=upper), leaf_hints=True).collect())) == want


def test_entries_of_many_signatures_lie_in_arrays(spark):
    """The driver held a tuple and a row object for each signature and gram of the orders that count data."""
    n = 20_000
    sigs = spark.range(n).selectExpr("id sig_id", "'f' family", "'regex' dialect", "concat('(for|by) Customer\\\\#', lpad(id, 9, '0'), '( of|;|$)') pattern", "'' flags")
    items = spark.range(0, n, 7).selectExpr("cast(id as string) item_id", "concat('order for Customer#', lpad(id, 9, '0'), ' of X') text")
    p = SieveParams(beta=4, order="qgram_df", occurrence="rarest", encoding="utf-8")
    assert fits(sigs, p)
    entries, residual, _, _ = allocate_arrays(sigs, p, sample=items, raw_col="text")
    assert isinstance(entries, Entries) and len(entries) == n and not residual
    assert sum(x.nbytes for x in (entries.sig, entries.alt, entries.gram, entries.at)) + len(entries.tails) < 50 * n
    assert entries[-1] == list(entries)[-1] and entries == list(entries)


def test_counting_the_sample_makes_no_row_of_a_hit(spark, monkeypatch):
    items, sigs = corpora.notes(spark, DIR), families.entities(spark, DIR)
    monkeypatch.setattr(sieve, "probe", None)
    got = match(items, sigs, SieveParams(beta=4, encoding="utf-8", order="qgram_df", occurrence="rarest"), leaf_hints=True, sample=items)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, verify(items, sigs, "rlike").collect()))
