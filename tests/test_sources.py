"""Signature files, saved indexes, corpora, generator, SQL functions, measures."""

import pytest
from pyspark.sql import functions as F

from sigsieve import api
from sigsieve.measures import cost_model
from sigsieve.measures.accuracy import index_stats, scan_counters
from sigsieve.operators import sieve
from sigsieve.plans.build import build_index, construct
from sigsieve.plans.match import match
from sigsieve.plans.params import SieveParams, suggest_b
from sigsieve.sources import corpora, families, store

DIR = "/root/testdata/sf0.001"


def test_saved_versions(spark, tmp_path):
    sigs = families.passage_literal(spark, DIR)
    path = str(tmp_path / "idx")
    a = build_index(sigs, SieveParams(), version=1)
    b = build_index(sigs.where("sig_id < 10"), SieveParams(beta=3, hashes=("fnv",)), version=2)
    store.save_index(spark, a, path)
    store.save_index(spark, b, path)
    assert {(r.version, r.entries) for r in store.index_versions(spark, path).collect()} == {(1, len(a.entries)), (2, len(b.entries))}
    back = store.load_index(spark, path)
    assert back.version == 2 and back.params == b.params and (back.bits == b.bits).all()
    assert sorted(store.load_index(spark, path, 1).entries) == sorted(a.entries)


@pytest.mark.parametrize("fmt", ["csv", "json", "text"])
def test_signature_files(spark, tmp_path, fmt):
    rows = spark.createDataFrame([(1, "f", "regex", "abc+d", ""), (2, "f", "regex", "x|y,z", "i")], families.SCHEMA)
    path = str(tmp_path / fmt)
    if fmt == "text":
        rows.select("pattern").coalesce(1).write.text(path)
    else:
        rows.coalesce(1).write.format(fmt).option("header", True).save(path)
    got = families.read_signatures(spark, path, fmt)
    assert {r.pattern for r in got.collect()} == {"abc+d", "x|y,z"} and got.columns == list(families.COLUMNS)


def test_corpora(spark):
    for name, f in corpora.CORPORA.items():
        df = f(spark, DIR)
        assert df.columns == ["item_id", "corpus", "text", "raw", "n_bytes"], name
        assert df.where(F.length("raw") != F.col("n_bytes")).count() == 0 and df.count() > 0
        assert df.select("item_id").distinct().count() == df.count()


def test_files_as_items(spark, tmp_path):
    (tmp_path / "a.bin").write_bytes(b"\x00\xff needle")
    got = corpora.files(spark, str(tmp_path)).first()
    assert bytes(got.raw) == b"\x00\xff needle" and got.n_bytes == 9


def test_generator_is_deterministic(spark):
    model = families.passage_gap(spark, DIR)
    a, b = (families.generate(model, 50, partitions=p).orderBy("sig_id").collect() for p in (1, 5))
    assert a == b and any("*" in r.pattern for r in a)


@pytest.mark.parametrize("params", [SieveParams(b=b, beta=beta, gamma=g, policy=p, refine=r, max_load=m) for b, beta, g, p, r, m in [(1, 0, 1, "first", False, None), (3, 2, 2, "random", True, 1), (2, 8, 3, "balanced", True, 2), (4, 3, 1, "balanced", True, -1), (2, 6, 1, "balanced", True, -1)]])
def test_answers_do_not_depend_on_parameters(spark, params):
    items, sigs = corpora.prose(spark, DIR), families.planted(spark).unionByName(families.edge(spark).withColumn("sig_id", F.col("sig_id") + 100))
    got = {(r.item_id, r.sig_id) for r in match(items, sigs, params).collect()}
    assert got == {(r.item_id, r.sig_id) for r in match(items, sigs, use_sieve=False).collect()}


def test_symbol_classes(spark):
    fold = tuple(c | 32 if 65 <= c <= 90 else c for c in range(256))
    items, sigs = corpora.prose(spark, DIR), families.passage_literal(spark, DIR)
    idx = build_index(sigs, SieveParams(alphabet_map=fold))
    assert {(r.item_id, r.sig_id) for r in match(items, sigs, idx=idx).collect()} == {(r.item_id, r.sig_id) for r in match(items, sigs, use_sieve=False).collect()}


def test_native_filters_reach_the_scan(spark):
    idx = build_index(families.passage_literal(spark, DIR))
    docs = corpora.read(spark, DIR, "documents")
    df = sieve.sieve(docs, idx, "text").where("lang = 'en' and doc_id < 500").select("doc_id")
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(lang,en)" in plan and "Exchange" not in plan and "source" not in plan.split("ReadSchema")[1]


def test_sql_functions(spark):
    sigs = families.passage_literal(spark, DIR)
    corpora.prose(spark, DIR).createOrReplaceTempView("items")
    api.register(spark, sigs)
    n = spark.sql("select count(*) n from items where sieve_hit(text)").first().n
    assert n == sieve.sieve(corpora.prose(spark, DIR), build_index(sigs), "text").count()
    assert [tuple(r) for r in spark.sql("select * from match_positions('xaab', 'a+b')").collect()] == [(1, 4)]
    assert [r.bytes for r in spark.sql("select bytes from rewrite_signature('[Aa]b[Cc]', 'regex')").collect()] == [b"AbC", b"Abc", b"abC", b"abc"]


def test_counters_agree_with_the_sieve(spark):
    items, sigs = corpora.prose(spark, DIR), families.passage_literal(spark, DIR)
    idx = build_index(sigs)
    c = scan_counters(items, idx)
    assert c["candidates"] == sieve.sieve(items, idx, "text").count() and c["items"] == items.count()
    assert c["leaf_reaches"] <= c["positions"] and c["level2"] <= c["level1"]
    s = index_stats(idx)
    assert 0 < s["p_t_static"] < 0.01 and s["bytes_filters"] == len(idx.bits) * 2048


def test_refinement_never_grows(spark):
    for f in (families.passage_literal, families.passage_gap):
        c = construct(f(spark, DIR), SieveParams())
        assert len(c.kept) <= c.n_forward and len(c.allocation) >= f(spark, DIR).count()


def test_cost_model_recovers_costs():
    true = cost_model.CostModel(1e-9, 2e-8, 3e-7)
    runs = [({"positions": p, "leaf_reaches": r, "candidate_bytes": b}, 0.0) for p, r, b in ((1e6, 1e4, 1e3), (2e6, 5e5, 1e5), (1e6, 9e5, 2e6), (5e6, 1e3, 5e5))]
    fitted = cost_model.fit([(c, true.seconds(c)) for c, _ in runs])
    assert all(abs(getattr(fitted, k) - getattr(true, k)) < 1e-3 * getattr(true, k) for k in ("traverse", "hashing", "verify"))
    assert true.per_position(0.1, 0.5) == pytest.approx(1e-9 + 0.1 * (2e-8 + 0.5 * 3e-7))


def test_suggested_height():
    assert suggest_b([9, 2, 30]) == 2 and suggest_b([]) == 3 and suggest_b([1]) == 1


def test_null_items_and_empty_tables(spark):
    sigs = families.planted(spark)
    none = spark.createDataFrame([("a", None), (None, "All rights reserved"), ("c", "")], "item_id string, text string")
    assert {(r.item_id, r.sig_id) for r in match(none, sigs).collect()} == {(None, 4)}
    assert match(none.limit(0), sigs).count() == 0 and match(none, sigs.limit(0)).count() == 0


def test_signature_pack_source(spark, tmp_path):
    (tmp_path / "a.pack").write_text("# comment\n7\tregex\t\ta\tb|c\n8\tglob\ti\tx?y\n")
    families.register_pack_source(spark)
    got = spark.read.format("signature_pack").option("family", "own").load(str(tmp_path)).collect()
    assert {(r.sig_id, r.family, r.dialect, r.pattern, r.flags) for r in got} == {(7, "own", "regex", "a\tb|c", ""), (8, "own", "glob", "x?y", "i")}


def test_views_and_observation(spark):
    from sigsieve.measures.accuracy import observed

    items, sigs = corpora.prose(spark, DIR), families.planted(spark)
    idx = api.register(spark, sigs, SieveParams(beta=3), items=items)
    assert spark.sql("select count(*) n from matches where item_id not in (select item_id from candidates)").first().n == 0
    df, o = observed(sieve.flag(items, idx, "text"), "one")
    df.write.format("noop").mode("overwrite").save()
    assert o.get["items"] == items.count() and o.get["candidates"] == spark.table("candidates").count()
