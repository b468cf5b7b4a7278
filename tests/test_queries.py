"""Every query runs on the smallest tables and equals its SQL where there is one."""

import math

import duckdb
import pytest

import __spark_entry__ as entry

DIR = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
ALL = {k: f for k, f in entry.queries().items()}
SQL = entry.oracle_sql()
#: Queries of the optional subpackage have tests of their own; workloads are tried one by one below.
CORE = [k for k, f in ALL.items() if f.__module__ == "sigsieve.workloads.queries"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from read_parquet('{DIR}/{t}.parquet')")
    return con


def canonical(value):
    if isinstance(value, float):
        return None if math.isnan(value) else round(value, 6)
    if isinstance(value, bytes | bytearray):
        return bytes(value)
    return value


def rows_of(columns, rows):
    order = sorted(range(len(columns)), key=lambda k: columns[k])
    return sorted(repr(tuple(canonical(r[k]) for k in order)) for r in rows)


@pytest.mark.parametrize("name", CORE)
def test_query(spark, duck, name):
    df = ALL[name](spark, DIR)
    got = [tuple(r) for r in df.collect()]
    assert len(set(df.columns)) == len(df.columns)
    if name in SQL:
        rel = duck.sql(SQL[name])
        assert sorted(df.columns) == sorted(rel.columns)
        assert rows_of(df.columns, got) == rows_of(rel.columns, [tuple(float(v) if type(v).__name__ == "Decimal" else v for v in r) for r in rel.fetchall()])


def test_entry_gives_rows(spark):
    df = entry.entry(spark)
    assert df.columns == ["doc_id", "sig_id"] and df.count() > 0


def test_every_oracle_has_a_query():
    assert set(SQL) <= set(ALL)


SMALL = {
    "cost_points": {"sizes": (100,), "logs": (8, 14)}, "cost_validity": {"sizes": (100,), "logs": (8, 14), "larger": 300}, "memory_scale": {"sizes": (100, 400)}, "avs_corpora": {"n": 100},
    "avs_db_scale": {"sizes": (100, 800)}, "sweep_bloom_bits": {"sizes": (100, 400), "logs": (6, 10, 14)}, "sweep_balance": {"n": 300}, "ids_scale": {"tops": (329, 539)},
}


@pytest.mark.parametrize("name", ["ids_by_day", "sweep_cover", "sweep_data_conscious", "cost_points", "cost_validity", "memory_scale", "avs_corpora", "avs_db_scale", "sweep_bloom_bits", "sweep_shape", "sweep_balance", "ids_scale"])
def test_workloads_report_shares(spark, name):
    from sigsieve.workloads.runs import WORKLOADS

    rows = WORKLOADS[name](spark, DIR, **SMALL.get(name, {})).collect()
    assert rows and all(r.value >= 0 and math.isfinite(r.value) for r in rows)
    for r in rows:
        if r.metric in ("filter_rate", "byte_filter_rate", "p_t", "p_h"):
            assert 0 <= r.value <= 1
    of = lambda metric, *keys: {tuple(r.params[k] for k in keys): r.value for r in rows if r.metric == metric}
    if name == "sweep_data_conscious":
        rate = {(r.corpus, r.params["beta"], r.params["order"]): r.value for r in rows if r.metric == "filter_rate"}
        assert rate["other half", "6", "freq/tf"] > rate["other half", "6", "freq"]
        assert rate["other half", "6", "freq"] >= rate["other half", "4", "freq"]
    if name == "ids_by_day":
        by = of("filter_rate", "day", "order")
        assert all(by[d, "freq/tf"] >= by[d, "freq"] for d, _ in by)
    if name == "cost_validity":
        assert all(r.value > 0 for r in rows if r.metric == "seconds") and {r.params["held_back"] for r in rows} == {"True", "False"}
    if name == "memory_scale":
        by = {(r.params["n"], r.metric): r.value for r in rows}
        assert by["400", "automaton"] > by["400", "index"] and by["400", "automaton"] / by["100", "automaton"] > by["400", "index_nodes"] / by["100", "index_nodes"]
    if name == "cost_points":
        cost = {r.params["log2_bits"]: r.value for r in rows if r.metric == "p_h"}
        assert cost["14"] <= cost["8"]
    if name == "avs_corpora":  # planted matches: binary items can match, and most don't
        rate = {(r.corpus, r.params["order"]): r.value for r in rows if r.metric == "filter_rate"}
        assert all(0 < rate[c, "freq/tf"] < 1 for c in ("packed", "random_bytes", "prose"))
        assert 0.9 < rate["random_bytes", "freq"] < 0.97
    if name == "avs_db_scale":
        nodes, leaves = of("bytes_nodes", "n"), of("p_t_static", "n")
        assert nodes["100",] <= nodes["800",] and leaves["800",] < 0.08
    if name == "sweep_bloom_bits":
        rate, p_h = of("filter_rate", "n", "log2_bits"), of("p_h", "n", "log2_bits")
        for n in ("100", "400"):
            assert rate[n, "6"] <= rate[n, "10"] <= rate[n, "14"] and p_h[n, "6"] >= p_h[n, "10"] >= p_h[n, "14"]
        assert rate["400", "6"] <= rate["100", "6"]
    if name == "sweep_shape":
        rate = of("filter_rate", "b", "beta", "hashes")
        two = "xor_shift+rs"
        assert rate["1", "6", two] <= rate["2", "6", two] <= rate["3", "6", two] and rate["2", "0", two] <= rate["2", "4", two] <= rate["2", "8", two]
        assert rate["2", "6", "xor_shift"] <= rate["2", "6", two] <= rate["2", "6", two + "+fnv"] + 1e-9
    if name == "sweep_balance":
        load, leaves = of("load_max", "policy", "gamma", "max_load"), of("p_t_static", "policy", "gamma", "max_load")
        assert load["balanced", "3", "None"] <= load["balanced", "1", "None"] <= load["first", "1", "None"]
        assert leaves["balanced", "1", "None"] <= leaves["balanced", "3", "None"]
    if name == "ids_scale":
        rate = of("filter_rate", "n", "order")
        assert all(rate[n, "freq/tf"] >= rate[n, "freq"] for n, _ in rate) and len(rate) == 4


def test_entity_workload_holds_notes_against_every_family(spark):
    from pyspark.sql import functions as F

    from sigsieve.plans.match import match
    from sigsieve.sources import corpora, families
    from sigsieve.workloads.runs import IE, ie_entities

    trade, notes = families.trade_entities(spark, DIR), corpora.notes(spark, DIR)
    t = {n: spark.read.parquet(f"{DIR}/{n}.parquet") for n in ("customer", "nation", "supplier", "part", "lineitem")}
    size = sum(t[n].count() for n in ("customer", "nation", "supplier")) + t["part"].select("p_name").distinct().count() + trade.where("sig_id >= 5000000000").count() + len(families.PLANTED)
    rows = ie_entities(spark, DIR).where("corpus = 'notes' and metric = 'items'").collect()
    assert {(r.family, r.params["signatures"]) for r in rows} >= {("entity", str(size))} and {r.family for r in rows} == {"entity", "entity_some"}
    own = trade.where("sig_id < 5000000000")
    got = {(int(r.item_id), r.sig_id) for r in match(notes, own, IE).collect()}
    name = t["part"].groupBy("p_name").agg(F.min("p_partkey").alias("k"))
    lines = t["lineitem"].join(t["part"].join(name, "p_name"), F.col("l_partkey") == F.col("p_partkey"))
    want = {(r.l_orderkey, 3_000_000_000 + r.l_suppkey) for r in lines.collect()} | {(r.l_orderkey, 4_000_000_000 + r.k) for r in lines.collect()}
    assert len(want) > 1000 and got == want


def test_statistics_come_from_all_items(spark, monkeypatch):
    from pyspark.sql import functions as F

    from sigsieve.operators.grams import gram_profile
    from sigsieve.sources import corpora
    from sigsieve.workloads import queries, runs

    seen = []
    monkeypatch.setattr(runs, "measure", lambda items, sigs, p, **data: seen.append((items, data)) or {"x": 0})
    runs.ie_entities(spark, DIR)
    pairs = [(items, data["sample"]) for items, data in seen if "sample" in data]
    assert len(pairs) == 4 and all(a.count() == b.count() for a, b in pairs)
    total = lambda df: df.agg(F.sum("tf")).first()[0]
    want = total(gram_profile(corpora.packets(spark, DIR), "raw"))
    for run in (runs.ids_by_day, lambda s, d: runs.ids_scale(s, d, (310,))):
        seen.clear()
        run(spark, DIR)
        assert total(seen[0][1]["profile"]) == want
    monkeypatch.setattr(queries, "match", lambda items, *_, **data: seen.append((items, data)) or spark.createDataFrame([], "item_id string, sig_id long"))
    queries.match_entity_notes(spark, DIR)
    assert seen[-1][1]["sample"].count() == seen[-1][0].count()
