"""Streams: the same matches as in batch, late rows, restarts, packets that share a signature, index swaps."""

import datetime as dt
import random

import pytest
from pyspark.sql import functions as F

from sigsieve.operators import sieve
from sigsieve.operators.verify import verify
from sigsieve.plans.build import build_index
from sigsieve.plans.params import SieveParams
from sigsieve.sources import corpora, families
from sigsieve.streaming.adaptive import AdaptiveSieve
from sigsieve.streaming.scan import carry_over, drop_replays, enrich, session_rate, stream_matches, windowed_rate

DIR = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def packets(spark):
    e = corpora.read(spark, DIR, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.select(F.col("event_id").cast("string").alias("item_id"), "user_id", "ts", corpora.packet_text().alias("text")).persist()


def write_days(packets, path, shuffled=False):
    rows = packets.withColumn("day", F.to_date("ts"))
    if shuffled:
        rows = rows.withColumn("day", F.when(F.pmod(F.xxhash64("item_id"), F.lit(20)) == 0, F.date_add("day", 1)).otherwise(F.col("day")))
    for k, r in enumerate(rows.select("day").distinct().orderBy("day").collect()):
        rows.where(F.col("day") == r.day).drop("day").coalesce(1).write.mode("append").parquet(str(path))
        if k > 5:
            break
    return rows


def run(df, name, spark, mode="append", checkpoint=None):
    w = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        w = w.option("checkpointLocation", str(checkpoint))
    w.start().awaitTermination()
    return spark.table(name)


def test_stream_equals_batch(spark, packets, tmp_path):
    sigs = families.packet_rules(spark, DIR, 1, 40)
    idx = build_index(sigs, SieveParams(beta=3))
    write_days(packets, tmp_path / "in", shuffled=True)
    batch = spark.read.parquet(str(tmp_path / "in"))
    live = corpora.stream(spark, str(tmp_path / "in"), batch._jdf.schema().toDDL(), 2)
    got = {(r.item_id, r.sig_id) for r in run(stream_matches(live, sigs, idx), "m1", spark).collect()}
    want = {(r.item_id, r.sig_id) for r in verify(batch, sigs, "literal").collect()}
    assert got == want and want


def test_windows_drop_late_rows_but_matches_do_not(spark, packets, tmp_path):
    sigs = families.packet_rules(spark, DIR, 1, 40)
    idx = build_index(sigs, SieveParams(beta=3))
    flagged = sieve.flag(packets, idx, "text").select("item_id", "user_id", "ts", "is_candidate")
    flagged.coalesce(1).write.parquet(str(tmp_path / "in"))
    late = flagged.limit(1).withColumn("ts", F.col("ts") - F.expr("interval 30 days"))
    late.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    schema = flagged._jdf.schema().toDDL()
    live = run(windowed_rate(corpora.stream(spark, str(tmp_path / "in"), schema), "1 day"), "w1", spark, "update")
    total = windowed_rate(flagged, "1 day").agg(F.sum("items")).first()[0]
    latest = live.groupBy("start").agg(F.max("items").alias("n")).agg(F.sum("n")).first()[0]
    assert total == packets.count() and total <= latest <= total + 1
    assert session_rate(flagged, "user_id").agg(F.sum("items")).first()[0] == total


def test_restart_continues(spark, packets, tmp_path):
    sigs = families.packet_rules(spark, DIR, 1, 40)
    idx = build_index(sigs, SieveParams(beta=3))
    days = packets.withColumn("day", F.to_date("ts"))
    first, rest = days.where("day < '2024-01-05'").drop("day"), days.where("day >= '2024-01-05'").drop("day")
    schema = packets._jdf.schema().toDDL()

    def go(name):
        out = stream_matches(corpora.stream(spark, str(tmp_path / "in"), schema), sigs, idx)
        out.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start().awaitTermination()

    first.coalesce(1).write.parquet(str(tmp_path / "in"))
    go("a")
    rest.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    go("b")
    got = sorted((r.item_id, r.sig_id) for r in spark.read.parquet(str(tmp_path / "out")).collect())
    assert got == sorted((r.item_id, r.sig_id) for r in verify(packets, sigs, "literal").collect())


def test_signature_across_packets(spark, tmp_path):
    rng = random.Random(1)
    t0 = dt.datetime(2024, 1, 1)
    text = {u: "".join(rng.choice("ab") for _ in range(60)) for u in (1, 2)}
    rows = [(u, t0 + dt.timedelta(seconds=k), text[u][k * 5 : k * 5 + 5]) for u in text for k in range(12)]
    df = spark.createDataFrame(rows, "user_id long, ts timestamp, text string")
    for k in range(4):
        df.where(F.second("ts").between(3 * k, 3 * k + 2)).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    needles = [(1, "abab"), (2, "bbaab"), (3, "aaaaaaa")]
    got = sorted((r.user_id, r.sig_id, r.at) for r in run(carry_over(corpora.stream(spark, str(tmp_path / "in"), df._jdf.schema().toDDL()), needles), "c1", spark).collect())
    want = sorted((u, s, i) for u, t in text.items() for s, p in needles for i in range(len(t)) if t.startswith(p, i))
    assert got == want and want


def test_adaptive_sieve_swaps_without_changing_answers(spark, packets, tmp_path):
    sigs = families.packet_rules(spark, DIR)
    write_days(packets, tmp_path / "in")
    batch = spark.read.parquet(str(tmp_path / "in"))
    adaptive = AdaptiveSieve(sigs, SieveParams(beta=3))
    out = {}

    def sink(matches, epoch, version):
        out[epoch] = ({(r.item_id, r.sig_id) for r in matches.collect()}, version)

    live = corpora.stream(spark, str(tmp_path / "in"), batch._jdf.schema().toDDL(), 2)
    live.writeStream.foreachBatch(adaptive.process(sink)).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start().awaitTermination()
    assert set().union(*(m for m, _ in out.values())) == {(r.item_id, r.sig_id) for r in verify(batch, sigs, "literal").collect()}
    assert adaptive.index.version > 1 and adaptive.history[-1]["p_t"] <= adaptive.history[0]["p_t"]


def test_replays_and_static_side(spark, packets, tmp_path):
    some = packets.where("cast(item_id as int) < 50")
    for _ in range(2):
        some.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    users = spark.range(0, 1000, 2).select(F.col("id").alias("user_id"), F.lit("even").alias("kind"))
    live = corpora.stream(spark, str(tmp_path / "in"), packets._jdf.schema().toDDL())
    got = run(enrich(drop_replays(live), users, "user_id"), "r1", spark).collect()
    assert len(got) == some.count() and all((r.kind == "even") == (r.user_id % 2 == 0) for r in got)
    assert drop_replays(spark.read.parquet(str(tmp_path / "in"))).count() == some.count()
