"""Data items from the given tables: (item_id, corpus, text, raw, n_bytes)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _items(df: DataFrame, corpus: str, item_id, text) -> DataFrame:
    out = df.select(item_id.cast("string").alias("item_id"), F.lit(corpus).alias("corpus"), text.alias("text"))
    return out.withColumn("raw", F.encode("text", "UTF-8")).withColumn("n_bytes", F.octet_length("text").cast("long"))


def prose(spark, sf_dir):
    return _items(read(spark, sf_dir, "documents"), "prose", F.col("doc_id"), F.col("text"))


def html(spark, sf_dir):
    return _items(read(spark, sf_dir, "pages"), "html", F.col("page_id"), F.col("html"))


def dialogue(spark, sf_dir):
    return _items(read(spark, sf_dir, "conversations"), "dialogue", F.concat_ws(":", "conv_id", "turn"), F.col("text"))


def packet_text() -> F.Column:
    """Event type, value with two decimals and properties, joined by bars."""
    cents = F.round(F.col("value") * 100).cast("long")
    value = F.concat(F.floor(cents / 100).cast("long").cast("string"), F.lit("."), F.lpad((cents % 100).cast("string"), 2, "0"))
    return F.concat_ws("|", "event_type", value, "props")


def packets(spark, sf_dir):
    df = read(spark, sf_dir, "events").withColumn("__p", packet_text())
    return _items(df, "packets", F.col("event_id"), F.col("__p"))


def packets_of(spark, sf_dir, first: str = "2024-01-01", last: str = "2024-01-05"):
    """Packets of a range of days, with their day."""
    df = read(spark, sf_dir, "events").withColumn("day", F.to_date("ts")).where(F.col("day").between(first, last))
    out = _items(df.withColumn("__p", packet_text()), "packets", F.col("event_id"), F.col("__p"))
    return out.join(df.select(F.col("event_id").cast("string").alias("item_id"), "day", "user_id", "event_type"), "item_id")


def sessions(spark, sf_dir, gap_minutes: int = 30):
    """Packets of one user in order, a new session after a gap, as one item."""
    from pyspark.sql import Window

    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = read(spark, sf_dir, "events").withColumn("p", packet_text())
    e = e.withColumn("new", (F.unix_micros(F.col("ts").cast("timestamp")) - F.lag(F.unix_micros(F.col("ts").cast("timestamp"))).over(w) > gap_minutes * 60_000_000).cast("int"))
    e = e.withColumn("session", F.sum(F.coalesce("new", F.lit(0))).over(w))
    own = e.groupBy("user_id", "session").agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "p"))).alias("ps"))
    text = F.array_join(F.transform("ps", lambda x: x["p"]), "\n")
    return _items(own, "sessions", F.concat_ws(":", "user_id", "session"), text)


def notes(spark, sf_dir):
    """One text per order: customer, nation, region and the order's parts and suppliers by name."""
    o, c, n, r, li, p, s = (read(spark, sf_dir, t) for t in ("orders", "customer", "nation", "region", "lineitem", "part", "supplier"))
    head = o.join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), F.col("c_nationkey") == n.n_nationkey).join(F.broadcast(r), F.col("n_regionkey") == r.r_regionkey)
    lines = li.join(p, li.l_partkey == p.p_partkey).join(s, li.l_suppkey == s.s_suppkey)
    lines = lines.select("l_orderkey", F.struct("l_linenumber", F.concat_ws(" ", F.lit("part"), "p_name", F.lit("from"), "s_name").alias("t")).alias("l"))
    body = lines.repartition("l_orderkey").groupBy("l_orderkey").agg(F.sort_array(F.collect_list("l")).alias("ls"))  # an order's lines lie apart: grouped before the shuffle, they stay as many
    text = F.concat_ws("; ", F.concat_ws(" ", F.lit("order"), F.col("o_orderkey").cast("string"), F.lit("for"), "c_name", F.lit("of"), "n_name", F.lit("in"), "r_name"), F.array_join("ls.t", "; "))
    return _items(head.join(body, F.col("o_orderkey") == F.col("l_orderkey"), "left"), "notes", F.col("o_orderkey"), text)


def packed(spark, sf_dir):
    """Fixed-width binary records of an order's lines: structured bytes that stand in for executables."""
    li = read(spark, sf_dir, "lineitem")
    word = lambda c: F.unhex(F.lpad(F.hex(F.col(c).cast("long")), 8, "0"))
    cents = lambda c: F.unhex(F.lpad(F.hex(F.round(F.col(c) * 100).cast("long")), 12, "0"))
    rec = F.concat(word("l_orderkey"), word("l_partkey"), word("l_suppkey"), word("l_linenumber"), cents("l_quantity"), cents("l_extendedprice"), cents("l_discount"), F.encode("l_returnflag", "UTF-8"), F.encode("l_linestatus", "UTF-8"))
    own = li.groupBy("l_orderkey").agg(F.array_sort(F.collect_list(F.struct("l_linenumber", rec.alias("b")))).alias("rs"))
    raw = F.aggregate("rs", F.unhex(F.lit("")), lambda a, x: F.concat(a, x["b"]))
    out = own.select(F.col("l_orderkey").cast("string").alias("item_id"), F.lit("packed").alias("corpus"), raw.alias("raw"))
    return out.select("item_id", "corpus", F.decode("raw", "ISO-8859-1").alias("text"), "raw", F.length("raw").cast("long").alias("n_bytes"))


def random_bytes(spark, sf_dir):
    """High-entropy items: chains of digests seeded by event ids."""
    e = read(spark, sf_dir, "events").select("event_id")
    raw = F.unhex(F.concat(*[F.sha2(F.concat(F.col("event_id").cast("string"), F.lit(f":{k}")), 512) for k in range(4)]))
    out = e.select(F.col("event_id").cast("string").alias("item_id"), F.lit("random").alias("corpus"), raw.alias("raw"))
    return out.select("item_id", "corpus", F.decode("raw", "ISO-8859-1").alias("text"), "raw", F.length("raw").cast("long").alias("n_bytes"))


def replicate(items: DataFrame, times: int) -> DataFrame:
    """Larger corpora for throughput: each item ``times`` times, under new ids (a narrow plan)."""
    return items.withColumn("copy", F.explode(F.sequence(F.lit(1), F.lit(times)))).withColumn("item_id", F.concat_ws("#", "item_id", "copy")).drop("copy")


CORPORA = {f.__name__: f for f in (prose, html, dialogue, packets, sessions, notes, packed, random_bytes)}


def stream(spark: SparkSession, path: str, schema: str, files_per_trigger: int = 1) -> DataFrame:
    """Parquet files of a folder as they appear."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def files(spark: SparkSession, path: str, binary: bool = True) -> DataFrame:
    """Files of a folder as items."""
    if not binary:
        df = spark.read.text(path, wholetext=True).select(F.col("value").alias("text"), F.input_file_name().alias("item_id"))
        return df.select("item_id", F.lit("files").alias("corpus"), "text", F.encode("text", "UTF-8").alias("raw"), F.octet_length("text").cast("long").alias("n_bytes"))
    df = spark.read.format("binaryFile").load(path)
    return df.select(F.col("path").alias("item_id"), F.lit("files").alias("corpus"), F.decode("content", "ISO-8859-1").alias("text"), F.col("content").alias("raw"), F.col("length").alias("n_bytes"))
