"""Signature families over the given tables: (sig_id, family, dialect, pattern, flags)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sigsieve.sources.corpora import read

SCHEMA = "sig_id long, family string, dialect string, pattern string, flags string"
COLUMNS = ("sig_id", "family", "dialect", "pattern", "flags")


def _family(df: DataFrame, name: str, dialect: str, sig_id, pattern, flags: str = "") -> DataFrame:
    return df.select(sig_id.cast("long").alias("sig_id"), F.lit(name).alias("family"), F.lit(dialect).alias("dialect"), pattern.alias("pattern"), F.lit(flags).alias("flags"))


def passage_literal(spark, sf_dir):
    """Whole benchmark passages: long literals."""
    return _family(read(spark, sf_dir, "benchmark"), "passage_literal", "literal", F.col("item_id"), F.col("text"))


def passage_gap(spark, sf_dir, width: int = 10, gap: int = 40):
    """Two windows of a passage with a bounded gap between them; letters, digits and spaces only."""
    p = read(spark, sf_dir, "benchmark").select("item_id", F.explode(F.expr(f"sequence(1, greatest(length(text) - {2 * width + gap}, 1), 50)")).alias("at"), "text")
    p = p.select("item_id", "at", F.substring("text", F.col("at"), F.lit(width)).alias("a"), F.substring("text", F.col("at") + width + gap // 2, F.lit(width)).alias("b"))
    p = p.where("a rlike '^[A-Za-z0-9 ]{%d}$' and b rlike '^[A-Za-z0-9 ]{%d}$'" % (width, width))
    return _family(p, "passage_gap", "regex", F.col("item_id") * 1000 + F.col("at"), F.concat("a", F.lit(f"[^\\n]{{1,{gap}}}"), "b"))


#: Hand-written signatures of short heads, classes and alternations.
PLANTED = (
    (1, "token = \"[0-9a-f]{40}\""),
    (2, "[a-z]+\\.[0-9]+@mail[0-9]+\\.example\\.com"),
    (3, "Licensed under the (Apache|MIT) License"),
    (4, "(All rights|all rights) reserved"),
    (5, "GNU (Lesser )?General Public License"),
    (6, "[Cc]opyright [0-9]{4}"),
)


def planted(spark, sf_dir=None):
    return spark.createDataFrame([(k, "planted", "regex", p, "") for k, p in PLANTED], SCHEMA)


EVENT_TYPES = ("click", "view", "purchase", "login", "logout")


def packet_rules(spark, sf_dir, low: int = 300, high: int = 539):
    """A short rule for each event type and whole value of a range: type, bar, value, dot."""
    kinds = read(spark, sf_dir, "events").select("event_type").distinct().withColumn("k", F.expr("row_number() over (order by event_type)"))
    rules = kinds.withColumn("v", F.explode(F.sequence(F.lit(low), F.lit(high))))
    return _family(rules, "packet_rule", "literal", F.col("k") * 10_000 + F.col("v"), F.concat("event_type", F.lit("|"), F.col("v").cast("string"), F.lit(".")))


def quote(c: F.Column) -> F.Column:
    return F.regexp_replace(c, "([^A-Za-z0-9 _])", "\\\\$1")


def entities(spark, sf_dir, limit_customers: int | None = None):
    """Name variants of customers and nations, with optional and alternative pieces."""
    c = read(spark, sf_dir, "customer")
    if limit_customers is not None:
        c = c.where(F.col("c_custkey") <= limit_customers)
    customers = _family(c, "entity", "regex", F.lit(1_000_000_000) + F.col("c_custkey"), F.concat(F.lit("(for|by) "), quote(F.col("c_name")), F.lit("( of|;|$)")))
    nations = _family(read(spark, sf_dir, "nation"), "entity", "regex", F.lit(2_000_000_000) + F.col("n_nationkey"), F.concat(F.lit("(of|from) (the )?"), quote(F.col("n_name")), F.lit(" in")))
    return customers.unionByName(nations)


def trade_entities(spark, sf_dir):
    """Name variants of suppliers, of parts (one signature a name) and of the pages' hosts."""
    s = read(spark, sf_dir, "supplier")
    suppliers = _family(s, "entity", "regex", F.lit(3_000_000_000) + F.col("s_suppkey"), F.concat(F.lit("(from|by) "), quote(F.col("s_name")), F.lit("( of|;|$)")))
    p = read(spark, sf_dir, "part").groupBy("p_name").agg(F.min("p_partkey").alias("k"))
    parts = _family(p, "entity", "regex", F.lit(4_000_000_000) + F.col("k"), F.concat(F.lit("(part|a) "), quote(F.col("p_name")), F.lit("s?( from|;|$)")))
    h = read(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host")).where("host != ''").groupBy("host").agg(F.min("page_id").alias("k"))
    hosts = _family(h, "entity", "regex", F.lit(5_000_000_000) + F.col("k"), F.concat(F.lit("https?://"), quote(F.col("host"))))
    return suppliers.unionByName(parts).unionByName(hosts)


def edge(spark, sf_dir=None):
    """Signatures at the limits of the method."""
    rows = ["a", "ab", "abcdefgh", "x*", "[Aa]b[Cc]", "é", "École|école", "abcdefgh", "a.c", "^The "]
    return spark.createDataFrame([(k, "edge", "regex", p, "") for k, p in enumerate(rows)], SCHEMA)


def generate(model: DataFrame, n: int, seed: int = 42, partitions: int = 8) -> DataFrame:
    """``n`` signatures like those of a model set: its lengths, byte pairs and wildcard share.

    Lengths and wildcards are drawn from the model's, letters from its first-order chain; every
    draw is a hash of seed, number and place, so the result doesn't depend on partitioning.
    """
    from sigsieve.plans.grammar import _flat, parse, plain_runs

    lengths, gaps, chain = [], [], np.zeros((128, 128))
    for r in model.select("pattern", "dialect", "flags").collect():
        runs = [x for x in plain_runs(_flat(parse(r.pattern, r.dialect, r.flags or ""))) if x]
        if not runs:
            continue
        lengths.append(sum(map(len, runs)))
        gaps.append(len(runs) - 1)
        for x in runs:
            x = bytes(c for c in x if 32 <= c < 127)
            np.add.at(chain, (list(x[:-1]), list(x[1:])), 1)
    if not lengths:
        raise ValueError("the model has no concrete signature")
    start = chain.sum(1)
    chain = np.where(start[:, None] > 0, chain, start[None, :])
    steps = np.cumsum(chain / np.maximum(chain.sum(1, keepdims=True), 1), axis=1)
    first = np.cumsum(start / start.sum())
    shared = model.sparkSession.sparkContext.broadcast((np.array(lengths), np.array(gaps), steps, first))

    def run(batches):
        size, gap, steps, first = shared.value
        for batch in batches:
            ids, patterns = batch.column(0).to_numpy(), []
            for i in ids:
                rng = np.random.default_rng([seed, int(i)])
                k = int(rng.integers(len(size)))
                u = rng.random(int(size[k]))
                c = int(min(np.searchsorted(first, u[0]), 126))
                own = [c]
                for x in u[1:]:
                    c = int(min(np.searchsorted(steps[c], x), 126))
                    own.append(c)
                text = "".join(chr(max(c, 32)) for c in own).replace("?", "_").replace("*", "_")
                cuts = sorted(rng.integers(1, max(len(text), 2), int(gap[k])).tolist())
                patterns.append("*".join(text[a:b] for a, b in zip([0, *cuts], [*cuts, len(text)], strict=True)))
            n = len(ids)
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(["synthetic"] * n), pa.array(["glob"] * n), pa.array(patterns, pa.string()), pa.array([""] * n)], list(COLUMNS))

    return model.sparkSession.range(0, n, 1, partitions).mapInArrow(run, SCHEMA)


#: Items that byte signatures are cut from, so that about five in a hundred items match one.
TWENTIETH = "cast(conv(substring(md5(item_id), 1, 4), 16, 10) as bigint) % 20 = 0"


def packed_windows(spark, sf_dir):
    """Byte signatures of packed records: part, supplier, line, quantity and price of the first line of
    one order in twenty, every other one with a gap for the line number."""
    from sigsieve.sources.corpora import packed

    key = F.col("item_id").cast("long")
    p = packed(spark, sf_dir).where(TWENTIETH).withColumn("h", F.lower(F.hex(F.substring("raw", 5, 24))))
    gap = F.concat(F.substring("h", 1, 16), F.lit("{4}"), F.substring("h", 25, 24))
    return _family(p, "packed_window", "hex", key, F.when(key % 2 == 0, gap).otherwise(F.col("h")))


def digest_windows(spark, sf_dir):
    """Byte signatures of random items: sixteen bytes of one in twenty."""
    from sigsieve.sources.corpora import random_bytes

    p = random_bytes(spark, sf_dir).where(TWENTIETH)
    return _family(p, "digest_window", "hex", F.col("item_id").cast("long"), F.lower(F.hex(F.substring("raw", 33, 16))))


def generate_binary(spark: SparkSession, model: DataFrame, n: int, seed: int = 42, partitions: int = 8) -> DataFrame:
    """``n`` byte signatures like those of a model set, over all 256 byte values: its lengths, pairs of
    neighbouring bytes and gaps. Draws are hashes of seed, number and place."""
    from sigsieve.plans.grammar import _flat, parse, plain_runs

    lengths, gaps, chain = [], [], np.zeros((256, 256))
    for r in model.select("pattern", "dialect", "flags").collect():
        runs = plain_runs(_flat(parse(r.pattern, r.dialect, r.flags or "", "latin-1")))
        if runs:
            lengths.append(sum(map(len, runs)))
            gaps.append(len(runs) - 1)
            for x in runs:
                np.add.at(chain, (list(x[:-1]), list(x[1:])), 1)
    if not lengths:
        raise ValueError("the model has no concrete signature")
    start = chain.sum(1)
    chain = np.where(start[:, None] > 0, chain, start[None, :])
    steps = np.cumsum(chain / chain.sum(1, keepdims=True), axis=1)
    shared = spark.sparkContext.broadcast((np.array(lengths), np.array(gaps), (steps + np.arange(256)[:, None]).ravel(), np.cumsum(start / start.sum())))

    def draw(ids, place):
        x = (ids.astype(np.uint64) + np.uint64(seed << 32)) * np.uint64(0x9E3779B97F4A7C15) + np.uint64((place + 1) * 0xD1B54A32D192ED03 % (1 << 64))
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return ((x ^ (x >> np.uint64(31))) >> np.uint64(11)).astype(float) / (1 << 53)

    def run(batches):
        size, gap, flat, first = shared.value
        for batch in batches:
            ids = batch.column(0).to_numpy()
            kind = (draw(ids, 0) * len(size)).astype(int)
            out = np.zeros((len(ids), int(size[kind].max(initial=1))), np.uint8)
            c = np.minimum(np.searchsorted(first, draw(ids, 1)), 255)
            out[:, 0] = c
            for t in range(1, out.shape[1]):
                c = np.clip(np.searchsorted(flat, c + draw(ids, t + 1)) - 256 * c, 0, 255)
                out[:, t] = c
            cuts = [(draw(ids, -2 - k) * (size[kind] - 1)).astype(int) + 1 for k in range(int(gap[kind].max(initial=0)))]
            patterns = []
            for i, k in enumerate(kind):
                own = out[i, : size[k]].tobytes().hex()
                at = sorted({0, len(own), *(2 * int(c[i]) for c in cuts[: gap[k]])})
                patterns.append("*".join(own[a:b] for a, b in zip(at, at[1:], strict=False)))
            n = len(ids)
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(["synthetic"] * n), pa.array(["hex"] * n), pa.array(patterns, pa.string()), pa.array([""] * n)], list(COLUMNS))

    return spark.range(0, n, 1, partitions).mapInArrow(run, SCHEMA)


FAMILIES = {"passage_literal": passage_literal, "passage_gap": passage_gap, "planted": planted, "packet_rule": packet_rules, "entity": entities, "edge": edge, "packed_window": packed_windows, "digest_window": digest_windows}


def read_signatures(spark: SparkSession, path: str, fmt: str = "csv", family: str = "file", dialect: str = "regex") -> DataFrame:
    """Signature files: csv or json with the columns of SCHEMA, or text with a pattern a line."""
    if fmt == "text":
        lines = spark.read.text(path).where("value <> ''")
        return lines.select(F.xxhash64("value").alias("sig_id"), F.lit(family).alias("family"), F.lit(dialect).alias("dialect"), F.col("value").alias("pattern"), F.lit("").alias("flags"))
    reader = spark.read.schema(SCHEMA)
    return (reader.option("header", True).csv(path) if fmt == "csv" else reader.json(path)).na.fill({"flags": "", "dialect": dialect, "family": family})


def register_pack_source(spark: SparkSession) -> None:
    """Registers the reader ``signature_pack``: files of lines ``id<TAB>dialect<TAB>flags<TAB>pattern``.

    Each file is a partition; lines that start with # are comments. The path must be one that
    Python can open on every executor; for other stores use :func:`read_signatures`.
    """
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Pack(DataSource):
        @classmethod
        def name(cls):
            return "signature_pack"

        def schema(self):
            return SCHEMA

        def reader(self, schema):
            return Reader(self.options)

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.path, self.family = options["path"], options.get("family", "pack")

        def partitions(self):
            import glob
            import os

            names = sorted(glob.glob(os.path.join(self.path, "*"))) if os.path.isdir(self.path) else [self.path]
            return [InputPartition(n) for n in names]

        def read(self, partition):
            with open(partition.value, encoding="utf-8") as f:
                for line in f:
                    line = line.rstrip("\n")
                    if line and not line.startswith("#"):
                        key, dialect, flags, pattern = line.split("\t", 3)
                        yield int(key), self.family, dialect, pattern, flags

    spark.dataSource.register(Pack)
