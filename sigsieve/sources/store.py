"""Saved indexes: one Parquet partition a version."""

from __future__ import annotations

from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sigsieve.operators.index import CompiledIndex, compile_index
from sigsieve.plans.params import SieveParams

ENTRIES = "sig_id long, alt_no int, gram long, tail binary"


def save_index(spark: SparkSession, idx: CompiledIndex, path: str) -> None:
    """Writes a version's entries, residual and parameters; the layout is rebuilt on loading."""
    params = {k: str(v) for k, v in asdict(idx.params).items()}
    rows = [(s, a, g, t) for s, a, g, t in idx.entries] + [(s, -1, None, None) for s in idx.residual] + [(None, None, None, None)]
    df = spark.createDataFrame(rows, ENTRIES).withColumn("params", F.create_map(*[F.lit(x) for kv in params.items() for x in kv])).withColumn("version", F.lit(idx.version))
    df.coalesce(1).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("version").parquet(path)


def index_versions(spark: SparkSession, path: str) -> DataFrame:
    """(version, entries) of all saved versions."""
    return spark.read.parquet(path).groupBy("version").agg(F.count_if(F.col("gram").isNotNull()).alias("entries"))


def load_index(spark: SparkSession, path: str, version: int | None = None) -> CompiledIndex:
    """A saved version, the latest by default."""
    import ast

    df = spark.read.parquet(path)
    version = version if version is not None else df.agg(F.max("version")).first()[0]
    rows = df.where(F.col("version") == version).collect()
    raw = rows[0].params
    kinds = {f: type(getattr(SieveParams(), f)) for f in SieveParams.__dataclass_fields__}
    params = SieveParams(**{k: v if kinds[k] is str else ast.literal_eval(v) for k, v in raw.items()})
    entries = [(r.sig_id, r.alt_no, r.gram, bytes(r.tail)) for r in rows if r.gram is not None]
    return compile_index(entries, params, sorted(r.sig_id for r in rows if r.alt_no == -1), version)
