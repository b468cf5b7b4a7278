"""Helpers that all operators of this subpackage share."""

from __future__ import annotations

import re
import tempfile

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sigsieve.functions.arrow_bytes import column_bytes as string_bytes  # noqa: F401

#: Words are runs of bytes other than these (space, tab, line feed, VT, FF, CR).
SPACE_BYTES = b"\x20\x09\x0a\x0b\x0c\x0d"
WORD_PATTERN = "[^\\x20\\x09-\\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cut(df: DataFrame) -> DataFrame:
    """Cut lineage by a reliable checkpoint in the folder the cluster names.

    The folder comes from ``spark.checkpoint.dir``; a temporary one is set only where that
    is unset and everything runs in one local process, as in tests.
    """
    spark = df.sparkSession
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder and not re.fullmatch(r"local(\[[^\]]*\])?", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="sigsieve-"))
    return df.checkpoint(eager=True)


#: Most ids that a join may broadcast (about 16 MB); longer lists are shuffled.
BROADCAST_IDS = 1_000_000


def bounded(ids: DataFrame) -> DataFrame:
    """A cut list of ids, marked for broadcasting if its counted size allows it."""
    return F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids


#: Rows of an Arrow batch where whole texts go to Python: bounds both sides' buffers.
TEXT_ROWS = 1000


def text_batches(spark: SparkSession) -> None:
    """Lowers the session's Arrow batch size (a runtime setting) for columns of whole texts."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= TEXT_ROWS:
        spark.conf.set(key, str(TEXT_ROWS))


_MEMORY: dict = {}


def worker_memory() -> dict:
    """What kernels keep in a Python worker from task to task."""
    return _MEMORY


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names for helper columns that no column of ``df`` has, whatever the case."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        own = f"__{name}"
        while own.lower() in taken:
            own += "_"
        out.append(own)
    return out


def held_out(doc_id: str = "doc_id"):
    """True for the third of documents whose labels must not be learnt from."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 3 == 1, F.lit(False))


def byte_groups(offsets: np.ndarray, limit: int):
    """Cut rows into runs of at most ``limit`` bytes (a longer row is a run of its own)."""
    n = len(offsets) - 1
    i = 0
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + limit, "right")) - 1
        j = min(max(j, i + 1), n)
        yield i, j
        i = j


def splitmix(x: np.ndarray) -> np.ndarray:
    """The public 64-bit finaliser; wraps around on purpose."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def random_table(n: int, seed: int) -> np.ndarray:
    """n pseudo-random 64-bit numbers, the same everywhere."""
    with np.errstate(over="ignore"):
        return splitmix(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed))
