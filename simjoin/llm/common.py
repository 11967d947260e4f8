"""Helpers that the corpus operators share."""

from __future__ import annotations

import ctypes
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: For ``bytes.translate``: what is no part of a word becomes a space, A-Z becomes a-z; bytes of other characters stay.
FOLD = bytes(b if b >= 0x80 or 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A else b + 32 if 0x41 <= b <= 0x5A else 0x20 for b in range(256))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``. Where it is unset a temporary one is used in local
    mode; on a cluster, whose machines would not see it, that is an error."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.getCheckpointDir():
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="corpus-checkpoint-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def fresh_path(spark: SparkSession, label: str) -> str:
    """A path in the shared folder that nothing else uses."""
    base = shared_dir(spark)
    return f"{base if '://' in base or base.startswith('file:') else 'file://' + base}/{label}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once as Parquet into the shared folder and read it back: lineage ends there, and a lost executor costs nothing."""
    path = fresh_path(df.sparkSession, label)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def text_slices(batch: pa.RecordBatch, column: str, most_bytes: int = 4 << 20) -> Iterator[tuple[int, int]]:
    """Row ranges of ``batch`` whose texts take at most ``most_bytes`` together, or a single longer row."""
    lengths = pc.binary_length(batch.column(column)).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
    start, held = 0, 0
    for i, n in enumerate(lengths):
        if i > start and held + n > most_bytes:
            yield start, i
            start, held = i, 0
        held += n
    if len(lengths) > start:
        yield start, len(lengths)


def release_memory() -> None:
    """Give the system back what this process has freed; the allocators keep it otherwise."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc's
    if trim:
        trim(0)


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``run`` for a Python worker, which lives on after its task and waits beside others: freed memory goes back before and after."""

    def leanly(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release_memory()  # what earlier tasks of this worker have left
        try:
            yield from run(batches)
        finally:
            release_memory()

    return leanly


def crc_remainder(column: str, modulus: int) -> Column:
    """crc32 of a number's decimal text, modulo ``modulus``; null for null."""
    return F.pmod(F.crc32(F.col(column).cast("string").cast("binary")), F.lit(modulus)).cast("int")


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, modulus: int, held_out: int, most_rows: int) -> DataFrame:
    """(text, y) of documents with a label of 0 or 1, outside the held-out fold.

    At most ``most_rows`` labels are taken, those with the least hash of their doc_id, and at most as many different texts of
    those ids, each once with its least label: rows that repeat multiply nothing. What is broadcast has a fixed bound, and the
    texts stay where they are until chosen. Null labels and ids give nothing.
    """
    order = F.xxhash64(F.lit(label), "__id")
    chosen = (
        labels.select(F.col("doc_id").alias("__id"), F.col(label).cast("int").alias("y"))
        .filter(F.col("y").isin(0, 1) & (crc_remainder("__id", modulus) != held_out)).orderBy(order, "y").limit(most_rows)
    )
    texts = docs.select(F.col("doc_id").alias("__id"), "text", F.xxhash64("text").alias("__h"))
    rows = texts.select("__id", "__h").join(F.broadcast(chosen), "__id").groupBy("__id", "__h").agg(F.min("y").alias("y")).orderBy(order, "__h").limit(most_rows)
    return texts.join(F.broadcast(rows), ["__id", "__h"]).groupBy("__id", "__h").agg(F.first("text").alias("text"), F.first("y").alias("y")).select("text", "y")


#: Keys that count as hot, at most: what ``hot_groups`` broadcasts.
MOST_HOT = 10_000


def hot_groups(groups: DataFrame, count: str, total: int, most: int = MOST_HOT) -> DataFrame:
    """The rows of ``groups`` (one a key, with its number of rows in ``count``) with more than ``total`` / ``most`` rows each.

    There are fewer than ``most`` of them, however the ``total`` rows are spread, so they can be broadcast; every other key has
    at most one in ``most`` of all rows, which no task notices.
    """
    return groups.filter(F.col(count) > max(1, total // most))


def join_by_groups(rows: DataFrame, groups: DataFrame, key: str, count: str, total: int) -> DataFrame:
    """``rows`` joined with ``groups`` (one row a ``key``, not null, with its number of ``rows`` in ``count``) on ``key``.

    The values of hot keys (``hot_groups``) are broadcast, so their rows stay where they are; only others are shuffled. Both
    inputs are read twice, so they should be written tables.
    """
    hot = F.broadcast(hot_groups(groups, count, total))
    return rows.join(hot, key).unionByName(rows.join(hot.select(key), key, "left_anti").join(groups, key))
