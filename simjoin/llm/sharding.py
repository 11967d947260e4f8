"""Uniform sharding by a two-pass external shuffle.

The first pass scatters whole records into memory-sized buckets by a seeded hash; the second shuffles each bucket in memory
(Fisher-Yates) and writes it. A bucket's place in the global order is the number of records in the buckets before it, so the
order is one random permutation and shards are equal cuts of it: their record counts differ by one at most (law ``rows``).
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from operator import add

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import fresh_path, table

#: Most buckets, and so most (bucket, count) rows that reach the driver: 16 MB.
MOST_BUCKETS = 1 << 20


def fisher_yates(n: int, seed: list[int]) -> np.ndarray:
    """A uniform permutation of ``range(n)``: position i swaps with a uniform one of 0..i, from the last down."""
    order = list(range(n))
    picks = (np.random.default_rng(seed).random(n) * np.arange(1, n + 1)).astype(np.int64).tolist()
    for i in range(n - 1, 0, -1):
        j = picks[i]
        order[i], order[j] = order[j], order[i]
    return np.asarray(order, dtype=np.int64)


def cut_points(total: int, n_shards: int) -> np.ndarray:
    """First global rank of each shard, and ``total``: shard s holds the ranks from s*total/n up to (s+1)*total/n."""
    return np.array([s * total // n_shards for s in range(n_shards + 1)], dtype=np.int64)


def record_bytes(records: DataFrame) -> int:
    """Bytes of all records: text and binary columns as they are, eight for each other one."""
    sizes = [F.coalesce(F.octet_length(n), F.lit(0)).cast("long") if t in ("string", "binary") else F.lit(8).cast("long") for n, t in records.dtypes]
    return records.agg(F.coalesce(F.sum(reduce(add, sizes)), F.lit(0))).first()[0] if sizes else 0


def bucket_of(columns: list[str], n_buckets: int, seed: int) -> Column:
    return F.pmod(F.xxhash64(F.lit(seed), *columns), F.lit(n_buckets)).cast("int")


def shuffle_into_shards(
    records: DataFrame, path: str, n_shards: int = 24, seed: int = 20, bucket_bytes: int = 32 << 20, key: tuple[str, ...] = ("doc_id", "text"), n_buckets: int | None = None
) -> DataFrame:
    """Write ``records`` to ``path`` as Parquet folders ``shard=0`` .. ``shard=n_shards-1`` and return the written table.

    The table has the columns of ``records`` and ``shard`` int, ``slot`` long (0, 1, .. without gaps in each shard; files keep
    that order). Columns of ``records`` that are named shard or slot are replaced. ``key``: columns that scatter the records;
    rows that agree in them meet in one bucket, so take all that tell records apart. Null keys, null texts and repeated rows
    are records like any other; an empty input gives an empty table. A bucket takes ``bucket_bytes`` of text on average: their
    number follows from the records alone, so equal records are shuffled alike whatever files hold them. The number of rows in each bucket (at most ``MOST_BUCKETS`` pairs) is all that reaches the driver.
    """
    spark = records.sparkSession
    records = records.drop("shard", "slot", "__bucket", "__order")
    n_buckets = n_buckets or min(MOST_BUCKETS, record_bytes(records) // bucket_bytes + 1)
    bucket = bucket_of(list(key), n_buckets, seed)
    counts = np.zeros(n_buckets + 1, dtype=np.int64)
    for b, n in records.groupBy(bucket.alias("b")).count().collect():
        counts[b + 1] = n
    offsets = np.cumsum(counts)
    cuts = cut_points(int(offsets[-1]), n_shards)
    held = spark.sparkContext.broadcast(offsets)  # 8 bytes a bucket, 8 MB at most
    names = records.columns
    schema = T.StructType([*records.schema.fields, T.StructField("shard", T.IntegerType()), T.StructField("slot", T.LongType())])

    def shuffle_bucket(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = list(batches)
        if not sum(b.num_rows for b in batches):
            return
        bucket_rows = pa.Table.from_batches(batches)
        own = bucket_rows.column("__bucket")[0].as_py()
        # a fixed order first, so that a task that runs again writes the same permutation
        start = pc.sort_indices(bucket_rows, sort_keys=[("__order", "ascending")]).to_numpy()
        picks = start[fisher_yates(len(start), [seed, own])]
        ranks = held.value[own] + np.arange(len(picks), dtype=np.int64)
        shards = np.searchsorted(cuts, ranks, side="right") - 1
        slots = ranks - cuts[shards]
        body = bucket_rows.select(names)
        for at in range(0, len(picks), 2000):
            part = body.take(pa.array(picks[at : at + 2000])).combine_chunks()
            columns = [c.combine_chunks() if c.num_chunks != 1 else c.chunk(0) for c in part.columns]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(shards[at : at + 2000].astype(np.int32)), pa.array(slots[at : at + 2000])], names=[*names, "shard", "slot"])

    scattered = records.withColumns({"__bucket": bucket, "__order": F.xxhash64(F.lit(seed + 1), *key)}).repartitionById(n_buckets, "__bucket")
    (
        scattered.mapInArrow(shuffle_bucket, schema)
        .write.partitionBy("shard").option("compression", "zstd").mode("overwrite").parquet(path)
    )
    return spark.read.schema(schema).parquet(path).select(*names, "shard", "slot")  # Parquet puts folder columns last


def op8_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``documents`` shuffled into 24 shards under the law ``rows``; sizes and checksums come from the written shards."""
    shards = shuffle_into_shards(table(spark, sf_dir, "documents"), fresh_path(spark, "shards"))
    return shards.select(
        "doc_id",
        (F.coalesce(F.octet_length("text"), F.lit(0)).cast("long") + 8).alias("size"),
        F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary")).alias("text_crc32"),
        F.lit("rows").alias("law"),
        "shard",
        "slot",
        F.lit(None).cast("int").alias("grown_shard"),
    )
