"""Reading and writing: tables, items from lines and logs, keyed and partitioned results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

RATING = T.StructType([T.StructField("user", T.LongType()), T.StructField("element", T.LongType())])


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(df: DataFrame) -> DataFrame:
    """``df`` over as many partitions as tasks run at once, if its scan has fewer (small files of one row group); else as it is."""
    slots = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(slots) if df.rdd.getNumPartitions() < slots else df


def items_from_text(spark: SparkSession, path: str) -> DataFrame:
    """Distinct non-empty lines of text files as items that are their own ids."""
    return spark.read.text(path).select(F.col("value").alias("id"), F.col("value").alias("item")).filter("item <> ''").distinct()


def entries_from_csv(spark: SparkSession, path: str, header: bool = True) -> DataFrame:
    """(id, x) from a log of users and elements, each once."""
    return spark.read.schema(RATING).option("header", header).csv(path).select(F.col("user").alias("id"), F.col("element").alias("x")).dropna().distinct()


def sets_from_entries(entries: DataFrame) -> DataFrame:
    """Sorted sets (id, item) of rows (id, x)."""
    return entries.groupBy("id").agg(F.array_sort(F.collect_set("x")).alias("item"))


def write_partitioned(df: DataFrame, path: str, *columns: str) -> None:
    df.write.mode("overwrite").partitionBy(*columns).parquet(path)


def write_keyed(keyed: DataFrame, name: str, buckets: int = 64) -> None:
    """Keyed items as a table bucketed and sorted by key: joins on the key, for any threshold that shares the splitter, then need no shuffle."""
    keyed.write.mode("overwrite").bucketBy(buckets, "key").sortBy("key").saveAsTable(name)


def drain(df: DataFrame) -> None:
    """Run a plan and throw its rows away, for timing."""
    df.write.format("noop").mode("overwrite").save()
