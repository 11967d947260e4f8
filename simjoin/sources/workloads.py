"""Items of the experiment workloads, from the given tables; whole tables, in recipes that SQL can repeat."""

from __future__ import annotations

from functools import reduce
from itertools import count

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.components import written
from ..operators.lookup import lookup_table, positions
from .tables import load_table, sets_from_entries, spread

#: Letters a..z on the five letters of a genome sequence (a fixed value of the workload).
GENOME = "ACGTAGCCTAGGTNCACTGTCAGTCA"
STRAND = 32


def words(spark: SparkSession, sf_dir: str, table: str = "documents") -> DataFrame:
    """Distinct lower-cased words of a text column that are wholly a-z and 0-9; a word is its own id."""
    tokens = spread(load_table(spark, sf_dir, table).select("text")).select(F.explode(F.split(F.lower("text"), r"[^\p{L}\p{N}]+")).alias("item"))
    return tokens.filter(F.col("item").rlike("^[a-z0-9]+$")).distinct().select(F.col("item").alias("id"), "item")


def strands(spark: SparkSession, sf_dir: str, table: str = "documents", key: str = "doc_id", step: int = STRAND, ragged: bool = False) -> DataFrame:
    """Pieces of 32 letters of each text over a five-letter alphabet, one every ``step`` letters; id = key * 100000 + number of the piece.

    Consecutive pieces by default; a smaller step gives overlapping reads, of which those ``n`` steps apart are within 2 * n * ``step``
    edits; ``ragged`` ones lack their last letter at odd numbers, so that odd numbers of edits occur. Ids of tables whose key repeats
    (turns of a conversation) take the key * 100 + turn instead."""
    rows = load_table(spark, sf_dir, table)
    number = F.col("conv_id") * 100 + F.col("turn") if key == "conv_id" else F.col(key)
    letters = F.translate(F.regexp_replace(F.lower("text"), "[^a-z]", ""), "abcdefghijklmnopqrstuvwxyz", GENOME)
    cut = spread(rows.select(number.alias("n"), "text")).select("n", letters.alias("s")).filter(F.length("s") >= STRAND)
    at = F.explode(F.sequence(F.lit(1), F.floor((F.length("s") - STRAND) / step).cast("int") + 1)).alias("p")
    return cut.select("n", "s", at).select((F.col("n") * 100000 + F.col("p")).alias("id"), F.substring(F.col("s"), (F.col("p") - 1) * step + 1, F.lit(STRAND) - F.pmod("p", F.lit(2)) if ragged else F.lit(STRAND)).alias("item"))


def hash_sample(items: DataFrame, modulus: int, remainder: int = 0) -> DataFrame:
    """The items whose id's digest has this remainder: the same sample on every engine."""
    digest = F.conv(F.substring(F.md5(F.col("id").cast("string")), 1, 4), 16, 10).cast("long")
    return items.filter(F.pmod(digest, F.lit(modulus)) == remainder)


def _doc_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, tokens) of each document: its lower-cased tokens, an empty one where nothing is before or after a separator."""
    return spread(load_table(spark, sf_dir, "documents").select("doc_id", "text")).select(F.col("doc_id").alias("id"), F.split(F.lower("text"), r"[^\p{L}\p{N}]+").alias("tokens"))


def doc_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, token) of each document's distinct lower-cased tokens."""
    return _doc_tokens(spark, sf_dir).select("id", F.explode("tokens").alias("token")).filter("token <> ''").distinct()


def vocabulary(entries: DataFrame) -> DataFrame:
    """(token, x): dense positions from 1 in the order of tokens.

    Tokens are sorted by ranges; the offsets of the ranges, one for each partition, are all that reaches the driver.
    """
    spark = entries.sparkSession
    ordered = entries.select("token").distinct().sort("token").select("token", F.spark_partition_id().alias("part"))
    # fixed in a table: another run of the sort could cut its ranges elsewhere
    ordered = written(ordered.withColumn("low", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)), "tokens")
    counts = sorted((r.part, r["count"]) for r in ordered.groupBy("part").count().collect())
    offset, rows = 0, []
    for part, n in counts:
        rows.append((part, offset))
        offset += n
    offsets = spark.createDataFrame(rows, "part int, before long")  # a row for each partition of the sort
    return ordered.join(F.broadcast(offsets), "part").select("token", (F.col("before") + F.col("low") + 1).cast("int").alias("x"))


def doc_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sets of vocabulary positions, one for each document: large and sparse.

    Tokens are looked up by their hashes where their documents are, under the first seed that gives each token a hash of its own.
    """
    docs = _doc_tokens(spark, sf_dir)
    known = written(vocabulary(docs.select(F.explode("tokens").alias("token")).filter("token <> ''")), "vocabulary")
    for seed in count():
        path = lookup_table(known.select(token_hash("token", seed).alias("key"), F.col("x").cast("long").alias("value")), "positions")
        n, hashes = spark.read.parquet(path).agg(F.count("*"), F.countDistinct("key")).first()
        if hashes == n:
            break
    hashed = docs.select("id", F.transform("tokens", lambda t: token_hash(t, seed)).alias("tokens"))
    sets = hashed.mapInArrow(positions(path), f"id {dict(docs.dtypes)['id']}, item array<int>")
    n, ids = docs.agg(F.count("*"), F.countDistinct("id")).first()
    if ids < n:  # ids that repeat: their documents are one set
        sets = sets.groupBy("id").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("item")))).alias("item"))
    return sets


def token_hash(token: str | Column, seed: int) -> Column:
    return F.xxhash64(F.lit(seed), token)


def universe_size(items: DataFrame) -> int:
    """Largest position in use."""
    return items.agg(F.max(F.array_max("item"))).first()[0] or 0


def _purchases(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    lines = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    return orders.join(lines, orders.o_orderkey == lines.l_orderkey).select(F.col("o_custkey").alias("id"), "l_partkey", "l_suppkey")


def baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, x): parts that each customer ordered."""
    return _purchases(spark, sf_dir).select("id", (F.col("l_partkey") + 1).alias("x")).distinct()


def supplier_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _purchases(spark, sf_dir).select("id", (F.col("l_suppkey") + 1).alias("x")).distinct()


def nation_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, x): nations of the suppliers of each customer: dense sets over a universe of 25."""
    supplier = load_table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    bought = _purchases(spark, sf_dir)
    return bought.join(supplier, bought.l_suppkey == supplier.s_suppkey).select("id", (F.col("s_nationkey") + 1).alias("x")).distinct()


def sign_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, x): positive components of each vector."""
    rows = load_table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.posexplode("embedding").alias("p", "v"))
    return rows.filter("v > 0").select("id", (F.col("p") + 1).alias("x"))


def sign_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same as 64-bit words: component p is bit p."""
    bits = F.aggregate(F.transform("embedding", lambda v, p: F.when(v > 0, F.call_function("shiftleft", F.lit(1).cast("long"), p)).otherwise(F.lit(0).cast("long"))), F.lit(0).cast("long"), lambda a, b: a.bitwiseOR(b))
    return load_table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), bits.alias("item"))


def letter_bits(words: DataFrame) -> DataFrame:
    """Words as 64-bit words: bit n is 1 where the word contains letter n of a-z."""
    bits = [F.when(F.contains("item", F.lit(letter)), F.lit(1 << n)).otherwise(F.lit(0)).cast("long") for n, letter in enumerate("abcdefghijklmnopqrstuvwxyz")]
    return words.select("id", reduce(lambda a, b: a.bitwiseOR(b), bits).alias("item"))


def event_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, x): values k that each user's events carry."""
    k = F.get_json_object("props", "$.k").cast("int") + 1
    return load_table(spark, sf_dir, "events").select(F.col("user_id").alias("id"), k.alias("x")).dropna().distinct()


def thinned(entries: DataFrame, keep: int, of: int) -> DataFrame:
    """Entries whose digest is among the first ``keep`` of ``of``: the same universe, thinner sets."""
    digest = F.conv(F.substring(F.md5(F.concat_ws(":", "id", "x")), 1, 4), 16, 10).cast("long")
    return entries.filter(F.pmod(digest, F.lit(of)) < keep)
