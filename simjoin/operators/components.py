"""Connected components of a pair graph, by alternating star contractions.

Each round is joins and minimum aggregations only, so a hub with many neighbours is never gathered: its rows spread by the
skew handling of the join, and the aggregation combines before it shuffles. The edge table is cut from its lineage in the
shared checkpoint folder after each round.
"""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def checkpoint_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, also for ``checkpoint()``: that of ``spark.checkpoint.dir``. Where it is unset a
    temporary one is used in local mode; on a cluster, whose machines would not see it, that is an error."""
    context = spark.sparkContext
    if not context.getCheckpointDir():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not re.fullmatch(r"local(\[.*\])?", context.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoint-"))
    return context.getCheckpointDir().rstrip("/")


def written(df: DataFrame, label: str) -> DataFrame:
    """``df`` as a table in the shared folder: what several plans read is computed once, and lineage ends there."""
    path = f"{checkpoint_folder(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def _star(edges: DataFrame, small: bool) -> DataFrame:
    """One contraction of directed edges (a > b): neighbours of a node link to the least of them and the node itself.

    The small star looks at smaller neighbours only, the large star at all and re-links the larger ones.
    """
    seen = edges if small else edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = seen.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("n"), F.least("a", "m").alias("m"))
    # with the hash as a second key the minima are dealt out anew, so the join has a stage of its own and a hub's rows can be split
    joined = seen.join(least, (seen["a"] == least["n"]) & (F.xxhash64(seen["a"]) == F.xxhash64(least["n"])))
    if small:
        moved = joined.select(F.col("b").alias("a"), F.col("m").alias("b")).union(least.select(F.col("n").alias("a"), F.col("m").alias("b")))
    else:
        moved = joined.filter(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.filter(F.col("a") > F.col("b")).distinct()


def connected_components(pairs: DataFrame, left: str = "id_a", right: str = "id_b", most_rounds: int = 50) -> DataFrame:
    """(node, component) for every node of ``pairs``, component being the least node that it reaches.

    Pairs with a null end or equal ends link nothing (a node met only in such pairs has no row). Repeated pairs count once; no
    pairs give no rows.
    """
    checkpoint_folder(pairs.sparkSession)
    edges = (
        pairs.filter(F.col(left) != F.col(right)).select(F.greatest(left, right).alias("a"), F.least(left, right).alias("b")).distinct().checkpoint()
    )

    def digest(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b"))).first())

    before = digest(edges)
    for _ in range(most_rounds):
        edges = _star(_star(edges, small=False), small=True).checkpoint()
        after = digest(edges)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError(f"the components did not settle in {most_rounds} rounds")
    nodes = edges.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return nodes.union(edges.select("b").distinct().select(F.col("b").alias("node"), F.col("b").alias("component")))
