"""Uses of similar pairs: entity groups, neighbours, recommendations, votes."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .components import connected_components


def entity_groups(pairs: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, group_id) for every row of ``ids``: connected records are one entity, named by its least id."""
    found = connected_components(pairs).withColumnRenamed("node", "id")
    return ids.select("id").join(found, "id", "left").select("id", F.coalesce("component", "id").alias("group_id"))


def keep_representatives(groups: DataFrame) -> DataFrame:
    """The ids that stay when one record of each entity is kept."""
    return groups.filter("id = group_id").select("id")


def symmetric(pairs: DataFrame) -> DataFrame:
    """Each pair both ways: (id, other, ..)."""
    rest = [c for c in pairs.columns if c not in ("id_a", "id_b")]
    return pairs.select(F.col("id_a").alias("id"), F.col("id_b").alias("other"), *rest).union(pairs.select(F.col("id_b").alias("id"), F.col("id_a").alias("other"), *rest))


def top_similar(pairs: DataFrame, n: int) -> DataFrame:
    """The ``n`` most similar partners of each item, ties to the smaller id: (id, rank, other, similarity)."""
    best = Window.partitionBy("id").orderBy(F.desc("similarity"), "other")
    return symmetric(pairs.select("id_a", "id_b", "similarity")).withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= n).select("id", F.col("rank").cast("long").alias("rank"), "other", "similarity")


def recommend(pairs: DataFrame, entries: DataFrame, n: int) -> DataFrame:
    """Elements of similar users that a user does not have yet, the most frequent ``n``: (id, rank, x, votes)."""
    near = symmetric(pairs.select("id_a", "id_b"))
    offered = near.join(entries.select(F.col("id").alias("other"), "x"), "other").groupBy("id", "x").agg(F.count("*").alias("votes"))
    fresh = offered.join(entries.select("id", "x"), ["id", "x"], "left_anti")
    best = Window.partitionBy("id").orderBy(F.desc("votes"), "x")
    return fresh.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= n).select("id", F.col("rank").cast("long").alias("rank"), "x", "votes")


def label_vote(pairs: DataFrame, labels: DataFrame, column: str) -> DataFrame:
    """Share of label 1 among an item's labelled partners: (id, voters, vote)."""
    named = labels.filter(F.col(column).isNotNull()).select(F.col("doc_id").alias("other"), F.col(column).cast("double").alias("y"))
    return symmetric(pairs.select("id_a", "id_b")).join(named, "other").groupBy("id").agg(F.count("*").alias("voters"), F.avg("y").alias("vote"))
