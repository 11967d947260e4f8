"""What a join moves, compares and takes."""

from __future__ import annotations

from dataclasses import asdict, dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.candidates import HOT_LIMIT, Splitter, keyed_items, met_pairs
from ..operators.spec import JoinSpec
from ..operators.triangle import item_bytes, route_items
from .phases import run_phases


def communication(keyed: DataFrame, key_bytes: int = 8) -> DataFrame:
    """One row: records and bytes from map to reduce, and copies to an item."""
    size = item_bytes("item", dict(keyed.dtypes)["item"]) + key_bytes
    out = keyed.agg(F.count("*").alias("records"), F.coalesce(F.sum(size), F.lit(0)).alias("bytes"), F.countDistinct("id").alias("items"))
    return out.withColumn("copies", F.col("records") / F.col("items"))


def triangle_communication(items: DataFrame, k: int, rule: str = "md5") -> DataFrame:
    return communication(route_items(items, k, rule), key_bytes=4)


def piece_communication(items: DataFrame, spec: JoinSpec, splitter: Splitter) -> DataFrame:
    return communication(keyed_items(items, spec, splitter))


def group_load(keyed: DataFrame, key: str = "key") -> DataFrame:
    """One row: groups, largest group, mean, exact 99th percentile, and pairs compared in groups."""
    sizes = keyed.groupBy(key).agg(F.count("*").alias("n"))
    return sizes.agg(
        F.count("*").alias("groups"), F.max("n").alias("largest"), F.avg("n").alias("mean"), F.percentile("n", 0.99).alias("p99"),
        F.coalesce(F.sum(((F.col("n") * (F.col("n") - 1)) / 2).cast("long")), F.lit(0)).alias("compared"),
    )


def cell_load(items: DataFrame, k: int, rule: str = "md5") -> DataFrame:
    """Items in each cell of the grid, by the role they play."""
    return route_items(items, k, rule).groupBy("cell", "i", "j").agg(F.count_if(F.col("h") == F.col("i")).alias("first"), F.count_if(F.col("h") == F.col("j")).alias("second"), F.count("*").alias("copies"))


def candidate_counts(items: DataFrame, spec: JoinSpec, splitter: Splitter) -> DataFrame:
    """One row: pairs met (after the size filter), distinct candidates, results."""
    keyed = keyed_items(items, spec, splitter)
    met = met_pairs(keyed, spec, None)
    one = met.select(F.least("id_1", "id_2").alias("id_a"), F.greatest("id_1", "id_2").alias("id_b"), spec.matches("item_1", "item_2").alias("found"))
    distinct = one.groupBy("id_a", "id_b").agg(F.count("*").alias("met"), F.bool_or("found").alias("found"))
    return distinct.agg(F.coalesce(F.sum("met"), F.lit(0)).alias("met"), F.count("*").alias("candidates"), F.count_if("found").alias("results"))


def recall_precision(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: pairs of both, recall and precision of ``found`` (1 where there is nothing to find)."""
    f, t = (df.select("id_a", "id_b").distinct().withColumn(n, F.lit(1)) for df, n in ((found, "f"), (truth, "t")))
    both = f.join(t, ["id_a", "id_b"], "full").agg(F.count("f").alias("found"), F.count("t").alias("truth"), F.count_if(F.col("f").isNotNull() & F.col("t").isNotNull()).alias("right"))
    share = lambda a, b: F.when(F.col(b) == 0, F.lit(1.0)).otherwise(F.col(a) / F.col(b))
    return both.select("found", "truth", "right", share("right", "truth").alias("recall"), share("right", "found").alias("precision"))


@dataclass
class Cost:
    """A run's record: communication, mapper, shuffle, reducer and total cost."""

    method: str
    workload: str
    threshold: str
    records: int = 0
    bytes: int = 0
    map_s: float = 0.0
    shuffle_s: float = 0.0
    reduce_s: float = 0.0
    total_s: float = 0.0
    results: int = 0


def measure_run(method: str, workload: str, threshold: str, joined: DataFrame, results: DataFrame | None = None) -> Cost:
    """Run a join and take the cost of its phases from the stages that ran (see ``phases``)."""
    run = run_phases(joined)
    return Cost(method, workload, threshold, run.records, run.bytes, run.map_s, run.shuffle_s, run.reduce_s, run.total_s, (joined if results is None else results).count())


def pairs_by_threshold(pairs: DataFrame, thresholds: range) -> DataFrame:
    """(threshold, pairs): how many of ``pairs`` (edits) are within each threshold; one join serves all of them."""
    spark = pairs.sparkSession
    counts = pairs.groupBy("edits").agg(F.count("*").alias("n"))
    wanted = spark.createDataFrame([(t,) for t in thresholds], "threshold int")
    return wanted.join(counts, F.col("edits") <= F.col("threshold"), "left").groupBy("threshold").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("pairs"))


def as_frame(spark, costs: list[Cost]) -> DataFrame:
    return spark.createDataFrame([asdict(c) for c in costs], "method string, workload string, threshold string, records long, bytes long, map_s double, shuffle_s double, reduce_s double, total_s double, results long")


def skyline(costs: DataFrame, x: str = "records", y: str = "compared", within: str = "workload") -> DataFrame:
    """Rows that no other row of the same workload beats in one cost without losing in the other."""
    other = costs.select(F.col(within).alias("_w"), F.col(x).alias("_x"), F.col(y).alias("_y"))
    beaten = (F.col("_w") == F.col(within)) & (F.col("_x") <= F.col(x)) & (F.col("_y") <= F.col(y)) & ((F.col("_x") < F.col(x)) | (F.col("_y") < F.col(y)))
    return costs.join(other, beaten, "left_anti")


def growth(costs: DataFrame, value: str, by: str = "threshold", within: str = "method") -> DataFrame:
    """Each cost beside that of the threshold before it, and their ratio."""
    before = F.lag(value).over(Window.partitionBy(within).orderBy(by))
    return costs.withColumn("before", before).withColumn("ratio", F.col(value) / F.col("before"))


__all__ = ["HOT_LIMIT", "Cost", "as_frame", "candidate_counts", "cell_load", "communication", "group_load", "growth", "measure_run", "piece_communication", "pairs_by_threshold", "recall_precision", "skyline", "triangle_communication"]
