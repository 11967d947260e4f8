"""Functions for SQL users: table functions, an aggregate and a bounded comparator, all equal to the built-in forms."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.triangle import bounded_indel


@F.pandas_udf(T.IntegerType())  # types as objects: text would need a session to be read
def indel_within(a: pd.Series, b: pd.Series, budget: pd.Series) -> pd.Series:
    """Insertions and deletions between sorted sets, -1 above the budget."""
    return pd.Series([None if x is None or y is None else bounded_indel(list(x), list(y), int(n)) for x, y, n in zip(a, b, budget, strict=True)], dtype="Int32")


@F.pandas_udf(T.DoubleType())
def largest_similarity(similarity: pd.Series) -> float:
    """The best similarity of a group."""
    return float(similarity.max()) if len(similarity) else float("nan")


@F.udtf(returnType=T.StructType([T.StructField("size", T.IntegerType()), T.StructField("piece", T.StringType())]))
class EditWindows:
    """The windows of a string for a number of edits."""

    def eval(self, item: str, d: int) -> Iterator[tuple[int, str]]:
        if item is not None:
            n = len(item)
            for c in sorted({max(0, (n - d) // (d + 1)), n // (d + 1)}):
                yield from sorted({(c, item[p : p + c]) for p in range(n - c + 1)} if c else {(0, "")})


@F.udtf(returnType=T.StructType([T.StructField("block", T.IntegerType()), T.StructField("members", T.ArrayType(T.IntegerType()))]))
class UniverseBlocks:
    """The blocks of a sorted set."""

    def eval(self, item: list[int], width: int) -> Iterator[tuple[int, list[int]]]:
        found: dict[int, list[int]] = {}
        for x in item or []:
            found.setdefault((x - 1) // width + 1, []).append(x)
        yield from found.items()


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL under names that begin with simjoin_."""
    spark.udf.register("simjoin_indel_within", indel_within)
    spark.udf.register("simjoin_largest_similarity", largest_similarity)
    spark.udtf.register("simjoin_edit_windows", EditWindows)
    spark.udtf.register("simjoin_universe_blocks", UniverseBlocks)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION simjoin_short_window(n INT, d INT) RETURNS INT RETURN greatest(0, cast(floor((n - d) / (d + 1)) AS INT))")
