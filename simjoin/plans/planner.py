"""Picks a method by what it would compare and move."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import pieces as P
from ..operators.candidates import Splitter, fixed_chunk_join, keyed_items, universe_block_join, window_split_join
from ..operators.spec import JoinSpec, validate_items
from ..operators.triangle import triangle_join


@dataclass(frozen=True)
class Choice:
    method: str
    reason: str
    items: int
    all_pairs: int
    met_pairs: int
    records: int


def default_splitter(spec: JoinSpec) -> Splitter:
    if spec.measure in ("edit", "indel"):
        return lambda c: P.edit_windows(c, spec.d)
    if spec.measure == "jaccard":
        width = P.block_width(spec.num, spec.den)
        return lambda c: P.universe_blocks(c, width)
    text = (lambda c: F.lpad(F.bin(c), 64, "0")) if spec.measure == "hamming" else F.col
    return lambda c: P.fixed_chunks(text(c), spec.d)


def choose_method(df: DataFrame, spec: JoinSpec, sample_of: int = 1, most_pairs: float = 1e13) -> Choice:
    """Compare all pairs with what meets under pieces, counted on the ids of one hash class in ``sample_of`` and scaled up.

    Neither method is chosen blindly: above ``most_pairs`` comparisons an error names both counts.
    """
    items = validate_items(df, spec)
    part = items.filter(F.pmod(F.xxhash64("id"), F.lit(sample_of)) == 0)
    n = items.count()
    sizes = keyed_items(part, spec, default_splitter(spec), item=False).groupBy("key").count()
    load = sizes.agg(F.sum(F.col("count")).alias("records"), F.sum(F.col("count").cast("double") * (F.col("count") - 1) / 2).alias("met")).first()
    met, records = int((load.met or 0) * sample_of**2), int((load.records or 0) * sample_of)
    every = n * (n - 1) // 2
    if min(every, met) > most_pairs:
        raise ValueError(f"{every:.3g} pairs in all and {met:.3g} under shared pieces; raise most_pairs or the threshold")
    method = "pieces" if met < every else "triangle"
    return Choice(method, f"{met:.3g} pairs meet under {records:.3g} pieces, all pairs are {every:.3g}", n, every, met, records)


def similarity_join(df: DataFrame, spec: JoinSpec, choice: Choice | None = None) -> DataFrame:
    """The join by the chosen method."""
    choice = choice or choose_method(df, spec)
    if choice.method == "triangle":
        return triangle_join(df, spec)
    if spec.measure in ("edit", "indel"):
        return window_split_join(df, spec.d, measure=spec.measure)
    if spec.measure == "jaccard":
        return universe_block_join(df, spec.num, spec.den)
    return fixed_chunk_join(df, spec.d, spec.measure)


def explain_join(df: DataFrame, spec: JoinSpec) -> str:
    choice = choose_method(df, spec)
    return f"{choice.method}: {choice.reason}"
