"""What a join compares and when a pair counts."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import measures as M

#: Types of sets whose elements are their own places in an outline.
WHOLE = ("array<int>", "array<bigint>")
MEASURES = ("edit", "indel", "jaccard", "hamming", "substitution")


@dataclass(frozen=True)
class JoinSpec:
    """``edit``, ``indel`` (strings, no substitutions), ``substitution`` (equal lengths) and ``hamming`` (64-bit words) take a
    distance ``d``; ``jaccard`` takes a similarity num/den. Null items match nothing, nor do empty sets."""

    measure: str
    d: int | None = None
    num: int | None = None
    den: int | None = None

    def __post_init__(self) -> None:
        if self.measure not in MEASURES:
            raise ValueError(f"unknown measure {self.measure!r}")
        if self.measure == "jaccard":
            if not (self.num and self.den and 0 < self.num <= self.den):
                raise ValueError("a similarity num/den above 0, at most 1, is needed")
        elif self.d is None or self.d < 0:
            raise ValueError("a distance of 0 or more is needed")

    def size(self, item: str) -> Column:
        return F.size(item) if self.measure == "jaccard" else F.lit(64) if self.measure == "hamming" else F.length(item)

    def size_filter(self, a: str, b: str) -> Column:
        """What sizes ``a`` and ``b`` must satisfy (columns with ``size`` of each item); cheap, and implied by the threshold."""
        x, y = F.col(a), F.col(b)
        if self.measure == "jaccard":
            return F.least(x, y).cast("long") * self.den >= F.greatest(x, y).cast("long") * self.num
        if self.measure == "substitution":
            return x == y
        return F.lit(True) if self.measure == "hamming" else F.abs(x - y) <= self.d

    def matches(self, a: str, b: str) -> Column:
        """The threshold itself, for items ``a`` and ``b``."""
        if self.measure == "edit":
            return M.edit_within(a, b, self.d) >= 0
        if self.measure == "indel":  # substitutions only make strings nearer, and their bounded comparison is far cheaper
            return (M.edit_within(a, b, self.d) >= 0) & (self.distance(a, b) <= self.d)
        if self.measure == "jaccard":
            return M.jaccard_at_least(M.set_overlap(a, b), F.size(a).cast("long"), F.size(b).cast("long"), self.num, self.den)
        return self.distance(a, b) <= self.d

    @property
    def outlined(self) -> bool:
        """Are items compared by their outlines first?"""
        return self.measure != "hamming"

    def with_outline(self, df: DataFrame) -> DataFrame:
        """``df`` with the ``outline`` of each item, where the measure has one."""
        if self.measure == "jaccard":
            return df.withColumn("outline", M.set_words("item", dict(df.dtypes)["item"] in WHOLE))
        return df.withColumn("outline", M.letter_outline("item")) if self.outlined else df

    def outline_filter(self, a: str, b: str, size_a: str, size_b: str) -> Column:
        """What the outlines of two items of these sizes must satisfy: an insertion or deletion moves one count by one, a substitution two;
        of sets, an element that one of them lacks changes one bit."""
        if not self.outlined:
            return F.lit(True)
        if self.measure == "jaccard":
            apart = sum(F.bit_count(F.col(f"{a}.{w}").bitwiseXOR(F.col(f"{b}.{w}"))) for w in ("low", "high"))
            return apart.cast("long") * (self.den + self.num) <= (F.col(size_a) + F.col(size_b)).cast("long") * (self.den - self.num)
        return F.bit_count(F.col(a).bitwiseXOR(F.col(b))) <= (self.d if self.measure == "indel" else 2 * self.d)

    def held_in_words(self, items: DataFrame) -> bool:
        """Are the outlines of ``items`` the sets themselves, so that their filter is the threshold?"""
        if self.measure != "jaccard" or dict(items.dtypes)["item"] not in WHOLE:
            return False
        low, high = items.agg(F.min(F.array_min("item")), F.max(F.array_max("item"))).first()
        return low is None or high - low < 128

    def result_of_words(self, pairs: DataFrame) -> DataFrame:
        """``result`` of (id_1, id_2, size_1, size_2, outline_1, outline_2) whose outlines are the sets."""
        overlap = sum(F.bit_count(F.col(f"outline_1.{w}").bitwiseAND(F.col(f"outline_2.{w}"))) for w in ("low", "high")).cast("long")
        return self.result_of_overlaps(pairs.select("id_1", "id_2", "size_1", "size_2", overlap.alias("overlap")))

    def result_of_copies(self, pairs: DataFrame) -> DataFrame:
        """The same where a row is all ``ids_1`` or ``ids_2`` with a set: measured once, then paired. One that meets itself pairs its own."""
        overlap = sum(F.bit_count(F.col(f"outline_1.{w}").bitwiseAND(F.col(f"outline_2.{w}"))) for w in ("low", "high")).cast("long")
        measured = pairs.select((F.col("id_1") == F.col("id_2")).alias("itself"), "ids_1", "ids_2", *[F.col(c).cast("long").alias(c) for c in ("size_1", "size_2")], overlap.alias("overlap"))
        measured = measured.withColumn("similarity", F.col("overlap") / (F.col("size_1") + F.col("size_2") - F.col("overlap")))
        each = measured.withColumn("a", F.explode("ids_1")).drop("ids_1").withColumn("b", F.explode("ids_2")).drop("ids_2")
        each = each.filter((F.col("a") < F.col("b")) | (F.col("a") > F.col("b")) & ~F.col("itself"))
        turn = F.col("a") < F.col("b")
        sides = [F.when(turn, F.col(x)).otherwise(F.col(y)).alias(n) for n, x, y in (("id_a", "a", "b"), ("id_b", "b", "a"), ("sz_a", "size_1", "size_2"), ("sz_b", "size_2", "size_1"))]
        return each.select(*sides[:2], "overlap", *sides[2:], "similarity")

    def result_of_overlaps(self, pairs: DataFrame) -> DataFrame:
        """``result`` of (id_1, id_2, size_1, size_2, overlap)."""
        turn = F.col("id_1") < F.col("id_2")
        sizes = [F.when(turn, F.col(x)).otherwise(F.col(y)).cast("long").alias(n) for n, x, y in (("sz_a", "size_1", "size_2"), ("sz_b", "size_2", "size_1"))]
        out = pairs.select(F.least("id_1", "id_2").alias("id_a"), F.greatest("id_1", "id_2").alias("id_b"), "overlap", *sizes)
        return out.withColumn("similarity", F.col("overlap") / (F.col("sz_a") + F.col("sz_b") - F.col("overlap")))

    def distance(self, a: str, b: str) -> Column:
        if self.measure == "edit":
            return M.edit_within(a, b, self.d).cast("long")
        if self.measure == "indel":
            return M.indel_distance_text(a, b)
        return M.hamming_bits(a, b) if self.measure == "hamming" else M.substitution_distance(a, b)

    def result(self, pairs: DataFrame, a: str = "item_a", b: str = "item_b") -> DataFrame:
        """id_a, id_b and the measure of each pair: edits, or overlap, sz_a, sz_b and similarity."""
        if self.measure != "jaccard":
            return pairs.select("id_a", "id_b", self.distance(a, b).alias("edits"))
        out = pairs.select("id_a", "id_b", M.set_overlap(a, b).alias("overlap"), F.size(a).cast("long").alias("sz_a"), F.size(b).cast("long").alias("sz_b"))
        return out.withColumn("similarity", F.col("overlap") / (F.col("sz_a") + F.col("sz_b") - F.col("overlap")))


def validate_items(df: DataFrame, spec: JoinSpec) -> DataFrame:
    """(id, item) rows that can match: null ids and items and empty sets go; the type of item is checked."""
    kind = dict(df.dtypes)["item"]
    fits = kind.startswith("array") if spec.measure == "jaccard" else kind in ("bigint", "int") if spec.measure == "hamming" else kind == "string"
    if not fits:
        raise TypeError(f"{spec.measure} does not compare items of type {kind}")
    out = df.select("id", "item").filter(F.col("id").isNotNull() & F.col("item").isNotNull())
    return out.filter(F.size("item") > 0) if spec.measure == "jaccard" else out
