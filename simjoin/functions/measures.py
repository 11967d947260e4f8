"""Measures of two items as Column expressions; thresholds are exact integers."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..functions.columns import ColumnOrName, col


def edit_distance(a: ColumnOrName, b: ColumnOrName) -> Column:
    """Insertions, deletions and substitutions that turn one string into the other (code points)."""
    return F.levenshtein(col(a), col(b))


def edit_within(a: ColumnOrName, b: ColumnOrName, d: int) -> Column:
    """The edit distance if it is ``d`` or less, else -1; the comparison stops once that is certain."""
    return F.levenshtein(col(a), col(b), d)


def set_overlap(a: ColumnOrName, b: ColumnOrName) -> Column:
    return F.size(F.array_intersect(col(a), col(b))).cast("long")


def indel_distance_sets(a: ColumnOrName, b: ColumnOrName) -> Column:
    """Insertions and deletions between sorted sets: both sizes less twice the overlap."""
    return F.size(col(a)).cast("long") + F.size(col(b)) - 2 * set_overlap(a, b)


def common_subsequence(a: ColumnOrName, b: ColumnOrName) -> Column:
    """Length of the longest common subsequence of two strings, a row of the table at a time."""
    right = F.split(col(b), "")
    zero = F.transform(F.sequence(F.lit(0), F.length(col(b))), lambda _: F.lit(0))

    def row(above: Column, x: Column) -> Column:
        def cell(done: Column, i: Column) -> Column:
            kept = F.greatest(F.element_at(done, -1), F.element_at(above, i + 1))
            return F.concat(done, F.array(F.when(F.element_at(right, i) == x, F.element_at(above, i) + 1).otherwise(kept)))

        return F.aggregate(F.sequence(F.lit(1), F.length(col(b))), F.array(F.lit(0)), cell)

    filled = F.element_at(F.aggregate(F.split(col(a), ""), zero, row), -1)
    return F.when((F.length(col(a)) == 0) | (F.length(col(b)) == 0), F.when(col(a).isNotNull() & col(b).isNotNull(), F.lit(0))).otherwise(filled)


def letter_outline(item: ColumnOrName) -> Column:
    """A 64-bit word that holds how often letters occur: letters fall into eight classes by code point, and a class has as many of its
    eight bits set as it has letters, eight at most. An insertion or deletion changes one bit at most, a substitution two, so strings whose
    outlines differ in more than 2 * d bits are more than d edits apart."""

    def packed(classes: Column) -> Column:
        word = F.lit(0).cast("long")
        for c in range(8):
            held = F.least(F.size(classes) - F.size(F.array_remove(classes, c)), F.lit(8))
            word = word.bitwiseOR(F.call_function("shiftleft", F.call_function("shiftleft", F.lit(1).cast("long"), held) - 1, F.lit(8 * c)))
        return word

    letters = F.filter(F.split(col(item), ""), lambda x: x != "")
    return F.when(col(item).isNotNull(), F.element_at(F.transform(F.array(F.transform(letters, lambda x: F.ascii(x) % 8)), packed), 1))


def set_words(item: ColumnOrName, numbers: bool = True) -> Column:
    """128 bits of a set, (low, high): bit n is 1 if an odd number of its elements is n modulo 128 (``numbers``; else by hash). An element
    that one of two sets lacks changes one bit, so sets differ in as many elements at least as in bits; whole numbers that all lie within
    128 of each other have a bit each, and the words are the set."""
    place = lambda x: x.cast("long") if numbers else F.xxhash64(x)

    def word(upper: int) -> Column:
        own = lambda x: F.when(place(x).bitwiseAND(64) == upper, F.call_function("shiftleft", F.lit(1).cast("long"), place(x).bitwiseAND(63).cast("int"))).otherwise(F.lit(0).cast("long"))
        return F.aggregate(col(item), F.lit(0).cast("long"), lambda w, x: w.bitwiseXOR(own(x)))

    return F.when(col(item).isNotNull(), F.struct(word(0).alias("low"), word(64).alias("high")))


def indel_distance_text(a: ColumnOrName, b: ColumnOrName) -> Column:
    """Insertions and deletions between strings, without substitutions."""
    return (F.length(col(a)) + F.length(col(b)) - 2 * common_subsequence(a, b)).cast("long")


def jaccard(a: ColumnOrName, b: ColumnOrName) -> Column:
    """Overlap over union; null for two empty sets."""
    m = set_overlap(a, b)
    return m / (F.size(col(a)).cast("long") + F.size(col(b)) - m)


def jaccard_distance(a: ColumnOrName, b: ColumnOrName) -> Column:
    return 1 - jaccard(a, b)


def jaccard_from_edits(size_a: ColumnOrName, size_b: ColumnOrName, edits: ColumnOrName) -> Column:
    """Similarity of sets of these sizes that lie ``edits`` insertions and deletions apart."""
    both = col(size_a) + col(size_b)
    return (both - col(edits)) / (both + col(edits))


def edit_budget(size_a: ColumnOrName, size_b: ColumnOrName, num: int, den: int) -> Column:
    """Most insertions and deletions at which sets of these sizes are still similar by num/den."""
    return _div((col(size_a) + col(size_b)) * (den - num), F.lit(den + num))


def overlap_from_edits(size_a: ColumnOrName, size_b: ColumnOrName, edits: ColumnOrName) -> Column:
    return _div(col(size_a) + col(size_b) - col(edits), F.lit(2))


def min_overlap(size_a: ColumnOrName, size_b: ColumnOrName, num: int, den: int) -> Column:
    """Least overlap of sets of these sizes at a similarity of num/den, rounded up."""
    return _div((col(size_a) + col(size_b)) * num + (num + den - 1), F.lit(num + den))


def jaccard_at_least(overlap: ColumnOrName, size_a: ColumnOrName, size_b: ColumnOrName, num: int, den: int) -> Column:
    m = col(overlap)
    return (m > 0) & (m * den >= (col(size_a) + col(size_b) - m) * num)


def hamming_bits(a: ColumnOrName, b: ColumnOrName) -> Column:
    """Differing bits of two 64-bit words."""
    return F.bit_count(col(a).bitwiseXOR(col(b))).cast("long")


def hamming_text(a: ColumnOrName, b: ColumnOrName) -> Column:
    """Differing places of two strings of equal length."""
    differ = F.zip_with(F.split(col(a), ""), F.split(col(b), ""), lambda x, y: (x != y).cast("long"))
    return F.when(F.length(col(a)) == 0, F.lit(0).cast("long")).otherwise(F.aggregate(differ, F.lit(0).cast("long"), lambda s, x: s + x))


def substitution_distance(a: ColumnOrName, b: ColumnOrName) -> Column:
    """Substitutions alone: null for strings of different length, which no substitutions make equal."""
    return F.when(F.length(col(a)) == F.length(col(b)), hamming_text(a, b))


def _div(x: Column, y: Column) -> Column:
    """Integer division of whole numbers that are not negative, exact in 64 bits."""
    x = x.cast("long")
    return ((x - F.pmod(x, y)) / y).cast("long")
