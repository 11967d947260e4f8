"""Splitters: what an item is cut into, so that similar items share a piece.

Each returns an array of structs; equal structs are equal pieces. ``piece_keys`` turns them into 64-bit keys, which is safe
because whatever meets under a key is verified.
"""

from __future__ import annotations

from math import gcd

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .columns import ColumnOrName, col

#: Window sizes printed for strings of 32 characters (fixed values); they miss pairs and serve as an ablation.
PRINTED_SIZES = {1: (15, 16), 2: (15, 15)}
PRINTED_LATER = (14, 15)


def window_sizes(length: ColumnOrName, d: int) -> tuple[Column, Column]:
    """The two window sizes of an item of this length: to meet shorter items and longer ones. 0 stands for no window."""
    n = col(length)
    return F.greatest(F.lit(0), F.floor((n - d) / (d + 1)).cast("int")), F.floor(n / (d + 1)).cast("int")


def edit_windows(item: ColumnOrName, d: int, distinct: bool = True, sizes: str = "formula") -> Column:
    """Windows of both sizes from every start, equal sizes once; a size of 0 gives one empty window that all such items share.

    ``distinct=False`` keeps windows that repeat inside an item; ``sizes="printed"`` takes the printed sizes (32 characters).
    """
    text, n = col(item), F.length(col(item))
    pair = window_sizes(n, d) if sizes == "formula" else tuple(F.lit(c) for c in PRINTED_SIZES.get(d, PRINTED_LATER))

    def of_size(c: Column) -> Column:
        starts = F.sequence(F.lit(1), F.greatest(F.lit(1), n - c + 1))
        cut = F.transform(starts, lambda p: F.struct(c.alias("size"), F.substring(text, p, c).alias("piece")))
        none = F.array(F.struct(F.lit(0).alias("size"), F.lit("").alias("piece")))
        return F.when(c <= 0, none).otherwise(cut)

    windows = F.flatten(F.transform(F.array_distinct(F.array(*pair)), of_size))
    return F.array_distinct(windows) if distinct else windows


def window_profile(length: int, d: int) -> tuple[int, int, int]:
    """Both window sizes and the number of windows of an item of this length."""
    small, large = max(0, (length - d) // (d + 1)), length // (d + 1)
    count = lambda c: 1 if c == 0 else length - c + 1
    return small, large, count(small) + (count(large) if large != small else 0)


def fixed_chunks(item: ColumnOrName, d: int | None = None, size: int | None = None) -> Column:
    """Pieces at fixed places: ``d`` + 1 of about equal length, or pieces of ``size`` characters with a shorter last one.

    A key holds the item's length and the place, since only items of equal length can differ by substitutions alone.
    """
    text, n = col(item), F.length(col(item))
    if size is None:
        edge = lambda p: F.floor(p * n / (d + 1)).cast("int")
        return F.transform(F.sequence(F.lit(0), F.lit(d)), lambda p: F.struct(n.alias("length"), p.alias("at"), F.substring(text, edge(p) + 1, edge(p + 1) - edge(p)).alias("piece")))
    last = F.greatest(F.lit(0), F.ceil(n / size).cast("int") - 1)
    return F.transform(F.sequence(F.lit(0), last), lambda p: F.struct(n.alias("length"), p.alias("at"), F.substring(text, p * size + 1, F.lit(size)).alias("piece")))


def loose_chunks(item: ColumnOrName, size: int) -> Column:
    """The texts of fixed pieces without their place: what misses shifted matches (an ablation)."""
    return F.array_distinct(F.transform(fixed_chunks(item, size=size), lambda p: F.struct(p["piece"].alias("piece"))))


def set_budget(size: int, num: int, den: int) -> int:
    """Insertions and deletions that two sets of at most this size may lie apart at a similarity of num/den."""
    return 2 * size * (den - num) // (den + num)


def set_windows(item: ColumnOrName, budget: int) -> Column:
    """Sliding windows over sorted sets for an insert-delete budget, as for strings."""
    members, n = col(item), F.size(col(item))

    def of_size(c: Column) -> Column:
        cut = F.transform(F.sequence(F.lit(1), F.greatest(F.lit(1), n - c + 1)), lambda p: F.struct(c.alias("size"), F.slice(members, p, c).alias("piece")))
        return F.when(c <= 0, F.array(F.struct(F.lit(0).alias("size"), F.slice(members, F.lit(1), F.lit(0)).alias("piece")))).otherwise(cut)

    return F.flatten(F.transform(F.array_distinct(F.array(*window_sizes(n, budget))), of_size))


def block_width(num: int, den: int, rule: str | int = "tight", universe: int | None = None, largest: int | None = None) -> int:
    """Elements to a block for a similarity of num/den.

    "universe": from the size of the universe in place of both set sizes; it needs num/den > 1/3. "max_size": the same from the
    largest set. "tight": the largest width c with c * (1 - num/den) < 1, for any similarity above 0. A number is taken as is.
    """
    if isinstance(rule, int):
        return rule
    if rule == "tight":
        return den if num == den else -(-den // (den - num)) - 1
    size = universe if rule == "universe" else largest
    if 3 * num <= den:
        raise ValueError("a similarity of 1/3 or less needs more blocks than there are elements")
    return max(1, size // (set_budget(size, num, den) + 1))


def universe_blocks(item: ColumnOrName, width: int) -> Column:
    """Blocks of the universe, 1..width, width+1..2*width and so on, met with the set; empty ones are left out."""
    members = col(item)
    if width == 1:
        return F.transform(members, lambda x: F.struct(x.alias("block"), F.array(x).alias("members")))
    number = lambda x: ((x - 1 - F.pmod(x - 1, F.lit(width))) / width).cast("int")
    # members are sorted, so a block is a stretch of ``width`` places at most that begins where the number changes
    starts = F.filter(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size(members))), lambda p: (p == 1) | (number(F.get(members, p - 2)) != number(F.get(members, p - 1))))
    cut = F.transform(starts, lambda p: F.struct((number(F.get(members, p - 1)) + 1).alias("block"), F.filter(F.slice(members, p, F.lit(width)), lambda x: number(x) == number(F.get(members, p - 1))).alias("members")))
    return F.when(F.size(members) > 0, cut).otherwise(F.slice(cut, 1, 0))


def universe_blocks_long(entries: DataFrame, width: int) -> DataFrame:
    """The same from rows (id, x): (id, block, members), by one aggregation; time is linear in the entries."""
    return entries.groupBy("id", (F.floor((F.col("x") - 1) / width) + 1).cast("int").alias("block")).agg(F.array_sort(F.collect_set("x")).alias("members"))


def ball_masks(bits: int, radius: int) -> list[int]:
    """All words of ``bits`` bits with ``radius`` ones at most, as signed numbers."""
    out, layer = [0], [(0, bits)]
    for _ in range(radius):
        layer = [(mask | (1 << b), b) for mask, top in layer for b in range(top)]
        out += [mask for mask, _ in layer]
    return [m - (1 << 64) if m >= 1 << 63 else m for m in out]


def prefix_length(size: ColumnOrName, num: int, den: int) -> Column:
    """How many of a set's rarest elements two similar sets must share one of."""
    n = col(size).cast("long")
    return (n - ((n * num + den - 1 - F.pmod(n * num + den - 1, F.lit(den))) / den).cast("long") + 1).cast("int")


def piece_keys(pieces: Column) -> Column:
    """Pieces as 64-bit hashes, each once."""
    return F.array_distinct(F.transform(pieces, lambda p: F.xxhash64(p)))


def reduced(num: int, den: int) -> tuple[int, int]:
    g = gcd(num, den)
    return num // g, den // g
