"""What the joins are compared with."""

from __future__ import annotations

from random import Random

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import pieces as P
from .candidates import HOT_LIMIT, MOST_BROADCAST, met_pairs, piece_join
from .components import written
from .spec import JoinSpec, validate_items


def brute_force_join(df: DataFrame, spec: JoinSpec) -> DataFrame:
    """Every item with every other: quadratic, the ground truth of small inputs."""
    items = validate_items(df, spec)
    a, b = (items.select(F.col("id").alias(f"id_{n}"), F.col("item").alias(f"item_{n}")) for n in "ab")
    return spec.result(a.crossJoin(b).filter((F.col("id_a") < F.col("id_b")) & spec.matches("item_a", "item_b")))


def exact_join(df: DataFrame) -> DataFrame:
    """Pairs of equal items: what a fuzzy join is at distance 0 or similarity 1. Items that occur very often are split into cells;
    for data with many copies ``exact_classes`` gives the same in a row an item. Nulls match nothing."""
    keyed = df.filter("id IS NOT NULL AND item IS NOT NULL").select(F.xxhash64("item").alias("key"), "id", F.lit(0).alias("size"), "item")
    met = met_pairs(keyed, JoinSpec("hamming", d=0)).filter(F.col("item_1") == F.col("item_2"))
    return met.select(F.least("id_1", "id_2").alias("id_a"), F.greatest("id_1", "id_2").alias("id_b"))


def exact_classes(df: DataFrame) -> DataFrame:
    """(id, class_id, links) of every row with an id and an item: the least id with an equal item, and how many other rows have one."""
    rows = written(df.filter("id IS NOT NULL AND item IS NOT NULL").select("id", F.xxhash64("item").alias("key"), "item"), "items")
    classes = rows.groupBy("key", "item").agg(F.min("id").alias("class_id"), (F.count("*") - 1).alias("links"))
    # most items are alone in their class: only classes of several are joined, the largest by broadcast
    several = written(classes.filter("links > 0"), "classes")
    hot = F.broadcast(several.filter(F.col("links") >= HOT_LIMIT).orderBy(F.desc("links"), "class_id").limit(MOST_BROADCAST))
    first = rows.join(hot, ["key", "item"], "left")
    rest = first.filter("class_id IS NULL").select("key", "item", "id").join(several, ["key", "item"], "left")
    return first.filter("class_id IS NOT NULL").select("id", "class_id", "links").unionByName(rest.select("id", F.coalesce("class_id", "id").alias("class_id"), F.coalesce("links", F.lit(0)).alias("links")))


def ball_join(df: DataFrame, d: int, bits: int = 64, mode: str = "full", max_keys: int = 5000) -> DataFrame:
    """64-bit words within ``d`` differing bits by enumerating words around them.

    "full": one side emits every word within ``d`` bits; "half": both sides emit those within half of it, rounded up and down.
    More than ``max_keys`` words to an item raise an error: the data that this makes is what speaks against it.
    """
    spec = JoinSpec("hamming", d=d)
    items = validate_items(df, spec)
    radii = (0, d) if mode == "full" else (d // 2, d - d // 2)
    masks = [P.ball_masks(bits, r) for r in radii]
    if max(map(len, masks)) > max_keys:
        raise ValueError(f"{max(map(len, masks))} keys to an item; the most allowed is {max_keys}")
    a, b = (
        items.select(F.explode(F.transform(F.array(*map(F.lit, m)), lambda x: F.col("item").bitwiseXOR(x))).alias("key"), F.col("id").alias(f"id_{n}"), F.col("item").alias(f"item_{n}"))
        for m, n in zip(masks, "ab", strict=True)
    )
    met = a.join(b, "key").filter("id_a < id_b")
    return spec.result(met.filter(spec.matches("item_a", "item_b"))).dropDuplicates(["id_a", "id_b"])


#: The prime below which MinHash values lie (a fixed value).
MINHASH_PRIME = 2038074743


def minhash_coefficients(tables: int, seed: int = 1) -> list[tuple[int, int]]:
    """Multiplier and offset of each hash table's function."""
    draw = Random(seed)
    return [(draw.randrange(1, MINHASH_PRIME), draw.randrange(MINHASH_PRIME)) for _ in range(tables)]


def minhash_join(df: DataFrame, num: int, den: int, tables: int = 8, seed: int = 1, **how) -> DataFrame:
    """MinHash join of position sets: sets that agree in one of ``tables`` minimum hashes are compared exactly, so every pair is
    right and some are missed; a pair of similarity s is found with chance 1 - (1 - s) ** ``tables``."""
    coefficients = minhash_coefficients(tables, seed)

    def least(item: str, a: int, b: int) -> Column:
        return F.array_min(F.transform(item, lambda x: F.pmod((x.cast("long") + 1) * a + b, F.lit(MINHASH_PRIME))))

    def minima(item: str) -> Column:
        return F.array(*[F.struct(F.lit(n).alias("table"), least(item, a, b).alias("least")) for n, (a, b) in enumerate(coefficients)])

    return piece_join(df, JoinSpec("jaccard", num=num, den=den), minima, **how)
