"""Joins on shared pieces: emit pieces, meet under equal ones, verify.

Hot pieces are split: the items under a key with more than ``hot_limit`` of them form a small triangle of sub-cells, which keeps
every pair exactly once and bounds what a task compares.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import pieces as P
from . import lookup
from .components import checkpoint_folder, written
from .spec import WHOLE, JoinSpec, validate_items
from .triangle import cell_id, choose_k, group_of, route_items

Splitter = Callable[[str], Column]
#: Items under a key that one task compares with each other before the key is split.
HOT_LIMIT = 2000
#: Hot keys that are broadcast, at most (16 bytes each); more of them are joined by a shuffle.
MOST_BROADCAST = 200_000
#: Bytes of the sets of a cell that are counted in Arrow memory, and meetings that it holds at a time.
COUNTED_BYTES, COUNTED_AT_A_TIME = 48 << 20, 1 << 22
#: Copies of a set that are one row where sets meet, about; a set with more has several rows.
COPIES = 256


def keyed_items(df: DataFrame, spec: JoinSpec, splitter: Splitter, item: bool = True, outline: bool = False) -> DataFrame:
    """(key, id, size[, item][, outline]): a row for each distinct piece of each item."""
    outline = outline and spec.outlined
    cut = validate_items(df, spec).withColumn("keys", P.piece_keys(splitter("item")))
    cut = spec.with_outline(cut) if outline else cut
    return cut.select(F.explode("keys").alias("key"), "id", spec.size("item").alias("size"), *(["item"] if item else []), *(["outline"] if outline else []))


def hot_keys(sizes: DataFrame, limit: int, **groups: str) -> DataFrame:
    """(key, columns of group numbers) of the keys with more than ``limit`` items in one of the count columns of ``groups``.

    Their number has no bound but rows / ``limit``, so it is counted: a hint to broadcast is given up to ``MOST_BROADCAST``.
    """
    many = [F.ceil(F.col(count) / limit).cast("int").alias(name) for name, count in groups.items()]
    hot = written(sizes.filter(F.greatest(F.lit(0), *groups.values()) > limit).select("key", *many), "hot-keys")
    return F.broadcast(hot) if hot.count() <= MOST_BROADCAST else hot


def with_cells(keyed: DataFrame, hot_limit: int | None) -> tuple[DataFrame, DataFrame]:
    """Both roles of each keyed item: (key, i, j, ..). A key that is not hot has the one cell (0, 0)."""
    if hot_limit is None:
        return tuple(keyed.withColumns({"i": F.lit(0), "j": F.lit(0)}) for _ in range(2))
    hot = hot_keys(keyed.groupBy("key").count(), hot_limit, groups="count")
    marked = keyed.join(hot, "key", "left").withColumn("groups", F.coalesce("groups", F.lit(1))).withColumn("g", F.pmod(F.xxhash64("id"), F.col("groups")).cast("int"))
    first = marked.withColumn("j", F.explode(F.sequence("g", F.col("groups") - 1))).withColumnRenamed("g", "i").drop("groups")
    second = marked.withColumn("i", F.explode(F.sequence(F.lit(0), "g"))).withColumnRenamed("g", "j").drop("groups")
    return first, second


def task_count(df: DataFrame) -> int:
    """Partitions for groups that are small in bytes and large in work: a number that is given is not coalesced."""
    spark = df.sparkSession
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), 2 * spark.sparkContext.defaultParallelism)


def met_pairs(keyed: DataFrame, spec: JoinSpec, hot_limit: int | None = HOT_LIMIT, strategy: str | None = None, also: Column | None = None, itself: bool = False, kept: bool = False) -> DataFrame:
    """Every meeting of two items under a key, cheap conditions first: (key, id_1, id_2, size_1, size_2, ..).

    ``keyed`` is read for the hot keys and for either role, so it is written once, unless it is ``kept`` already. ``also``: a condition on
    what is returned. ``itself``: an item meets itself, too. Without a ``hot_limit`` both roles are one shuffle.
    """
    keyed = keyed if kept else written(keyed, "keyed-items")
    first, second = with_cells(keyed, hot_limit)
    first, second = (df.select("key", "i", "j", *[F.col(c).alias(f"{c}_{n}") for c in df.columns if c not in ("key", "i", "j")]) for df, n in ((first, 1), (second, 2)))
    n = task_count(keyed)
    first, second = (df.repartition(n, "key", *(["i", "j"] if hot_limit else [])) for df in (first, second))
    if strategy:
        second = second.hint(strategy)
    once = (F.col("first.i") < F.col("first.j")) | (F.col("id_1") <= F.col("id_2") if itself else F.col("id_1") < F.col("id_2"))
    once = once if itself else once & (F.col("id_1") != F.col("id_2"))
    a, b = first.alias("first"), second.alias("second")
    on = (F.col("first.key") == F.col("second.key")) & (F.col("first.i") == F.col("second.i")) & (F.col("first.j") == F.col("second.j"))
    fits = spec.size_filter("size_1", "size_2")
    if "outline" in keyed.columns:
        fits &= spec.outline_filter("outline_1", "outline_2", "size_1", "size_2")
    fits = fits if also is None else fits & also
    met = a.join(b, on & once & fits)
    return met.select(F.col("first.key").alias("key"), *[c for c in (*first.columns, *second.columns) if c not in ("key", "i", "j")])


def _turned(met: DataFrame, *columns: str) -> DataFrame:
    turn = F.col("id_1") < F.col("id_2")
    sides = [F.when(turn, F.col(f"{c}_{x}")).otherwise(F.col(f"{c}_{y}")).alias(f"{c}_{n}") for c in columns for n, x, y in (("a", 1, 2), ("b", 2, 1))]
    return met.select(F.least("id_1", "id_2").alias("id_a"), F.greatest("id_1", "id_2").alias("id_b"), *sides)


def piece_join(df: DataFrame, spec: JoinSpec, splitter: Splitter, dedup: str = "verify_first", payload: str = "copy", hot_limit: int | None = HOT_LIMIT, strategy: str | None = None, verify: bool = True) -> DataFrame:
    """Pairs of items (id, item) that share a piece and are within the threshold, each once.

    dedup "verify_first": verify wherever a pair meets, then make the results distinct, so only pairs within the threshold are
    shuffled. "pairs_first": distinct pairs, then verify; all met pairs are shuffled, which pays where a comparison costs more
    than a pair of ids. "first_key": a pair counts only under the least key that both have, found from the two items, so nothing
    is shuffled after the join; its functions of arrays have no compiled form and run for all that meets. payload "copy": the item
    travels with each key; "id": ids and sizes travel, and items are joined to distinct pairs. ``verify=False`` returns the distinct
    candidates. Equal items are a pair like others; null ids and items and empty sets match nothing; rows that repeat an id are
    one item as far as pairs go; an empty table gives no pairs; other columns are not looked at.
    """
    items = validate_items(df, spec)
    if verify and dedup == "pairs_first" and spec.measure == "jaccard":
        items = written(items, "items")
        if spec.held_in_words(items):  # outlines decide where pairs meet: only results are shuffled, no item is looked at again
            met = met_pairs(keyed_items(items, spec, splitter, item=False, outline=True), spec, hot_limit, strategy)
            return spec.result_of_words(met).dropDuplicates(["id_a", "id_b"])
    if not verify or payload == "id" or dedup == "pairs_first":
        items = written(items, "items") if verify else items
        met = met_pairs(keyed_items(items, spec, splitter, item=False, outline=verify), spec, hot_limit, strategy)
        pairs = _turned(met).dropDuplicates(["id_a", "id_b"])
        return spec.result(with_items(pairs, items, items).filter(spec.matches("item_a", "item_b"))) if verify else pairs
    met = met_pairs(keyed_items(items, spec, splitter, outline=True), spec, hot_limit, strategy).filter(spec.matches("item_1", "item_2"))
    if dedup == "first_key":
        met = met.filter(under_first_key(splitter, "item_1", "item_2"))
    found = spec.result(_turned(met, "item"))
    return found if dedup == "first_key" else found.dropDuplicates(["id_a", "id_b"])


def under_first_key(splitter: Splitter, a: str, b: str) -> Column:
    """Is ``key`` the least key of both items?"""
    return F.array_min(F.array_intersect(P.piece_keys(splitter(a)), P.piece_keys(splitter(b)))) == F.col("key")


def with_items(pairs: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    """(id_a, id_b) with their items."""
    a = left.select(F.col("id").alias("id_a"), F.col("item").alias("item_a"))
    b = right.select(F.col("id").alias("id_b"), F.col("item").alias("item_b"))
    return pairs.join(a, "id_a").join(b, "id_b")


def verified_in_cells(pairs: DataFrame, items: DataFrame, spec: JoinSpec) -> DataFrame:
    """``result`` of those (id_a, id_b) within the threshold, each once; ``items`` is a table.

    Pairs are dealt to the cells of a grid, whose tasks read the sets of two groups from the shared folder: no set is shuffled or travels
    with a pair, so disk is that of the pairs and of one copy of the sets.
    """
    n, ids, entries = items.agg(F.count("*"), F.countDistinct("id"), F.coalesce(F.sum(F.size("item")), F.lit(0))).first()
    if dict(items.dtypes)["item"] not in WHOLE or ids < n:
        return spec.result(with_items(pairs, items, items).filter(spec.matches("item_a", "item_b")))
    k = choose_k(n, 16 + 4 * entries // max(1, n), COUNTED_BYTES, items.sparkSession.sparkContext.defaultParallelism)
    pairs = written(pairs, "pairs")
    asked = pairs.select(F.explode(F.array("id_a", "id_b")).alias("id")).distinct()
    some = items.join(F.broadcast(asked), "id") if asked.count() <= MOST_BROADCAST else items
    path = f"{checkpoint_folder(items.sparkSession)}/groups-{uuid.uuid4().hex}"
    some.withColumn("g", group_of("id", k, "xxhash64")).write.partitionBy("g").parquet(path)
    a, b = (group_of(c, k, "xxhash64") for c in ("id_a", "id_b"))
    dealt = pairs.select(F.least(a, b).alias("i"), F.greatest(a, b).alias("j"), "id_a", "id_b").withColumn("cell", cell_id(F.col("i"), F.col("j"), k))
    kind = dict(items.dtypes)["id"]
    found = dealt.repartitionById(k * (k + 1) // 2, "cell").select("cell", "i", "j", "id_a", "id_b").mapInArrow(lookup.verified(path, spec.num, spec.den), f"id_a {kind}, id_b {kind}, overlap long, sz_a long, sz_b long")
    return found.withColumn("similarity", F.col("overlap") / (F.col("sz_a") + F.col("sz_b") - F.col("overlap")))


def piece_join_two(left: DataFrame, right: DataFrame, spec: JoinSpec, splitter: Splitter, strategy: str | None = None, hot_limit: int = HOT_LIMIT) -> DataFrame:
    """Pairs of an item of ``left`` and one of ``right`` that share a piece, verified where they meet, each once.

    The items under a key with more than ``hot_limit`` of a side are dealt into a grid of cells of that size. Nulls, ties and
    empty tables are as in ``piece_join``.
    """
    columns = ("id", "size", "item", *(["outline"] if spec.outlined else []))
    a, b = (written(keyed_items(df, spec, splitter, outline=True), "keyed-items").select("key", *[F.col(c).alias(f"{c}_{n}") for c in columns]) for df, n in ((left, "a"), (right, "b")))
    sizes = a.groupBy("key").agg(F.count("*").alias("left")).join(b.groupBy("key").agg(F.count("*").alias("right")), "key")
    hot = hot_keys(sizes, hot_limit, n_a="left", n_b="right")
    own = lambda n: F.pmod(F.xxhash64(f"id_{n}"), F.coalesce(f"n_{n}", F.lit(1))).cast("int").alias(n)
    every = lambda n: F.explode(F.sequence(F.lit(0), F.coalesce(f"n_{n}", F.lit(1)) - 1)).alias(n)
    first, second = a.join(hot, "key", "left").select(*a.columns, own("a"), every("b")), b.join(hot, "key", "left").select(*b.columns, every("a"), own("b"))
    n = task_count(a)
    first, second = (df.repartition(n, "key", "a", "b") for df in (first, second))
    met = first.join(second.hint(strategy) if strategy else second, ["key", "a", "b"])
    near = met.filter(spec.size_filter("size_a", "size_b") & spec.outline_filter("outline_a", "outline_b", "size_a", "size_b") & spec.matches("item_a", "item_b"))
    return spec.result(near).dropDuplicates(["id_a", "id_b"])


def window_split_join(df: DataFrame, d: int, sizes: str = "formula", distinct: bool = True, measure: str = "edit", **how) -> DataFrame:
    """Strings within an edit (or insert-delete) distance, by sliding windows of two sizes."""
    return piece_join(df, JoinSpec(measure, d=d), lambda c: P.edit_windows(c, d, distinct, sizes), **how)


def length_banded_window_join(df: DataFrame, d: int, **how) -> DataFrame:
    """The same with keys that also hold the item's length band, d + 1 wide, or the next one: groups only hold similar lengths."""

    def banded(c: str) -> Column:
        band = F.floor(F.length(c) / (d + 1))
        return F.flatten(F.transform(F.array(band, band + 1), lambda b: F.transform(P.edit_windows(c, d), lambda w: F.struct(b.alias("band"), w.alias("window")))))

    return piece_join(df, JoinSpec("edit", d=d), banded, **how)


def fixed_chunk_join(df: DataFrame, d: int, measure: str = "substitution", size: int | None = None, **how) -> DataFrame:
    """Strings of equal length within ``d`` substitutions, or 64-bit words within ``d`` bits, by pieces at fixed places."""
    text = (lambda c: F.lpad(F.bin(c), 64, "0")) if measure == "hamming" else (lambda c: F.col(c))
    return piece_join(df, JoinSpec(measure, d=d), lambda c: P.fixed_chunks(text(c), d, size), **how)


def loose_chunk_join(df: DataFrame, d: int, size: int, **how) -> DataFrame:
    """Fixed pieces for ordinary edit distance: incomplete, for comparison."""
    return piece_join(df, JoinSpec("edit", d=d), lambda c: P.loose_chunks(c, size), **how)


def _element_join(items: DataFrame, spec: JoinSpec, hot_limit: int | None, strategy: str | None) -> DataFrame:
    """Blocks of one element, for sets that their outlines hold: a pair counts where it meets under its first shared element, which is
    among the first few of either, so nothing is shuffled after the join and no item is looked at again. Where that many blocks would meet
    more pairs than there are, as blocks of dense sets do, they are merged into one, split like any hot key: a pair meets once. There, copies of a set meet others as
    one row, where a set has two or more of them on average: sets are compared once and their pairs come out next to each other."""
    # the order of elements is that of their bits; of rows that repeat an id, equal ones are one item
    cut = spec.with_outline(items.select("id", F.array_sort(F.transform("item", lambda x: x.cast("long").bitwiseAND(127))).alias("item")).distinct())
    firsts = F.slice("item", F.lit(1), P.prefix_length(F.size("item"), spec.num, spec.den))
    keyed = cut.select(F.explode(firsts).alias("key"), "id", F.size("item").alias("size"), "outline")
    if meetings(keyed)[1] > pairs_of(n := cut.count()):
        merged = cut.select(F.lit(0).alias("key"), "id", F.size("item").alias("size"), "outline")
        parts = merged.groupBy("size", "outline").agg(F.ceil(F.count("*") / COPIES).alias("parts"))
        total = parts.agg(F.coalesce(F.sum("parts"), F.lit(0))).first()[0]
        if 2 * total <= n:
            limit = hot_limit and max(1, hot_limit * total // n)  # so that a cell has as many ids
            return spec.result_of_copies(met_pairs(_copies(merged, parts), spec, limit, strategy or "shuffle_hash", itself=True))
        return spec.result_of_words(met_pairs(merged, spec, hot_limit, strategy or "shuffle_hash"))
    key = F.col("first.key")

    def below(word: str, start: int) -> Column:
        """Bits of a word that both sets have below the key."""
        places = F.bitwise_not(F.call_function("shiftleft", F.lit(-1).cast("long"), (key - start).cast("int")))
        return F.col(f"outline_1.{word}").bitwiseAND(F.col(f"outline_2.{word}")).bitwiseAND(F.when(key >= start + 64, F.lit(-1).cast("long")).when(key <= start, F.lit(0).cast("long")).otherwise(places))

    return spec.result_of_words(met_pairs(keyed, spec, hot_limit, strategy, (below("low", 0) == 0) & (below("high", 64) == 0)))


def _copies(keyed: DataFrame, parts: DataFrame) -> DataFrame:
    """(key, id, size, outline, ids): sets with the ids that have them, dealt by hash into the ``parts`` of each set; id is a number."""
    dealt = keyed.join(parts, ["size", "outline"]).withColumn("part", F.pmod(F.xxhash64("id"), F.col("parts")))
    ids = dealt.groupBy("key", "size", "outline", "part").agg(F.sort_array(F.collect_list("id")).alias("ids"))
    return ids.select("key", F.monotonically_increasing_id().alias("id"), "size", "outline", "ids")


def pairs_of(n: int) -> int:
    return n * (n - 1) // 2


def meetings(keyed: DataFrame) -> tuple[int, int]:
    """How many rows have a key, and how many pairs of rows meet under one."""
    n = F.col("count")
    return tuple(keyed.groupBy("key").count().agg(F.coalesce(F.sum(n), F.lit(0)), F.coalesce(F.sum((n * (n - 1) / 2).cast("long")), F.lit(0))).first())


def counting_groups(items: DataFrame) -> int | None:
    """Groups of ``counted_join``, so that a cell's sets fit ``COUNTED_BYTES``; None where it does not suit: where elements are no whole
    numbers, where ids repeat, or where more pairs would meet than there are."""
    if dict(items.dtypes)["item"] not in WHOLE or dict(items.dtypes)["id"] not in ("int", "bigint"):
        return None
    entries, met = meetings(items.select(F.explode(F.array_distinct("item")).alias("key")))
    n, ids = items.agg(F.count("*"), F.countDistinct("id")).first()
    if ids < n or met > pairs_of(n):
        return None
    return choose_k(n, 16 + 8 * entries // max(1, n), COUNTED_BYTES, items.sparkSession.sparkContext.defaultParallelism)


def overlaps_of_sets(a: tuple, b: tuple, same: bool, at_a_time: int = COUNTED_AT_A_TIME):
    """(i, j, overlap) of the sets of ``a`` and ``b``, each (offsets, elements), that share an element; of ``same`` sets i < j only. Sets of
    ``a`` are taken in stretches that meet ``at_a_time`` elements of ``b`` (a set with more is a stretch by itself)."""
    (ends, xs), (offsets, ys) = a, b
    rows, own = np.repeat(np.arange(len(ends) - 1), np.diff(ends)), np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    order = np.argsort(ys, kind="stable")
    ys, own = ys[order], own[order]
    by = np.argsort(xs, kind="stable")  # neighbours look up near places
    low, high = np.empty(len(xs), np.int64), np.empty(len(xs), np.int64)
    low[by], high[by] = np.searchsorted(ys, xs[by], "left"), np.searchsorted(ys, xs[by], "right")
    counts = high - low
    before = np.concatenate([[0], np.cumsum(counts)])
    start, last, width = 0, len(ends) - 1, len(offsets) - 1
    while start < last:
        stop = int(np.searchsorted(before[ends], before[ends[start]] + at_a_time, "right")) - 1
        stop = min(last, max(start + 1, stop))
        part = slice(ends[start], ends[stop])
        n = counts[part]
        place = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + np.repeat(low[part], n)
        i, j = np.repeat(rows[part], n), own[place]
        codes = i * width + j
        codes = np.sort(codes[i < j] if same else codes)
        first = np.flatnonzero(np.concatenate([[True], codes[1:] != codes[:-1]])) if len(codes) else np.zeros(0, np.int64)
        yield codes[first] // width, codes[first] % width, np.diff(np.append(first, len(codes)))
        start = stop


def counted_join(items: DataFrame, spec: JoinSpec, k: int) -> DataFrame:
    """Sparse sets by blocks of one element, counted: how often two sets meet is their overlap, so no item is looked at again.

    Items go whole to the cells of a grid of ``k`` groups and are cut there, in Arrow memory; all meetings of a pair are in one cell, which
    counts them by itself. No meeting is shuffled: disk is that of k copies of the items, whatever the number of meetings.
    """
    fields = [pa.field(n, pa.float64() if n == "similarity" else pa.int64()) for n in ("id_a", "id_b", "overlap", "sz_a", "sz_b", "similarity")]

    def cell(table: pa.Table) -> pa.Table:
        one, two, h = table.column("i")[0].as_py(), table.column("j")[0].as_py(), table.column("h").to_numpy()
        sides = []
        for g in (one, two):
            side = table.filter(pa.array(h == g)).combine_chunks()
            sets = side.column("item").combine_chunks()
            sets = sets.chunk(0) if isinstance(sets, pa.ChunkedArray) else sets
            sizes = sets.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
            ends = np.concatenate([[0], np.cumsum(sizes)])
            sides.append((side.column("id").to_numpy().astype(np.int64), sizes, (ends, sets.flatten().to_numpy(zero_copy_only=False).astype(np.int64))))
        (ids, p, a), (others, q, b) = sides
        found = [np.zeros((5, 0), np.int64)]
        if len(ids) and len(others):
            for i, j, m in overlaps_of_sets(a, b, one == two):
                kept = m * spec.den >= (p[i] + q[j] - m) * spec.num
                i, j, m = i[kept], j[kept], m[kept]
                turn = ids[i] < others[j]
                found.append(np.stack([np.minimum(ids[i], others[j]), np.maximum(ids[i], others[j]), m, np.where(turn, p[i], q[j]), np.where(turn, q[j], p[i])]))
        x = np.concatenate(found, axis=1)
        return pa.table([*x, x[2] / np.maximum(x[3] + x[4] - x[2], 1)], schema=pa.schema(fields))

    kind = dict(items.dtypes)["id"]
    low, high = items.agg(F.min(F.array_min("item")), F.max(F.array_max("item"))).first()
    if low is not None and -(1 << 31) <= low and high < 1 << 31:  # half the bytes of each copy
        items = items.withColumn("item", F.col("item").cast("array<int>"))
    routed = route_items(items.withColumn("item", F.array_distinct("item")), k, "xxhash64").select("cell", "i", "j", "h", "id", "item")
    counted = routed.repartitionById(k * (k + 1) // 2, "cell").groupBy("cell").applyInArrow(cell, "id_a long, id_b long, overlap long, sz_a long, sz_b long, similarity double")
    return counted.withColumns({n: F.col(n).cast(kind) for n in ("id_a", "id_b")})


def universe_block_join(df: DataFrame, num: int, den: int, rule: str | int = "tight", universe: int | None = None, **how) -> DataFrame:
    """Sets of positions with Jaccard similarity num/den or more, by blocks of the universe."""
    largest = df.agg(F.max(F.size("item"))).first()[0] or 1 if rule == "max_size" else None
    width = P.block_width(num, den, rule, universe, largest)
    if width == 1 and how.get("dedup") == "pairs_first":
        spec = JoinSpec("jaccard", num=num, den=den)
        df = written(validate_items(df, spec), "items")
        if spec.held_in_words(df):
            return _element_join(df, spec, how.get("hot_limit", HOT_LIMIT), how.get("strategy"))
        if k := counting_groups(df):
            return counted_join(df, spec, k)
    return piece_join(df, JoinSpec("jaccard", num=num, den=den), lambda c: P.universe_blocks(c, width), **how)


def sequence_window_join(df: DataFrame, num: int, den: int, **how) -> DataFrame:
    """Sets by sliding windows, Jaccard similarity cast to insert-delete distance; the budget is that of the largest set."""
    largest = df.agg(F.max(F.size("item"))).first()[0] or 1
    return piece_join(df, JoinSpec("jaccard", num=num, den=den), lambda c: P.set_windows(c, P.set_budget(largest, num, den)), **how)


def _rare_keys(items: DataFrame, spec: JoinSpec, hot_limit: int | None) -> DataFrame:
    """(key, prev, at, many, id, size, outline): the first elements of each set from rare to common, their places, the elements before them, and
    whether more than ``hot_limit`` sets have them. Whole numbers are ordered where their sets are, others by shuffles of all elements."""
    kinds = dict(items.dtypes)
    frequency = items.select("id", F.explode("item").alias("x")).groupBy("x").agg(F.count("*").alias("n"))
    if kinds["item"] in WHOLE:
        path = lookup.lookup_table(frequency.filter("n > 1 AND x IS NOT NULL").select(F.col("x").cast("long").alias("key"), F.col("n").alias("value")), "frequency")
        keyed = items.select("id", "item").mapInArrow(lookup.rare_firsts(path, spec.num, spec.den, hot_limit), f"key long, prev long, at int, many boolean, id {kinds['id']}, size int, low long, high long")
        return keyed.select("key", "prev", "at", "many", "id", "size", F.struct("low", "high").alias("outline"))
    entries = items.select("id", F.explode("item").alias("x"))
    rare = entries.join(frequency, "x").groupBy("id").agg(F.array_sort(F.collect_list(F.struct("n", "x"))).alias("rare"))
    firsts = rare.select("id", F.slice("rare", F.lit(1), P.prefix_length(F.size("rare"), spec.num, spec.den)).alias("keys"))
    outlined = spec.with_outline(items).select("id", F.size("item").alias("size"), "outline")
    keyed = outlined.join(firsts, "id").select(F.posexplode("keys").alias("at", "own"), "keys", "id", "size", "outline").filter("own.n > 1")
    many = F.col("own.n") > hot_limit if hot_limit else F.lit(False)
    return keyed.select(F.col("own.x").alias("key"), F.get("keys", F.col("at") - 1)["x"].alias("prev"), "at", many.alias("many"), "id", "size", "outline")


def prefix_join(df: DataFrame, num: int, den: int, **how) -> DataFrame:
    """Sets by prefix filter: elements are ordered from rare to common, and similar sets share one of their first few. Nulls, ties,
    repeated rows and empty tables are as in ``piece_join``."""
    spec, limit = JoinSpec("jaccard", num=num, den=den), how.get("hot_limit", HOT_LIMIT)
    items = written(validate_items(df, spec), "items")
    keyed = written(_rare_keys(items, spec, limit), "keyed-items")
    # where a pair meets under its first shared element, what is left of either set from there on must hold the overlap; where the element
    # before is the same in both, the pair meets under that one, too
    left = F.least(F.col("size_1") - F.col("at_1"), F.col("size_2") - F.col("at_2")).cast("long")
    holds = (left * (num + den) >= (F.col("size_1") + F.col("size_2")).cast("long") * num) & F.coalesce(F.col("prev_1") != F.col("prev_2"), F.lit(True))
    few = met_pairs(keyed.filter("NOT many").drop("many"), spec, None, also=holds, kept=True)
    met = few.unionByName(met_pairs(keyed.filter("many").drop("many"), spec, limit, also=holds, kept=True)) if limit else few
    pairs = _turned(met).dropDuplicates(["id_a", "id_b"])
    return verified_in_cells(pairs, items, spec)
