"""All pairs on a triangular grid of cells.

Items fall into k groups by a hash. Cell (i, j), i <= j < k, compares group i with group j; a group takes part in k cells, so
every item is copied k times and every pair meets in exactly one cell. The join is an equi-join on the cell, so Spark never
falls back to a nested loop; ``repartitionById`` gives each cell a task of its own. Strings are compared where their outlines
(counts of letters in one word) leave an answer possible; for edits a cell looks up which of its strings share a segment (``strings``).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import written
from .spec import JoinSpec, validate_items
from .strings import near_pairs

#: Bytes of the items of a cell; what a task holds of a group is half of it.
CELL_BYTES = 256 << 20
#: Pairs that a cell in Arrow memory compares at a time.
PAIRS = 1 << 18
#: The same for cells that look up segments of strings, which hold letters and hashes beside the items; the ids that they take, and the
#: most edits.
SEGMENT_CELL_BYTES = 48 << 20
SEGMENT_IDS, SEGMENT_EDITS = ("string", "bigint", "int", "smallint", "tinyint"), 64


def grid_cells(k: int) -> list[tuple[int, int]]:
    return [(i, j) for i in range(k) for j in range(i, k)]


def cell_id(i: Column, j: Column, k: int) -> Column:
    """Dense number of a cell, 0 .. k(k+1)/2 - 1; exact because i(i-1) is even."""
    return (i * k - F.floor(i * (i - 1) / 2) + (j - i)).cast("int")


def group_of(item_id: str, k: int, rule: str = "md5") -> Column:
    """Group of an id: "md5" and "mod" (whole-number ids) can be recomputed by other engines, "xxhash64" is the quickest."""
    x = F.col(item_id)
    if rule == "mod":
        return F.pmod(x, F.lit(k)).cast("int")
    if rule == "md5":
        return F.pmod(F.conv(F.substring(F.md5(x.cast("string")), 1, 8), 16, 10).cast("long"), F.lit(k)).cast("int")
    return F.pmod(F.xxhash64(x), F.lit(k)).cast("int")


def choose_k(n: int, item_bytes: int, cell_budget: int, slots: int = 1) -> int:
    """Groups so that a cell of two groups fits ``cell_budget`` bytes, and at least as many cells as slots can hold at once."""
    by_memory = -(-2 * n * item_bytes // max(1, cell_budget))
    by_slots = 1
    while (by_slots + 1) * (by_slots + 2) // 2 <= slots:
        by_slots += 1
    return max(1, by_memory, by_slots)


def fitting_k(items: DataFrame, cell_bytes: int = CELL_BYTES) -> int:
    """``choose_k`` for ``items`` (id, item) as they are: their number, their mean size and four times the tasks that run at once, as
    cells are unequal and a few large ones would keep the rest waiting."""
    n, total = items.agg(F.count("*"), F.coalesce(F.sum(item_bytes("item", dict(items.dtypes)["item"])), F.lit(0))).first()
    return choose_k(n, 16 + (total // n if n else 0), cell_bytes, 4 * items.sparkSession.sparkContext.defaultParallelism)


def item_bytes(item: str, kind: str) -> Column:
    """Bytes of an item on the wire: 4 for each member of a set, 8 for a word of bits, UTF-8 for text."""
    if kind.startswith("array"):
        return F.size(item).cast("long") * 4
    return F.octet_length(item).cast("long") if kind == "string" else F.lit(8).cast("long")


def route_items(df: DataFrame, k: int, rule: str = "md5") -> DataFrame:
    """Each item once for each of the k cells of its group: (cell, i, j, h, id, ..)."""
    other = F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
    routed = df.withColumn("h", group_of("id", k, rule)).withColumn("other", other)
    routed = routed.withColumns({"i": F.least("h", "other"), "j": F.greatest("h", "other")})
    return routed.withColumn("cell", cell_id(F.col("i"), F.col("j"), k)).drop("other")


def triangle_join(df: DataFrame, spec: JoinSpec, k: int | None = None, rule: str = "md5", physical: str | None = None, strategy: str | None = None) -> DataFrame:
    """All pairs of items (id, item) within the threshold, by the grid; without ``k`` the items are measured (``fitting_k``).

    physical "segments": a cell's strings once, those that share a segment compared in Arrow memory (edits only, for which it is the
    default unless a ``strategy`` is named). "join", the default of the others: both roles of a cell as two inputs of a join, which can spill (``strategy`` "merge") or builds a hash table
    of one group ("shuffle_hash", the default). "cogroup": a cell's items once, compared in Arrow memory: exactly k copies are shuffled.

    Equal items are a pair like others; null ids and items and empty sets match nothing; of rows that repeat an id, equal ones
    are one item as far as pairs go, and pairs of an id with itself are none; an empty table gives no pairs; other columns are
    not looked at.
    """
    valid = validate_items(df, spec)
    if physical == "segments" or physical is None and strategy is None and _segmented(valid, spec):
        items = written(valid, "items")
        return _segments(route_items(items, k := k or fitting_k(items, SEGMENT_CELL_BYTES), rule), spec, k)
    items = written(spec.with_outline(valid), "items")
    k = k or fitting_k(items)
    cells = k * (k + 1) // 2
    if physical == "cogroup":
        return _cogroup(route_items(items, k, rule), spec)
    keyed = items.withColumn("h", group_of("id", k, rule))
    outline = lambda n: [F.col("outline").alias(f"outline_{n}")] if spec.outlined else []
    held = spec.held_in_words(items)
    item = lambda n: [] if held else [F.col("item").alias(f"item_{n}")]
    first = keyed.withColumn("j", F.explode(F.sequence("h", F.lit(k - 1)))).select(cell_id(F.col("h"), F.col("j"), k).alias("cell"), (F.col("h") < F.col("j")).alias("apart"), F.col("id").alias("id_1"), *item(1), spec.size("item").alias("size_1"), *outline(1))
    second = keyed.withColumn("i", F.explode(F.sequence(F.lit(0), "h"))).select(cell_id(F.col("i"), F.col("h"), k).alias("cell"), F.col("id").alias("id_2"), *item(2), spec.size("item").alias("size_2"), *outline(2))
    first, second = first.repartitionById(cells, "cell"), second.repartitionById(cells, "cell").hint(strategy or "shuffle_hash")
    near = (first["cell"] == second["cell"]) & (F.col("apart") | (F.col("id_1") < F.col("id_2"))) & spec.size_filter("size_1", "size_2") & spec.outline_filter("outline_1", "outline_2", "size_1", "size_2")
    if held:
        return spec.result_of_words(first.join(second, near & (F.col("id_1") != F.col("id_2"))))
    return spec.result(_oriented(first.join(second, near & spec.matches("item_1", "item_2"))))


def _segmented(items: DataFrame, spec: JoinSpec) -> bool:
    return spec.measure == "edit" and spec.d <= SEGMENT_EDITS and dict(items.dtypes)["id"] in SEGMENT_IDS


def _segments(routed: DataFrame, spec: JoinSpec, k: int) -> DataFrame:
    if not _segmented(routed, spec):
        raise ValueError(f"segments serve up to {SEGMENT_EDITS} edits, with ids of {', '.join(SEGMENT_IDS)}")
    kind = dict(routed.dtypes)["id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        table = pa.Table.from_batches(held) if held else None
        for c in np.unique(table.column("cell").to_numpy()).tolist() if held else []:  # a task has one cell, as they are dealt by number
            of = table.filter(pc.equal(table.column("cell"), c))
            sides = [of] if of.column("same")[0].as_py() else [of.filter(of.column("first")), of.filter(pc.invert(of.column("first")))]
            ids = [s.column("id").combine_chunks() for s in sides]
            ids = [x.combine_chunks() if isinstance(x, pa.ChunkedArray) else x for x in ids]
            items = [s.column("item").to_pylist() for s in sides]
            for i, j, e in near_pairs(items[0], items[1] if len(items) > 1 else None, spec.d):
                x, y = ids[0].take(pa.array(i)), ids[-1].take(pa.array(j))
                turn, other = pc.less(x, y), pc.not_equal(x, y)
                found = [pc.if_else(turn, x, y), pc.if_else(turn, y, x), pa.array(e.astype(np.int64))]
                yield pa.RecordBatch.from_arrays(found, names=["id_a", "id_b", "edits"]).filter(other)

    dealt = routed.select("cell", (F.col("h") == F.col("i")).alias("first"), (F.col("i") == F.col("j")).alias("same"), "id", "item").repartitionById(k * (k + 1) // 2, "cell")
    return dealt.select("cell", "first", "same", "id", "item").mapInArrow(run, f"id_a {kind}, id_b {kind}, edits long")


def _oriented(met: DataFrame) -> DataFrame:
    turn = F.col("id_1") < F.col("id_2")
    return met.select(F.least("id_1", "id_2").alias("id_a"), F.greatest("id_1", "id_2").alias("id_b"), F.when(turn, F.col("item_1")).otherwise(F.col("item_2")).alias("item_a"), F.when(turn, F.col("item_2")).otherwise(F.col("item_1")).alias("item_b"))


def bounded_edit(a: str, b: str, d: int) -> int:
    """Edit distance, or -1 above ``d``: a band of the table, left as soon as its row is above ``d``."""
    if abs(len(a) - len(b)) > d:
        return -1
    row = [j if j <= d else d + 1 for j in range(len(b) + 1)]
    for i, x in enumerate(a, 1):
        low, high = max(1, i - d), min(len(b), i + d)
        next_ = [d + 1] * (len(b) + 1)
        next_[0] = min(i, d + 1)
        for j in range(low, high + 1):
            next_[j] = min(row[j] + 1, next_[j - 1] + 1, row[j - 1] + (x != b[j - 1]), d + 1)
        row = next_
        if min(row) > d:
            return -1
    return row[-1] if row[-1] <= d else -1


def bounded_indel(a: list[int], b: list[int], budget: int) -> int:
    """Insertions and deletions between sorted sets, or -1 above ``budget``: one merge that stops once the budget is spent."""
    i = j = spent = 0
    while i < len(a) and j < len(b):
        if a[i] == b[j]:
            i, j = i + 1, j + 1
            continue
        spent += 1
        if spent > budget:
            return -1
        if a[i] < b[j]:
            i += 1
        else:
            j += 1
    spent += len(a) - i + len(b) - j
    return spent if spent <= budget else -1


def edits_of_pairs(a: list[str], b: list[str], i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Edit distances of the strings a[i] and b[j], all pairs in step: the columns of the table are bit vectors of differences, 64
    rows wide at most. Pairs whose first string is longer are compared one by one."""
    widths = np.array([len(x) for x in a], dtype=np.int64)
    lengths = np.array([len(x) for x in b], dtype=np.int64)
    letters = {c: n for n, c in enumerate(sorted({*"".join(a), *"".join(b)}))}
    own = np.zeros((len(a), len(letters) + 1), np.uint64)  # where in a string each letter is
    for row, x in zip(own, a, strict=True):
        for p, c in enumerate(x[:64]):
            row[letters[c]] |= np.uint64(1) << np.uint64(p)
    codes = np.full((len(b), max(1, int(lengths.max(initial=0)))), len(letters), np.int64)
    for row, x in zip(codes, b, strict=True):
        row[: len(x)] = [letters[c] for c in x]
    one, m = np.uint64(1), widths[i]
    top = np.left_shift(one, np.maximum(m - 1, 0).astype(np.uint64))
    plus, minus, score = np.full(len(i), ~np.uint64(0)), np.zeros(len(i), np.uint64), m.copy()
    for step in range(int(lengths[j].max(initial=0))):
        live = step < lengths[j]
        eq = own[i, codes[j, step]]
        x = eq | minus
        zero = (((eq & plus) + plus) ^ plus) | x
        up, down = minus | ~(zero | plus), plus & zero
        score += live * (((up & top) != 0).astype(np.int64) - ((down & top) != 0))
        up, down = (up << one) | one, down << one
        plus, minus = np.where(live, down | ~(zero | up), plus), np.where(live, up & zero, minus)
    score = np.where(m == 0, lengths[j], score)
    for n in np.flatnonzero(m > 64).tolist():
        x, y = a[i[n]], b[j[n]]
        score[n] = bounded_edit(x, y, max(len(x), len(y)))
    return score


def overlaps(a: list[list[int]], b: list[list[int]], slab: int = 4096) -> np.ndarray:
    """How many elements each set of ``a`` shares with each of ``b``: products of presence matrices, a slab of elements at a time."""
    flat = [np.array([x for s in side for x in s], dtype=np.int64) for side in (a, b)]
    row = [np.repeat(np.arange(len(side)), [len(s) for s in side]) for side in (a, b)]
    both = np.intersect1d(*flat)
    shared = np.zeros((len(a), len(b)), np.int64)
    for at in range(0, len(both), slab):
        own = both[at : at + slab]
        planes = []
        for values, rows, side in zip(flat, row, (a, b), strict=True):
            column = np.minimum(np.searchsorted(own, values), len(own) - 1)
            kept = own[column] == values
            plane = np.zeros((len(side), len(own)), np.float32)
            plane[rows[kept], column[kept]] = 1
            planes.append(plane)
        shared += (planes[0] @ planes[1].T).astype(np.int64)
    return shared


def _cogroup(routed: DataFrame, spec: JoinSpec) -> DataFrame:
    kind = dict(routed.dtypes)["id"]
    jac = spec.measure == "jaccard"
    if spec.measure == "indel":
        raise ValueError("cells in Arrow memory do not compare by insertions and deletions of text")
    tail = "overlap long, sz_a long, sz_b long, similarity double" if jac else "edits long"
    names = ["id_a", "id_b", *[c.split()[0] for c in tail.split(", ")]]

    def near(a: list, b: list, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        """Which of the pairs are within the threshold, and their measures."""
        if spec.measure == "hamming":
            e = np.bitwise_count(np.array(a, np.int64)[i] ^ np.array(b, np.int64)[j]).astype(np.int64)
            return e <= spec.d, [e]
        p, q = (np.array([len(x) for x in s], dtype=np.int64) for s in (a, b))
        if jac:
            m = overlaps(a, b)[i, j]
            return (m > 0) & (m * spec.den >= (p[i] + q[j] - m) * spec.num), [m, p[i], q[j], m / np.maximum(p[i] + q[j] - m, 1)]
        if spec.measure == "edit":
            e = edits_of_pairs(a, b, i, j)
        else:
            wide = max(1, int(max(p.max(initial=0), q.max(initial=0))))
            x, y = (np.array([list(t.ljust(wide, "\0")) for t in s]).reshape(len(s), wide) for s in (a, b))
            e = np.where(p[i] == q[j], (x[i] != y[j]).sum(axis=1), spec.d + 1)
        return e <= spec.d, [e]

    def cell(table: pa.Table) -> pa.Table:
        one, two = table.column("i")[0].as_py(), table.column("j")[0].as_py()
        h = table.column("h").to_numpy()
        sides = [table.filter(pa.array(h == g)) for g in (one, two)]
        ids, items = ([s.column(c).to_pylist() for s in sides] for c in ("id", "item"))
        sizes = [np.array([1 if isinstance(x, int) else len(x) for x in s], dtype=np.int64) for s in items]
        out: list[list] = [[] for _ in names]
        step = max(1, PAIRS // max(1, len(ids[1])))
        for at in range(0, len(ids[0]), step):
            i, j = (x.ravel() for x in np.meshgrid(np.arange(at, min(at + step, len(ids[0]))), np.arange(len(ids[1])), indexing="ij"))
            small, large = np.minimum(sizes[0][i], sizes[1][j]), np.maximum(sizes[0][i], sizes[1][j])
            fit = small * spec.den >= large * spec.num if jac else large - small <= spec.d
            if one == two:
                fit &= i < j
            i, j = i[fit], j[fit]
            kept, values = near(items[0][at : at + step], items[1], i - at, j)
            for x, y, *v in zip(i[kept].tolist(), j[kept].tolist(), *(v[kept].tolist() for v in values), strict=True):
                x, y, turned = ids[0][x], ids[1][y], ids[0][x] > ids[1][y]
                if x != y:
                    v = [v[0], v[2], v[1], v[3]] if jac and turned else v
                    for column, value in zip(out, ((y, x) if turned else (x, y)) + tuple(v), strict=True):
                        column.append(value)
        types = [table.schema.field("id").type] * 2 + [pa.float64() if "double" in c else pa.int64() for c in tail.split(", ")]
        return pa.table({n: pa.array(c, t) for n, c, t in zip(names, out, types, strict=True)})

    return routed.select("cell", "i", "j", "h", "id", "item").groupBy("cell").applyInArrow(cell, f"id_a {kind}, id_b {kind}, {tail}")


def grid_join(left: DataFrame, right: DataFrame, spec: JoinSpec, k1: int | None = None, k2: int | None = None, rule: str = "md5", strategy: str = "shuffle_hash") -> DataFrame:
    """Pairs of an item of ``left`` and one of ``right`` on a grid of k1 x k2 cells: k2 copies of the left, k1 of the right. Without
    them either side is measured (``fitting_k``). Nulls, ties and empty tables are as in ``triangle_join``."""
    left, right = (written(spec.with_outline(validate_items(df, spec)), "items") for df in (left, right))
    outline = lambda n: [F.col("outline").alias(f"outline_{n}")] if spec.outlined else []
    k1, k2 = k1 or fitting_k(left), k2 or fitting_k(right)
    first = left.withColumn("g", F.explode(F.sequence(F.lit(0), F.lit(k2 - 1)))).select((group_of("id", k1, rule) * k2 + F.col("g")).alias("cell"), F.col("id").alias("id_a"), F.col("item").alias("item_a"), spec.size("item").alias("size_1"), *outline(1))
    second = right.withColumn("g", F.explode(F.sequence(F.lit(0), F.lit(k1 - 1)))).select((F.col("g") * k2 + group_of("id", k2, rule)).alias("cell"), F.col("id").alias("id_b"), F.col("item").alias("item_b"), spec.size("item").alias("size_2"), *outline(2))
    first, second = first.repartitionById(k1 * k2, "cell"), second.repartitionById(k1 * k2, "cell").hint(strategy)
    return spec.result(first.join(second, (first["cell"] == second["cell"]) & spec.size_filter("size_1", "size_2") & spec.outline_filter("outline_1", "outline_2", "size_1", "size_2") & spec.matches("item_a", "item_b")))
