"""Numbers looked up in a table of any size by Python workers: no row is shuffled for it, as a join by the number would.

The table lies sorted in the shared folder. A worker asks for many numbers at once and reads the table in slices, so that it holds
a slice, whatever the size of the table.
"""

from __future__ import annotations

import re
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.parquet as pq
from pyarrow import fs
from pyspark.sql import DataFrame

from .components import checkpoint_folder

#: Rows of the table that a worker holds at a time, and numbers that it looks up at a time.
SLICE, ASKED = 1 << 20, 1 << 21


def lookup_table(df: DataFrame, label: str) -> str:
    """Where ``df`` (key long, value long), a row for each key, lies sorted."""
    path = f"{checkpoint_folder(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.sort("key").write.parquet(path)
    return path


def looked_up(path: str, asked: np.ndarray, otherwise: int) -> np.ndarray:
    """The values of the numbers ``asked``; ``otherwise`` for those that the table lacks."""
    unique, back = np.unique(asked, return_inverse=True)
    values = np.full(len(unique), otherwise, np.int64)
    store, folder = fs.FileSystem.from_uri(re.sub(r"^file:/+", "file:///", path))
    for file in store.get_file_info(fs.FileSelector(folder)) if len(unique) else []:
        if not file.path.endswith(".parquet"):
            continue
        with store.open_input_file(file.path) as source:
            for rows in pq.ParquetFile(source).iter_batches(SLICE, columns=["key", "value"], use_threads=False):
                keys = rows.column(0).to_numpy()
                low, high = (int(np.searchsorted(unique, x, side)) for x, side in ((keys[0], "left"), (keys[-1], "right")))
                at = np.searchsorted(keys, unique[low:high])
                same = keys[at] == unique[low:high]
                values[low:high][same] = rows.column(1).to_numpy()[at[same]]
    return values[back]


def flat_lists(batches: Iterator[pa.RecordBatch], most: int | None = None) -> Iterator[tuple[pa.Array, np.ndarray, np.ndarray]]:
    """(ids, sizes, elements) of rows (id, list of whole numbers), ``most`` elements at a time or a single longer row; nulls are no elements."""
    most = most or ASKED
    for batch in batches:
        lengths = batch.column(1).value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        ends, start = np.cumsum(lengths), 0
        while start < len(lengths):
            stop = max(start + 1, int(np.searchsorted(ends, (ends[start - 1] if start else 0) + most, "right")))
            lists, sizes = batch.column(1).slice(start, stop - start), lengths[start:stop]
            elements = lists.flatten()
            if elements.null_count:
                valid = elements.is_valid().to_numpy(zero_copy_only=False)
                sizes = np.bincount(np.repeat(np.arange(len(sizes)), sizes)[valid], minlength=len(sizes))
                elements = elements.drop_null()
            yield batch.column(0).slice(start, stop - start), sizes, elements.to_numpy(zero_copy_only=False).astype(np.int64)
            start = stop


def positions(path: str) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Sorted sets of the values of each row's numbers; numbers that the table lacks are left out, and rows without any."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, sizes, numbers in flat_lists(batches):
            values, own = looked_up(path, numbers, -1), np.repeat(np.arange(len(ids)), sizes)
            codes = np.unique((own[values >= 0] << 32) | values[values >= 0])
            counts = np.bincount(codes >> 32, minlength=len(ids))
            sets = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32()), pa.array(codes & 0xFFFFFFFF, pa.int32()))
            yield pa.RecordBatch.from_arrays([ids, sets], names=["id", "item"]).filter(pa.array(counts > 0))

    return run


def rare_firsts(path: str, num: int, den: int, hot: int | None) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """(key, prev, at, many, id, size, low, high): of each set the rarest elements that similar sets must share one of, by their numbers of sets in
    the table (one set, if it lacks them), ties to the smaller. Elements of a single set are left out, but keep their place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, sizes, x in flat_lists(batches):
            if not len(x):
                continue
            kept = np.flatnonzero(sizes)
            ids, sizes = ids.take(pa.array(kept)), sizes[kept]
            starts, own = np.cumsum(sizes) - sizes, np.repeat(np.arange(len(sizes)), sizes)
            n = looked_up(path, x, 1)
            order = np.lexsort((x, n, own))
            x, n, at = x[order], n[order], np.arange(len(x)) - starts[own]
            bits = np.left_shift(np.uint64(1), (x & 63).astype(np.uint64))
            low, high = (np.bitwise_xor.reduceat(np.where(x & 64 == upper, bits, np.uint64(0)), starts).view(np.int64) for upper in (0, 64))
            first = np.flatnonzero((at < (sizes - (sizes * num + den - 1) // den + 1)[own]) & (n > 1))
            of = own[first]
            before = pa.array(x[np.maximum(first - 1, 0)], mask=at[first] == 0)
            many = n[first] > hot if hot else np.zeros(len(first), bool)
            columns = [pa.array(x[first]), before, pa.array(at[first].astype(np.int32)), pa.array(many), ids.take(pa.array(of)), pa.array(sizes[of].astype(np.int32)), pa.array(low[of]), pa.array(high[of])]
            yield pa.RecordBatch.from_arrays(columns, names=["key", "prev", "at", "many", "id", "size", "low", "high"])

    return run


def verified(path: str, num: int, den: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """(id_a, id_b, overlap, sz_a, sz_b) of the pairs within the threshold, of rows (cell, i, j, id_a, id_b) of cells that are not dealt apart: the
    sets of the groups i and j are read from the shared folder, where they lie by group (id, item)."""

    def group(n: int) -> Iterator[tuple[pa.Array, np.ndarray, np.ndarray]]:
        store, folder = fs.FileSystem.from_uri(re.sub(r"^file:/+", "file:///", path))
        for file in store.get_file_info(fs.FileSelector(f"{folder}/g={n}", allow_not_found=True)):
            if file.path.endswith(".parquet"):
                with store.open_input_file(file.path) as source:
                    yield from flat_lists(pq.ParquetFile(source).iter_batches(1 << 14, columns=["id", "item"], use_threads=False))

    def cell(pairs: pa.Table) -> pa.RecordBatch:
        one = lambda name: (lambda c: c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c)(pairs.column(name).combine_chunks())
        a, b = one("id_a"), one("id_b")
        groups = {pairs.column("i")[0].as_py(), pairs.column("j")[0].as_py()}
        read = [(ids, sizes, x.astype(np.int32) if len(x) and -(1 << 31) <= x.min() and x.max() < 1 << 31 else x) for n in sorted(groups) for ids, sizes, x in group(n)]
        ids, sizes, x = pa.concat_arrays([r[0] for r in read]).cast(a.type), np.concatenate([r[1] for r in read]), np.concatenate([r[2] for r in read])
        del read
        least, most = int(x.min()), int(x.max())
        if most - least >= 1 << 26:  # few numbers far apart
            _, x = np.unique(x, return_inverse=True)
            least, most = 0, int(x.max())
        p, q = (pc.index_in(c, value_set=ids).to_numpy().astype(np.int64) for c in (a, b))
        starts = np.cumsum(sizes) - sizes
        seen, shared = np.full(most - least + 1, -1, np.int32), np.zeros(len(p), np.int64)
        by = np.argsort(q, kind="stable")
        sets, first = np.unique(q[by], return_index=True)
        for n, (s, low, high) in enumerate(zip(sets.tolist(), first.tolist(), [*first[1:].tolist(), len(by)])):
            seen[x[starts[s] : starts[s] + sizes[s]] - least] = n
            for start in range(low, high, 1 << 10):
                part = by[start : min(high, start + (1 << 10))]
                k = sizes[p[part]]
                before = np.cumsum(k) - k
                at = np.arange(int(k.sum())) + np.repeat(starts[p[part]] - before, k)
                shared[part] = np.add.reduceat(seen[x[at] - least] == n, before, dtype=np.int64)
        kept = (shared > 0) & (shared * den >= (sizes[p] + sizes[q] - shared) * num)
        return pa.RecordBatch.from_arrays([a, b, pa.array(shared), pa.array(sizes[p]), pa.array(sizes[q])], names=["id_a", "id_b", "overlap", "sz_a", "sz_b"]).filter(pa.array(kept))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        table = pa.Table.from_batches(held) if held else None
        for c in np.unique(table.column("cell").to_numpy()).tolist() if held else []:  # a task has one cell, as they are dealt by number
            yield cell(table.filter(pc.equal(table.column("cell"), c)))

    return run
