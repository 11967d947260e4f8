"""Benchmark decontamination by Wu-Manber multi-pattern search.

The patterns are the word windows of the benchmark items, as bytes between single spaces. Shift tables over blocks of bytes
say how far a scan may move on; where they say 0, a bucket by the hash of the suffix block lists the patterns to compare.
Many stretches of text are scanned in step, one array element each.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import FOLD, lean, materialize, table, text_slices

SEPARATOR = 1  # between texts; no word holds it
LANE = 2048  # bytes that one array element scans
#: Pattern bytes of one automaton; more items make more automata, scanned one after the other.
AUTOMATON_BYTES = 16 << 20
_MIX = np.uint64(0x9E3779B97F4A7C15)


@dataclass
class ShiftTables:
    """Wu-Manber tables for patterns of similar length: ``least`` is the shortest, of which blocks of ``block`` bytes are taken."""

    patterns: list[bytes]
    owners: list[int]  # index of each pattern in the whole list

    def __post_init__(self) -> None:
        self.least = min(map(len, self.patterns))
        self.block = min(8, max(1, self.least // 2))
        heads = np.frombuffer(b"".join(p[: self.least] for p in self.patterns), np.uint8).reshape(len(self.patterns), self.least)
        places = self.least - self.block + 1
        self.bits = int(np.clip(np.ceil(np.log2(len(self.patterns) * places * 8)), 12, 22))
        self.shift = np.full(1 << self.bits, places, dtype=np.int16 if places < 1 << 15 else np.int64)
        for q in range(places):
            slot = self.slot(_as_ints(heads[:, q : q + self.block]))
            np.minimum.at(self.shift, slot, self.shift.dtype.type(places - 1 - q))
        suffix = self.slot(_as_ints(heads[:, places - 1 :]))
        order = np.argsort(suffix, kind="stable")
        self.suffix, self.order = suffix[order], order
        self.prefix_bytes = min(8, self.least)
        self.prefix = _as_ints(heads[:, : self.prefix_bytes])[order]

    def slot(self, blocks: np.ndarray) -> np.ndarray:
        return (blocks * _MIX) >> np.uint64(64 - self.bits)

    def scan(self, text: bytes) -> list[tuple[int, int]]:
        """(place, pattern) of every occurrence. ``text`` ends in 8 bytes or more that belong to no pattern."""
        n = len(text) - 7
        words = np.ndarray((n,), "<u8", text, strides=(1,))
        low, places = _low(self.block), self.least - self.block
        at = np.arange(0, n, LANE, dtype=np.int64)
        last = np.minimum(at + LANE, n - self.least + 1)
        live = at < last
        at, last, found = at[live], last[live], []
        while len(at):
            slots = self.slot(words[at + places] & low)
            step = self.shift[slots]
            hit = step == 0
            if hit.any():
                found.append((at[hit], slots[hit]))
            at = at + np.maximum(step, 1)
            live = at < last
            if not live.all():
                at, last = at[live], last[live]
        if not found:
            return []
        place, slots = (np.concatenate(x) for x in zip(*found, strict=True))
        first = np.searchsorted(self.suffix, slots)
        many = np.searchsorted(self.suffix, slots, side="right") - first
        place, entry = np.repeat(place, many), np.repeat(first - np.cumsum(many) + many, many) + np.arange(many.sum())
        same = (words[place] & _low(self.prefix_bytes)) == self.prefix[entry]
        out = []
        for p, k in zip(place[same].tolist(), self.order[entry[same]].tolist(), strict=True):
            if text.startswith(self.patterns[k], p):
                out.append((p, self.owners[k]))
        return out


def _low(n: int) -> np.uint64:
    return np.uint64((1 << (8 * n)) - 1)


def _as_ints(columns: np.ndarray) -> np.ndarray:
    padded = np.zeros((len(columns), 8), np.uint8)
    padded[:, : columns.shape[1]] = columns
    return padded.view("<u8").reshape(-1)


class WindowSearch:
    """All windows of ``size`` words of some items; an item of fewer words, but not none, is one window."""

    def __init__(self, items: list[tuple[object, str | None]], size: int = 10):
        owners: dict[bytes, set] = defaultdict(set)
        for item, text in items:
            words = (text or "").encode().translate(FOLD).split()
            for i in range(max(1, len(words) - size + 1) if words else 0):
                owners[b" " + b" ".join(words[i : i + size]) + b" "].add(item)
        self.patterns = list(owners)
        self.items = list(owners.values())
        self.words = [p.count(b" ") - 1 for p in self.patterns]
        classes: dict[int, list[int]] = defaultdict(list)
        for i, p in enumerate(self.patterns):
            classes[min(len(p).bit_length(), 7)].append(i)
        self.tables = [ShiftTables([self.patterns[i] for i in own], own) for own in classes.values()]

    def search(self, texts: list[str | None]) -> tuple[np.ndarray, list[list[tuple[int, int]]], list[set]]:
        """For each text: its number of words, the word ranges (first, end) of occurrences, and the items that occur."""
        raw = b" " + b" \x01 ".join([(t or "").encode().translate(FOLD) for t in texts]) + b" "
        bytes_ = np.frombuffer(raw, np.uint8)
        space = bytes_ == 32
        keep = np.ones(len(bytes_), bool)
        keep[1:] = ~(space[1:] & space[:-1])
        bytes_ = bytes_[keep]
        starts = np.flatnonzero((bytes_[:-1] == 32) & (bytes_[1:] != SEPARATOR))
        cuts = np.searchsorted(starts, np.flatnonzero(bytes_ == SEPARATOR))
        firsts = np.concatenate([[0], cuts])
        text = bytes_.tobytes() + b"\x01" * 8
        ranges: list[list[tuple[int, int]]] = [[] for _ in texts]
        items: list[set] = [set() for _ in texts]
        for place, k in (x for t in self.tables for x in t.scan(text)):
            word = int(np.searchsorted(starts, place))
            doc = int(np.searchsorted(cuts, word, side="right"))
            ranges[doc].append((word - int(firsts[doc]), word - int(firsts[doc]) + self.words[k]))
            items[doc] |= self.items[k]
        return np.diff(np.append(firsts, len(starts))), ranges, items


def merged(ranges: list[tuple[int, int]]) -> list[int]:
    """The union of ranges as a flat list first, end, first, end, .."""
    out: list[int] = []
    for a, b in sorted(ranges):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], b)
        else:
            out += [a, b]
    return out


def automata(items: DataFrame, size: int) -> Iterator[WindowSearch]:
    """Searches over all items, each of at most about ``AUTOMATON_BYTES`` pattern bytes; item texts stream through the driver."""
    held, weight = [], 0
    for item, text in items.toLocalIterator():
        held.append((item, text))
        weight += size * len(text or "")
        if weight >= AUTOMATON_BYTES:
            yield WindowSearch(held, size)
            held, weight = [], 0
    if held:
        yield WindowSearch(held, size)


def find_windows(docs: DataFrame, items: DataFrame, size: int = 10) -> DataFrame:
    """Occurrences of word windows of ``items`` (item_id, text) in whole texts of ``docs``.

    Returns the columns of ``docs`` and n_words long, hit_ranges array<int> (first word and end, in turn, of each hit stretch)
    and hit_items array<string> (sorted); columns of those names are replaced. A null text has no words; items that are null or
    have no words are never hit; repeated items and documents are found each on its own; without items nothing is hit, without
    documents there are no rows. Items of up to ``AUTOMATON_BYTES`` make one search, which is broadcast to the documents where
    they are. Of more items the driver holds and broadcasts one search at a time: the numbered documents are written once, each
    search leaves the rows it hits, and those are joined at the end.
    """
    fields = [f for f in docs.schema.fields if f.name not in FOUND]
    docs = docs.select(*[f.name for f in fields])
    searches = automata(items.select("item_id", "text"), size)
    first, second = next(searches, None) or WindowSearch([], size), next(searches, None)
    if second is None:
        return _scanned(docs, first, [f.name for f in fields])
    numbered = materialize(docs.withColumn(ROW, F.monotonically_increasing_id()), "numbered-documents")
    hits = None
    for search in chain([first, second], searches):
        own = _scanned(numbered.select(ROW, "text"), search, [ROW])
        own = materialize(own if hits is None else own.filter(F.size("hit_items") > 0), "window-hits")
        hits = own if hits is None else hits.unionByName(own)
    many = hits.groupBy(ROW).agg(F.max("n_words").alias("n_words"), F.flatten(F.collect_list("hit_ranges")).alias("hit_ranges"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("hit_items")))).alias("hit_items"))

    def join_ranges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ranges = [merged(list(zip(r[::2], r[1::2], strict=True))) for r in batch.column("hit_ranges").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(ROW), batch.column("n_words"), pa.array(ranges, pa.list_(pa.int32())), batch.column("hit_items")], names=[ROW, *FOUND])

    return numbered.join(many.mapInArrow(lean(join_ranges), T.StructType([T.StructField(ROW, T.LongType()), *ADDED])), ROW).select(*[f.name for f in fields], *FOUND)


FOUND = ("n_words", "hit_ranges", "hit_items")
ADDED = [T.StructField("n_words", T.LongType()), T.StructField("hit_ranges", T.ArrayType(T.IntegerType())), T.StructField("hit_items", T.ArrayType(T.StringType()))]
ROW = "__row"


def _scanned(docs: DataFrame, search: WindowSearch, names: list[str]) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(search)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j in text_slices(batch, "text"):
                part = batch.slice(i, j - i)
                counts, ranges, items = shared.value.search(part.column("text").to_pylist())
                yield pa.RecordBatch.from_arrays(
                    [*(part.column(c) for c in names), pa.array(counts, pa.int64()), pa.array([merged(r) for r in ranges], pa.list_(pa.int32())), pa.array([sorted(map(str, s)) for s in items], pa.list_(pa.string()))],
                    names=[*names, *FOUND],
                )

    return docs.mapInArrow(lean(scan), T.StructType([*[f for f in docs.schema.fields if f.name in names], *ADDED]))


def words_hit(column: str = "hit_ranges") -> F.Column:
    """Number of words in flat ranges: ends minus firsts."""
    return F.aggregate(F.transform(column, lambda x, i: F.when(i % 2 == 0, -x).otherwise(x)), F.lit(0).cast("int"), lambda a, x: a + x).cast("long")


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``documents`` against all ``benchmark`` items, windows of 10 words; null texts have no words and are clean."""
    found = find_windows(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id", "n_words", words_hit().alias("n_hit"), F.size("hit_items").cast("long").alias("n_items"),
        F.sha2(F.array_join("hit_items", ",").cast("binary"), 256).alias("items_sha256"), (F.size("hit_items") > 0).alias("contaminated"),
    )


def stage_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents with a benchmark window go. The columns of ``docs`` stay as they are, whatever their names; null and
    empty texts stay; repeated rows go or stay together; an empty table stays empty."""
    hidden = {c: f"__own_{c}" for c in FOUND if c in docs.columns}
    found = find_windows(docs.withColumnsRenamed(hidden), table(spark, sf_dir, "benchmark")).filter(F.size("hit_items") == 0)
    return found.drop(*FOUND).withColumnsRenamed({v: k for k, v in hidden.items()}).select(*docs.columns)


OP2_SQL = r"""
WITH item_words AS (
  SELECT item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
windows AS (
  SELECT DISTINCT item_id, least(len(w), 10) AS k, array_to_string(w[i:i + least(len(w), 10) - 1], ' ') AS win
  FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS i FROM item_words WHERE len(w) > 0)),
doc_words AS (
  SELECT doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []) AS w FROM documents),
starts AS (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM doc_words, (SELECT DISTINCT k FROM windows) WHERE len(w) >= k),
found AS (SELECT s.doc_id, s.i, s.k, x.item_id FROM (SELECT doc_id, i, k, array_to_string(w[i:i + k - 1], ' ') AS win FROM starts) s JOIN windows x ON s.win = x.win AND s.k = x.k),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM found) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS listed FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM found) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(h.n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(i.n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(i.listed, '')) AS items_sha256, coalesce(h.n_hit, 0) > 0 AS contaminated
FROM doc_words d LEFT JOIN hit h USING (doc_id) LEFT JOIN items i USING (doc_id)
"""
