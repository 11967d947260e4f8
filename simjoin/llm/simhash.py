"""SimHash near-duplicates by a self-join of binary tries.

Fingerprints of 64 bits that differ in at most k bits agree in one of k + 1 blocks of bits. For each block the distinct
fingerprints are rotated so that the block leads, and dealt out by its value. The fingerprints of a value form a binary trie;
the join walks pairs of its nodes together, adds up the bits in which their paths differ, and drops a pair of nodes once it
has more than k. Tries are implicit: a node is a range of the sorted fingerprints, and all pairs of nodes of a depth move on
in one step. Links leave a task as a spanning forest, so groups of copies are never expanded into all pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.components import connected_components
from .common import join_by_groups, lean, materialize, table, text_slices

BITS = 64
#: A group of more fingerprints than this is split by further bits into pairs of subtries that join apart.
MOST_IN_GROUP = 200_000
SPLIT_BITS = 6
#: Pairs of nodes that a walk holds at once; more of them wait on a stack.
FRONTIER = 1 << 18
#: Node pairs with at most this many pairs of fingerprints are compared directly.
LEAF_PAIRS = 16
#: Nodes of a section value, with the values linked to it, that are paired one by one; larger groups are compared in cells of a
#: grid, whose sides hold about so many nodes and shingles.
MOST_PAIRED = 8
CELL_NODES, CELL_SHINGLES = 512, 4 << 20
#: Shingles that a cell counts at a time.
SLAB = 4096


def shingle_hashes(text: str | None, width: int = 4, seed: int = 42) -> np.ndarray:
    """XXH64 of each shingle of a text, repeats included: A-Z lower-cased, words between ASCII white space, joined by a space."""
    words = (text or "").encode().lower().split()
    if not words:
        return np.empty(0, np.uint64)
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words])
    firsts = np.concatenate([[0], ends[:-1]])
    lasts = ends[width - 1 :] - 1 if len(words) >= width else ends[-1:] - 1
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(joined[i:j], seed) for i, j in zip(firsts[: len(lasts)].tolist(), lasts.tolist(), strict=True)), np.uint64, len(lasts))


def fingerprint(hashes: np.ndarray) -> int:
    """Bit i is 1 where it is set in over half the hashes; 0 without hashes."""
    if not len(hashes):
        return 0
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)]
        ones += np.unpackbits(part.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def with_fingerprints(docs: DataFrame, width: int = 4, column: str = "text") -> DataFrame:
    """``docs`` without their text and with fp long: the fingerprint's bits as a signed number. A null text has fingerprint 0."""
    kept = [f for f in docs.schema.fields if f.name not in (column, "fp")]
    names = [f.name for f in kept]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j in text_slices(batch, column):
                part = batch.slice(i, j - i)
                fps = np.array([fingerprint(shingle_hashes(t, width)) for t in part.column(column).to_pylist()], dtype=np.uint64)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(fps.view(np.int64))], names=[*names, "fp"])

    return docs.select(*names, column).mapInArrow(lean(run), T.StructType([*kept, T.StructField("fp", T.LongType())]))


def block_bounds(distance: int, bits: int = BITS) -> list[tuple[int, int]]:
    """Bit ranges (first from the top, width) of the ``distance`` + 1 blocks."""
    cuts = [b * bits // (distance + 1) for b in range(distance + 2)]
    return [(a, b - a) for a, b in zip(cuts, cuts[1:], strict=False)]


def rotated(values: np.ndarray, by: int, bits: int = BITS) -> np.ndarray:
    """Unsigned values whose top ``bits`` count, rotated to the left within those."""
    by %= bits
    return values if not by else (values << np.uint64(by)) | ((values >> np.uint64(64 - by)) << np.uint64(64 - bits))


def join_tries(left: np.ndarray, right: np.ndarray, depth: int, distance: int, same: bool, spent: int = 0, bits: int = BITS) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs (in ``left``, in ``right``) of sorted distinct fingerprints that differ in at most ``distance`` bits.

    Both agree on what their first ``depth`` bits are, up to ``spent`` differing bits that are counted already. ``same``: both
    sides are one trie, and each pair is met once.
    """
    root = (np.array([0]), np.array([len(left)]), np.array([0]), np.array([len(right)]), np.array([spent]), depth)
    yield from walk(left, right, [root], distance, same, bits)


def walk(left: np.ndarray, right: np.ndarray, stack: list[tuple], distance: int, same: bool, bits: int = BITS) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Walk pairs of nodes: ranges a0..a1 of ``left`` and b0..b1 of ``right``, the bits they differ in so far, their depth."""
    while stack:
        a0, a1, b0, b1, cost, bit = stack.pop()
        if len(a0) > FRONTIER:
            half = len(a0) // 2
            stack += [(a0[:half], a1[:half], b0[:half], b1[:half], cost[:half], bit), (a0[half:], a1[half:], b0[half:], b1[half:], cost[half:], bit)]
            continue
        small = (a1 - a0) * (b1 - b0) <= LEAF_PAIRS if bit < bits else np.ones(len(a0), bool)
        if small.any():
            na, nb = (a1 - a0)[small], (b1 - b0)[small]
            many = na * nb
            pair = np.repeat(np.arange(len(many)), many)
            k = np.arange(len(pair)) - np.repeat(np.cumsum(many) - many, many)
            i, j = a0[small][pair] + k // nb[pair], b0[small][pair] + k % nb[pair]
            if same:
                i, j = i[i < j], j[i < j]
            near = np.bitwise_count(left[i] ^ right[j]) <= distance
            yield i[near], j[near]
        rest = ~small
        if not rest.any():
            continue
        a0, a1, b0, b1, cost = a0[rest], a1[rest], b0[rest], b1[rest], cost[rest]
        am, bm = _children(left, a0, a1, bit), _children(right, b0, b1, bit)
        grown = []
        for x, (s, t) in enumerate(((a0, am), (am, a1))):
            for y, (u, v) in enumerate(((b0, bm), (bm, b1))):
                price = cost + (x != y)
                keep = (s < t) & (u < v) & (price <= distance)
                if same:
                    keep &= (s <= u)  # a pair of nodes and its mirror image: one is walked
                grown.append([z[keep] for z in (s, t, u, v, price)])
        stack.append((*(np.concatenate(z) for z in zip(*grown, strict=True)), bit + 1))


def _children(values: np.ndarray, lo: np.ndarray, hi: np.ndarray, bit: int) -> np.ndarray:
    """Where, in each range of sorted values that agree above ``bit``, those with that bit set begin."""
    mask = np.uint64(1 << (BITS - 1 - bit))
    above = ~np.uint64((1 << (BITS - bit)) - 1) if bit else np.uint64(0)
    return np.clip(np.searchsorted(values, (values[lo] & above) | mask), lo, hi)


class _Forest:
    """Union-find over indices; roots are the smallest."""

    def __init__(self, n: int):
        self.up = np.arange(n)

    def root(self, i: int) -> int:
        up = self.up
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    def link(self, pairs: Iterator[tuple[int, int]]) -> list[tuple[int, int]]:
        """Pairs that joined two trees."""
        new = []
        for i, j in pairs:
            a, b = self.root(i), self.root(j)
            if a != b:
                self.up[max(a, b)] = min(a, b)
                new.append((i, j))
        return new


def _groups(keys: list[np.ndarray]) -> Iterator[tuple[int, int]]:
    """Ranges of equal keys in sorted columns."""
    n = len(keys[0])
    edge = np.ones(n + 1, bool)
    if n:
        edge[1:n] = np.any([k[1:] != k[:-1] for k in keys], axis=0)
    at = np.flatnonzero(edge).tolist()
    yield from zip(at[:-1], at[1:], strict=True)


def fingerprint_links(fps: DataFrame, distance: int = 4, bits: int = BITS, forest: bool = True, most_in_group: int = MOST_IN_GROUP, members: int = 0) -> DataFrame:
    """(a, b) pairs of ``fps`` (section int, fp long, id long) whose fps of one section differ in at most ``distance`` of their top ``bits``.

    Within equal fps of a section every id links to one of them. With ``forest`` the pairs of a group are a spanning forest of
    its links: nothing is lost for connectivity. Without it all links of different fps are returned, each between one id of
    either. Group sizes are counted first: (section, block, value) groups above ``most_in_group`` are broadcast, at most
    rows * blocks / ``most_in_group`` of them, and split by ``SPLIT_BITS`` more bits into pairs of subtries that join apart.

    With ``members`` every pair of ids counts, not only one id for each fp: ids of equal or linked fps are all paired where an fp
    and those linked to it have at most so many ids. Of the others come the links of representatives, with large = true: any two
    ids that should be paired reach each other over such links.
    """
    blocks = block_bounds(distance, bits)
    turn = lambda by: F.col("fp") if not by else F.shiftleft("fp", by).bitwiseOR(F.shiftleft(F.shiftrightunsigned("fp", 64 - by), 64 - bits))
    turned = F.array(*[F.struct(F.lit(b).alias("block"), turn(at).alias("turned"), F.shiftrightunsigned(turn(at), 64 - width).cast("int").alias("value"), F.lit(width).alias("width")) for b, (at, width) in enumerate(blocks)])
    dealt = fps.select("section", "id", F.explode(turned).alias("x")).select("section", "id", "x.*")
    group = ["section", "block", "value"]
    hot = dealt.groupBy(*group).count().filter(F.col("count") > most_in_group).select(*group, F.lit(True).alias("hot"))
    more = F.when(F.col("hot"), F.expr(f"cast(shiftrightunsigned(shiftleft(turned, width), {64 - SPLIT_BITS}) as int)")).otherwise(F.lit(-1))
    others = F.filter(F.sequence(F.lit(0), F.lit((1 << SPLIT_BITS) - 1)), lambda v: F.bit_count(v.bitwiseXOR(F.col("own"))) <= distance)
    cells = (
        dealt.join(F.broadcast(hot), group, "left").withColumn("own", more)
        .select(*group, "id", "turned", "own", F.explode(F.when(F.col("own") < 0, F.array(F.lit(-1))).otherwise(others)).alias("other"))
        .select(*group, "id", "turned", F.least("own", "other").alias("u"), F.greatest("own", "other").alias("v"), "own")
    )

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = [b for b in batches if b.num_rows]
        if not batches:
            return
        rows = pa.Table.from_batches(batches)
        section, block, value, u, v, own, ids = (rows.column(c).to_numpy() for c in ("section", "block", "value", "u", "v", "own", "id"))
        fp = rows.column("turned").to_numpy().view(np.uint64)
        order = np.lexsort((ids, fp, own, v, u, value, block, section))
        section, block, value, u, v, own, ids, fp = (x[order] for x in (section, block, value, u, v, own, ids, fp))
        plain, split = np.flatnonzero(u < 0), np.flatnonzero(u >= 0)
        # groups of a block that were not split form one trie whose first bits must agree
        for i, j in _groups([section[plain], block[plain]]):
            part = plain[i:j]
            yield from emit(_Side(fp[part], ids[part]), None, blocks[int(block[part[0]])][1], agree=True, star=block[part[0]] == 0)
        for i, j in _groups([section[split], block[split], value[split], u[split], v[split]]):
            part = split[i:j]
            k, x, y = int(block[part[0]]), int(u[part[0]]), int(v[part[0]])
            sides = [_Side(fp[q], ids[q]) for q in (part[own[part] == x], part[own[part] == y])]
            depth = min(bits, blocks[k][1] + SPLIT_BITS)
            if x == y:
                yield from emit(sides[0], None, depth, star=k == 0)
            elif len(sides[0].values) and len(sides[1].values):
                yield from emit(*sides, depth, spent=(x ^ y).bit_count())

    def emit(left: _Side, right: _Side | None, depth: int, agree: bool = False, spent: int = 0, star: bool = False) -> Iterator[pa.RecordBatch]:
        if star and not members and len(left.copies[0]):
            yield _pairs(*left.copies)
        other = right or left
        shift = len(left.values) if right else 0
        trees = _Forest(len(left.values) + (len(other.values) if right else 0)) if forest and not members else None
        found = _agreeing(left.values, depth, distance, bits) if agree else join_tries(left.values, other.values, depth, distance, right is None, spent, bits)
        if members:
            yield from _member_pairs(left, right, found, members, star)
            return
        for i, j in found:
            if trees:
                new = trees.link(zip(i.tolist(), (j + shift).tolist(), strict=True))
                i, j = (np.array(new).T[0], np.array(new).T[1] - shift) if new else (i[:0], j[:0])
            if len(i):
                yield _pairs(left.one[i], other.one[j])

    return cells.repartition(*group, "u", "v").mapInArrow(lean(join), "a long, b long, large boolean" if members else "a long, b long")


def _member_pairs(left: _Side, right: _Side | None, found: Iterator[tuple[np.ndarray, np.ndarray]], most: int, star: bool) -> Iterator[pa.RecordBatch]:
    """Pairs of ids for links of values, and with ``star`` for equal values of ``left``; see ``fingerprint_links``."""
    other = right or left
    links = list(found)
    i, j = (np.concatenate([x[k] for x in links] or [np.empty(0, np.int64)]).astype(np.int64) for k in (0, 1))
    reach = left.sizes + np.bincount(i, other.sizes[j], len(left.values)).astype(np.int64)
    back = np.bincount(j, left.sizes[i], len(other.values)).astype(np.int64)
    over_left = reach > most if right else reach + back > most
    over_right = other.sizes + back > most if right else over_left
    large = over_left[i] | over_right[j]
    touched = [np.zeros(len(side.values), bool) for side in (left, other)]
    touched[0][i[large]] = touched[1][j[large]] = True
    if right is None:
        touched[0] |= touched[1] | (over_left & star)
    for side, those in zip((left, right), touched, strict=True):
        if side and len(side.copies[0]):  # all ids of a value join the links of its representative
            mine = those[side.owner]
            yield _pairs(side.copies[0][mine], side.copies[1][mine], True)
    yield _pairs(left.one[i[large]], other.one[j[large]], True)
    i, j = i[~large], j[~large]
    for at in range(0, len(i), FRONTIER // most):
        a, b = i[at : at + FRONTIER // most], j[at : at + FRONTIER // most]
        many = left.sizes[a] * other.sizes[b]
        link = np.repeat(np.arange(len(many)), many)
        k = np.arange(len(link)) - np.repeat(np.cumsum(many) - many, many)
        wide = other.sizes[b][link]
        yield _pairs(left.ids[left.starts[a][link] + k // wide], other.ids[other.starts[b][link] + k % wide], False)
    if star:
        few = np.flatnonzero((left.sizes > 1) & ~touched[0])
        for n in np.unique(left.sizes[few]).tolist():
            x, y = np.triu_indices(n, 1)
            at = left.starts[few[left.sizes[few] == n], None]
            yield _pairs(left.ids[at + x].ravel(), left.ids[at + y].ravel(), False)


def _pairs(a: np.ndarray, b: np.ndarray, large: bool | None = None) -> pa.RecordBatch:
    if large is not None:
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(np.full(len(a), large))], names=["a", "b", "large"])
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])


class _Side:
    """Distinct values of sorted fingerprints, one id for each, and pairs that link the other ids of a value to it.

    The least id stands for a value, so that sections link the members of a cluster through the same few ids."""

    def __init__(self, fp: np.ndarray, ids: np.ndarray):
        order = np.lexsort((ids, fp))
        fp, ids = fp[order], ids[order]
        first = np.ones(len(fp), bool)
        first[1:] = fp[1:] != fp[:-1]
        self.values, self.one, self.ids = fp[first], ids[first], ids
        self.starts = np.flatnonzero(first)
        self.sizes = np.diff(np.append(self.starts, len(fp)))
        self.owner = (np.cumsum(first) - 1)[~first]
        self.copies = (self.one[self.owner], ids[~first])


def _agreeing(values: np.ndarray, depth: int, distance: int, bits: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Links among sorted values that agree in their first ``depth`` bits: the walk starts at the nodes of that depth."""
    edges = np.flatnonzero(np.concatenate([[True], np.diff(values >> np.uint64(BITS - depth)) > 0, [True]]))
    lo, hi = edges[:-1], edges[1:]
    many = hi - lo > 1
    zero = np.zeros(int(many.sum()), np.int64)
    yield from walk(values, values, [(lo[many], hi[many], lo[many], hi[many], zero, depth)], distance, True, bits)


def near_duplicates(docs: DataFrame, width: int = 4, distance: int = 4) -> DataFrame:
    """doc_id, fp and component_id of every row of ``docs`` (doc_id, text).

    Rows link when their fingerprints differ in at most ``distance`` bits; component_id is the least doc_id that a row reaches,
    itself included. Equal fingerprints are one node of the graph, so copies cost a row each. Rows without words have
    fingerprint 0 and link like any others; a row with a null doc_id gets the least id of its component (null if there is
    none); repeated rows come back as often; an empty table gives none.
    """
    marked = materialize(with_fingerprints(docs.select("doc_id", "text"), width), "fingerprints")
    nodes = materialize(marked.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count("*").alias("rows")), "fingerprint-nodes")
    links = fingerprint_links(nodes.select(F.lit(0).alias("section"), "fp", F.col("fp").alias("id")), distance)
    linked = connected_components(links, "a", "b").withColumnRenamed("node", "fp")
    classes = materialize(nodes.join(linked, "fp", "left").withColumn("component", F.coalesce("component", "fp")), "fingerprint-classes")
    ids = materialize(classes.groupBy("component").agg(F.min("least").alias("component_id"), F.count("*").alias("nodes")), "components")
    n_rows, n_nodes = classes.agg(F.coalesce(F.sum("rows"), F.lit(0)), F.count("*")).first()
    named = materialize(join_by_groups(classes, ids, "component", "nodes", n_nodes).select("fp", "component_id", "rows"), "named-fingerprints")
    return join_by_groups(marked, named, "fp", "rows", n_rows).select("doc_id", "fp", "component_id")


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``documents``: fingerprints of 4-word shingles, linked at 4 or fewer differing bits."""
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


#: Chance that a link of two bits' vectors agrees at Jaccard similarity J: 1 - angle / pi, for 0/1 vectors of equal sizes.
def agreement(similarity: float) -> float:
    return float(1 - np.arccos(2 * similarity / (1 + similarity)) / np.pi)


def section_plan(rows: int, least: float, recall: float = 0.99) -> tuple[int, int]:
    """Bits of a section and number of sections: a section of log2(rows) + 8 bits links unlike texts rarely, and enough of them,
    joined at one differing bit, miss a pair of similarity ``least`` with chance 1 - ``recall`` at most."""
    bits = int(min(60, max(16, np.ceil(np.log2(max(2, rows))) + 8)))
    q = agreement(least)
    chance = q**bits + bits * (1 - q) * q ** (bits - 1)
    return bits, int(np.ceil(np.log(1 - recall) / np.log(1 - chance)))


def wide_fingerprint(shingles: np.ndarray, words: int) -> np.ndarray:
    """SimHash of 64 * ``words`` bits of distinct shingle hashes."""
    ones = np.zeros(64 * words, np.int64)
    salts = (np.arange(1, words + 1, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03)) | np.uint64(1)
    for at in range(0, len(shingles), 1 << 13):
        x = shingles[at : at + (1 << 13), None] * salts
        x = (x ^ (x >> np.uint64(32))) * np.uint64(0x9E3779B97F4A7C15)
        planes = (x ^ (x >> np.uint64(29))).view(np.uint8).reshape(len(x), -1)
        if len(planes) < 192:
            ones += np.unpackbits(planes, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        else:  # count the values of each byte, then spread them over its bits
            tally = np.bincount((planes + (np.arange(planes.shape[1], dtype=np.int32) << 8)).ravel(), minlength=256 * planes.shape[1])
            ones += (tally.reshape(-1, 256) @ _BYTE_BITS).ravel()
    return np.packbits(2 * ones > len(shingles), bitorder="little").view("<u8")


_BYTE_BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little").astype(np.int64)


def _sections(wide: np.ndarray, bits: int, count: int) -> list[int]:
    """Sections of a wide fingerprint as signed numbers whose top ``bits`` count."""
    whole = int.from_bytes(wide.tobytes(), "little")
    mask = (1 << bits) - 1
    values = np.array([(whole >> (k * bits) & mask) << (64 - bits) for k in range(count)], dtype=np.uint64)
    return values.view(np.int64).tolist()


def similar_classes(docs: DataFrame, width: int = 5, least: float = 0.8) -> DataFrame:
    """(doc_id, h, digest, component) of every row of ``docs`` (doc_id, text): classes of texts whose sets of ``width``-word
    shingles have Jaccard similarity ``least`` or more, closed under chains. ``h`` hashes the text, ``digest`` its set of
    shingles; component is the least digest of a class.

    Texts without words are alike, null ones included; ties need no rule; repeated rows come back as often; an empty table gives
    none; other columns are not looked at; texts may be of any length.
    """
    marked, nodes = _class_nodes(docs, width, least)
    total = nodes.agg(F.coalesce(F.sum("rows"), F.lit(0))).first()[0]
    return join_by_groups(marked.select("doc_id", "h", "digest"), nodes.select("digest", "component", "rows"), "digest", "rows", total).drop("rows")


def _class_nodes(docs: DataFrame, width: int, least: float) -> tuple[DataFrame, DataFrame]:
    """Rows (doc_id, h, digest, wide) and nodes (digest, one, rows, component): a node for each set of shingles, with its first row
    ``one`` (least doc_id, null last) and its number of rows.

    Candidates are all nodes that agree, but for one bit, in a section of a wide SimHash; trie joins find them. Small groups are
    paired: wide fingerprints drop most pairs, exact similarity of whole sets decides. Large groups are linked through
    representatives first; then ``grid_links`` compares their nodes that are still in different classes.
    """
    bits, sections = section_plan(docs.count(), least)
    words = -(-bits * sections // 64)

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j in text_slices(batch, "text"):
                part = batch.slice(i, j - i)
                sets = [np.unique(shingle_hashes(t, width)) for t in part.column("text").to_pylist()]
                digests = [xxhash.xxh64_intdigest(s.tobytes(), 42) for s in sets]
                wide = [wide_fingerprint(s, words).tobytes() for s in sets]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("h"), pa.array(np.array(digests, np.uint64).view(np.int64)), pa.array(wide, pa.binary())], names=["doc_id", "h", "digest", "wide"])

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 4096):
                part = batch.slice(i, 4096)
                own = [_sections(np.frombuffer(w, "<u8"), bits, sections) for w in part.column("wide").to_pylist()]
                ids = part.column("digest").to_numpy()
                yield pa.RecordBatch.from_arrays([pa.array(np.tile(np.arange(sections, dtype=np.int32), len(own))), pa.array(np.array(own, np.int64).reshape(-1)), pa.array(np.repeat(ids, sections))], names=["section", "fp", "id"])

    texts = docs.select("doc_id", "text", F.xxhash64("text").alias("h"))
    marked = materialize(texts.mapInArrow(lean(sketch), "doc_id long, h long, digest long, wide binary"), "wide-fingerprints")
    first_row = F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "h")).alias("one")
    nodes = materialize(marked.groupBy("digest").agg(F.first("wide").alias("wide"), first_row, F.count("*").alias("rows")), "shingle-nodes")
    pairs = fingerprint_links(nodes.mapInArrow(lean(cut), "section int, fp long, id long"), 1, bits, forest=False, members=MOST_PAIRED)
    pairs = pairs.groupBy(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).agg(F.max("large").alias("large"))
    # four standard deviations above the bits that texts of least similarity differ in
    most = int(64 * words * (1 - agreement(least)) + 4 * np.sqrt(64 * words) / 2)
    differ = _bits_apart(words)
    near = pairs.join(nodes.select(F.col("digest").alias("a"), F.col("wide").alias("wa")), "a").join(nodes.select(F.col("digest").alias("b"), F.col("wide").alias("wb")), "b")
    met = materialize(near.mapInArrow(lean(differ(most)), "a long, b long, large boolean, near boolean"), "near-pairs")
    near, large = met.filter("near").select("a", "b"), met.filter("large").select("a", "b")
    ends = met.select(F.col("a").alias("digest")).union(met.select("b")).distinct()
    # one document of each set that is in a pair, whole
    chosen = nodes.join(ends, "digest", "left_semi").select("digest", F.col("one.doc_id").alias("doc_id"), F.col("one.h").alias("h"))

    def shingle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j in text_slices(batch, "text"):
                part = batch.slice(i, j - i)
                sets = [np.unique(shingle_hashes(t, width)).view(np.int64) for t in part.column("text").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("digest"), pa.array(sets, pa.list_(pa.int64()))], names=["digest", "shingles"])

    same = (texts["doc_id"].eqNullSafe(chosen["doc_id"])) & (texts["h"].eqNullSafe(chosen["h"]))
    sets = materialize(texts.join(chosen, same).select("digest", "text").mapInArrow(lean(shingle), "digest long, shingles array<long>"), "shingle-sets").dropDuplicates(["digest"])
    both = near.join(sets.select(F.col("digest").alias("a"), F.col("shingles").alias("sa")), "a").join(sets.select(F.col("digest").alias("b"), F.col("shingles").alias("sb")), "b")
    shared = F.size(F.array_intersect("sa", "sb"))
    alike = both.filter(shared >= least * (F.size("sa") + F.size("sb") - shared)).select("a", "b")
    classes = connected_components(folded(folded(alike)), "a", "b").withColumnRenamed("node", "digest")
    if not large.isEmpty():
        more = connected_components(grid_links(folded(folded(large)), classes, sets, least), "a", "b").select(F.col("node").alias("digest"), F.col("component").alias("merged"))
        known = ends.join(classes, "digest", "left").select(F.col("digest").alias("node"), F.coalesce("component", "digest").alias("digest"))
        classes = known.join(more, "digest", "left").select(F.col("node").alias("digest"), F.coalesce("merged", "digest").alias("component"))
    found = nodes.join(classes, "digest", "left").select("digest", "one", "rows", F.coalesce("component", "digest").alias("component"))
    return marked, materialize(found, "shingle-classes")


def folded(pairs: DataFrame) -> DataFrame:
    """Pairs (a, b) with the components of ``pairs``, and fewer of them: the lesser partners of a node are linked to the least of
    them instead of to the node. A node has as many as its sections' groups give it at most, so no list is long."""
    lesser = pairs.groupBy(F.greatest("a", "b").alias("b")).agg(F.collect_set(F.least("a", "b")).alias("s")).withColumn("a", F.array_min("s"))
    return lesser.select("a", F.explode(F.concat(F.array("b"), F.array_except("s", F.array("a")))).alias("b")).distinct()


def grid_links(large: DataFrame, classes: DataFrame, sets: DataFrame, least: float, cell: int = CELL_NODES) -> DataFrame:
    """(a, b) classes that a pair of nodes of similarity ``least`` links, for nodes that reach each other over ``large`` (a, b).

    ``classes`` (digest, component) are links that are known; ``sets`` (digest, shingles) has all nodes. The nodes of a cluster
    are dealt into chunks of about ``cell`` nodes or ``CELL_SHINGLES`` shingles, a class of half a chunk or more into chunks of
    its own. Each pair of chunks is a cell that compares all its pairs exactly, other than two chunks of one class; a cell gives
    a spanning forest of its classes.
    """
    clusters = connected_components(large, "a", "b").select(F.col("node").alias("digest"), F.col("component").alias("cluster"))
    nodes = clusters.join(classes, "digest", "left").select("digest", "cluster", F.coalesce("component", "digest").alias("class"))
    nodes = materialize(nodes.join(sets, "digest").select("cluster", "class", "digest", F.size("shingles").alias("n"), "shingles"), "large-groups")
    by_class = nodes.groupBy("cluster", "class").agg(F.count("*").alias("nodes"), F.sum("n").alias("shingles")).withColumn("own", F.col("nodes") * 2 >= cell)
    by_class = by_class.withColumn("home", F.when(F.col("own"), F.col("class")).otherwise(F.lit(0).cast("long")))
    homes = by_class.groupBy("cluster", "own", "home").agg(
        F.ceil(F.greatest(F.sum("nodes") / cell, F.sum("shingles") / CELL_SHINGLES, F.lit(1.0))).cast("long").alias("parts"), F.count("*").alias("classes")
    )
    places = by_class.select("cluster", "class", "own", "home").join(homes, ["cluster", "own", "home"])
    chunk = F.xxhash64("own", "home", "part").alias("chunk")
    chunks = homes.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1))).select("cluster", "own", "home", "classes", chunk)
    u, v = (chunks.select("cluster", *[F.col(c).alias(f"{c}_{x}") for c in ("own", "home", "classes", "chunk")]) for x in "uv")
    told = (F.col("own_u") & F.col("own_v") & (F.col("home_u") == F.col("home_v"))) | ((F.col("chunk_u") == F.col("chunk_v")) & (F.col("classes_u") == 1))
    cells = u.join(v, "cluster").filter((F.col("chunk_u") <= F.col("chunk_v")) & ~told).select("cluster", F.col("chunk_u").alias("u"), F.col("chunk_v").alias("v"))
    sides = cells.withColumn("chunk", F.explode(F.array_distinct(F.array("u", "v"))))
    dealt = nodes.join(places, ["cluster", "class"]).withColumn("part", F.pmod(F.xxhash64("digest"), F.col("parts"))).select("cluster", "class", "shingles", chunk)

    def compare(rows: pa.Table) -> pa.Table:
        at, u, v = (rows.column(c).to_numpy() for c in ("chunk", "u", "v"))
        names, of = np.unique(rows.column("class").to_numpy(), return_inverse=True)
        bags = [np.asarray(x.values) for x in rows.column("shingles")]
        left, right = np.flatnonzero(at == u), np.flatnonzero(at == v)
        one = [bags[i] for i in left]
        shared = shared_shingles(one, one if u[0] == v[0] else [bags[i] for i in right])
        sizes = np.array([len(x) for x in bags])
        near = (shared >= least * (sizes[left, None] + sizes[right] - shared)) & (of[left, None] != of[right])
        i, j = np.nonzero(near)
        met = np.unique(np.sort(np.stack([of[left[i]], of[right[j]]], axis=1), axis=1), axis=0)
        new = np.array(_Forest(len(names)).link(map(tuple, met.tolist())), np.int64).reshape(-1, 2)
        return pa.table({"a": names[new[:, 0]], "b": names[new[:, 1]]}, pa.schema([("a", pa.int64()), ("b", pa.int64())]))

    return dealt.join(sides, ["cluster", "chunk"]).groupBy("cluster", "u", "v").applyInArrow(compare, "a long, b long")


def shared_shingles(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """How many shingles each set of ``left`` has in common with each of ``right``."""
    flat = [np.concatenate(x) for x in (left, right)]
    rows = [np.repeat(np.arange(len(x)), [len(s) for s in x]) for x in (left, right)]
    both = np.intersect1d(*flat)
    marks = []
    for tokens, row in zip(flat, rows, strict=True):
        if len(both):
            column = np.minimum(np.searchsorted(both, tokens), len(both) - 1)
            kept = both[column] == tokens
            row, column = row[kept], column[kept]
            order = np.argsort(column, kind="stable")
            marks.append((row[order], column[order]))
    shared = np.zeros((len(left), len(right)), np.int64)
    for at in range(0, len(both), SLAB):
        planes = []
        for (row, column), n in zip(marks, shared.shape, strict=True):
            lo, hi = np.searchsorted(column, [at, at + SLAB])
            plane = np.zeros((n, min(SLAB, len(both) - at)), np.float32)
            plane[row[lo:hi], column[lo:hi] - at] = 1
            planes.append(plane)
        shared += (planes[0] @ planes[1].T).astype(np.int64)
    return shared


def _bits_apart(words: int):
    def limited(most: int):
        def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                a, b = (np.frombuffer(b"".join(batch.column(c).to_pylist()), "<u8").reshape(-1, words) for c in ("wa", "wb"))
                near = np.bitwise_count(a ^ b).sum(axis=1, dtype=np.int64) <= most
                kept = pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("a", "b", "large")), pa.array(near)], names=["a", "b", "large", "near"])
                yield kept.filter(pa.array(near | batch.column("large").to_numpy(zero_copy_only=False)))

        return keep

    return limited


def keep_one_of_each(docs: DataFrame, width: int = 5, least: float = 0.8) -> DataFrame:
    """``docs`` with one row of each class of ``similar_classes``: that with the least doc_id (null last; of equal ones the least hash
    of its text). Rows that repeat in id and text stay once; columns stay as they are; an empty table stays empty."""
    _, nodes = _class_nodes(docs, width, least)
    kept = nodes.groupBy("component").agg(F.min("one").alias("one")).select(F.col("one.doc_id").alias("__id"), F.col("one.h").alias("__text"))
    marked = docs.withColumn("__h", F.xxhash64("text"))
    same = marked["doc_id"].eqNullSafe(kept["__id"]) & marked["__h"].eqNullSafe(kept["__text"])
    return marked.join(kept, same, "left_semi").dropDuplicates(["doc_id", "__h"]).select(*docs.columns)


def stage_simhash(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: one document of each class of near-duplicates (five-word shingles, similarity 0.8 or more) stays, see
    ``keep_one_of_each``."""
    return keep_one_of_each(docs)
