"""Language-model scores by deleted interpolation.

The estimate of a token after its context is a mixture of the maximum-likelihood estimate there and the estimate after a context
that is one word shorter; below words lies a uniform share. The weight of a mixture depends on how often the context occurs
(a bucket for each octave), and is learned by expectation-maximisation on training documents that are held back from the counts.

Texts are numbered in blocks of a few megabytes. A block asks for each of its distinct n-grams once, by hash; the task that owns
a range of hashes adds up the counts of all blocks and answers each. No key has more rows than there are blocks, so frequent
words and pairs make no hot task, and what is shuffled is packed arrays. There are ``MOST_OWNERS`` owners at most: the rows of
this exchange grow with the blocks alone, and an owner of many n-grams goes through its range in slices that lie on scratch disk.
From triples of words on, a block asks only for those whose both parts are in other blocks too: a part that is nowhere else makes
the count of the whole a matter of the block.
"""

from __future__ import annotations

import tempfile
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_remainder, materialize, table, text_slices

#: Text bytes in a block; distinct n-grams that an owner adds up at once, roughly; owners; bytes that a slice keeps in memory.
BLOCK_BYTES, TASK_GRAMS, MOST_OWNERS, IN_MEMORY = 5 << 20, 1_000_000, 512, 32 << 20
#: Remainders of crc32(doc_id) mod 7: never learned from; learned from, but held back while weights are learned.
FOLDS, HELD_OUT, HELD_BACK = 7, 2, 3
#: Words of the longest n-grams.
ORDER = 3
#: Cells per octave in which likelihood ratios of held-back tokens are counted.
CELLS = 64
_START = np.uint64(0x9AE16A3B2F90404F)  # hash of the place before a text
_ODD = np.uint64(0x9E3779B97F4A7C15)


def pack(a: np.ndarray) -> bytes:
    """An array of integers as compressed byte planes."""
    raw = np.ascontiguousarray(a).view(np.uint8).reshape(len(a), a.dtype.itemsize).T
    return zstandard.ZstdCompressor(level=1).compress(raw.tobytes())


def unpack(data: bytes, dtype: str) -> np.ndarray:
    kind = np.dtype(dtype)
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(data), np.uint8)
    return np.ascontiguousarray(raw.reshape(kind.itemsize, -1).T).view(kind).reshape(-1)


def pack_sorted(keys: np.ndarray) -> bytes:
    return pack(np.diff(keys, prepend=keys[:1] * 0))


def unpack_sorted(data: bytes) -> np.ndarray:
    return np.cumsum(unpack(data, "<u8"), dtype=np.uint64)


def tokens_of(text: str | None) -> list[bytes]:
    """Words between ASCII white space, A-Z lower-cased, and the end (an empty word)."""
    return [*(text or "").encode().lower().split(), b""]


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * _ODD
    return x ^ (x >> np.uint64(29))


@dataclass
class Grams:
    """The n-grams of a block: for each order, sorted hashes and, for each token, which of them ends there."""

    hashes: list[np.ndarray]
    at: list[np.ndarray]
    first: np.ndarray  # is this the first token of a text

    @classmethod
    def of(cls, hashes: np.ndarray, at: np.ndarray, sizes: np.ndarray, order: int) -> Grams:
        first = np.zeros(len(at), bool)
        first[np.cumsum(sizes) - sizes] = True
        out = cls([hashes], [at.astype(np.int32)], first)
        for _ in range(1, order):
            before = np.empty(len(at), np.uint64)
            before[1:] = out.hashes[-1][out.at[-1][:-1]]
            before[first] = _START
            grams, where = np.unique(_mix(_mix(before) + hashes[at]), return_inverse=True)
            out.hashes.append(grams)
            out.at.append(where.astype(np.int32))
        return out


BLOCK_SCHEMA = "block long, held_back boolean, n_tokens long, docs array<struct<doc_id:long,fold:int,size:int>>, words binary, hashes binary"


def number_blocks(docs: DataFrame, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """``docs`` (doc_id, text, fold) as blocks of numbered tokens (``BLOCK_SCHEMA``); held-back documents are in blocks of their own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, made = TaskContext.get().partitionId(), 0
        held: dict[bool, list] = {False: [], True: []}
        weight = {False: 0, True: 0}

        def flush(back: bool) -> pa.RecordBatch:
            nonlocal made
            rows, held[back], weight[back] = held[back], [], 0
            hashes, words = np.unique(np.concatenate([r[2] for r in rows]), return_inverse=True)
            made += 1
            docs_ = [{"doc_id": i, "fold": f, "size": len(h)} for i, f, h in rows]
            row = {"block": (task << 24) + made, "held_back": back, "n_tokens": len(words), "docs": docs_, "words": pack(words.astype("<i4")), "hashes": pack_sorted(hashes)}
            kinds = pa.schema([("block", pa.int64()), ("held_back", pa.bool_()), ("n_tokens", pa.int64()), ("docs", pa.list_(pa.struct([("doc_id", pa.int64()), ("fold", pa.int32()), ("size", pa.int32())]))), ("words", pa.binary()), ("hashes", pa.binary())])
            return pa.RecordBatch.from_pylist([row], schema=kinds)

        digest = xxhash.xxh64_intdigest
        for batch in batches:
            for i, j in text_slices(batch, "text"):
                part = batch.slice(i, j - i)
                for doc_id, text, fold in zip(*(part.column(c).to_pylist() for c in ("doc_id", "text", "fold")), strict=True):
                    words, back = tokens_of(text), fold == HELD_BACK
                    held[back].append((doc_id, fold, np.fromiter(map(digest, words), np.uint64, len(words))))
                    weight[back] += len(text or "") + 1
                    if weight[back] >= block_bytes:
                        yield flush(back)
        for back in held:
            if held[back]:
                yield flush(back)

    return docs.select("doc_id", "text", "fold").mapInArrow(run, BLOCK_SCHEMA)


def _read_block(row: dict, order: int) -> tuple[Grams, np.ndarray, np.ndarray]:
    sizes = np.array([d["size"] for d in row["docs"]], dtype=np.int64)
    folds = np.array([d["fold"] for d in row["docs"]], dtype=np.int64)
    return Grams.of(unpack_sorted(row["hashes"]), unpack(row["words"], "<i4"), sizes, order), sizes, folds


def _owner_cuts(hashes: np.ndarray, n: int) -> np.ndarray:
    """Where, in sorted hashes, the range of each of ``n`` owners begins, and the end."""
    bounds = np.array([(i << 64) // n for i in range(1, n)], dtype=np.uint64)
    return np.concatenate([[0], np.searchsorted(hashes, bounds), [len(hashes)]])


class _Slice:
    """Arrays of one kind, one after the other: in memory, or in a scratch file of the task once they are large."""

    def __init__(self, dtype: str):
        self.dtype, self.file, self.n = np.dtype(dtype), tempfile.SpooledTemporaryFile(max_size=IN_MEMORY), 0

    def add(self, a: np.ndarray) -> None:
        self.file.write(a.astype(self.dtype, copy=False).tobytes())
        self.n += len(a)

    def read(self, start: int = 0, stop: int | None = None) -> np.ndarray:
        stop = self.n if stop is None else stop
        self.file.seek(start * self.dtype.itemsize)
        return np.frombuffer(self.file.read((stop - start) * self.dtype.itemsize), self.dtype)


PACKET_SCHEMA = "owner int, block long, held_back boolean, level int, keys binary, counts binary"
ANSWER_SCHEMA = "block long, level int, owner int, every binary, kept binary, distinct long"


def _packets(block: int, held_back: bool, level: int, keys: np.ndarray, counts: np.ndarray, owners: int) -> pa.RecordBatch:
    """What a block asks of each owner: sorted keys and the block's own training counts."""
    cuts = _owner_cuts(keys, owners)
    spans = [(k, int(i), int(j)) for k, (i, j) in enumerate(zip(cuts, cuts[1:], strict=False)) if i < j]
    return pa.RecordBatch.from_arrays(
        [pa.array([k for k, _, _ in spans], pa.int32()), pa.array([block] * len(spans), pa.int64()), pa.array([held_back] * len(spans), pa.bool_()), pa.array([level] * len(spans), pa.int32()),
         pa.array([pack_sorted(keys[i:j]) for _, i, j in spans], pa.binary()), pa.array([pack(counts[i:j].astype("<u4")) for _, i, j in spans], pa.binary())],
        names=["owner", "block", "held_back", "level", "keys", "counts"],
    )


def first_packets(blocks: DataFrame, order: int, owners: int) -> DataFrame:
    """Packets of all words and word pairs of the blocks."""

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                grams, sizes, folds = _read_block(row, min(order, 2))
                for level, own in enumerate(_own_counts(grams, sizes, folds)):
                    yield _packets(row["block"], row["held_back"], level, grams.hashes[level], own, owners)

    return blocks.mapInArrow(ask, PACKET_SCHEMA)


def answer_packets(packets: DataFrame, owners: int, slices: int) -> DataFrame:
    """Answers to blocks (``ANSWER_SCHEMA``): the training counts of a packet's n-grams, in their order, doubled, and one more for
    those that several blocks hold; kept (for held-back blocks) are the counts without held-back documents. A row with block null carries the number of distinct training n-grams of a level.

    An owner deals its packets into ``slices`` ranges of hashes and adds up one range at a time.
    """

    def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        asked: dict[int, list[tuple[int, bool]]] = {}
        ends: dict[int, list[list[int]]] = {}
        held: dict[int, list[tuple[_Slice, _Slice]]] = {}
        owner = None
        for batch in batches:
            for row in batch.to_pylist():
                owner, level = row["owner"], row["level"]
                asked.setdefault(level, []).append((row["block"], row["held_back"]))
                parts = held.setdefault(level, [(_Slice("<u8"), _Slice("<u4")) for _ in range(slices)])
                keys, counts = unpack_sorted(row["keys"]), unpack(row["counts"], "<u4")
                low, high = (owner << 64) // owners, ((owner + 1) << 64) // owners
                bounds = np.array([low + (high - low) * i // slices for i in range(1, slices)], dtype=np.uint64)
                cuts = [0, *np.searchsorted(keys, bounds).tolist(), len(keys)]
                for (k, c), i, j in zip(parts, cuts, cuts[1:], strict=False):
                    k.add(keys[i:j])
                    c.add(counts[i:j])
                ends.setdefault(level, []).append([k.n for k, _ in parts])
        for level in sorted(asked):
            back = np.array([b for _, b in asked[level]])
            stops = np.array(ends[level])
            totals, distinct = [], 0
            for i, (k, c) in enumerate(held.pop(level)):
                sizes = np.diff(stops[:, i], prepend=0)
                grams, where = np.unique(k.read(), return_inverse=True)
                own = c.read().astype(np.float64)
                every = np.bincount(where, own, len(grams)).astype(np.int64)
                kept = every - np.bincount(where, own * np.repeat(back, sizes), len(grams)).astype(np.int64)
                distinct += int((every > 0).sum())
                totals.append((_Slice("<i8"), _Slice("<i8")))
                totals[-1][0].add((2 * every + (np.bincount(where) > 1))[where])
                totals[-1][1].add(kept[where])
            for n, (block, held_back) in enumerate(asked[level]):
                spans = [(int(stops[n - 1, i]) if n else 0, int(stops[n, i])) for i in range(slices)]
                both = [pack(np.concatenate([t[x].read(*span) for t, span in zip(totals, spans, strict=True)])) for x in range(1 + held_back)]
                yield out(block, level, owner, both[0], both[1] if held_back else None, None)
            yield out(None, level, owner, None, None, distinct)

    def out(block: int | None, level: int, owner: int, every: bytes | None, kept: bytes | None, distinct: int | None) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays(
            [pa.array([block], pa.int64()), pa.array([level], pa.int32()), pa.array([owner], pa.int32()), pa.array([every], pa.binary()), pa.array([kept], pa.binary()), pa.array([distinct], pa.int64())],
            names=["block", "level", "owner", "every", "kept", "distinct"],
        )

    return packets.repartitionById(owners, "owner").mapInArrow(answer, ANSWER_SCHEMA)


def _own_counts(grams: Grams, sizes: np.ndarray, folds: np.ndarray) -> list[np.ndarray]:
    """The block's training counts of the n-grams of each order."""
    learned = np.repeat(folds != HELD_OUT, sizes)
    return [np.bincount(at[learned], minlength=len(h)) for at, h in zip(grams.at, grams.hashes, strict=True)]


def _asked(grams: Grams, level: int, shared: np.ndarray) -> np.ndarray:
    """Which n-grams of a level above word pairs a block asks for: those whose first and last parts, n-grams of the level below,
    are in other blocks too (``shared``). The first n-gram of a text is that of the level below."""
    part = grams.at[level - 1]
    both = np.zeros(len(part), bool)
    both[1:] = shared[part[:-1]] & shared[part[1:]]
    both[grams.first] = False
    out = np.zeros(len(grams.hashes[level]), bool)
    out[grams.at[level][both]] = True
    return out


def _resolved(grams: Grams, sizes: np.ndarray, folds: np.ndarray, answers: list[dict]) -> tuple[list[np.ndarray], list[np.ndarray], list[np.ndarray]]:
    """For all n-grams of a block: training counts, those without held-back documents (of held-back blocks), and whether other
    blocks hold them."""
    every, kept, shared = [], [], []
    for level, own in enumerate(_own_counts(grams, sizes, folds)):
        total, rest, others = own.astype(np.int64), np.zeros(len(own), np.int64), np.zeros(len(own), bool)
        wanted = np.ones(len(own), bool) if level < 2 else _asked(grams, level, shared[-1])
        if level > 1:
            here, below = (grams.at[x][grams.first] for x in (level, level - 1))
            for target, source in ((total, every), (rest, kept), (others, shared)):
                target[here] = source[-1][below]
        mine = sorted((r for r in answers if r["level"] == level), key=lambda r: r["owner"])
        if wanted.any():
            coded = np.concatenate([unpack(r["every"], "<i8") for r in mine])
            total[wanted], others[wanted] = coded >> 1, coded & 1 == 1
            if mine[0]["kept"] is not None:
                rest[wanted] = np.concatenate([unpack(r["kept"], "<i8") for r in mine])
        for target, source in ((every, total), (kept, rest), (shared, others)):
            target.append(source)
    return every, kept, shared


@dataclass
class Corpus:
    tokens: int
    texts: int
    vocabulary: int
    kept_tokens: int
    kept_texts: int


def _estimates(grams: Grams, counts: list[np.ndarray], tokens: int, texts: int) -> tuple[np.ndarray, np.ndarray]:
    """For each token and order: the maximum-likelihood estimate after its context, and how often that occurs (0: unknown)."""
    n = len(grams.first)
    likely, context = np.zeros((len(counts), n)), np.zeros((len(counts), n), np.int64)
    context[0] = tokens
    for k in range(1, len(counts)):
        context[k, 1:] = counts[k - 1][grams.at[k - 1][:-1]]
        context[k, grams.first] = texts
    for k, own in enumerate(counts):
        np.divide(own[grams.at[k]], context[k], out=likely[k], where=context[k] > 0)
    return likely, context


def _buckets(context: np.ndarray) -> np.ndarray:
    """The octave of a context's count; those of unknown contexts mean nothing."""
    return np.log2(np.maximum(context, 1)).astype(np.int64)


def mixed(likely: np.ndarray, context: np.ndarray, weights: list[np.ndarray], vocabulary: int) -> np.ndarray:
    """Each token's likelihood by as many orders as there are ``weights`` (by bucket), above the uniform share."""
    out = np.full(likely.shape[1], 1 / (vocabulary + 1))
    for k, table_ in enumerate(weights):
        w = np.where(context[k] > 0, table_[_buckets(context[k])], 0.0)
        out = w * likely[k] + (1 - w) * out
    return out


def learn_weights(cells: list[tuple[int, float, int]], rounds: int = 60) -> np.ndarray:
    """Weights of a mixture by bucket, by expectation-maximisation over cells (bucket, ratio of its likelihood to that of the
    shorter context, tokens). Half a token for either side keeps a weight inside 0 and 1; a bucket without tokens takes the
    weight of the nearest one (ties to the smaller), or one half."""
    found: dict[int, float] = {}
    for bucket in sorted({c[0] for c in cells}):
        ratio, n = np.array([(c[1], c[2]) for c in cells if c[0] == bucket], dtype=np.float64).T
        w = 0.5
        for _ in range(rounds):
            w = float(((n * w * ratio / (w * ratio + 1 - w)).sum() + 0.5) / (n.sum() + 1))
        found[bucket] = w
    return np.array([found[min(found, key=lambda k: (abs(k - b), k))] if found else 0.5 for b in range(64)])


ZERO = -(1 << 20)  # the cell of a likelihood of 0


def _with_answers(blocks: DataFrame, answers: DataFrame, back: bool = False):
    """Blocks and their answers, grouped together; ``back``: held-back blocks alone."""
    got = answers.filter("block IS NOT NULL").select("block", "level", "owner", "every", "kept")
    if back:
        blocks, got = blocks.filter("held_back"), got.filter("kept IS NOT NULL")
    return blocks.groupBy("block").cogroup(got.groupBy("block"))


def score_texts(docs: DataFrame, order: int = ORDER, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Scores of all ``docs`` (doc_id, text) by a model of those outside the held-out fold.

    Returns doc_id, held_out boolean, n_tokens, n_known, train_tokens long, base_score, score double: ``base_score`` is add-one
    smoothing of words, ``score`` the log10 probability of deleted interpolation up to ``order`` words. A null text is an empty
    one: its end is its one token. A null doc_id is learned from. Repeated rows count and come back as often. Without training
    texts every token has the uniform share of an empty vocabulary (log 0). Other columns are not looked at.
    """
    spark = docs.sparkSession
    folded = docs.select("doc_id", "text", F.coalesce(crc_remainder("doc_id", FOLDS), F.lit(0)).alias("fold"))
    blocks = materialize(number_blocks(folded, block_bytes), "lm-blocks")
    sizes = blocks.select("n_tokens", F.explode("docs").alias("d")).select("d.size", "d.fold")
    learned, kept = F.col("fold") != HELD_OUT, ~F.col("fold").isin(HELD_OUT, HELD_BACK)
    totals = sizes.agg(*[F.coalesce(F.sum(F.when(w, x)), F.lit(0)).alias(n) for w, x, n in ((learned, F.col("size"), "tokens"), (learned, F.lit(1), "texts"), (kept, F.col("size"), "kept_tokens"), (kept, F.lit(1), "kept_texts"), (F.lit(True), F.col("size"), "all"))]).first()
    owners = int(min(MOST_OWNERS, max(8, -(-totals["all"] // TASK_GRAMS))))
    slices = max(1, -(-totals["all"] // (owners * TASK_GRAMS)))
    answers = materialize(answer_packets(first_packets(blocks, order, owners), owners, slices), "lm-counts")
    vocabulary = answers.filter("block IS NULL AND level = 0").agg(F.sum("distinct")).first()[0] or 0
    corpus = Corpus(totals.tokens, totals.texts, vocabulary, totals.kept_tokens, totals.kept_texts)

    def more(level: int):
        def ask(left: pa.Table, right: pa.Table) -> pa.Table:
            row = left.to_pylist()[0]
            grams, sizes_, folds = _read_block(row, level + 1)
            below = Grams(grams.hashes[:-1], grams.at[:-1], grams.first)
            wanted = _asked(grams, level, _resolved(below, sizes_, folds, right.to_pylist())[2][-1])
            own = _own_counts(grams, sizes_, folds)[level]
            return pa.Table.from_batches([_packets(row["block"], row["held_back"], level, grams.hashes[level][wanted], own[wanted], owners)])

        return ask

    for level in range(2, order):
        packets = _with_answers(blocks, answers).applyInArrow(more(level), PACKET_SCHEMA)
        answers = answers.unionByName(materialize(answer_packets(packets, owners, slices), "lm-counts"))

    def cells(weights: list[np.ndarray]):
        def count(left: pa.Table, right: pa.Table) -> pa.Table:
            grams, sizes_, folds = _read_block(left.to_pylist()[0], order)
            _, counts, _ = _resolved(grams, sizes_, folds, right.to_pylist())
            likely, context = _estimates(grams, counts, corpus.kept_tokens, corpus.kept_texts)
            known, level = context[len(weights)] > 0, len(weights)
            shorter = mixed(likely, context, weights, corpus.vocabulary)[known]
            with np.errstate(divide="ignore"):
                octaves = np.log2(likely[level][known] / shorter)
            coded = np.where(np.isinf(octaves), ZERO, np.round(octaves * CELLS)).astype(np.int64)
            unique, n = np.unique(np.column_stack([_buckets(context[level][known]), coded]), axis=0, return_counts=True)
            return pa.table({"bucket": pa.array(unique[:, 0]), "cell": pa.array(unique[:, 1]), "n": pa.array(n.astype(np.int64))})

        return count

    weights: list[np.ndarray] = []
    for _ in range(order):
        # a cell is a sixty-fourth of an octave: their number has a bound that texts do not move
        counted = _with_answers(blocks, answers, True).applyInArrow(cells(list(weights)), "bucket long, cell long, n long").groupBy("bucket", "cell").agg(F.sum("n").alias("n"))
        weights.append(learn_weights(sorted((r.bucket, 0.0 if r.cell == ZERO else 2.0 ** (r.cell / CELLS), r.n) for r in counted.collect())))

    def score(left: pa.Table, right: pa.Table) -> pa.Table:
        block = left.to_pylist()[0]
        grams, sizes_, folds = _read_block(block, order)
        counts, _, _ = _resolved(grams, sizes_, folds, right.to_pylist())
        words = counts[0][grams.at[0]]
        logs = np.log10(mixed(*_estimates(grams, counts, corpus.tokens, corpus.texts), weights, corpus.vocabulary))
        base = np.log10((words + 1.0) / (corpus.tokens + corpus.vocabulary + 1))
        starts = np.cumsum(sizes_) - sizes_
        add = lambda x: pa.array(np.add.reduceat(x, starts))
        return pa.table(
            {"doc_id": pa.array([d["doc_id"] for d in block["docs"]], pa.int64()), "held_out": pa.array(folds == HELD_OUT), "n_tokens": pa.array(sizes_), "n_known": add((words > 0).astype(np.int64)),
             "train_tokens": pa.array([corpus.tokens] * len(sizes_), pa.int64()), "base_score": add(base), "score": add(logs)}
        )

    return _with_answers(blocks, answers).applyInArrow(score, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def op9_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``documents`` scored by deleted interpolation of words, word pairs and triples; null texts are empty ones, repeated rows
    count and come back as often, an empty table gives no rows."""
    return score_texts(table(spark, sf_dir, "documents"))
