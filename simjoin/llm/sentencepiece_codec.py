"""SentencePiece encoding and decoding for merge-type (BPE) vocabularies with byte fallback.

The codec reads the model file itself. Text is normalised as the model says, and an agenda of adjacent symbol pairs, ordered
by score and then by place, merges the best pair until none is left. No piece of such a vocabulary holds a space mark after
another character, which is verified when a model is loaded; text is then cut before each run of space marks, and what a cut
part encodes to is remembered. Each distinct part is checked once against the sentencepiece library.
"""

from __future__ import annotations

import hashlib
import heapq
import re
import struct
from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from .common import lean, table, text_slices

SPACE = "▁"
#: Kinds of piece in the model file (fixed values of the format).
NORMAL, UNKNOWN, CONTROL, USER_DEFINED, UNUSED, BYTE = 1, 2, 3, 4, 5, 6


def _fields(data: bytes) -> Iterator[tuple[int, object]]:
    """Fields of one protocol-buffer message: (number, int, bytes or float)."""
    at = 0

    def varint() -> int:
        nonlocal at
        value = shift = 0
        while True:
            b = data[at]
            at += 1
            value |= (b & 127) << shift
            if b < 128:
                return value
            shift += 7

    while at < len(data):
        tag = varint()
        kind = tag & 7
        if kind == 0:
            yield tag >> 3, varint()
        elif kind == 5:
            yield tag >> 3, struct.unpack_from("<f", data, at)[0]
            at += 4
        elif kind == 1:
            yield tag >> 3, struct.unpack_from("<d", data, at)[0]
            at += 8
        else:
            n = varint()
            yield tag >> 3, data[at : at + n]
            at += n


class PieceCodec:
    """Encodes and decodes with one model. ``cache``: most parts that are remembered; the older half goes when it is full."""

    def __init__(self, model: bytes, cache: int = 700_000, check: bool = True):
        self.pieces: list[tuple[str, float, int]] = []
        norm: dict[int, object] = {}
        trainer: dict[int, object] = {}
        for number, value in _fields(model):
            if number == 1:
                f = dict(_fields(value))
                self.pieces.append((f.get(1, b"").decode("utf-8"), f.get(2, 0.0), f.get(3, NORMAL)))
            elif number == 2:
                trainer = dict(_fields(value))
            elif number == 3:
                norm = dict(_fields(value))
        if trainer.get(3, 1) != 2:
            raise ValueError("not a merge-type (BPE) model")
        if norm.get(2) or norm.get(4, 1) or not norm.get(3, 1) or not norm.get(5, 1):
            raise ValueError("only models with an identity normaliser that keeps spaces and puts one before a text are supported")
        self.ids = {p: (i, s) for i, (p, s, k) in enumerate(self.pieces) if k in (NORMAL, USER_DEFINED)}
        if any(k in (USER_DEFINED, UNUSED) for _, _, k in self.pieces) or any(SPACE in p.lstrip(SPACE) for p in self.ids):
            raise ValueError("the vocabulary has user-defined or unused pieces, or pieces with a space mark inside")
        self.bytes_at = {int(p[3:5], 16): i for i, (p, _, k) in enumerate(self.pieces) if k == BYTE}
        self.unknown = next(i for i, (_, _, k) in enumerate(self.pieces) if k == UNKNOWN)
        by_name = {p: i for i, (p, _, k) in enumerate(self.pieces) if k == CONTROL}
        self.bos, self.eos = by_name["<s>"], by_name["</s>"]
        self.out = [b"" if k in (CONTROL, UNKNOWN) else bytes([int(p[3:5], 16)]) if k == BYTE else p.replace(SPACE, " ").encode() for p, _, k in self.pieces]
        self.is_byte = np.array([k == BYTE for _, _, k in self.pieces])
        self._pair_table()
        self.parts = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+")
        self.most, self.cache, self.check = cache, {}, None
        if check:
            import sentencepiece

            self.check = sentencepiece.SentencePieceProcessor(model_proto=model)

    def _pair_table(self) -> None:
        """Arrays for many agendas at once: the id of each character, and rank and id of each pair of pieces that makes a piece."""
        # a character that is no piece gets a number past the pieces: no pair holds it, so it stays alone
        self.base = len(self.pieces) + 0x110000
        self.char_id = np.arange(0x110000, dtype=np.int64) + len(self.pieces)
        for p, (i, _) in self.ids.items():
            if len(p) == 1:
                self.char_id[ord(p)] = i
        ranks = {s: r for r, s in enumerate(sorted({s for _, s in self.ids.values()}, reverse=True))}
        pairs = [
            (self.ids[p[:k]][0] * self.base + self.ids[p[k:]][0], ranks[s], i)
            for p, (i, s) in self.ids.items() for k in range(1, len(p)) if p[:k] in self.ids and p[k:] in self.ids
        ]
        self.pair_keys, self.pair_ranks, self.pair_ids = np.array(sorted(pairs), dtype=np.int64).reshape(-1, 3).T.copy()

    def merge_many(self, parts: list[str]) -> list[list[int]]:
        """Ids of many parts. A row of the arrays is the agenda of a part: the rank of the pair that starts at each symbol.

        A step takes the best pair of every row, the leftmost among equals, merges it and ranks the two new pairs. Long parts
        go through ``merge``.
        """
        found: list[list[int] | None] = [None] * len(parts)
        order = sorted(range(len(parts)), key=lambda i: len(parts[i]))
        for at in range(0, len(order), 4096):
            rows = order[at : at + 4096]
            lengths = np.array([len(parts[i]) for i in rows])
            codes = self.char_id[np.frombuffer("".join([parts[i] for i in rows]).encode("utf-32-le"), "<u4")]
            starts = np.cumsum(lengths) - lengths
            plain = lengths <= 64
            for k in np.flatnonzero(~plain):
                found[rows[k]] = self.merge(parts[rows[k]])
            keep = np.flatnonzero(plain)
            if not len(keep):
                continue
            lengths, starts, width = lengths[keep], starts[keep], int(lengths[keep].max())
            cols = np.arange(width)
            inside = cols < lengths[:, None]
            symbols = np.where(inside, codes[np.minimum(starts[:, None] + cols, len(codes) - 1)], -1)
            self._merge_rows(symbols, lengths)
            flat = symbols[symbols >= 0].tolist()
            ends = np.cumsum((symbols >= 0).sum(axis=1)).tolist()
            outside = ((symbols >= len(self.pieces)).any(axis=1)).tolist()
            begin = 0
            for k, end, odd in zip(keep.tolist(), ends, outside, strict=True):
                found[rows[k]] = self._spell(flat[begin:end]) if odd else flat[begin:end]
                begin = end
        return found

    def _spell(self, symbols: list[int]) -> list[int]:
        """Ids of symbols; a character outside the vocabulary becomes its bytes, or the unknown id."""
        n = len(self.pieces)
        return [i for s in symbols for i in ([s] if s < n else [self.bytes_at[b] for b in chr(s - n).encode()] if self.bytes_at else [self.unknown])]

    def _merge_rows(self, symbols: np.ndarray, lengths: np.ndarray) -> None:
        """Merge until no row has a pair left; in ``symbols``, a symbol that was merged into the one before it becomes -1."""
        n, width = symbols.shape
        none, flat = np.int64(1 << 40), symbols.reshape(-1)
        right = np.tile(np.arange(1, width + 1), (n, 1))
        right[right >= lengths[:, None]] = width  # no symbol after this one
        left = np.tile(np.arange(-1, width - 1), (n, 1))
        ranks, made = np.full((n, width), none), np.zeros((n, width), dtype=np.int64)
        right1, left1, ranks1, made1 = (a.reshape(-1) for a in (right, left, ranks, made))

        def rank(place: np.ndarray, after: np.ndarray) -> None:
            keys = flat[place] * self.base + flat[after]
            at = np.minimum(np.searchsorted(self.pair_keys, keys), len(self.pair_keys) - 1)
            hit = self.pair_keys[at] == keys
            ranks1[place] = np.where(hit, self.pair_ranks[at], none)
            made1[place] = self.pair_ids[at]

        has = np.flatnonzero((right < width).reshape(-1))
        rank(has, has + 1)
        live = np.arange(n)
        while len(live):
            pos = ranks[live].argmin(axis=1)
            place = live * width + pos
            going = ranks1[place] < none
            live, place = live[going], place[going]
            base = live * width
            gone = base + right1[place]
            flat[place], flat[gone] = made1[place], -1
            ranks1[gone] = none
            after = right1[gone]
            right1[place] = after
            more = after < width
            left1[base[more] + after[more]] = (place - base)[more]
            ranks1[place[~more]] = none
            rank(place[more], base[more] + after[more])
            before = left1[place]
            some = before >= 0
            rank(base[some] + before[some], place[some])

    def merge(self, part: str) -> list[int]:
        """Ids of one part: the agenda holds each adjacent pair that is a piece; the best score, leftmost among equals, goes first."""
        symbols: list[str | None] = list(part)
        n, ids = len(symbols), self.ids
        left, right = list(range(-1, n - 1)), [*range(1, n), -1]
        agenda = [(-ids[p][1], i, p) for i in range(n - 1) if (p := symbols[i] + symbols[i + 1]) in ids]
        heapq.heapify(agenda)
        while agenda:
            _, i, pair = heapq.heappop(agenda)
            j = right[i] if symbols[i] is not None else -1
            if j < 0 or len(symbols[i]) + len(symbols[j]) != len(pair) or symbols[i] + symbols[j] != pair:
                continue  # one of the two has been merged meanwhile
            symbols[i], symbols[j] = pair, None
            right[i] = k = right[j]
            if k >= 0:
                left[k] = i
                if (p := pair + symbols[k]) in ids:
                    heapq.heappush(agenda, (-ids[p][1], i, p))
            if (h := left[i]) >= 0 and (p := symbols[h] + pair) in ids:
                heapq.heappush(agenda, (-ids[p][1], h, p))
        found: list[int] = []
        for s in symbols:
            if s is not None:
                if s in ids:
                    found.append(ids[s][0])
                elif self.bytes_at:
                    found += [self.bytes_at[b] for b in s.encode()]
                else:
                    found.append(self.unknown)
        return found

    def verify(self, parts: list[str], found: list[list[int]]) -> None:
        """Compare with the library; it puts a space mark of its own before a text, so it gets each part without its first."""
        for part, ids, theirs in zip(parts, found, self.check.encode([p[1:] for p in parts], num_threads=1), strict=True):
            if ids != theirs and len(part) > 1:
                raise AssertionError(f"differs from the library on {part[:80]!r}: {ids[:20]} and {theirs[:20]}")

    def split(self, text: str) -> list[str]:
        """The parts of a text, each without its first space mark."""
        if not text:
            return []
        if "  " not in text and SPACE not in text and text[0] != " " and text[-1] != " ":
            return text.split(" ")
        return [p[1:] for p in self.parts.findall(SPACE + text.replace(" ", SPACE))]

    def learn(self, texts: list[list[str]]) -> None:
        """Put what the parts of ``texts`` encode to into the cache."""
        wanted = set().union(*texts)
        new = list(wanted.difference(self.cache))
        if new and len(self.cache) + len(new) > self.most:
            self.cache = dict(islice(self.cache.items(), len(self.cache) // 2, None))  # the half that came last stays
            new = list(wanted.difference(self.cache))
        if new:
            marked = [SPACE + p for p in new]
            found = self.merge_many(marked)
            if self.check:
                self.verify(marked, found)
            for p, ids in zip(new, found, strict=True):
                self.cache[p] = struct.pack(f"<{len(ids)}I", *ids)

    def encode_many(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian 32-bit integers, with the begin and end ids."""
        split = [self.split(t) for t in texts]
        self.learn(split)
        begin, end, known = struct.pack("<I", self.bos), struct.pack("<I", self.eos), self.cache.__getitem__
        return [b"".join([begin, *map(known, parts), end]) for parts in split]

    def surface(self, ids: np.ndarray) -> bytes:
        """UTF-8 text of ids without the rule for the first space; a byte that is in no character becomes U+FFFD."""
        raw = list(map(self.out.__getitem__, ids.tolist()))
        in_run = self.is_byte[ids]
        if in_run.any():
            edges = np.flatnonzero(np.diff(in_run, prepend=False, append=False)).tolist()
            for i, j in zip(edges[::2], edges[1::2], strict=True):
                run = b"".join(raw[i:j])
                raw[i:j] = [run.decode(errors="replace").encode(), *[b""] * (j - i - 1)]
        return b"".join(raw)

    def decode(self, ids: bytes) -> bytes:
        """UTF-8 text of ids as ``encode_many`` returns them; the space mark that encoding puts before a text goes."""
        shown = self.surface(np.frombuffer(ids, "<u4"))
        return shown[1:] if shown.startswith(b" ") else shown


def default_model() -> bytes:
    from simjoin import _tokenizer_assets

    with open(_tokenizer_assets.path("piece_bpe_32k.model"), "rb") as f:
        return f.read()


def encode_texts(docs: DataFrame, model: bytes, column: str = "text", keep: tuple[str, ...] = ("doc_id",), digests: bool = False, texts: bool = True, check: bool = True) -> DataFrame:
    """Encode whole texts with begin and end ids and decode the ids again.

    Returns the ``keep`` columns and n_tokens long, then with ``texts`` ids array<int> and decoded string, with ``digests``
    ids_sha256 and decoded_sha256. A null text counts as empty: two ids, decoded "". Rows are independent: repeats and ties need
    no rule, an empty table gives none, other columns are not looked at. The model (half a megabyte) goes to each task.
    """
    kept = [f for f in docs.schema.fields if f.name in keep]
    shared = docs.sparkSession.sparkContext.broadcast(model)
    tail = "n_tokens long" + (", ids array<int>, decoded string" if texts else "") + (", ids_sha256 string, decoded_sha256 string" if digests else "")
    schema = T.StructType([*kept, *T._parse_datatype_string(tail).fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = PieceCodec(shared.value, check=check)
        for batch in batches:
            for i, j in text_slices(batch, column):
                part = batch.slice(i, j - i)
                coded = codec.encode_many([t or "" for t in part.column(column).to_pylist()])
                both = [(ids, codec.decode(ids)) for ids in coded]
                out = [pa.array([len(ids) // 4 for ids, _ in both], pa.int64())]
                if texts:
                    out += [pa.array([np.frombuffer(ids, "<i4") for ids, _ in both], pa.list_(pa.int32())), pa.array([d.decode() for _, d in both])]
                if digests:
                    out += [pa.array([hashlib.sha256(x).hexdigest() for x in col]) for col in zip(*both, strict=True)]
                yield pa.RecordBatch.from_arrays([*(part.column(f.name) for f in kept), *out], names=schema.names)

    return docs.select(*[f.name for f in kept], column).mapInArrow(lean(run), schema) if column not in keep else docs.select(*keep).mapInArrow(lean(run), schema)


def op3_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``documents`` encoded and decoded with the public 32k model."""
    return encode_texts(table(spark, sf_dir, "documents"), default_model(), digests=True, texts=False)


def stage_sentencepiece(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage, the last: the documents' ids and the texts as they are decoded, with the digests of both. Rows are independent;
    null texts are empty ones."""
    return encode_texts(docs, default_model(), keep=("doc_id",), digests=True)


__all__ = ["PieceCodec", "default_model", "encode_texts", "op3_sentencepiece", "stage_sentencepiece"]
