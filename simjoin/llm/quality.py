"""Quality classifier: a generalised additive model with pairwise interactions.

Cyclic boosting fits shallow trees to one feature (or pair) at a time and adds their leaves to that feature's table, so the
model is a set of lookup tables over bins. A score is a sum of table entries, one vectorised addition for each table.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import combinations
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import crc_remainder, labelled_sample, lean, table, text_slices

#: Labelled rows that the model is fitted on, at most.
TRAIN_ROWS = 20_000
BINS, PAIR_BINS = 32, 8
SCORE = "__quality"
#: Classes of bytes whose shares are features.
CLASSES = {
    "upper": b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", "digit": b"0123456789", "space": b" \t", "line": b"\n", "stop": b".", "comma": b",;:", "bang": b"!?",
    "symbol": b"%$#&*@^~+=<>{}[]\\_`", "bar": b"|/", "quote": b"\"'()-", "high": bytes(range(128, 256)), "control": bytes([*range(9), 11, 12, *range(14, 32), 127]),
}
FEATURES = [*CLASSES, "log_bytes", "log_words", "word_bytes", "distinct_words", "repeated_words", "line_words", "distinct_lines", "short_words", "capital_words"]
_MEMBER = np.array([[b in own for own in CLASSES.values()] for b in range(256)], dtype=np.float64)


def features(text: str | None) -> list[float]:
    """The features of one whole text, in the order of ``FEATURES``; all 0 for a text without bytes."""
    raw = (text or "").encode()
    if not raw:
        return [0.0] * len(FEATURES)
    shares = np.bincount(np.frombuffer(raw, np.uint8), minlength=256) @ _MEMBER / len(raw)
    words, lines = raw.split(), raw.split(b"\n")
    n = max(1, len(words))
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    return [
        *shares.tolist(), float(np.log1p(len(raw))), float(np.log1p(len(words))), float(sizes.sum()) / n, len(set(words)) / n,
        sum(map(eq, words, words[1:])) / n, n / len(lines), len(set(lines)) / len(lines), float((sizes <= 2).sum()) / n, sum(map(bytes.istitle, words)) / n,
    ]


def _best_cut(g: np.ndarray, h: np.ndarray, ridge: float) -> tuple[float, int]:
    """Gain and place of the best cut of bins with gradient sums g and weights h."""
    gl, hl = np.cumsum(g)[:-1], np.cumsum(h)[:-1]
    gr, hr = g.sum() - gl, h.sum() - hl
    gain = gl**2 / (hl + ridge) + gr**2 / (hr + ridge) - g.sum() ** 2 / (h.sum() + ridge)
    gain[(hl < 1) | (hr < 1)] = 0
    at = int(gain.argmax()) if len(gain) else 0
    return (float(gain[at]), at + 1) if len(gain) else (0.0, 0)


def _shallow_tree(g: np.ndarray, h: np.ndarray, ridge: float) -> np.ndarray:
    """Leaf value of each bin: a tree of two levels over ordered bins."""
    out = np.zeros(len(g))

    def grow(lo: int, hi: int, depth: int) -> None:
        gain, at = _best_cut(g[lo:hi], h[lo:hi], ridge) if depth and hi - lo > 1 else (0.0, 0)
        if gain > 1e-6:
            grow(lo, lo + at, depth - 1)
            grow(lo + at, hi, depth - 1)
        else:
            out[lo:hi] = g[lo:hi].sum() / (h[lo:hi].sum() + ridge)

    grow(0, len(g), 2)
    return out


def _shallow_grid(g: np.ndarray, h: np.ndarray, ridge: float) -> np.ndarray:
    """Leaf values over a grid: the better first cut of the two features, then the best cut of the other on each side."""
    first = max((0, 1), key=lambda axis: _best_cut(g.sum(axis=1 - axis), h.sum(axis=1 - axis), ridge)[0])
    if first:
        return _shallow_grid_rows(g.T, h.T, ridge).T
    return _shallow_grid_rows(g, h, ridge)


def _shallow_grid_rows(g: np.ndarray, h: np.ndarray, ridge: float) -> np.ndarray:
    out = np.zeros(g.shape)
    _, at = _best_cut(g.sum(axis=1), h.sum(axis=1), ridge)
    for lo, hi in ((0, at), (at, len(g))):
        if hi > lo:
            gs, hs = g[lo:hi].sum(axis=0), h[lo:hi].sum(axis=0)
            _, cut = _best_cut(gs, hs, ridge)
            for u, v in ((0, cut), (cut, g.shape[1])):
                if v > u:
                    out[lo:hi, u:v] = gs[u:v].sum() / (hs[u:v].sum() + ridge)
    return out


@dataclass
class AdditiveModel:
    """Bin edges and lookup tables; ``pairs`` holds (feature, feature, edges, edges, table)."""

    bias: float = 0.0
    edges: list[np.ndarray] = field(default_factory=list)
    tables: list[np.ndarray] = field(default_factory=list)
    pairs: list[tuple[int, int, np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=list)

    def score(self, x: np.ndarray) -> np.ndarray:
        """Likelihood of label 1 for rows of features."""
        total = np.full(len(x), self.bias)
        for j, (edges, values) in enumerate(zip(self.edges, self.tables, strict=True)):
            total += values[np.searchsorted(edges, x[:, j], side="right")]
        for a, b, ea, eb, values in self.pairs:
            total += values[np.searchsorted(ea, x[:, a], side="right"), np.searchsorted(eb, x[:, b], side="right")]
        return 1 / (1 + np.exp(-total))


def _edges(x: np.ndarray, bins: int) -> np.ndarray:
    return np.unique(np.quantile(x, np.arange(1, bins) / bins, method="nearest"))


def fit_additive(x: np.ndarray, y: np.ndarray, rounds: int = 120, n_pairs: int = 8, rate: float = 0.15, ridge: float = 2.0) -> AdditiveModel:
    """Fit tables to rows of features and labels 0 and 1: first single features in turn, then the pairs with the largest gain.

    Without rows, or with one label alone, the model is a constant.
    """
    y = y.astype(np.float64)
    if not len(y):
        return AdditiveModel()
    prior = (y.sum() + 0.5) / (len(y) + 1)
    model = AdditiveModel(bias=float(np.log(prior / (1 - prior))))
    if y.min() == y.max():
        return model
    model.edges = [_edges(x[:, j], BINS) for j in range(x.shape[1])]
    codes = [np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(model.edges)]
    model.tables = [np.zeros(len(e) + 1) for e in model.edges]
    total = np.full(len(y), model.bias)

    def sums(code: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
        p = 1 / (1 + np.exp(-total))
        return np.bincount(code, y - p, size), np.bincount(code, p * (1 - p), size)

    for _ in range(rounds):
        for j, code in enumerate(codes):
            step = rate * _shallow_tree(*sums(code, len(model.tables[j])), ridge)
            model.tables[j] += step
            total += step[code]
    found = []
    for a, b in combinations(range(x.shape[1]), 2):
        ea, eb = _edges(x[:, a], PAIR_BINS), _edges(x[:, b], PAIR_BINS)
        shape = (len(ea) + 1, len(eb) + 1)
        code = np.searchsorted(ea, x[:, a], side="right") * shape[1] + np.searchsorted(eb, x[:, b], side="right")
        g, h = (s.reshape(shape) for s in sums(code, shape[0] * shape[1]))
        leaf = _shallow_grid(g, h, ridge)
        found.append((float((leaf * g).sum()), a, b, ea, eb, code, shape))
    found.sort(key=lambda f: (-f[0], f[1], f[2]))
    grids = [(f, np.zeros(f[6])) for f in found[:n_pairs]]
    for _ in range(rounds // 2):
        for (_, _, _, _, _, code, shape), grid in grids:
            g, h = (s.reshape(shape) for s in sums(code, shape[0] * shape[1]))
            step = rate * _shallow_grid(g, h, ridge)
            grid += step
            total += step.reshape(-1)[code]
    model.pairs = [(f[1], f[2], f[3], f[4], grid) for f, grid in grids]
    return model


def _feature_rows(batch: pa.RecordBatch) -> np.ndarray:
    return np.array([features(t) for t in batch.column("text").to_pylist()]).reshape(-1, len(FEATURES))


def train_quality(docs: DataFrame, labels: DataFrame, most_rows: int = TRAIN_ROWS) -> AdditiveModel:
    """Fit on at most ``most_rows`` labelled documents outside the held-out fold; only their features reach the driver.

    Documents that repeat are learned once (see ``labelled_sample``); a null text has the features of an empty one; without rows
    every score is one half."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(list(_feature_rows(batch)), pa.list_(pa.float64())), batch.column("y")], names=["x", "y"])

    rows = labelled_sample(docs, labels, "quality", 3, 1, most_rows).mapInArrow(lean(run), "x array<double>, y int").collect()
    # a fixed order, so that sums do not depend on how rows arrive
    rows = sorted((r.x, r.y) for r in rows)
    return fit_additive(np.array([x for x, _ in rows]).reshape(-1, len(FEATURES)), np.array([y for _, y in rows]))


def with_quality(docs: DataFrame, model: AdditiveModel, score: str = "score") -> DataFrame:
    """``docs`` with a column ``score`` (double); one of that name is replaced. Null and empty texts score like a text without
    bytes, texts of any length by all their bytes; repeated rows and ties need no rule; an empty table gives no rows."""
    kept = [f for f in docs.schema.fields if f.name != score]
    names = [f.name for f in kept]
    shared = docs.sparkSession.sparkContext.broadcast(model)  # tables of fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j in text_slices(batch, "text"):
                part = batch.slice(i, j - i)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(shared.value.score(_feature_rows(part)))], names=[*names, score])

    return docs.select(*names).mapInArrow(lean(run), T.StructType([*kept, T.StructField(score, T.DoubleType())]))


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's quality score. Rows without text score like an empty one, a null doc_id is in no fold; repeated rows come
    back as often; without documents there are no rows, without labels every score is one half."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = with_quality(docs, train_quality(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", F.coalesce(crc_remainder("doc_id", 3) == 1, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def stage_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents that are more likely of label 0 go. The columns of ``docs`` stay as they are, whatever their
    names; null and empty texts go or stay by the score of an empty one; repeated rows go or stay together; an empty table stays
    empty."""
    model = train_quality(docs, table(spark, sf_dir, "labels"))
    return with_quality(docs, model, SCORE).filter(F.col(SCORE) >= 0.5).select(*docs.columns)
