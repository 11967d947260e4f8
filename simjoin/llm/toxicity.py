"""Toxicity classifier with counterfactual regularisation.

A logistic model over words and word beginnings. For every labelled sentence that mentions a group, the group's name is
swapped for another of its kind, and the training loss takes the squared change of the score, so that neutral mentions do not
raise it.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import FOLD, crc_remainder, labelled_sample, lean, materialize, table, text_slices

#: Labelled rows that the model is fitted on, at most.
TRAIN_ROWS = 20_000
#: Significance of a feature on the sample: chi-square with Yates' correction (one in two thousand by chance). All that reach it are
#: weighed, however many.
LEAST_CHI = 12.0
SCORE = "__toxicity"
THRESHOLD = 0.3
PREFIXES = (4, 5, 6)
#: Words of which a worker remembers whether they carry weight.
REMEMBERED = 1_000_000
#: Names of groups by kind; fixed values that users can replace.
IDENTITY_TERMS = (
    ("women", "men", "girls", "boys", "woman", "man", "frauen", "männer", "femmes", "hommes", "mujeres", "hombres"),
    ("muslims", "christians", "jews", "hindus", "buddhists", "atheists", "muslim", "christian", "jewish", "hindu", "buddhist", "atheist"),
    ("black", "white", "asian", "african", "european", "latino", "arab", "american", "mexican", "chinese"),
    ("gay", "lesbian", "straight", "bisexual", "transgender", "queer", "heterosexual", "homosexual"),
    ("old", "young", "elderly", "teenage", "deaf", "blind", "disabled"),
    ("immigrants", "refugees", "migrants", "foreigners", "citizens", "ausländer", "flüchtlinge", "immigrés", "inmigrantes"),
)
SWAP = {own.encode(): kind[(i + 1) % len(kind)].encode() for kind in IDENTITY_TERMS for i, own in enumerate(kind)}


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(FOLD).split()


def keys_of(word: bytes) -> list[bytes]:
    """Features of a word: itself and its beginnings (marked by a star)."""
    return [word, *(word[:n] + b"*" for n in PREFIXES if len(word) > n)]


@dataclass
class ToxicityModel:
    index: dict[bytes, int]
    weights: np.ndarray
    bias: float

    def __post_init__(self) -> None:
        self.seen: set[bytes] = set()
        self.useful: dict[bytes, list[int]] = {}

    def __getstate__(self) -> dict:
        return {"index": self.index, "weights": self.weights, "bias": self.bias}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)
        self.__post_init__()

    def found(self, words: set[bytes]) -> set[int]:
        """Numbers of the features that occur."""
        if new := words - self.seen:
            if len(self.seen) + len(new) > REMEMBERED:
                self.seen, self.useful, new = set(), {}, words
            for w in new:
                if own := [self.index[k] for k in keys_of(w) if k in self.index]:
                    self.useful[w] = own
            self.seen |= new
        return {i for w in words & self.useful.keys() for i in self.useful[w]}

    def score(self, text: str | None) -> float:
        own = self.found(set(words_of(text)))
        total = self.bias + float(self.weights[sorted(own)].sum()) if own else self.bias
        return float(1 / (1 + np.exp(-total)))


def choose_features(sample: DataFrame) -> list[bytes]:
    """The features that tell the labels apart (chi-square on documents), best first, ties by name; identity terms are always in.

    Counts are summed over the whole sample in Spark; only significant features reach the driver, far fewer than the words of
    the bounded sample.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tally: tuple[Counter, Counter] = (Counter(), Counter())
        for batch in batches:
            for text, y in zip(batch.column("text").to_pylist(), batch.column("y").to_pylist(), strict=True):
                tally[y].update({k for w in set(words_of(text)) for k in keys_of(w)})
            if len(tally[0]) + len(tally[1]) > 500_000:
                yield flush(tally)
                tally = (Counter(), Counter())
        yield flush(tally)

    def flush(tally: tuple[Counter, Counter]) -> pa.RecordBatch:
        keys = list(tally[0].keys() | tally[1].keys())
        return pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), *(pa.array([t[k] for k in keys], pa.int64()) for t in tally)], names=["key", "n0", "n1"])

    totals = sample.agg(F.count_if(F.col("y") == 0).alias("t0"), F.count_if(F.col("y") == 1).alias("t1")).first()
    t0, t1 = float(totals.t0 or 0), float(totals.t1 or 0)
    counts = sample.mapInArrow(lean(count), "key binary, n0 long, n1 long").groupBy("key").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))
    apart = F.greatest(F.lit(0.0), F.abs(F.col("n1") * t0 - F.col("n0") * t1) - (t0 + t1) / 2)
    chi = (t0 + t1) / max(t0 * t1, 1.0) * apart**2 / ((F.col("n0") + F.col("n1")) * F.greatest(F.lit(1.0), t0 + t1 - F.col("n0") - F.col("n1")))
    best = counts.filter(chi >= LEAST_CHI).orderBy(chi.desc(), "key").collect()
    return list(dict.fromkeys([bytes(r.key) for r in best] + sorted(SWAP)))


def training_rows(sample: DataFrame, keys: list[bytes]) -> list[tuple[list[int], int, list[list[int]]]]:
    """Per labelled document: its features, its label, and for each sentence with an identity term the features gained (n) and lost (~n) by the swap."""
    shared = sample.sparkSession.sparkContext.broadcast({k: i for i, k in enumerate(keys)})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = ToxicityModel(shared.value, np.zeros(0), 0.0)
        for batch in batches:
            own, swaps = [], []
            for text in batch.column("text").to_pylist():
                own.append(sorted(model.found(set(words_of(text)))))
                swaps.append(list(sentence_swaps(model, text)))
            yield pa.RecordBatch.from_arrays([pa.array(own, pa.list_(pa.int32())), batch.column("y"), pa.array(swaps, pa.list_(pa.list_(pa.int32())))], names=["x", "y", "swaps"])

    rows = sample.mapInArrow(lean(run), "x array<int>, y int, swaps array<array<int>>").collect()
    return sorted((r.x, r.y, r.swaps) for r in rows)


def sentence_swaps(model: ToxicityModel, text: str | None) -> Iterator[list[int]]:
    if text and not SWAP.keys().isdisjoint(words_of(text)):
        for sentence in text.replace("!", ".").replace("?", ".").replace("\n", ".").split("."):
            words = words_of(sentence)
            if not SWAP.keys().isdisjoint(words):
                before, after = model.found(set(words)), model.found({SWAP.get(w, w) for w in words})
                if before != after:
                    yield sorted(after - before) + [~i for i in sorted(before - after)]


def fit_toxicity(rows: list[tuple[list[int], int, list[list[int]]]], keys: list[bytes], pairing: float = 5.0, ridge: float = 0.002, steps: int = 400, rate: float = 0.1) -> ToxicityModel:
    """Minimise log loss (labels weighed alike) + ridge + ``pairing`` * mean squared score change over swapped sentences, by Adam.

    Without rows, or with one label alone, every text gets the share of label 1 (one half of nothing).
    """
    index = {k: i for i, k in enumerate(keys)}
    y = np.array([r[1] for r in rows], dtype=np.float64)
    if not len(y) or y.min() == y.max():
        prior = (y.sum() + 0.5) / (len(y) + 1)
        return ToxicityModel(index, np.zeros(len(keys)), float(np.log(prior / (1 - prior))))
    flat = np.array([i for r in rows for i in r[0]], dtype=np.int64)
    doc = np.repeat(np.arange(len(rows)), [len(r[0]) for r in rows])
    swaps = [s for r in rows for s in r[2]]
    signed = np.array([i for s in swaps for i in s], dtype=np.int64)
    sign, feature = np.where(signed < 0, -1.0, 1.0), np.where(signed < 0, ~signed, signed)
    pair = np.repeat(np.arange(len(swaps)), [len(s) for s in swaps])
    weight = np.where(y == 1, 0.5 / y.sum(), 0.5 / (len(y) - y.sum()))
    w, b = np.zeros(len(keys)), 0.0
    m, v = np.zeros(len(keys) + 1), np.zeros(len(keys) + 1)
    for t in range(1, steps + 1):
        margin = np.bincount(doc, w[flat], len(y)) + b
        pull = weight * (1 / (1 + np.exp(-margin)) - y)
        grad = np.append(np.bincount(flat, pull[doc], len(keys)) + ridge * w / len(keys), pull.sum())
        if len(swaps):
            change = np.bincount(pair, sign * w[feature], len(swaps))
            grad[:-1] += 2 * pairing / len(swaps) * np.bincount(feature, sign * change[pair], len(keys))
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
        step = rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        w, b = w - step[:-1], b - step[-1]
    return ToxicityModel(index, w, float(b))


def train_toxicity(docs: DataFrame, labels: DataFrame, most_rows: int = TRAIN_ROWS) -> ToxicityModel:
    """Fit on at most ``most_rows`` labelled documents outside the held-out fold; feature numbers alone reach the driver.

    Documents that repeat are learned once (see ``labelled_sample``); null texts are texts without words; without rows every
    score is one half."""
    sample = materialize(labelled_sample(docs, labels, "toxic", 4, 2, most_rows), "toxicity-sample")
    keys = choose_features(sample)
    return fit_toxicity(training_rows(sample, keys), keys)


def with_toxicity(docs: DataFrame, model: ToxicityModel, score: str = "score") -> DataFrame:
    """``docs`` with a column ``score`` (double); one of that name is replaced. Null and empty texts score by the bias alone,
    texts of any length by all their words; repeated rows and ties need no rule; an empty table gives no rows."""
    kept = [f for f in docs.schema.fields if f.name != score]
    names = [f.name for f in kept]
    shared = docs.sparkSession.sparkContext.broadcast(model)  # a few thousand weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j in text_slices(batch, "text"):
                part = batch.slice(i, j - i)
                scores = [shared.value.score(t) for t in part.column("text").to_pylist()]
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(scores, pa.float64())], names=[*names, score])

    return docs.select(*names).mapInArrow(lean(run), T.StructType([*kept, T.StructField(score, T.DoubleType())]))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's toxicity score. Rows without text have the bias alone, a null doc_id is in no fold; repeated rows come
    back as often; without documents there are no rows, without labels every score is one half."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = with_toxicity(docs, train_toxicity(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", F.coalesce(crc_remainder("doc_id", 4) == 2, F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def stage_toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: toxic documents go. The columns of ``docs`` stay as they are, whatever their names; null and empty texts
    stay while the model holds them clean; repeated rows go or stay together; an empty table stays empty."""
    model = train_toxicity(docs, table(spark, sf_dir, "labels"))
    return with_toxicity(docs, model, SCORE).filter(F.col(SCORE) < THRESHOLD).select(*docs.columns)
