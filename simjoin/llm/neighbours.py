"""Approximate nearest neighbours by balanced posting lists.

Vectors are dealt into lists around centroids; a vector near a boundary goes into several. A graph of the centroids, held in
memory by each task, finds the lists of a vector or query; lists much farther from a query than its nearest one are pruned by
the ratio of distances. The ratio is set by a brute-force search of a few queries over all vectors: the least one with which
those find nearly all of their true neighbours.

Largest inner products become least distances by one more component, sqrt(M - |x|^2) for the largest squared norm M (0 for
queries); scores are inner products of the vectors as given, in double precision, added up from the first component on.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialize, table

#: There are the square root of the number of vectors over ``SHARE`` lists, fitted on at least ``SAMPLE`` vectors and four a list,
#: but on ``MOST_SAMPLE`` at most, so there are at most a quarter as many lists: enough for 2.4 billion vectors, beyond which
#: lists grow with the number of vectors. What a task holds has that bound.
SAMPLE, MOST_SAMPLE, SHARE = 12_000, 1 << 17, 1.5
#: Queries that set the ratio of distances.
CALIBRATION = 128
#: A boundary vector's copies, and how much farther than the nearest list those may be.
COPIES, CLOSURE = 4, 1.1
#: Vectors or queries of a list that one task compares, at most; larger lists are cut into a grid.
CHUNK = 4096
RATIOS = (1.0, 1.02, 1.05, 1.1, 1.15, 1.2, 1.25, 1.3, 1.4, 1.5, 1.7, 2.0, 3.0)
TARGET = 0.97


def _sq(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.maximum((a * a).sum(axis=1)[:, None] + (b * b).sum(axis=1) - 2 * a @ b.T, 0)


def balanced_centroids(x: np.ndarray, k: int, rounds: int = 12, seed: int = 7) -> np.ndarray:
    """k-means whose distances grow with a list's share of the vectors, so that lists come out of similar size."""
    rng = np.random.default_rng(seed)
    c = x[rng.choice(len(x), k, replace=False)].copy()
    load = np.zeros(k)
    for _ in range(rounds):
        own = np.empty(len(x), np.int64)
        nearest = np.empty(len(x))
        for i in range(0, len(x), 4096):
            d = _sq(x[i : i + 4096], c)
            nearest[i : i + 4096] = d.min(axis=1)
            own[i : i + 4096] = (d + load).argmin(axis=1)
        sizes = np.bincount(own, minlength=k)
        load = 0.5 * load + 0.1 * nearest.mean() * np.log((sizes + 1) / (len(x) / k + 1)).clip(-2, 2)
        sums = np.zeros_like(c)
        np.add.at(sums, own, x)
        full = sizes > 0
        c[full] = sums[full] / sizes[full, None]
        c[~full] = x[rng.choice(len(x), int((~full).sum()))]
    return c


@dataclass
class CentroidGraph:
    """Centroids with links to their nearest ones and, so that it is connected, along a ring."""

    centroids: np.ndarray
    links: int = 24

    def __post_init__(self) -> None:
        n = len(self.centroids)
        near = np.empty((n, min(self.links, n - 1) if n > 1 else 0), np.int64)
        for i in range(0, n, 1024):
            d = _sq(self.centroids[i : i + 1024], self.centroids)
            d[np.arange(len(d)), np.arange(i, i + len(d))] = np.inf
            near[i : i + 1024] = np.argsort(d, axis=1)[:, : near.shape[1]]
        ring = np.arange(n)
        self.near = np.column_stack([near, (ring + 1) % n, (ring - 1) % n])
        self.entries = np.unique(np.linspace(0, n - 1, min(n, 16)).astype(np.int64))

    def search(self, x: np.ndarray, least: int, ratio: float = 1.0) -> np.ndarray:
        """Squared distances to the centroids reached, others infinite: best first, until none that is near enough is left to
        follow, near being the ``least`` nearest or within ``ratio`` of the nearest distance."""
        rows = np.arange(len(x))
        d = np.full((len(x), len(self.centroids)), np.inf)  # callers keep rows * lists bounded, see ``ListIndex.steps``
        d[:, self.entries] = _sq(x, self.centroids[self.entries])
        followed = np.zeros(d.shape, bool)
        least = min(least, len(self.centroids))
        while len(rows):
            own = d[rows]
            limit = np.maximum(np.partition(own, least - 1, axis=1)[:, least - 1], own.min(axis=1) * ratio * ratio)
            own[followed[rows]] = np.inf
            best = own.argmin(axis=1)
            go = (own[np.arange(len(rows)), best] <= limit) & np.isfinite(own[np.arange(len(rows)), best])
            rows, best = rows[go], best[go]
            followed[rows, best] = True
            next_ = self.near[best]
            r = np.repeat(rows, next_.shape[1])
            c = next_.reshape(-1)
            new = np.isinf(d[r, c])
            r, c = r[new], c[new]
            d[r, c] = ((x[r] - self.centroids[c]) ** 2).sum(axis=1)
        return d


def closure_lists(d: np.ndarray, centroids: np.ndarray) -> list[list[int]]:
    """The lists of each row of squared distances: the nearest, and others within ``CLOSURE`` that lie in another direction."""
    out = []
    for row in d:
        near = np.argsort(row, kind="stable")[: COPIES * 3]
        chosen = [int(near[0])]
        for j in near[1:].tolist():
            if len(chosen) == COPIES or row[j] > CLOSURE**2 * row[chosen[0]]:
                break
            if all(((centroids[j] - centroids[i]) ** 2).sum() >= row[j] for i in chosen):
                chosen.append(j)
        out.append(chosen)
    return out


@dataclass
class ListIndex:
    graph: CentroidGraph
    ratio: float
    top: float  # largest squared norm
    ids: np.ndarray | None = None  # ids in each list, about
    wanted: int = 1  # ids that the probed lists of a query should hold together

    def lifted(self, x: np.ndarray, query: bool) -> np.ndarray:
        more = np.zeros(len(x)) if query else np.sqrt(np.maximum(self.top - (x * x).sum(axis=1), 0))
        return np.column_stack([x, more])

    def lists(self, x: np.ndarray) -> list[list[int]]:
        return closure_lists(self.graph.search(self.lifted(x, False), COPIES * 3), self.graph.centroids)

    def probes(self, x: np.ndarray) -> list[np.ndarray]:
        """The lists of each query: those within the ratio, two at least, and more until they hold the ids wanted."""
        d = self.graph.search(self.lifted(x, True), 2, self.ratio)
        out = []
        for row in d:
            order = np.argsort(row, kind="stable")
            near = max(int((row[order] <= row[order[0]] * self.ratio**2).sum()), 2)
            full = int(np.searchsorted(np.cumsum(self.ids[order]), self.wanted)) + 1
            out.append(order[: max(near, full)])
        return out

    def steps(self, rows: int) -> Iterator[slice]:
        """Stretches of so many rows that rows * lists stay under four million."""
        step = int(np.clip((1 << 22) // len(self.graph.centroids), 8, 1024))
        return (slice(i, i + step) for i in range(0, rows, step))

    def ratios(self, x: np.ndarray) -> np.ndarray:
        """Distances of queries to all lists, over the least of each."""
        d = np.sqrt(_sq(self.lifted(x, True), self.graph.centroids))
        return d / np.maximum(d.min(axis=1, keepdims=True), 1e-12)


def lists_for(rows: int) -> int:
    return int(np.clip(rows**0.5 / SHARE, 1, MOST_SAMPLE // 4))


def fit_lists(sample: np.ndarray, n_lists: int, top: float) -> ListIndex:
    """Centroids of ``n_lists`` lists, or a quarter as many as there are vectors in ``sample``."""
    plain = ListIndex(None, RATIOS[-1], top)
    plain.graph = CentroidGraph(balanced_centroids(plain.lifted(sample, False), int(min(n_lists, max(1, len(sample) // 4)))))
    return plain


def least_ratio(need: np.ndarray) -> float:
    """The least of ``RATIOS`` within which ``TARGET`` of the true neighbours lie; ``need`` has one number for each."""
    return next((r for r in RATIOS if not len(need) or (need <= r).mean() >= TARGET), RATIOS[-1])


def _matrix(column: pa.Array, dim: int) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), "<f8").reshape(-1, dim)


def _best(queries: np.ndarray, asked: np.ndarray, found: np.ndarray, found_ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query row, found row, score) of the ``k`` different ids with the largest inner products of each query, ties to the smaller
    id, without the query's own; an id with several vectors counts by its best."""
    scores = np.zeros((len(queries), len(found)))
    for j in range(queries.shape[1]):
        scores += np.outer(queries[:, j], found[:, j])
    scores[asked[:, None] == found_ids] = -np.inf
    order = np.argsort(found_ids, kind="stable")
    starts = np.flatnonzero(np.diff(found_ids[order], prepend=found_ids[order[:1]] - 1))
    best = np.maximum.reduceat(scores[:, order], starts, axis=1) if len(starts) < len(order) else scores[:, order]
    ids = found_ids[order[starts]]
    if len(ids) > k:
        cut = np.partition(best, len(ids) - k, axis=1)[:, len(ids) - k]
        q, v = np.nonzero(best >= cut[:, None])
    else:
        q, v = np.nonzero(np.ones(best.shape, bool))
    s = best[q, v]
    rank = np.lexsort((ids[v], -s, q))
    q, v, s = q[rank], v[rank], s[rank]
    keep = (np.arange(len(q)) - np.searchsorted(q, q) < k) & (s > -np.inf)
    return q[keep], order[starts[v[keep]]], s[keep]


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 20, sample: int | None = None) -> DataFrame:
    """The ``k`` best of ``vectors`` (vec_id, embedding) for each of ``queries`` (the same columns), without the query's own id.

    Returns query_id long, rank int from 1, vec_id long, score double; best first, ties to the smaller vec_id. Rows whose id
    or vector is null, and vectors that are zero, hold null or non-finite components or have another length than most, take no
    part. An id counts once: one with several vectors by the best score of them, a query with several by the least of its
    vectors. Fewer than k candidates are all returned; empty tables give no rows; other columns are not looked at. Lists and
    queries of a list are cut into chunks of about ``CHUNK`` by a hash of the row, so that neither identical vectors nor
    repeated ids make a large task. ``sample`` vectors, those of least hash, fit the lists and set the ratio (see ``SAMPLE``).
    """
    spark = vectors.sparkSession

    def usable(df: DataFrame) -> DataFrame:
        x = F.transform("embedding", lambda v: v.cast("double"))
        bad = F.exists("x", lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
        norm = F.aggregate("x", F.lit(0.0), lambda a, v: a + v * v)
        return df.select(F.col("vec_id").cast("long").alias("vec_id"), x.alias("x")).filter(F.col("vec_id").isNotNull() & F.col("x").isNotNull()).filter(~bad).withColumn("norm", norm).filter("norm > 0")

    good = usable(vectors)
    shapes = good.groupBy(F.size("x").alias("dim")).agg(F.count("*").alias("n"), F.max("norm").alias("top")).orderBy(F.desc("n"), "dim").limit(1).collect()
    empty = spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    if not shapes:
        return empty
    dim, rows, top = shapes[0]
    good = good.filter(F.size("x") == dim).select("vec_id", "x")
    ask = usable(queries).filter(F.size("x") == dim).select("vec_id", "x")
    n_lists = lists_for(rows)
    sample = sample or int(np.clip(4 * n_lists, SAMPLE, MOST_SAMPLE))
    drawn = good.orderBy(F.xxhash64(F.lit(7), "vec_id"), "vec_id", "x").limit(sample).toArrow()
    drawn_x, drawn_ids = pc.list_flatten(drawn.column("x").combine_chunks()).to_numpy().reshape(-1, dim), drawn.column("vec_id").to_numpy()
    index = fit_lists(drawn_x, n_lists, top)
    n_lists = len(index.graph.centroids)
    fitted = spark.sparkContext.broadcast(index)  # centroids and their links, at most MOST_SAMPLE / 4

    def listed(lists_of: str, held):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for at in held.value.steps(batch.num_rows):
                    part = batch.slice(at.start, at.stop - at.start)
                    x = np.array(part.column("x").to_pylist(), dtype=np.float64)
                    lists = getattr(held.value, lists_of)(x)
                    yield pa.RecordBatch.from_arrays([*(part.column(c) for c in ("vec_id", "salt")), pa.array([v.tobytes() for v in x]), pa.array(lists, pa.list_(pa.int32()))], names=["vec_id", "salt", "v", "lists"])

        return run

    schema = "vec_id long, salt long, v binary, lists array<int>"
    dealt = materialize(good.withColumn("salt", F.xxhash64("vec_id", F.monotonically_increasing_id())).mapInArrow(listed("lists", fitted), schema), "posting-lists")
    first = np.sort(np.unique(drawn_ids, return_index=True)[1])[:CALIBRATION]
    index.ratio = least_ratio(_needed(dealt, fitted, drawn_x[first], drawn_ids[first], k, dim))
    index.ids, index.wanted = np.zeros(n_lists), 2 * COPIES * k
    for at, n in dealt.select("vec_id", F.explode("lists").alias("at")).groupBy("at").agg(F.approx_count_distinct("vec_id")).collect():  # a row for each list
        index.ids[at] = n
    probing = spark.sparkContext.broadcast(index)
    once = ask.groupBy("vec_id").agg(F.min("x").alias("x")).withColumn("salt", F.xxhash64("vec_id"))
    asked = materialize(once.mapInArrow(listed("probes", probing), schema), "probes")

    def chunks(df: DataFrame, name: str) -> DataFrame:
        """(at, number of chunks) of the lists in use: a row for each list."""
        return df.select(F.explode("lists").alias("at")).groupBy("at").agg(F.ceil(F.count("*") / CHUNK).cast("int").alias(name))

    all_of = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    own_of = lambda n: F.pmod("salt", F.col(n)).cast("int")

    def compare(left: pa.Table, right: pa.Table) -> pa.Table:
        """A row for each query of a cell: its best there, packed."""
        out = [_packed([], [], [])]
        if left.num_rows and right.num_rows:
            x, ids = _matrix(left.column("v"), dim), left.column("vec_id").to_numpy()
            y, asks = _matrix(right.column("v"), dim), right.column("vec_id").to_numpy()
            for i in range(0, len(y), 256):
                q, v, s = _best(y[i : i + 256], asks[i : i + 256], x, ids, k)
                cuts = np.flatnonzero(np.diff(q, prepend=-1))
                out.append(_packed(asks[i : i + 256][q[cuts]], np.split(ids[v], cuts[1:]), np.split(s, cuts[1:])))
        return pa.concat_tables(out)

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The k best of each query over all its cells; no more than that is held."""
        held = (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))
        for batch in batches:
            many = pc.list_value_length(batch.column("ids")).to_numpy(zero_copy_only=False)
            new = (np.repeat(batch.column("query_id").to_numpy(), many), pc.list_flatten(batch.column("ids")).to_numpy(), pc.list_flatten(batch.column("scores")).to_numpy())
            held = _ranked(*(np.concatenate(c) for c in zip(held, new, strict=True)), k=k)
        rank = np.arange(len(held[0])) - np.searchsorted(held[0], held[0]) + 1
        yield pa.RecordBatch.from_arrays([pa.array(held[0]), pa.array(rank.astype(np.int32)), pa.array(held[1]), pa.array(held[2])], names=["query_id", "rank", "vec_id", "score"])

    def search(asked: DataFrame) -> DataFrame:
        shape = F.broadcast(materialize(chunks(dealt, "nv").join(chunks(asked, "nq"), "at"), "chunks"))
        posted = dealt.select("vec_id", "salt", "v", F.explode("lists").alias("at")).join(shape, "at").select("vec_id", "v", "at", own_of("nv").alias("cv"), all_of("nq").alias("cq"))
        probed = asked.select("vec_id", "salt", "v", F.explode("lists").alias("at")).join(shape, "at").select("vec_id", "v", "at", own_of("nq").alias("cq"), all_of("nv").alias("cv"))
        found = posted.groupBy("at", "cv", "cq").cogroup(probed.groupBy("at", "cv", "cq")).applyInArrow(compare, "query_id long, ids array<long>, scores array<double>")
        return found.repartition("query_id").mapInArrow(merge, "query_id long, rank int, vec_id long, score double")

    found = materialize(search(asked), "neighbours")
    # queries whose lists hold too few ids (hardly any: see ``wanted``) ask all lists
    done = found.filter(F.col("rank") == k).select(F.col("query_id").alias("vec_id"))
    short = asked.join(done, "vec_id", "left_anti")
    if short.isEmpty():
        return found
    every = short.withColumn("lists", F.sequence(F.lit(0), F.lit(n_lists - 1)))
    return found.join(done.withColumnRenamed("vec_id", "query_id"), "query_id", "left_semi").unionByName(search(materialize(every, "short-queries")))


def _packed(queries, ids, scores) -> pa.Table:
    return pa.table({"query_id": pa.array(queries, pa.int64()), "ids": pa.array(ids, pa.list_(pa.int64())), "scores": pa.array(scores, pa.list_(pa.float64()))})


def _ranked(queries: np.ndarray, ids: np.ndarray, scores: np.ndarray, *more: np.ndarray, k: int) -> tuple[np.ndarray, ...]:
    """Each query's k best ids, best first, ties to the smaller id; an id that was met several times counts once, by its best."""
    columns = (queries, ids, scores, *more)
    order = np.lexsort((-scores, ids, queries))
    queries, ids = queries[order], ids[order]
    new = np.ones(len(queries), bool)
    new[1:] = (queries[1:] != queries[:-1]) | (ids[1:] != ids[:-1])
    columns = [c[order[new]] for c in columns]
    order = np.lexsort((columns[1], -columns[2], columns[0]))
    columns = [c[order] for c in columns]
    keep = np.arange(len(order)) - np.searchsorted(columns[0], columns[0]) < k
    return tuple(c[keep] for c in columns)


def _needed(dealt: DataFrame, fitted, queries: np.ndarray, ids: np.ndarray, k: int, dim: int) -> np.ndarray:
    """For each true neighbour of some ``queries``, by brute force over all vectors: the least ratio of a list that holds it.

    Every task keeps ``k`` rows a query; those of all tasks are merged by query.
    """
    schema = "query int, vec_id long, score double, need double"
    empty = (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0), np.empty(0))

    def packed(held: tuple) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(held[0].astype(np.int32)), pa.array(held[1]), pa.array(held[2]), pa.array(held[3])], names=["query", "vec_id", "score", "need"])

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, ratios = empty, fitted.value.ratios(queries)
        for batch in batches:
            for i in range(0, batch.num_rows, 4096):
                part = batch.slice(i, 4096)
                own, lists = part.column("vec_id").to_numpy(), part.column("lists").to_pylist()
                q, v, s = _best(queries, ids, _matrix(part.column("v"), dim), own, k)
                need = np.array([ratios[a, lists[b]].min() for a, b in zip(q.tolist(), v.tolist(), strict=True)])
                held = _ranked(*(np.concatenate(c) for c in zip(held, (q, own[v], s, need), strict=True)), k=k)
        yield packed(held)

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = empty
        for batch in batches:
            new = [batch.column(c).to_numpy() for c in ("query", "vec_id", "score", "need")]
            held = _ranked(*(np.concatenate(c) for c in zip(held, new, strict=True)), k=k)
        yield packed(held)

    best = dealt.mapInArrow(search, schema).repartition("query").mapInArrow(merge, schema)
    return np.array([r.need for r in best.select("need").collect()])


def op7_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 nearest of all ``embeddings`` for those whose vec_id is divisible by 20."""
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return nearest(vectors, vectors.filter("vec_id % 20 = 0"))
