import gzip
import hashlib
import io
import zlib

import numpy as np
import pytest

from simjoin.llm import neighbours as nn
from simjoin.llm import warc


def test_normaliser_round_trip():
    records = [warc.record_bytes(i, f"http://x/{i}\r\nbad", b"p" * n, "d") for i, n in enumerate((0, 10, 3 << 20, 7))] + [warc.record_bytes(None, None, b"same", "e", refers_to=3)]
    for whole in (gzip.compress(b"".join(records)), b"".join(gzip.compress(r) for r in records), gzip.compress(b"\r\n" + b"".join(records))):
        out = io.BytesIO()
        index = list(warc.normalise(io.BytesIO(whole), out))
        assert [zlib.decompress(out.getvalue()[at : at + n], warc.GZIP) for at, n, _, _ in index] == records
        assert [kind for _, _, kind, _ in index] == ["response"] * 4 + ["revisit"]
        assert sum(n for _, n, _, _ in index) == len(out.getvalue())
    assert list(warc.normalise(io.BytesIO(b""), io.BytesIO())) == []
    for cut in (len(records[0]) + 40, len(records[0]) + len(records[1]) - 2):
        with pytest.raises(EOFError):
            list(warc.normalise(io.BytesIO(gzip.compress(b"".join(records)[:cut])), io.BytesIO()))


def test_pages_through_archives(spark, tmp_path):
    big, other = "x" * 1500, "é" * 600
    pages = [(1, big), (2, big), (3, None), (4, ""), (5, "small"), (6, "small"), (7, other), (9, other), (8, big), (9, other), (None, big), (10, "y" * 3_000_000)]
    frame = spark.createDataFrame([(i, "http://h/" + str(i), h, "clash") for i, h in pages], "page_id long, url string, html string, payload_digest string")
    blocks = warc.write_archives(warc.mark_revisits(frame.repartition(3)), f"file://{tmp_path}/w", block=2)
    blocks.write.parquet(str(tmp_path / "blocks"))
    got = warc.read_archives(spark.read.parquet(str(tmp_path / "blocks"))).collect()
    stored = {big: 8, other: 9}
    want = []
    for i, h in pages:
        data = (h or "").encode()
        to = stored.get(h) if stored.get(h) != i else None
        want.append((i, len(data), hashlib.sha1(data).hexdigest(), "revisit" if to else "response", to))
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str)
    assert warc.read_archives(warc.write_archives(warc.mark_revisits(frame.limit(0)), f"file://{tmp_path}/e")).count() == 0


def test_neighbours_have_exact_scores_and_high_recall(spark):
    rng = np.random.default_rng(1)
    x = np.concatenate([rng.normal(size=(1500, 16)), rng.normal(size=(500, 16)) * 0.05 + 1.0, np.ones((300, 16))]).astype(np.float32).astype(np.float64)
    bad = [(9000, None), (9001, [0.0] * 16), (9002, [1.0] * 15 + [None]), (9003, [float("nan")] * 16), (9004, [float("inf")] + [0.0] * 15), (9005, [1.0] * 3), (None, [1.0] * 16)]
    frame = spark.createDataFrame([(i, v.tolist(), 1) for i, v in enumerate(x)] + [(i, v, 1) for i, v in bad], "vec_id long, embedding array<double>, rank int")
    got = nn.nearest(frame, frame.filter("vec_id % 20 = 0"), 20).collect()
    assert len(got) == 115 * 20 and len({r.query_id for r in got}) == 115
    found = {}
    for r in got:
        found.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    right = 0
    for q, rows in found.items():
        rows.sort()
        score = np.zeros(len(x))
        for j in range(16):
            score += x[:, j] * x[q, j]
        assert [n for n, _, _ in rows] == list(range(1, 21)) and all(s == score[v] and v != q for _, v, s in rows)
        assert [(-s, v) for _, v, s in rows] == sorted((-s, v) for _, v, s in rows)
        score[q] = -np.inf
        right += len({v for _, v, _ in rows} & set(np.lexsort((np.arange(len(x)), -score))[:20].tolist()))
    assert right / len(got) >= 0.9
    few = frame.filter("vec_id < 5")
    assert nn.nearest(few, few, 20).count() == 20
    assert nn.nearest(frame.limit(0), frame, 20).count() == 0


def test_an_id_counts_once_however_often_it_occurs(spark):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(40, 4))
    rows = [(i, v.tolist()) for i, v in enumerate(x) for _ in range(3)] + [(5, (x[5] * 2).tolist())] + [(7, x[7].tolist())] * 500
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {}
    for r in nn.nearest(frame.repartition(7), frame.filter("vec_id % 20 = 0"), 20).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    assert sorted(got) == [0, 20]
    for q, found in got.items():
        score = np.zeros(40)
        for j in range(4):
            score += x[:, j] * x[q, j]
        score[5] = max(score[5], 2 * score[5])
        score[q] = -np.inf
        want = np.lexsort((np.arange(40), -score))[:20]
        assert [v for _, v, _ in sorted(found)] == want.tolist() and [s for _, _, s in sorted(found)] == pytest.approx(score[want].tolist(), rel=1e-15)
    columns = nn._ranked(np.array([1, 1, 1]), np.array([5, 6, 5]), np.array([0.9, 0.8, 0.7]), k=3)
    assert columns[1].tolist() == [5, 6]


def test_the_query_over_embeddings_reaches_its_recall(spark, sf):
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").select("vec_id", "embedding").collect()
    ids, x = np.array([r.vec_id for r in rows]), np.array([r.embedding for r in rows], dtype=np.float64)
    got, right = nn.op7_neighbours(spark, sf).collect(), 0
    asked = ids[ids % 20 == 0]
    assert len(got) == len(asked) * min(20, len(ids) - 1)
    for q in asked.tolist():
        score = x @ x[ids == q][0]
        score[ids == q] = -np.inf
        right += len({r.vec_id for r in got if r.query_id == q} & set(ids[np.lexsort((ids, -score))[:20]].tolist()))
    assert right / len(got) >= 0.9


def test_graph_search_reaches_the_nearest_lists():
    rng = np.random.default_rng(2)
    graph = nn.CentroidGraph(rng.normal(size=(300, 8)))
    x = rng.normal(size=(50, 8))
    truth = nn._sq(x, graph.centroids).argmin(axis=1)
    assert (graph.search(x, 12).argmin(axis=1) == truth).mean() > 0.95
