import hashlib
import os
import random
import struct
import zlib

import pandas as pd
import pytest


def test_names_and_stages():
    import __spark_entry__ as entry
    import corpus_pipeline

    names = entry.queries()
    assert all(sum(n.startswith(f"op{i}_") for n in names) == 1 for i in range(1, 11)) and "pipeline" in names
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "quality", "simhash", "decontamination", "sentencepiece"]


def test_decontamination_equals_sql(spark, sf):
    duckdb = pytest.importorskip("duckdb")
    import __spark_entry__ as entry

    con = duckdb.connect()
    for file in os.listdir(sf):
        con.execute(f"CREATE VIEW {file.removesuffix('.parquet')} AS SELECT * FROM read_parquet('{sf}/{file}')")
    got = entry.queries()["op2_decontamination"](spark, sf).toPandas().sort_values("doc_id").reset_index(drop=True)
    want = con.execute(entry.oracle_sql()["op2_decontamination"]).df().sort_values("doc_id").reset_index(drop=True)
    pd.testing.assert_frame_equal(got[sorted(got.columns)], want[sorted(want.columns)], check_dtype=False)


def test_pipeline_stages_keep_what_they_should(spark, sf):
    import corpus_pipeline
    from simjoin.llm.common import materialize

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet").toPandas().set_index("doc_id")
    columns, left = docs.columns, [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf), name)
        assert docs.columns == columns
        left.append(docs.count())
    assert left == sorted(left, reverse=True)
    kept = {r.doc_id for r in docs.select("doc_id").collect()}
    known = [i for i in kept if i in labels.index]
    assert sum(labels.loc[i, "toxic"] == 1 for i in known) <= 0.1 * len(known)
    coded = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert coded.columns == ["doc_id", "n_tokens", "ids", "decoded", "ids_sha256", "decoded_sha256"]
    rows = coded.collect()
    assert len(rows) == left[-1] and all(r.n_tokens == len(r.ids) and r.decoded_sha256 == hashlib.sha256(r.decoded.encode()).hexdigest() for r in rows)
    assert corpus_pipeline.run(spark, sf).count() == left[-1]


def test_held_out_folds_and_accuracy(spark, sf):
    """On the labelled documents of sf0.01, the fold that is not learned from."""
    from simjoin.llm.quality import op5_quality
    from simjoin.llm.toxicity import op6_toxicity

    larger = sf.replace("sf0.001", "sf0.01")
    labels = spark.read.parquet(f"{larger}/labels.parquet").toPandas().dropna(subset=["doc_id"]).set_index("doc_id")
    for query, label, modulus, fold, threshold, least in ((op5_quality, "quality", 3, 1, 0.5, 0.97), (op6_toxicity, "toxic", 4, 2, 0.3, 0.9)):
        rows = query(spark, larger).collect()
        assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % modulus == fold) and r.predicted == int(r.score >= threshold) and 0 <= r.score <= 1 for r in rows)
        known = [(r.predicted, labels.loc[r.doc_id, label]) for r in rows if r.held_out and r.doc_id in labels.index]
        assert len(known) > 50 and sum(p == y for p, y in known) >= least * len(known)


def test_thin_queries_equal_brute_force(spark, sf):
    """Every query's own output on a whole table: fingerprints and components, sizes and checksums, ids and decoded texts, notices."""
    from simjoin import _tokenizer_assets
    import sentencepiece
    import __spark_entry__ as entry
    from test_text_operators import brute_fingerprint

    queries = entry.queries()
    docs = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    prints = {i: brute_fingerprint(t) for i, t in docs.items()}
    up = {i: i for i in docs}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    ids = sorted(docs)
    for n, a in enumerate(ids):
        for b in ids[:n]:
            if (prints[a] ^ prints[b]).bit_count() <= 4:
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
    got = queries["op4_simhash"](spark, sf).collect()
    assert sorted((r.doc_id, r.fingerprint, r.component_id) for r in got) == [(i, f"{prints[i]:016x}", root(i)) for i in ids]
    shards = queries["op8_sharding"](spark, sf).collect()
    assert all(r["size"] == len(docs[r.doc_id].encode()) + 8 and r.text_crc32 == zlib.crc32(docs[r.doc_id].encode()) and r.law == "rows" and r.grown_shard is None for r in shards)
    by = {}
    for r in shards:
        by.setdefault(r.shard, []).append(r.slot)
    assert len(shards) == len(docs) and sorted(by) == list(range(24)) and all(sorted(x) == list(range(len(x))) for x in by.values()) and max(map(len, by.values())) - min(map(len, by.values())) <= 1
    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    for r in queries["op3_sentencepiece"](spark, sf).collect():
        own = sp.encode(docs[r.doc_id], add_bos=True, add_eos=True)
        assert (r.n_tokens, r.ids_sha256) == (len(own), hashlib.sha256(struct.pack(f"<{len(own)}I", *own)).hexdigest())
        assert r.decoded_sha256 == hashlib.sha256(sp.decode(own).encode()).hexdigest()
    scored = queries["op9_language_model"](spark, sf).collect()
    assert len(scored) == len(docs) and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 7 == 2) and r.n_tokens == len(docs[r.doc_id].encode().split()) + 1 for r in scored)
    licences = queries["op1_licences"](spark, sf).collect()
    assert len(licences) == len(docs) and any(r.own_licence for r in licences) and all((r.licence is None) == (r.licence_from is None) for r in licences)


def test_recall_of_the_pipelines_near_duplicates(spark):
    """Pairs just above a similarity of 0.8, each far from all others: nearly all must be found."""
    from simjoin.llm import simhash

    r = random.Random(11)
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(8))
    rows, similar = [], 0
    for k in range(400):
        words = [word() for _ in range(204)]
        near = list(words)
        for at in (20, 60, 100, 140):  # four words of 200 shingles: 20 shingles of either are not in the other
            near[at] = word()
        shingles = [{tuple(x[i : i + 5]) for i in range(len(x) - 4)} for x in (words, near)]
        similar += len(shingles[0] & shingles[1]) / len(shingles[0] | shingles[1]) >= 0.8
        rows += [(2 * k, " ".join(words)), (2 * k + 1, " ".join(near))]
    kept = {x.doc_id for x in simhash.keep_one_of_each(spark.createDataFrame(rows, "doc_id long, text string").repartition(4)).collect()}
    assert similar == 400 and all(2 * k in kept for k in range(400)) and len(kept) <= 400 + 12


def test_revisits_equal_sql(spark, sf, tmp_path):
    duckdb = pytest.importorskip("duckdb")
    import __spark_entry__ as entry
    from pyspark.sql import functions as F

    pages = spark.read.parquet(f"{sf}/pages.parquet")
    copies = pages.filter("page_id % 3 = 0").withColumn("page_id", F.col("page_id") + 1000).union(pages.filter("page_id % 9 = 0").withColumn("page_id", -F.col("page_id") - 1))
    pages.union(copies).coalesce(1).write.parquet(str(tmp_path / "pages.parquet"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW pages AS SELECT * FROM read_parquet('{tmp_path}/pages.parquet/*.parquet')")
    got = entry.queries()["op10_warc"](spark, str(tmp_path)).toPandas().sort_values("page_id").reset_index(drop=True)
    want = con.execute(entry.oracle_sql()["op10_warc"]).df().sort_values("page_id").reset_index(drop=True)
    pd.testing.assert_frame_equal(got[sorted(got.columns)], want[sorted(want.columns)], check_dtype=False)
    assert (got.record_type == "revisit").any()


def test_stages_keep_columns_of_any_name(spark, sf):
    import corpus_pipeline
    from pyspark.sql import functions as F

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    clashing = docs.withColumns({"score": F.col("doc_id") * 0.5, "n_words": F.lit(77), "hit_items": F.lit("x"), "hit_ranges": F.lit(1.5), "fp": F.lit("f"), "h": F.lit(2), "digest": F.lit(3), "component": F.lit("c")})
    for name, stage in corpus_pipeline.STAGES[:-1]:
        kept = stage(spark, clashing, sf)
        assert kept.columns == clashing.columns, name
        assert kept.filter("score <> doc_id * 0.5").count() == 0
        assert {tuple(r) for r in kept.select("n_words", "hit_items", "hit_ranges", "fp", "h", "digest", "component").distinct().collect()} == {(77, "x", 1.5, "f", 2, 3, "c")}
        assert stage(spark, clashing.limit(0), sf).count() == 0
