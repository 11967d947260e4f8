"""Every method gives what brute force gives."""

import random
from itertools import combinations, product

import numpy as np
import pytest
from pyspark.sql import functions as F

from simjoin.operators import apps, baselines, candidates, triangle
from simjoin.operators.components import connected_components
from simjoin.operators.spec import JoinSpec, validate_items
from simjoin.plans import costs, planner


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def strings(spark):
    texts = ["".join(t) for n in range(6) for t in product("ab", repeat=n)] + ["abcabc", "abcabd", "bcabca", None, "abcabc"]
    return spark.createDataFrame(list(enumerate(texts)), "id long, item string").cache()


@pytest.fixture(scope="module")
def some_sets(spark):
    sets = [sorted(c) for n in range(7) for c in combinations(range(1, 7), n)] + [None, [1, 2], [3, 9, 27]]
    return spark.createDataFrame(list(enumerate(sets)), "id long, item array<int>").cache()


@pytest.mark.parametrize("d", [0, 3])
def test_edit_joins_are_complete(strings, d):
    spec = JoinSpec("edit", d=d)
    truth = rows(baselines.brute_force_join(strings, spec))
    assert truth
    for found in (
        triangle.triangle_join(strings, spec, 1), triangle.triangle_join(strings, spec, 4, rule="mod"), triangle.triangle_join(strings, spec, 3, physical="cogroup"),
        candidates.window_split_join(strings, d), candidates.window_split_join(strings, d, dedup="verify_first", hot_limit=7), candidates.window_split_join(strings, d, dedup="pairs_first"),
        candidates.window_split_join(strings, d, payload="id", hot_limit=5), candidates.length_banded_window_join(strings, d),
    ):
        assert rows(found) == truth


def test_window_join_for_insertions_and_deletions(strings):
    spec = JoinSpec("indel", d=2)
    assert rows(candidates.window_split_join(strings, 2, measure="indel")) == rows(baselines.brute_force_join(strings, spec))


@pytest.mark.parametrize("num,den", [(1, 4), (1, 2), (3, 5), (4, 5), (1, 1)])
def test_set_joins_are_complete(some_sets, num, den):
    spec = JoinSpec("jaccard", num=num, den=den)
    truth = rows(baselines.brute_force_join(some_sets, spec))
    found = [triangle.triangle_join(some_sets, spec, 3), triangle.triangle_join(some_sets, spec, 2, physical="cogroup"), candidates.universe_block_join(some_sets, num, den, hot_limit=10), candidates.prefix_join(some_sets, num, den), candidates.sequence_window_join(some_sets, num, den)]
    if 3 * num > den:
        found += [candidates.universe_block_join(some_sets, num, den, "universe", 27, dedup="pairs_first"), candidates.universe_block_join(some_sets, num, den, "max_size")]
    for f in found:
        assert rows(f) == truth


def test_a_block_too_wide_misses_pairs(spark):
    two = spark.createDataFrame([(1, [1, 2]), (2, [2])], "id long, item array<int>")
    assert candidates.universe_block_join(two, 1, 2, 1).count() == 1
    assert candidates.universe_block_join(two, 1, 2, 2).count() == 0


def test_bit_and_substitution_joins(spark):
    r = random.Random(5)
    words = [r.getrandbits(63) for _ in range(12)]
    near = [w ^ (1 << r.randrange(63)) ^ (1 << r.randrange(63)) for w in words]
    bits = spark.createDataFrame(list(enumerate(words + near)), "id long, item long")
    truth = rows(baselines.brute_force_join(bits, JoinSpec("hamming", d=2)))
    assert len(truth) == 12
    for found in (triangle.triangle_join(bits, JoinSpec("hamming", d=2), 3), candidates.fixed_chunk_join(bits, 2, "hamming"), baselines.ball_join(bits, 2), baselines.ball_join(bits, 2, mode="half")):
        assert rows(found) == truth
    with pytest.raises(ValueError):
        baselines.ball_join(bits, 4)
    texts = spark.createDataFrame([(i, "".join(t)) for i, t in enumerate(product("ab", repeat=4))] + [(99, "a"), (98, "b"), (97, "")], "id long, item string")
    for d in (1, 2):
        spec = JoinSpec("substitution", d=d)
        assert rows(candidates.fixed_chunk_join(texts, d)) == rows(baselines.brute_force_join(texts, spec)) == rows(triangle.triangle_join(texts, spec, 3, physical="cogroup"))


def test_two_inputs(spark, strings):
    right = spark.createDataFrame([(1, "abcabc"), (2, "zz"), (3, "")], "id long, item string")
    spec = JoinSpec("edit", d=1)
    left = [(r.id, r.item) for r in strings.collect() if r.item is not None]
    truth = sorted((i, j, triangle.bounded_edit(a, b, 1)) for i, a in left for j, b in [(1, "abcabc"), (2, "zz"), (3, "")] if triangle.bounded_edit(a, b, 1) >= 0)
    assert rows(triangle.grid_join(strings, right, spec, 2, 3)) == truth == rows(candidates.piece_join_two(strings, right, spec, lambda c: candidates.P.edit_windows(c, 1)))


def test_empty_and_single_inputs(spark):
    spec = JoinSpec("edit", d=1)
    for data in ([], [(1, "a")], [(1, None)]):
        df = spark.createDataFrame(data, "id long, item string")
        assert triangle.triangle_join(df, spec, 8).count() == candidates.window_split_join(df, 1).count() == 0
    with pytest.raises(TypeError):
        validate_items(spark.createDataFrame([(1, 2)], "id long, item long"), spec)
    for wrong in ({"measure": "cosine", "d": 1}, {"measure": "edit"}, {"measure": "jaccard", "num": 2, "den": 1}):
        with pytest.raises(ValueError):
            JoinSpec(**wrong)


def test_the_grid_copies_each_item_k_times_and_never_nests_loops(spark, strings):
    for k in (1, 3, 5):
        assert costs.triangle_communication(strings.filter("item is not null"), k).first().copies == k
    plan = triangle.triangle_join(strings, JoinSpec("edit", d=1), 4)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan


def test_measures_of_cost(spark, strings):
    spec = JoinSpec("edit", d=1)
    cut = lambda c: candidates.P.edit_windows(c, 1)
    load = costs.group_load(candidates.keyed_items(strings, spec, cut)).first()
    counts = costs.candidate_counts(strings, spec, cut).first()
    assert load.compared >= counts.met >= counts.candidates >= counts.results == baselines.brute_force_join(strings, spec).count()
    assert costs.cell_load(strings, 3).count() == 6
    table = spark.createDataFrame([("w", "a", 1, 5), ("w", "b", 2, 6), ("w", "c", 3, 1)], "workload string, method string, records long, compared long")
    assert {r.method for r in costs.skyline(table).collect()} == {"a", "c"}
    some = baselines.brute_force_join(strings, spec)
    recall = costs.recall_precision(some.limit(3), some).first()
    assert recall.precision == 1 and recall.recall < 1
    run = costs.measure_run("windows", "tiny", "d1", candidates.window_split_join(strings, 1))
    assert run.records > 0 and run.bytes > 0 and run.total_s > 0 and run.reduce_s >= 0 and costs.as_frame(spark, [run]).count() == 1
    counts = rows(costs.pairs_by_threshold(triangle.triangle_join(strings, JoinSpec("edit", d=3)), range(1, 4)))
    assert counts == [(d, baselines.brute_force_join(strings, JoinSpec("edit", d=d)).count()) for d in (1, 2, 3)]


def test_the_planner_picks_what_compares_less(spark, strings):
    many = spark.range(300).select("id", F.sha2(F.col("id").cast("string"), 256).alias("item"))
    assert planner.choose_method(many, JoinSpec("edit", d=1)).method == "pieces"
    assert planner.choose_method(strings, JoinSpec("edit", d=4)).method == "triangle"
    assert rows(planner.similarity_join(strings, JoinSpec("edit", d=2))) == rows(baselines.brute_force_join(strings, JoinSpec("edit", d=2)))


def test_components_and_uses(spark):
    pairs = spark.createDataFrame([(5, 4), (4, 3), (3, 9), (9, 10), (20, 21), (7, 7), (None, 1)], "id_a long, id_b long")
    assert rows(connected_components(pairs)) == [(3, 3), (4, 3), (5, 3), (9, 3), (10, 3), (20, 20), (21, 20)]
    ids = spark.createDataFrame([(3,), (5,), (20,), (99,)], "id long")
    groups = apps.entity_groups(pairs, ids)
    assert rows(groups) == [(3, 3), (5, 3), (20, 20), (99, 99)]
    assert rows(apps.keep_representatives(groups)) == [(3,), (20,), (99,)]
    assert connected_components(pairs.limit(0)).count() == 0
    chain = spark.range(60).select(F.col("id").alias("id_a"), (F.col("id") + 1).alias("id_b"))
    assert connected_components(chain).filter("component = 0").count() == 61


def test_edit_distances_in_step():
    r = random.Random(1)
    word = lambda n: "".join(r.choice("abc") for _ in range(n))
    a, b = [word(r.randrange(0, 70)) for _ in range(25)] + ["", "x" * 64, "x" * 65], [word(r.randrange(0, 70)) for _ in range(25)] + ["", "x" * 64]
    i, j = (x.ravel() for x in np.meshgrid(np.arange(len(a)), np.arange(len(b)), indexing="ij"))
    got = triangle.edits_of_pairs(a, b, i, j)
    assert got.tolist() == [triangle.bounded_edit(a[x], b[y], 200) for x, y in zip(i.tolist(), j.tolist(), strict=True)]
    sets = [sorted(r.sample(range(40), r.randrange(0, 12))) for _ in range(30)]
    assert triangle.overlaps(sets, sets[:9], slab=7).tolist() == [[len({*x} & {*y}) for y in sets[:9]] for x in sets]


@pytest.mark.parametrize("physical", ["join", "cogroup"])
def test_other_measures_on_the_grid(spark, strings, some_sets, physical):
    bits = spark.createDataFrame([(i, (i * 2654435761) % 2**20) for i in range(60)], "id long, item long")
    for items, spec in ((some_sets, JoinSpec("jaccard", num=1, den=2)), (bits, JoinSpec("hamming", d=6)), (strings, JoinSpec("substitution", d=1))):
        assert rows(triangle.triangle_join(items, spec, 3, physical=physical)) == rows(baselines.brute_force_join(items, spec))


def test_hot_keys_of_either_side_and_equal_items(spark):
    r = random.Random(2)
    left = spark.createDataFrame([(i, r.choice(["aaaa", "aaab", "bbbb", "abab"])) for i in range(60)] + [(99, None)], "id long, item string")
    right = spark.createDataFrame([(1000 + i, r.choice(["aaaa", "abbb", "bbbb"])) for i in range(50)], "id long, item string")
    spec, cut = JoinSpec("edit", d=1), lambda c: candidates.P.edit_windows(c, 1)
    truth = rows(left.alias("l").join(right.alias("r"), F.levenshtein("l.item", "r.item") <= 1).select(F.col("l.id").alias("id_a"), F.col("r.id").alias("id_b"), F.levenshtein("l.item", "r.item").cast("long").alias("edits")))
    assert rows(candidates.piece_join_two(left, right, spec, cut, hot_limit=7)) == truth == rows(candidates.piece_join_two(left, right, spec, cut)) == rows(triangle.grid_join(left, right, spec))
    same = rows(baselines.exact_join(left))
    want = left.filter("item is not null").collect()
    assert same == sorted((min(x.id, y.id), max(x.id, y.id)) for x, y in combinations(want, 2) if x.item == y.item)
    classes = {x.id: (x.class_id, x.links) for x in baselines.exact_classes(left).collect()}
    assert classes == {x.id: (min(y.id for y in want if y.item == x.item), sum(y.item == x.item for y in want) - 1) for x in want}
    assert baselines.exact_classes(left.limit(0)).count() == 0 == baselines.exact_join(left.limit(0)).count()


def test_minhash_is_right_and_finds_most(spark, some_sets):
    spec = JoinSpec("jaccard", num=4, den=5)
    truth, found = rows(baselines.brute_force_join(some_sets, spec)), rows(baselines.minhash_join(some_sets, 4, 5))
    assert set(found) <= set(truth) and len(found) >= 0.95 * len(truth) > 0


def test_a_cell_takes_what_its_budget_allows(spark):
    items = spark.range(1000).select("id", F.lpad(F.col("id").cast("string"), 100, "x").alias("item"))
    assert triangle.fitting_k(items, cell_bytes=10_000) == 24 and triangle.fitting_k(items.limit(0)) == triangle.choose_k(0, 16, 1, 4 * items.sparkSession.sparkContext.defaultParallelism)


def test_a_piece_index_in_state_expires_and_counts_late_items(spark, tmp_path):
    from simjoin.streaming import joins as stream

    rows_ = [[("a", "hello", 0), ("b", "hallo", 30), ("z", "other", 40)], [("c", "hello", 3000)], [("d", "hullo", 3010), ("e", "hello", 1)]]
    for n, part in enumerate(rows_):
        frame = spark.createDataFrame(part, "id string, item string, at long").select("id", "item", F.timestamp_seconds(F.col("at") + 1_700_000_000).alias("ts"))
        frame.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    arriving = spark.readStream.schema("id string, item string, ts timestamp").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in")).withWatermark("ts", "10 minutes")
    got = rows(stream.run_available(stream.incremental_piece_join(arriving, 1), "expiring"))
    pairs = {(a, b) for a, b, _, late in got if not late}
    assert ("a", "b") in pairs and ("c", "d") in pairs and not any("c" in p and "a" in p for p in pairs)  # a is fifty minutes older than c
    assert sum(late for *_, late in got) in (0, 1) and all(a == "e" for a, _, _, late in got if late)
