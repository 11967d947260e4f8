"""What keeps queries whole on larger tables, held against brute force on small ones."""

import random

import pytest
from pyspark.sql import functions as F

from simjoin.operators import baselines, candidates, triangle
from simjoin.operators.spec import JoinSpec


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_windows_of_a_stream_stay_out_of_the_driver(spark, sf):
    from simjoin.queries.operators import QUERIES

    for kind in ("tumbling", "sliding", "session"):
        assert QUERIES[f"op_stream_{kind}"](spark, sf).inputFiles()  # a table in memory has no files


def test_only_a_small_table_is_broadcast(spark, sf, monkeypatch):
    from simjoin.queries.operators import QUERIES

    plan = lambda: QUERIES["op_join_broadcast"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    few, want = plan(), rows(QUERIES["op_join_broadcast"](spark, sf))
    monkeypatch.setattr(candidates, "MOST_BROADCAST", 10)
    many = QUERIES["op_join_broadcast"](spark, sf)
    assert "BroadcastHashJoin" in few and "BroadcastHashJoin" not in many._jdf.queryExecution().executedPlan().toString()
    assert rows(many) == want


def test_a_large_table_is_broadcast_in_parts(spark, sf, monkeypatch):
    from simjoin.queries import operators

    want, seen, real = rows(operators.QUERIES["op_join_sort_merge"](spark, sf)), [], operators._broadcast_parts
    monkeypatch.setattr(operators, "_broadcast_parts", lambda *a: seen.extend(real(*a)) or seen)
    monkeypatch.setattr(candidates, "MOST_BROADCAST", 10)
    monkeypatch.setattr(operators, "ORDERS_AT_ONCE", 600)
    assert rows(operators.QUERIES["op_join_broadcast"](spark, sf)) == want
    plans = [part._jdf.queryExecution().executedPlan().toString() for part in seen]
    assert len(plans) > 1 and all("BroadcastHashJoin" in plan and "hashpartitioning" not in plan for plan in plans)


def test_sets_in_words_are_compared_exactly(spark):
    """Sets whose elements lie within 128 of each other, also where their bits wrap; a wider one among them takes the other way."""
    r, least = random.Random(1), 100
    some = [(i, sorted(r.sample(range(least, least + 128), r.randrange(1, 40)))) for i in range(40)]
    some += [(100 + i, sorted({*s[: len(s) - i % 3], least + i % 128})) for i, s in some]
    for data, held in ((some, True), ([*some, (999, [least, least + 500])], False)):
        items = spark.createDataFrame(data, "id long, item array<int>")
        for num, den in ((1, 4), (4, 5)) if held else ((1, 2),):
            spec = JoinSpec("jaccard", num=num, den=den)
            truth = rows(baselines.brute_force_join(items, spec))
            assert spec.held_in_words(items) == held and truth
            for found in (triangle.triangle_join(items, spec, 3), candidates.universe_block_join(items, num, den, 1, dedup="pairs_first", hot_limit=9), candidates.prefix_join(items, num, den)):
                assert rows(found) == truth
            plan = triangle.triangle_join(items, spec, 3)._jdf.queryExecution().executedPlan().toString()
            assert ("array_intersect" in plan) != held


def test_a_sketched_median_between_distant_values_is_near(spark):
    from simjoin.queries.operators import _percentiles

    loads = spark.createDataFrame([(3, n) for n in (1, 1, 2, 90, 95, 99)] + [(4, 7)], "size int, n long")
    assert rows(_percentiles(loads)) == [(3, 46.0, 97.0, pytest.approx(98.8), True), (4, 7.0, 7.0, 7.0, True)]


def test_block_widths_come_from_a_plan_over_the_parts(spark, sf):
    from simjoin.functions import pieces as P
    from simjoin.queries.costs import QUERIES

    got = QUERIES["block_width_table"](spark, sf)
    assert any("part.parquet" in f for f in got.inputFiles())
    assert rows(got) == sorted((t, u, P.block_width(t, 100, "universe", u), P.block_width(t, 100)) for t in range(50, 100, 5) for u in (spark.read.parquet(f"{sf}/part.parquet").count(), 10677, 26744))


def test_the_prefix_join_moves_no_lists_of_keys(spark, monkeypatch):
    moved, met = [], candidates.met_pairs
    monkeypatch.setattr(candidates, "met_pairs", lambda keyed, *a, **b: moved.append(dict(keyed.dtypes)) or met(keyed, *a, **b))
    r = random.Random(3)
    some = [sorted(r.sample(range(3000), r.randrange(1, 60))) for _ in range(20)]
    items = spark.createDataFrame(list(enumerate([*some, *(s[1:] for s in some if len(s) > 5), *some[:4]])), "id long, item array<int>")
    assert rows(candidates.prefix_join(items, 4, 5)) == rows(baselines.brute_force_join(items, JoinSpec("jaccard", num=4, den=5)))
    assert moved and "outline" in moved[0] and not any(kind.startswith("array") for kind in moved[0].values())


def test_blocks_of_dense_sets_are_merged(spark, monkeypatch):
    """Blocks that would meet more pairs than there are: one key, split into cells, gives each pair once."""
    moved, met = [], candidates.met_pairs
    monkeypatch.setattr(candidates, "met_pairs", lambda keyed, *a, **b: moved.append(keyed.select("key").distinct().count()) or met(keyed, *a, **b))
    r = random.Random(4)
    dense = [(i, sorted(r.sample(range(1, 60), r.randrange(20, 40)))) for i in range(60)]
    sparse = [(i, sorted(r.sample(range(1, 120), 2))) for i in range(60)]
    for data, keys in ((dense, 1), (sparse, None)):
        items = spark.createDataFrame(data, "id long, item array<int>")
        for num, den in ((1, 1000), (2, 5)):
            found = candidates.universe_block_join(items, num, den, 1, dedup="pairs_first", hot_limit=9)
            assert rows(found) == rows(baselines.brute_force_join(items, JoinSpec("jaccard", num=num, den=den)))
            assert (moved.pop() == 1) == (keys == 1)


def test_copies_of_dense_sets_meet_as_one(spark, monkeypatch):
    """Sets that many ids have: what meets are the sets, and each pair of ids comes out once, also within a set and across its parts."""
    moved, met = [], candidates.met_pairs
    monkeypatch.setattr(candidates, "met_pairs", lambda keyed, *a, **b: moved.append(keyed.count()) or met(keyed, *a, **b))
    r = random.Random(9)
    sets = [sorted(r.sample(range(1, 60), r.randrange(20, 40))) for _ in range(12)]
    data = [(n * 37 % 101, sets[n % 12 if n < 60 else 0]) for n in range(101)]  # one set has 46 ids
    items = spark.createDataFrame(data, "id long, item array<int>")
    for copies, num, den in ((256, 1, 1000), (256, 2, 5), (7, 2, 5), (7, 1, 3)):
        monkeypatch.setattr(candidates, "COPIES", copies)
        found = candidates.universe_block_join(items, num, den, 1, dedup="pairs_first", hot_limit=9)
        assert rows(found) == rows(baselines.brute_force_join(items, JoinSpec("jaccard", num=num, den=den)))
        assert moved.pop() <= (12 if copies == 256 else 19)
    some = items.unionByName(items.limit(30)).unionByName(spark.createDataFrame([(5, sets[3]), (5, sets[4]), (0, sets[0])], items.schema))  # rows repeat, and ids with other sets
    several = rows(candidates.universe_block_join(some, 2, 5, 1, dedup="pairs_first", hot_limit=9))
    monkeypatch.setattr(candidates, "COPIES", 1)
    assert several == rows(candidates.universe_block_join(some, 2, 5, 1, dedup="pairs_first", hot_limit=9)) and moved[-1] > 101


@pytest.mark.parametrize("name", ["relation_budget", "relation_jaccard_edit", "op_array_functions", "block_jaccard_events_tight_t30"])
def test_pairs_of_users_are_not_shuffled(spark, sf, name):
    """Nearly every two users are a pair: what is dealt out are their sets, with cells, and never pairs."""
    import __spark_entry__ as entry

    plan = entry.queries()[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
    dealt = [line for line in plan.splitlines() if "Exchange hashpartitioning" in line]
    assert dealt and not any("id_a" in line or "id_1" in line for line in dealt) and "array_intersect" not in plan


def test_wide_blocks_of_sets_in_words_need_no_sets(spark):
    r = random.Random(5)
    items = spark.createDataFrame([(i, sorted(r.sample(range(1, 26), r.randrange(15, 25)))) for i in range(60)], "id long, item array<int>")
    found = candidates.universe_block_join(items, 4, 5, 4, dedup="pairs_first", hot_limit=9)
    truth = rows(baselines.brute_force_join(items, JoinSpec("jaccard", num=4, den=5)))
    assert rows(found) == truth and "array_intersect" not in found._jdf.queryExecution().executedPlan().toString()


def test_sparse_sets_are_counted_in_their_cells(spark):
    """Blocks of one element of sparse sets: no pair is shuffled. Sets without a partner, copies and a set of one element are among them."""
    r = random.Random(6)
    some = [sorted(r.sample(range(1, 4000), r.randrange(1, 30))) for _ in range(50)]
    some += [s[: len(s) - i % 4] or s for i, s in enumerate(some[:30])] + some[:5]
    items = spark.createDataFrame([(900 - i, s) for i, s in enumerate(some)], "id long, item array<bigint>")
    assert candidates.counting_groups(items) > 1
    for num, den in ((8, 100), (1, 2), (1, 1)):
        found = candidates.universe_block_join(items, num, den, 1, dedup="pairs_first")
        plan = found._jdf.queryExecution().executedPlan().toString()
        assert rows(found) == rows(baselines.brute_force_join(items, JoinSpec("jaccard", num=num, den=den)))
        assert "FlatMapGroupsInArrow" in plan and "Exchange hashpartitioning" not in plan
    far = items.withColumn("item", F.transform("item", lambda x: x + (1 << 33)))
    assert rows(candidates.universe_block_join(far, 1, 2, 1, dedup="pairs_first")) == rows(candidates.universe_block_join(items, 1, 2, 1, dedup="pairs_first"))
    twice = items.union(spark.createDataFrame([(900, [5000])], items.schema))
    assert candidates.counting_groups(twice) is None  # an id with two sets


def test_overlaps_do_not_depend_on_stretches():
    import numpy as np

    sets = [[1, 5, 9], [5], [2, 3], [1, 5, 9, 11], [7]]
    flat = (np.cumsum([0, *map(len, sets)]), np.array([x for s in sets for x in s]))
    for most in (1, 3, 100):
        got = [tuple(map(int, t)) for i, j, m in candidates.overlaps_of_sets(flat, flat, True, most) for t in zip(i, j, m)]
        assert sorted(got) == [(0, 1, 1), (0, 3, 3), (1, 3, 1)]


def test_cells_look_up_segments_of_strings(spark, monkeypatch):
    """Cells compare few of their pairs of strings letter by letter and lose none, whichever way they take."""
    from simjoin.operators import strings

    r, compared, real = random.Random(7), [], strings.edits_within
    monkeypatch.setattr(strings, "edits_within", lambda a, b, d: compared.append(len(a)) or real(a, b, d))
    some = ["".join(r.choice("ACGTN") for _ in range(32)) for _ in range(1500)]
    some += [s[:at] + s[at + 1 :] + r.choice("ACGTN") for s in some[:40] for at in (3, 20)]
    found = {(min(x), max(x)) for i, j, _ in strings.near_pairs(some, None, 2) for x in zip(i.tolist(), j.tolist())}
    assert all((n, 1500 + 2 * n + k) in found for n in range(40) for k in (0, 1)) and sum(compared) < len(some) ** 2 / 200
    few = ["", "a", "ab", *("".join(r.choice("abé漢") for _ in range(r.randrange(9))) for _ in range(60))]
    for d in (0, 1, 2, 5):
        want = sorted((i, j, e) for i in range(len(few)) for j in range(i + 1, len(few)) if (e := triangle.bounded_edit(few[i], few[j], d)) >= 0)
        for share, at_a_time in ((0, 1 << 16), (1 << 40, 7), (8, 1 << 16)):  # all pairs only, segments only, either
            monkeypatch.setattr(strings, "SHARE", 1 << 40 if share == 0 else 0 if share == 1 << 40 else share)
            monkeypatch.setattr(strings, "PAIRS", at_a_time)
            assert sorted((min(i, j), max(i, j), e) for a in strings.near_pairs(few, None, d) for i, j, e in zip(*(c.tolist() for c in a))) == want


@pytest.mark.parametrize("kind", ["string", "long"])
def test_the_grid_compares_strings_in_its_cells(spark, kind):
    r = random.Random(8)
    some = [None, "", *("".join(r.choice("abc") for _ in range(r.randrange(9))) for _ in range(60))]
    ids = [n * 7 % 61 if kind == "long" else f"{n * 7 % 61}" for n in range(len(some))]  # an id occurs twice
    items = spark.createDataFrame(list(zip(ids, some)), f"id {kind}, item string")
    found = triangle.triangle_join(items, JoinSpec("edit", d=2), 3)
    assert rows(found) == rows(triangle.triangle_join(items, JoinSpec("edit", d=2), 3, physical="join"))
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan and "HashJoin" not in plan
    with pytest.raises(ValueError):
        triangle.triangle_join(items, JoinSpec("indel", d=2), 3, physical="segments")


def test_workers_give_freed_memory_back():
    """What lies freed below a block in use goes back before and after a task, and a task gives the rows that it gave."""
    import ctypes
    import re
    from pathlib import Path

    from simjoin.llm.common import lean

    if not hasattr(ctypes.CDLL(None), "malloc_trim"):
        pytest.skip("not glibc")
    held = lambda: sum(map(int, re.findall(r"\nPss_Anon:\s+(\d+)", Path("/proc/self/smaps_rollup").read_text()))) / 1024
    blocks = lambda: [b"x" * 100_000 for _ in range(2000)]

    def run(batches):
        some = blocks()
        yield from batches
        left.append(some[-1])
        del some
        seen.append(held())

    left, seen = [], []
    assert list(lean(run)(iter([1, 2]))) == [1, 2]
    assert held() < seen[0] - 100
    some = blocks()
    left.append(some[-1])
    del some
    before = held()
    assert next(lean(lambda _: iter([held()]))(iter([]))) < before - 100


def _copies(seed: int):
    """Groups of near copies, some equal, and sets without a partner."""
    r = random.Random(seed)
    some = [sorted(r.sample(range(1, 3000), r.randrange(3, 60))) for _ in range(25)]
    return [(n * 53 % 1009, sorted({*s[n % 3 :], *([n + 1] if n % 5 == 0 else [])})) for n, s in enumerate(s for s in some for _ in range(r.randrange(1, 9)))]


@pytest.mark.parametrize("kind", ["int", "bigint"])
def test_sets_of_candidates_are_not_shuffled(spark, monkeypatch, kind):
    """Candidates are verified by the sets that their cell reads: no set travels with a pair, and no element is shuffled to be ordered."""
    from simjoin.operators import lookup

    items = spark.createDataFrame(_copies(10), f"id long, item array<{kind}>")
    truth = {t: rows(baselines.brute_force_join(items, JoinSpec("jaccard", num=t, den=100))) for t in (50, 80, 100)}
    assert truth[80] and len(truth[50]) > len(truth[80])
    for held, asked, hot in ((48 << 20, 1 << 21, 2000), (3000, 40, 3), (9000, 200, None)):
        monkeypatch.setattr(candidates, "COUNTED_BYTES", held)
        monkeypatch.setattr(candidates, "MOST_BROADCAST", asked)
        monkeypatch.setattr(lookup, "ASKED", asked)
        for t, want in truth.items():
            found = candidates.prefix_join(items, t, 100, hot_limit=hot)
            plan = found._jdf.queryExecution().executedPlan().toString()
            assert rows(found) == want and "MapInArrow" in plan and "array_intersect" not in plan and "SortMergeJoin" not in plan
    twice = items.union(spark.createDataFrame([(0, [1, 2, 3])], items.schema))  # an id with two sets
    assert set(rows(candidates.prefix_join(twice, 80, 100))) == set(rows(baselines.brute_force_join(twice, JoinSpec("jaccard", num=80, den=100))))


def test_candidates_meet_once_under_like_beginnings(spark, monkeypatch):
    seen, met = [], candidates.met_pairs
    monkeypatch.setattr(candidates, "met_pairs", lambda *a, **b: seen.append(met(*a, **b)) or seen[-1])
    items = spark.createDataFrame([(n, list(range(1, 101))) for n in range(9)], "id long, item array<int>")
    assert len(rows(candidates.prefix_join(items, 4, 5))) == 36 and sum(m.count() for m in seen) == 36


def test_documents_are_sets_without_a_shuffle_of_their_tokens(spark, tmp_path, monkeypatch):
    from simjoin.sources import workloads as W

    texts = [(1, "The quick, quick fox"), (2, "... fox THE"), (2, "a fox of two texts"), (3, None), (4, "?"), (5, ""), (None, "no id"), (None, "fox")]
    want = lambda p: rows(W.sets_from_entries(W.doc_entries(spark, p).join(W.vocabulary(W.doc_entries(spark, p)), "token").select("id", "x")).select(F.coalesce("id", F.lit(-1)), F.concat_ws(",", F.col("item").cast("array<string>"))))
    for name, some in (("all", texts), ("once", [t for t in texts if t[0] in (1, 3, 4, 5)])):
        spark.createDataFrame(some, "doc_id long, text string").write.parquet(f"{tmp_path}/{name}/documents.parquet")
        for clash in (False, True):  # a first seed that gives two tokens one hash
            real = W.token_hash
            monkeypatch.setattr(W, "token_hash", lambda t, seed: F.length(t).cast("long") if clash and seed == 0 else real(t, seed))
            found = W.doc_sets(spark, f"{tmp_path}/{name}")
            monkeypatch.setattr(W, "token_hash", real)
            assert ("hashpartitioning" in found._jdf.queryExecution().executedPlan().toString()) == (name == "all")
            assert rows(found.select(F.coalesce("id", F.lit(-1)), F.concat_ws(",", F.col("item").cast("array<string>")))) == want(f"{tmp_path}/{name}")
