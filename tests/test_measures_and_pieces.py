"""Worked examples and closed forms."""

import random

import pytest
from pyspark.sql import functions as F

from simjoin.functions import measures as M
from simjoin.functions import pieces as P
from simjoin.operators.triangle import bounded_edit, bounded_indel, choose_k, grid_cells


def one(spark, expr, **values):
    return spark.range(1).select(*[F.lit(v).alias(k) for k, v in values.items()]).select(expr).first()[0]


@pytest.mark.parametrize("a,b,edit,indel", [("adventurer", "misadventure", 4, 4), ("", "", 0, 0), ("", "ab", 2, 2), ("ab", "ba", 2, 2), ("kitten", "sitting", 3, 5), ("é", "e", 1, 2)])
def test_string_distances(spark, a, b, edit, indel):
    assert one(spark, M.edit_distance("a", "b"), a=a, b=b) == edit
    assert one(spark, M.edit_within("a", "b", edit), a=a, b=b) == edit
    assert one(spark, M.indel_distance_text("a", "b"), a=a, b=b) == indel
    assert bounded_edit(a, b, edit) == edit
    if edit:
        assert one(spark, M.edit_within("a", "b", edit - 1), a=a, b=b) == -1
        assert bounded_edit(a, b, edit - 1) == -1


def test_fixed_pieces_of_the_shifted_words_share_none(spark):
    row = spark.createDataFrame([("adventurer", "misadventure")], "a string, b string").select(P.loose_chunks("a", 2).alias("x"), P.loose_chunks("b", 2).alias("y")).first()
    first, second = ({p.piece for p in c} for c in (row.x, row.y))
    assert len(row.y) == 6 and not first & second


@pytest.mark.parametrize("d,sizes,count", list(zip(range(1, 9), [(15, 16), (10, 10), (7, 8), (5, 6), (4, 5), (3, 4), (3, 4), (2, 3)], [35, 23, 51, 55, 57, 59, 59, 61], strict=True)))
def test_windows_of_32_characters(spark, d, sizes, count):
    assert P.window_profile(32, d) == (*sizes, count)
    text = "".join(chr(33 + i) for i in range(32))
    assert len(one(spark, P.edit_windows("a", d), a=text)) == count


def test_windows_of_size_0_are_one_empty_key(spark):
    for text, d in (("ab", 2), ("", 1), ("a", 3)):
        assert (0, "") in [tuple(w) for w in one(spark, P.edit_windows("a", d), a=text)]


def test_blocks_of_the_worked_example(spark):
    row = spark.createDataFrame([([1, 3, 5, 6, 10, 22, 54, 55, 56, 57, 92],), ([],)], "s array<int>").select(P.universe_blocks("s", 5).alias("b")).collect()
    assert [(b.block, b.members) for b in row[0].b] == [(1, [1, 3, 5]), (2, [6, 10]), (5, [22]), (11, [54, 55]), (12, [56, 57]), (19, [92])]
    assert row[1].b == []


def test_both_block_forms_agree(spark):
    rows = [(i, sorted({(i * k * 7) % 50 + 1 for k in range(1, 9)})) for i in range(20)]
    items = spark.createDataFrame(rows, "id long, s array<int>")
    short = items.select("id", F.explode(P.universe_blocks("s", 4)).alias("b")).select("id", "b.block", "b.members")
    long = P.universe_blocks_long(items.select("id", F.explode("s").alias("x")), 4)
    assert short.exceptAll(long.select(*short.columns)).count() == 0 == long.select(*short.columns).exceptAll(short).count()


def test_block_widths():
    thresholds = range(50, 100, 5)
    assert [P.block_width(t, 100, "universe", 10677) for t in thresholds] == [1, 1, 1, 2, 2, 3, 4, 6, 9, 19]
    assert [P.block_width(t, 100) for t in thresholds] == [1, 2, 2, 2, 3, 3, 4, 6, 9, 19]
    with pytest.raises(ValueError):
        P.block_width(1, 3, "universe", 100)
    assert P.block_width(1, 4) == 1


def test_relations_of_sizes_overlap_and_edits(spark):
    for x, y, m in ((3, 4, 2), (10, 10, 9), (1, 5, 1)):
        e = x + y - 2 * m
        assert one(spark, M.jaccard_from_edits("x", "y", "e"), x=x, y=y, e=e) == pytest.approx(m / (x + y - m))
        assert one(spark, M.overlap_from_edits("x", "y", "e"), x=x, y=y, e=e) == m
        for num, den in ((1, 2), (4, 5), (19, 20)):
            alike = m * den >= num * (x + y - m)
            assert one(spark, M.jaccard_at_least("m", "x", "y", num, den), m=m, x=x, y=y) == alike
            assert (e <= one(spark, M.edit_budget("x", "y", num, den), x=x, y=y)) == alike
            assert (m >= one(spark, M.min_overlap("x", "y", num, den), x=x, y=y)) == alike
    assert bounded_indel([1, 2, 3], [2, 3, 4, 5], 3) == 3 and bounded_indel([1, 2, 3], [2, 3, 4, 5], 2) == -1


def test_hamming_and_substitutions(spark):
    assert one(spark, M.hamming_text("a", "b"), a="karolin", b="kathrin") == 3
    assert one(spark, M.substitution_distance("a", "b"), a="abc", b="ab") is None
    assert one(spark, M.hamming_bits("a", "b"), a=5, b=6) == 2


def test_grid():
    assert [len(grid_cells(k)) for k in range(1, 7)] == [1, 3, 6, 10, 15, 21]
    assert choose_k(0, 10, 1000) == 1 and choose_k(10**6, 100, 10**7, 132) == 20 and choose_k(10, 1, 10**6, 132) == 15
    assert len(P.ball_masks(64, 1)) == 65 and len(P.ball_masks(64, 2)) == 2081


def test_outlines_never_differ_by_more_than_edits_can_make(spark):
    r = random.Random(11)
    texts = ["", "a", "aaaaaaaaaaaa", "\U0001f600a", "\U0001f600", "é", "z" * 300] + ["".join(r.choices("abcxyzé\U0001f600 ", k=r.randrange(12))) for _ in range(60)]
    df = spark.createDataFrame(list(enumerate(texts)), "id long, item string").withColumn("o", M.letter_outline("item"))
    bits = F.bit_count(F.col("a.o").bitwiseXOR(F.col("b.o")))
    pairs = df.alias("a").crossJoin(df.alias("b")).select(bits.alias("bits"), M.edit_distance("a.item", "b.item").alias("edit"), M.indel_distance_text("a.item", "b.item").alias("indel"))
    assert pairs.filter("bits > 2 * edit OR bits > indel OR bits IS NULL").count() == 0
    assert pairs.filter("bits > 2").count() > 0
    assert [x.o & (2**64 - 1) for x in df.filter("id < 3").orderBy("id").collect()] == [0, 0x0100, 0xFF00]
    assert spark.createDataFrame([(None,)], "item string").select(M.letter_outline("item").alias("o")).first().o is None
