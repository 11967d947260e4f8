"""Queries of cost and accuracy measures, with the SQL that counts the same."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import measures as M
from ..functions import pieces as P
from ..operators import baselines, candidates, triangle
from ..operators.components import written
from ..operators.spec import JoinSpec
from ..plans import costs
from ..sources import workloads as W
from ..sources.tables import load_table, sets_from_entries
from . import recipes as R
from .joins import ITEM_SQL, ITEMS, MINHASH_SQL, edit, sets

QUERIES: dict = {}
SQL: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def windows_of(d: int):
    return lambda c: P.edit_windows(c, d)


# communication: the grid copies every item k times, whatever is compared
for _k in (1, 4, 8):
    add(f"cost_triangle_k{_k}", f"SELECT {_k} * count(*) AS records, CAST({_k} * sum(strlen(item) + 4) AS BIGINT) AS bytes, count(*) AS items, CAST({_k} AS DOUBLE) AS copies FROM ({ITEM_SQL['words']})")(
        lambda s, p, k=_k: costs.triangle_communication(W.words(s, p), k)
    )
_G = R.group_of("id", 4)
add(
    "cost_cell_load",
    f"WITH g AS (SELECT {_G} AS h FROM ({ITEM_SQL['words']})), r AS (SELECT h, least(h, o) AS i, greatest(h, o) AS j FROM g, (SELECT unnest(range(4)) AS o)) "
    "SELECT CAST(i * 4 - i * (i - 1) // 2 + (j - i) AS INT) AS cell, CAST(i AS INT) AS i, CAST(j AS INT) AS j, count(*) FILTER (h = i) AS first, count(*) FILTER (h = j) AS second, count(*) AS copies FROM r GROUP BY i, j",
)(lambda s, p: costs.cell_load(W.words(s, p), 4))


def _moved(items: str, d: int) -> str:
    return f"WITH i AS ({items}), w AS ({R.windows('SELECT * FROM i', d)}), m AS (SELECT i.id, i.item FROM w JOIN i USING (id)) SELECT count(*) AS records, CAST(sum(strlen(item) + 8) AS BIGINT) AS bytes, count(DISTINCT id) AS items, count(*) / count(DISTINCT id) AS copies FROM m"


for _d in (1, 2, 3, 4, 5, 6, 7, 8):
    add(f"cost_windows_strands_d{_d}", _moved(ITEM_SQL["strands"], _d))(lambda s, p, d=_d: costs.piece_communication(ITEMS["strands"](s, p), edit(d), windows_of(d)))
    if _d <= 6:
        add(f"cost_windows_words_d{_d}", _moved(ITEM_SQL["words"], _d))(lambda s, p, d=_d: costs.piece_communication(W.words(s, p), edit(d), windows_of(d)))


def _blocks(entries: str, width: int) -> str:
    return (
        f"WITH e AS ({entries}), z AS (SELECT id, count(*) AS n FROM e GROUP BY id), b AS (SELECT DISTINCT id, (x - 1) // {width} AS b FROM e) "
        "SELECT count(*) AS records, CAST(sum(4 * n + 8) AS BIGINT) AS bytes, count(DISTINCT id) AS items, count(*) / count(DISTINCT id) AS copies FROM b JOIN z USING (id)"
    )


for _t in (50, 80, 95):
    _w = P.block_width(_t, 100)
    for _kind in ("nations", "signs", "baskets"):
        add(f"cost_blocks_{_kind}_t{_t}", _blocks(R.ENTRIES[_kind], _w))(lambda s, p, k=_kind, t=_t, w=_w: costs.piece_communication(sets(k)(s, p), JoinSpec("jaccard", num=t, den=100), lambda c: P.universe_blocks(c, w)))
# large sparse sets: as many copies as a set has blocks, whatever the threshold says of the width
_UNIVERSE_WIDTH = "(SELECT CAST(greatest(1, u // ((2 * u * (100 - {t})) // (100 + {t}) + 1)) AS BIGINT) FROM (SELECT max(x) AS u FROM e))"
_DOC_BLOCKS = (
    "WITH e AS MATERIALIZED ({entries}), z AS (SELECT id, count(*) AS n FROM e GROUP BY id), b AS (SELECT DISTINCT id, (x - 1) // {width} AS b FROM e) "
    "SELECT count(*) AS records, CAST(sum(4 * n + 8) AS BIGINT) AS bytes, count(DISTINCT id) AS items, count(*) / count(DISTINCT id) AS copies FROM b JOIN z USING (id)"
)


def _block_communication(items, t: int):
    width = P.block_width(t, 100, "universe", W.universe_size(items))
    return costs.piece_communication(items, JoinSpec("jaccard", num=t, den=100), lambda c: P.universe_blocks(c, width))


for _t in range(50, 100, 5):
    add(f"cost_blocks_docs_t{_t}", _DOC_BLOCKS.format(entries=R.DOC_POSITIONS, width=_UNIVERSE_WIDTH.format(t=_t)))(lambda s, p, t=_t: _block_communication(W.doc_sets(s, p), t))
_SET_COPIES = "SELECT {k} * count(*) AS records, CAST({k} * sum(4 * n + 4) AS BIGINT) AS bytes, count(*) AS items, CAST({k} AS DOUBLE) AS copies FROM (SELECT id, count(*) AS n FROM ({entries}) GROUP BY id)"
for _kind in ("docs", "nations", "signs"):
    add(f"cost_triangle_{_kind}_k4", _SET_COPIES.format(k=4, entries=R.ENTRIES[_kind]))(lambda s, p, k=_kind: costs.triangle_communication(sets(k)(s, p), 4))
add("cost_triangle_strands_k4", f"SELECT 4 * count(*) AS records, CAST(4 * sum(strlen(item) + 4) AS BIGINT) AS bytes, count(*) AS items, CAST(4 AS DOUBLE) AS copies FROM ({ITEM_SQL['strands']})")(lambda s, p: costs.triangle_communication(ITEMS["strands"](s, p), 4))

# growth with the size of the input: half of the items beside all of them
_GROWN = "SELECT 'half' AS input, records, items FROM ({half}) UNION ALL SELECT 'whole', records, items FROM ({whole})"


def _grown(cost, half, whole):
    return cost(half).select(F.lit("half").alias("input"), "records", "items").unionByName(cost(whole).select(F.lit("whole").alias("input"), "records", "items"))


_HALF_ENTRIES = R.half(R.ENTRIES["docs"])
_ALL_PAIRS = "SELECT records, items FROM (SELECT CAST(count(*) * (count(*) - 1) // 2 AS BIGINT) AS records, count(*) AS items FROM (SELECT DISTINCT id FROM ({entries})))"
add("cost_growth_triangle_docs", _GROWN.format(half=_SET_COPIES.format(k=4, entries=_HALF_ENTRIES), whole=_SET_COPIES.format(k=4, entries=R.ENTRIES["docs"])))(
    lambda s, p: (lambda i: _grown(lambda x: costs.triangle_communication(x, 4), W.hash_sample(i, 2), i))(W.doc_sets(s, p))
)
add("cost_growth_blocks_docs", _GROWN.format(half=_blocks(_HALF_ENTRIES.replace("SELECT *", "SELECT id, x", 1), 1), whole=_blocks(R.DOC_POSITIONS, 1)).replace("(x - 1) // 1", "x"))(
    lambda s, p: (lambda i: _grown(lambda x: costs.piece_communication(x, JoinSpec("jaccard", num=1, den=2), lambda c: P.universe_blocks(c, 1)), W.hash_sample(i, 2), i))(W.doc_sets(s, p))
)
_HALF_STRANDS = ITEM_SQL["strandshalf"]
for _d in (1, 4, 8):
    add(f"cost_growth_windows_strands_d{_d}", _GROWN.format(half=_moved(_HALF_STRANDS, _d), whole=_moved(ITEM_SQL["strands"], _d)))(
        lambda s, p, d=_d: (lambda cost: _grown(cost, ITEMS["strandshalf"](s, p), ITEMS["strands"](s, p)))(lambda x: costs.piece_communication(x, edit(d), windows_of(d)))
    )
# thinner sets over the same universe: how blocks fare with density
for _keep in (8, 4, 2):
    _thin = f"SELECT id, x FROM ({R.ENTRIES['suppliers']}) WHERE CAST('0x' || substr(md5(id || ':' || x), 1, 4) AS BIGINT) % 8 < {_keep}"
    add(f"cost_blocks_density_{_keep}of8", _blocks(_thin, P.block_width(80, 100)))(
        lambda s, p, k=_keep: costs.piece_communication(sets_from_entries(W.thinned(W.supplier_entries(s, p), k, 8)), JoinSpec("jaccard", num=4, den=5), lambda c: P.universe_blocks(c, P.block_width(80, 100)))
    )

_LOAD = "SELECT count(*) AS groups, max(n) AS largest, avg(n) AS mean, quantile_cont(n, 0.99) AS p99, CAST(sum(n * (n - 1) // 2) AS BIGINT) AS compared FROM (SELECT count(*) AS n FROM {} GROUP BY {})"
for _d in (1, 2, 3, 4):
    add(f"cost_group_load_words_d{_d}", f"WITH w AS ({R.windows(ITEM_SQL['words'], _d)}) " + _LOAD.format("w", "size, piece"))(lambda s, p, d=_d: costs.group_load(candidates.keyed_items(W.words(s, p), edit(d), windows_of(d), item=False)))
_CAND = (
    "WITH i AS MATERIALIZED ({items}), w AS ({windows}), m AS (SELECT x.id AS a, y.id AS b, count(*) AS n FROM w x JOIN w y ON x.size = y.size AND x.piece = y.piece AND x.id < y.id AND abs(x.l - y.l) <= {d} GROUP BY ALL) "
    "SELECT CAST(sum(n) AS BIGINT) AS met, count(*) AS candidates, count(*) FILTER (levenshtein(p.item, q.item) <= {d}) AS results FROM m JOIN i p ON p.id = a JOIN i q ON q.id = b"
)
for _d in (1, 2, 3):
    add(f"cost_candidates_benchwords_d{_d}", _CAND.format(items=ITEM_SQL["benchwords"], windows=R.windows("SELECT * FROM i", _d), d=_d))(lambda s, p, d=_d: costs.candidate_counts(ITEMS["benchwords"](s, p), edit(d), windows_of(d)))


# candidates of sets: pairs met under equal blocks, distinct ones, and those within the threshold
_SET_CAND = (
    "WITH e AS MATERIALIZED ({entries}), z AS (SELECT id, count(*) AS n FROM e GROUP BY id), b AS (SELECT id, (x - 1) // {w} AS b, list_sort(list(x)) AS m FROM e GROUP BY id, (x - 1) // {w}), "
    "c AS (SELECT p.id AS a, q.id AS b, count(*) AS met FROM b p JOIN b q ON p.b = q.b AND p.m = q.m AND p.id < q.id JOIN z y ON y.id = p.id JOIN z x ON x.id = q.id WHERE least(x.n, y.n) * 100 >= greatest(x.n, y.n) * {t} GROUP BY ALL) "
    "SELECT CAST(coalesce(sum(met), 0) AS BIGINT) AS met, count(*) AS candidates, (SELECT count(*) FROM ({pairs})) AS results FROM c"
)
for _kind, _t in (("nations", 80), ("nations", 95), ("signs", 50), ("suppliers", 50), ("events", 50)):
    _w = P.block_width(_t, 100)
    add(f"cost_candidates_blocks_{_kind}_t{_t}", _SET_CAND.format(entries=R.ENTRIES[_kind], w=_w, t=_t, pairs=R.jaccard_pairs(R.ENTRIES[_kind], _t, 100)))(
        lambda s, p, k=_kind, t=_t, w=_w: costs.candidate_counts(sets(k)(s, p), JoinSpec("jaccard", num=t, den=100), lambda c: P.universe_blocks(c, w))
    )
_SET_LOAD = "WITH b AS (SELECT id, (x - 1) // {w} AS b, list_sort(list(x)) AS m FROM ({entries}) GROUP BY id, (x - 1) // {w}) "
for _kind, _t in (("docs", 80), ("docs", 95), ("nations", 80), ("signs", 50)):
    _w, _entries = P.block_width(_t, 100), R.DOC_POSITIONS if _kind == "docs" else R.ENTRIES[_kind]
    add(f"cost_group_load_{_kind}_t{_t}", _SET_LOAD.format(w=_w, entries=_entries) + _LOAD.format("b", "b, m"))(
        lambda s, p, k=_kind, t=_t, w=_w: costs.group_load(candidates.keyed_items(sets(k)(s, p), JoinSpec("jaccard", num=t, den=100), lambda c: P.universe_blocks(c, w), item=False))
    )


def _runs(s, p):
    """Records moved and pairs compared by both methods for each number of edits on the benchmark's words."""
    items = ITEMS["benchwords"](s, p)
    rows = None
    for d in range(1, 7):
        keyed = candidates.keyed_items(items, edit(d), windows_of(d), item=False)
        one = costs.group_load(keyed).select(F.lit("windows").alias("method"), F.lit(d).alias("threshold"), "compared").crossJoin(keyed.agg(F.count("*").alias("records")))
        n = items.agg(F.count("*").alias("n"))
        two = n.select(F.lit("triangle").alias("method"), F.lit(d).alias("threshold"), (F.col("n") * (F.col("n") - 1) / 2).cast("long").alias("compared"), (F.col("n") * 4).alias("records"))
        both = one.unionByName(two)
        rows = both if rows is None else rows.unionByName(both)
    return rows.withColumn("workload", F.concat(F.lit("benchwords d"), F.col("threshold").cast("string")))


_RUNS = f"i AS MATERIALIZED ({ITEM_SQL['benchwords']}), runs AS (" + " UNION ALL ".join(
    f"SELECT 'windows' AS method, {d} AS threshold, CAST(sum(n * (n - 1) // 2) AS BIGINT) AS compared, CAST(sum(n) AS BIGINT) AS records FROM (SELECT count(*) AS n FROM ({R.windows('SELECT * FROM i', d)}) GROUP BY size, piece) "
    f"UNION ALL SELECT 'triangle', {d}, count(*) * (count(*) - 1) // 2, count(*) * 4 FROM i" for d in range(1, 7)
) + ")"
add("cost_skyline", f"WITH {_RUNS} SELECT method, threshold, compared, records, 'benchwords d' || threshold AS workload FROM runs r WHERE NOT EXISTS (SELECT 1 FROM runs o WHERE o.threshold = r.threshold AND o.records <= r.records AND o.compared <= r.compared AND (o.records < r.records OR o.compared < r.compared))")(
    lambda s, p: costs.skyline(_runs(s, p))
)
add("cost_growth", f"WITH {_RUNS} SELECT method, threshold, compared, records, 'benchwords d' || threshold AS workload, lag(records) OVER w AS before, records / lag(records) OVER w AS ratio FROM runs WINDOW w AS (PARTITION BY method ORDER BY threshold)")(
    lambda s, p: costs.growth(_runs(s, p), "records")
)

# relations between the measures, over all pairs of the event sets
_P = f"{R.jaccard_pairs(R.ENTRIES['events'], 1, 1000)}"
add("relation_jaccard_edit", f"SELECT id_a, id_b, sz_a + sz_b - 2 * overlap AS edits, overlap / (sz_a + sz_b - overlap) AS similarity, ((sz_a + sz_b) - (sz_a + sz_b - 2 * overlap)) / ((sz_a + sz_b) + (sz_a + sz_b - 2 * overlap)) AS from_edits FROM ({_P})")(
    lambda s, p: _event_pairs(s, p).select("id_a", "id_b", _edits().alias("edits"), "similarity", M.jaccard_from_edits("sz_a", "sz_b", _edits()).alias("from_edits"))
)


def _edits():
    return F.col("sz_a") + F.col("sz_b") - 2 * F.col("overlap")


def _event_pairs(s, p):
    """Pairs of event sets that share an element (sets of up to 500), with their sizes and overlap, as the block join verifies them: the
    sets are not joined to the pairs again, as every two users are a pair."""
    return candidates.universe_block_join(sets("events")(s, p), 1, 1000, 1, dedup="pairs_first")


add(
    "relation_budget",
    f"SELECT id_a, id_b, ((sz_a + sz_b) * 20) // 180 AS budget, ((sz_a + sz_b) * 80 + 179) // 180 AS least_overlap, (sz_a + sz_b - (sz_a + sz_b - 2 * overlap)) // 2 AS overlap, overlap * 100 >= 80 * (sz_a + sz_b - overlap) AS alike, "
    f"1 - overlap / (sz_a + sz_b - overlap) AS distance FROM ({_P})",
)(
    lambda s, p: _event_pairs(s, p).select(
        "id_a", "id_b", M.edit_budget("sz_a", "sz_b", 80, 100).alias("budget"), M.min_overlap("sz_a", "sz_b", 80, 100).alias("least_overlap"), M.overlap_from_edits("sz_a", "sz_b", _edits()).alias("overlap"), M.jaccard_at_least("overlap", "sz_a", "sz_b", 80, 100).alias("alike"), (1 - F.col("similarity")).alias("distance")
    )
)
add(
    "window_profile",
    f"WITH i AS (SELECT DISTINCT length(item) AS l FROM ({ITEM_SQL['words']})), c AS (SELECT l, d, CAST(greatest(0, floor((l - d) / (d + 1))) AS BIGINT) AS small, CAST(l // (d + 1) AS BIGINT) AS large FROM i, (SELECT unnest(range(1, 9)) AS d)) "
    "SELECT CAST(l AS INT) AS length, CAST(d AS INT) AS d, small, large, CASE WHEN small = 0 THEN 1 ELSE l - small + 1 END + CASE WHEN large = small THEN 0 WHEN large = 0 THEN 1 ELSE l - large + 1 END AS windows FROM c",
)(lambda s, p: _profile(s, p))


def _profile(s, p):
    lengths = W.words(s, p).select(F.length("item").alias("length")).distinct()
    rows = lengths.withColumn("d", F.explode(F.sequence(F.lit(1), F.lit(8))))
    small, large = (F.greatest(F.lit(0), F.floor((F.col("length") - F.col("d")) / (F.col("d") + 1))).cast("long"), F.floor(F.col("length") / (F.col("d") + 1)).cast("long"))
    rows = rows.withColumns({"small": small, "large": large})
    count = lambda c: F.when(F.col(c) == 0, F.lit(1)).otherwise(F.col("length") - F.col(c) + 1).cast("long")
    return rows.withColumn("windows", count("small") + F.when(F.col("small") == F.col("large"), F.lit(0)).otherwise(count("large")))


add(
    "block_width_table",
    "SELECT CAST(t AS INT) AS t, CAST(u AS INT) AS universe, CAST(greatest(1, u // ((2 * u * (100 - t)) // (100 + t) + 1)) AS INT) AS width, CAST((100 + (100 - t) - 1) // (100 - t) - 1 AS INT) AS tight FROM (SELECT unnest(range(50, 100, 5)) AS t), (SELECT unnest([(SELECT max(n) FROM (SELECT count(*) AS n FROM part)), 10677, 26744]) AS u)",
)(lambda s, p: _widths(s, p))


def _widths(s, p):
    """The widths of ``P.block_width`` as columns, for the parts of the table, which Spark counts, and two fixed universes."""
    universes = load_table(s, p, "part").agg((F.count("p_partkey") + F.count_if(F.col("p_partkey").isNull())).alias("n")).select(F.explode(F.array(F.col("n"), F.lit(10677).cast("long"), F.lit(26744).cast("long"))).alias("u"))
    t = F.explode(F.sequence(F.lit(50), F.lit(95), F.lit(5))).alias("t")
    width = "greatest(1L, u div ((2 * u * (100 - t)) div (100 + t) + 1))"
    return universes.select("u", t).select("t", F.col("u").cast("int").alias("universe"), F.expr(f"cast({width} AS int)").alias("width"), F.expr("cast((100 + (100 - t) - 1) div (100 - t) - 1 AS int)").alias("tight"))


# what incomplete splitters miss
def _recall(truth: str, found: str) -> str:
    return f"WITH t AS ({truth}), f AS ({found}), r AS (SELECT count(*) AS n FROM t JOIN f USING (id_a, id_b)) SELECT (SELECT count(*) FROM f) AS found, (SELECT count(*) FROM t) AS truth, r.n AS right, r.n / (SELECT count(*) FROM t) AS recall, r.n / (SELECT count(*) FROM f) AS precision FROM r"


_T2 = R.edit_pairs(ITEM_SQL["benchwords"], 2)
_LOOSE = f"WITH k AS (SELECT DISTINCT id, item, substr(item, p * 3 + 1, 3) AS piece FROM (SELECT id, item, unnest(range(0, greatest(1, (length(item) + 2) // 3))) AS p FROM ({ITEM_SQL['benchwords']}))) SELECT DISTINCT a.id AS id_a, b.id AS id_b FROM k a JOIN k b ON a.piece = b.piece AND a.id < b.id WHERE levenshtein(a.item, b.item) <= 2"
add("ablation_fixed_chunk_recall", _recall(_T2, _LOOSE))(lambda s, p: costs.recall_precision(candidates.loose_chunk_join(ITEMS["benchwords"](s, p), 2, 3), triangle.triangle_join(ITEMS["benchwords"](s, p), edit(2), 4)))
_PRINT = (
    "WITH i AS ({items}), k AS (SELECT DISTINCT id, item, c, substr(item, p, c) AS piece FROM (SELECT *, unnest(range(1, 32 - c + 2)) AS p FROM (SELECT *, unnest([14, 15]) AS c FROM i))) "
    "SELECT DISTINCT a.id AS id_a, b.id AS id_b FROM k a JOIN k b ON a.c = b.c AND a.piece = b.piece AND a.id < b.id WHERE levenshtein(a.item, b.item) <= 3"
)
add("ablation_printed_windows_recall", _recall(R.edit_pairs(ITEM_SQL["strands"], 3), _PRINT.format(items=ITEM_SQL["strands"])))(
    lambda s, p: costs.recall_precision(candidates.window_split_join(ITEMS["strands"](s, p), 3, sizes="printed"), triangle.triangle_join(ITEMS["strands"](s, p), edit(3), 4))
)
_WIDE = (
    f"WITH e AS MATERIALIZED ({R.ENTRIES['nations']}), b AS (SELECT id, (x - 1) // 6 AS b, list_sort(list(x)) AS m FROM e GROUP BY ALL), c AS (SELECT DISTINCT p.id AS id_a, q.id AS id_b FROM b p JOIN b q ON p.b = q.b AND p.m = q.m AND p.id < q.id) "
    f"SELECT id_a, id_b FROM c JOIN ({R.jaccard_pairs('SELECT * FROM e', 80, 100)}) USING (id_a, id_b)"
)
add("ablation_block_ceiling_recall", _recall(R.jaccard_pairs(R.ENTRIES["nations"], 80, 100), _WIDE))(
    lambda s, p: (lambda i: costs.recall_precision(candidates.universe_block_join(i, 80, 100, 6, dedup="pairs_first"), triangle.triangle_join(i, JoinSpec("jaccard", num=4, den=5), 4)))(written(sets("nations")(s, p), "sets"))
)
add("minhash_recall_docs_t80", _recall(R.jaccard_pairs(R.ENTRIES["docs"], 80, 100), MINHASH_SQL))(lambda s, p: (lambda i: costs.recall_precision(baselines.minhash_join(i, 80, 100), candidates.prefix_join(i, 80, 100)))(W.doc_sets(s, p)))


def _timed(s, p):
    """Costs of the phases of both methods, as they run here and now: words and strands by edits, dense sets by similarity."""
    out = []
    for name, thresholds in (("benchwords", range(1, 7)), ("strandshalf", (1, 3, 5))):
        items = written(ITEMS[name](s, p), "timed-items")
        for d in thresholds:
            out.append(costs.measure_run("triangle", name, f"d{d}", triangle.triangle_join(items, edit(d))))
            out.append(costs.measure_run("windows", name, f"d{d}", candidates.window_split_join(items, d)))
    items = written(sets("signs")(s, p), "timed-items")
    for t in (50, 70, 90):
        out.append(costs.measure_run("triangle", "signs", f"t{t}", triangle.triangle_join(items, JoinSpec("jaccard", num=t, den=100))))
        out.append(costs.measure_run("blocks", "signs", f"t{t}", candidates.universe_block_join(items, t, 100, dedup="pairs_first")))
    return costs.as_frame(s, out)


add("cost_phase_times")(_timed)
