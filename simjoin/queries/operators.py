"""Queries of the operators around the joins. Where both engines read the same SQL, one text serves both."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import measures as M
from ..functions import pieces as P
from ..functions import udx
from ..operators import apps, candidates, triangle
from ..operators.components import checkpoint_folder
from ..operators.spec import JoinSpec
from ..sources import tables
from ..sources import workloads as W
from ..sources.tables import load_table
from ..streaming import joins as stream
from . import recipes as R
from .costs import _RUNS, _runs
from .joins import ITEM_SQL, ITEMS, SETS, _doc_pairs, edit

QUERIES: dict = {}
SQL: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def both(name: str, sql: str, duck: str | None = None) -> None:
    """The same statement on either engine."""

    def run(s, p):
        for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"):
            if t in sql:
                load_table(s, p, t).createOrReplaceTempView(t)
        return s.sql(sql)

    QUERIES[name], SQL[name] = run, duck or sql


def _scratch(s, label: str) -> str:
    return f"{checkpoint_folder(s)}/{label}-{uuid.uuid4().hex}"


# what several queries look at: pairs of the benchmark's words within two edits, and their windows for two edits
_PAIRS2, _WINDOWS2 = R.edit_pairs(ITEM_SQL["benchwords"], 2), R.windows(ITEM_SQL["benchwords"], 2)


def _pairs2(s, p):
    return candidates.window_split_join(ITEMS["benchwords"](s, p), 2)


def _windows2(s, p):
    return ITEMS["benchwords"](s, p).select("id", F.explode(P.edit_windows("item", 2)).alias("w")).select("id", "w.size", "w.piece")


def _loads(s, p):
    """(size, piece, n): how many words are under each window."""
    return _windows2(s, p).groupBy("size", "piece").agg(F.count("*").alias("n"))


_LOADS = f"SELECT size, piece, count(*) AS n FROM ({_WINDOWS2}) GROUP BY ALL"


# sources and sinks
both("op_scan_parquet", "SELECT doc_id, n_chars FROM documents")


@add("op_scan_csv_roundtrip", R.ENTRIES["baskets"])
def _csv(s, p):
    path = _scratch(s, "csv")
    W.baskets(s, p).select(F.col("id").alias("user"), F.col("x").alias("element")).write.option("header", True).csv(path)
    return tables.entries_from_csv(s, path)


@add("op_scan_json_roundtrip", f"SELECT id, list_sort(list(x)) AS item FROM ({R.ENTRIES['nations']}) GROUP BY id".replace("list_sort(list(x)) AS item", "array_to_string(list_sort(list(x)), ',') AS item"))
def _json(s, p):
    path = _scratch(s, "json")
    tables.sets_from_entries(W.nation_entries(s, p)).write.json(path)
    return s.read.schema("id long, item array<int>").json(path).select("id", F.concat_ws(",", F.col("item").cast("array<string>")).alias("item"))


@add("op_scan_text_items", ITEM_SQL["benchwords"])
def _text(s, p):
    path = _scratch(s, "text")
    ITEMS["benchwords"](s, p).select("item").write.text(path)
    return tables.items_from_text(s, path)


@add("op_scan_orc_roundtrip", "SELECT label, count(*) AS n FROM embeddings GROUP BY label")
def _orc(s, p):
    path = _scratch(s, "orc")
    load_table(s, p, "embeddings").select("vec_id", "label").write.orc(path)
    return s.read.orc(path).groupBy("label").agg(F.count("*").alias("n"))


@add("op_sink_partitioned", f"SELECT id_a, id_b FROM ({_PAIRS2}) WHERE edits = 2")
def _partitioned(s, p):
    path = _scratch(s, "parts")
    tables.write_partitioned(_pairs2(s, p), path, "edits")
    return s.read.parquet(path).filter("edits = 2").select("id_a", "id_b")


# filters and projections
add("op_filter_ascii_words", ITEM_SQL["words"])(lambda s, p: W.words(s, p))
add("op_filter_length_band", f"SELECT id FROM ({ITEM_SQL['words']}) WHERE length(id) BETWEEN 7 AND 9")(lambda s, p: W.words(s, p).filter(F.length("item").between(7, 9)).select("id"))
add("op_project_lengths", f"SELECT id, CAST(length(id) AS INT) AS n, CAST(greatest(0, floor((length(id) - 2) / 3)) AS INT) AS small, CAST(length(id) // 3 AS INT) AS large FROM ({ITEM_SQL['words']})")(
    lambda s, p: W.words(s, p).select("id", F.length("item").alias("n"), *[c.alias(n) for c, n in zip(_sizes(2), ("small", "large"), strict=True)])
)


def _sizes(d: int):
    from ..functions.pieces import window_sizes

    return window_sizes(F.length("item"), d)


# joins
_LINES = "SELECT o_custkey AS id, count(*) AS lines, count(DISTINCT l_suppkey) AS suppliers FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey"
#: Orders (key and customer) that are broadcast at a time: what the driver and an executor hold of them.
ORDERS_AT_ONCE = 1_000_000
for _hint in ("shuffle_hash", "merge", "broadcast"):

    def _hinted(s, p, hint=_hint):
        o, x = load_table(s, p, "orders").select("o_orderkey", "o_custkey"), load_table(s, p, "lineitem").select("l_orderkey", "l_suppkey")
        if hint == "broadcast" and (n := o.count()) > candidates.MOST_BROADCAST:  # the driver holds what is broadcast
            joined = _joined_in_parts(s, o, x, -(-n // ORDERS_AT_ONCE))
        else:
            joined = x.join(o.hint(hint), x.l_orderkey == o.o_orderkey)
        return joined.groupBy(F.col("o_custkey").alias("id")).agg(F.count("*").alias("lines"), F.countDistinct("l_suppkey").alias("suppliers"))

    add(f"op_join_{'sort_merge' if _hint == 'merge' else _hint}", _LINES)(_hinted)


def _broadcast_parts(o, x, parts: int):
    """The broadcast join of lines and orders, in parts by the hash of the order's key."""
    within = lambda key, k: F.pmod(F.xxhash64(key), F.lit(parts)) == k
    return [x.filter(within("l_orderkey", k)).join(F.broadcast(o.filter(within("o_orderkey", k))), F.col("l_orderkey") == F.col("o_orderkey")).select("o_custkey", "l_suppkey") for k in range(parts)]


def _joined_in_parts(s, o, x, parts: int):
    """``_broadcast_parts`` one after the other: each is written where its lines are before the next is broadcast, so no table is shuffled to be joined."""
    path = _scratch(s, "customer-lines")
    for part in _broadcast_parts(o, x, parts):
        part.write.mode("append").parquet(path)
    return s.read.schema(part.schema).parquet(path)


# no key at all, on the few lengths that words have
_LENGTHS = f"SELECT length(item) AS n, count(*) AS words FROM ({ITEM_SQL['words']}) GROUP BY ALL"
add("op_join_nested_loop", f"WITH l AS ({_LENGTHS}) SELECT CAST(a.n AS INT) AS n_a, CAST(b.n AS INT) AS n_b, CAST(a.words * b.words AS BIGINT) AS pairs FROM l a JOIN l b ON a.n < b.n AND b.n - a.n <= 2")(lambda s, p: _near_lengths(s, p))


def _near_lengths(s, p):
    by = W.words(s, p).groupBy(F.length("item").alias("n")).agg(F.count("*").alias("words"))
    a, b = (by.select(F.col("n").alias(f"n_{x}"), F.col("words").alias(f"words_{x}")) for x in "ab")
    return a.join(b, (F.col("n_a") < F.col("n_b")) & (F.col("n_b") - F.col("n_a") <= 2)).select("n_a", "n_b", (F.col("words_a") * F.col("words_b")).alias("pairs"))


add("op_join_range", "SELECT a.doc_id AS a, b.doc_id AS b FROM documents a JOIN documents b ON a.doc_id < b.doc_id AND abs(a.n_chars - b.n_chars) <= 5")(lambda s, p: _band(s, p))


def _band(s, p):
    rows = load_table(s, p, "documents").select("doc_id", "n_chars", F.expr("n_chars div 6").alias("band"))
    a = rows.select(F.col("doc_id").alias("a"), F.col("n_chars").alias("x"), "band")
    b = rows.select(F.col("doc_id").alias("b"), F.col("n_chars").alias("y"), F.explode(F.array(F.col("band") - 1, F.col("band"), F.col("band") + 1)).alias("band"))
    return a.join(b, "band").filter("a < b AND abs(x - y) <= 5").select("a", "b")


add("op_join_asof", "SELECT c.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'click') c ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY ALL) v ON c.user_id = v.user_id AND c.ts >= v.ts")(
    lambda s, p: _asof(s, p)
)


def _asof(s, p):
    from pyspark.sql import Window

    e = load_table(s, p, "events").filter(F.col("event_type").isin("click", "view"))
    seen = F.when(F.col("event_type") == "view", F.struct("ts", "event_id"))
    upto = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    return e.withColumn("v", F.max(seen).over(upto)).filter("event_type = 'click'").select("event_id", F.col("v.event_id").alias("view_id"))


both("op_join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
_NEAR = f"SELECT id_a AS id FROM ({R.jaccard_pairs(R.ENTRIES['docs'], 80, 100)}) UNION SELECT id_b FROM ({R.jaccard_pairs(R.ENTRIES['docs'], 80, 100)})"
for _kind, _in in (("semi", "IN"), ("anti", "NOT IN")):
    add(f"op_join_{_kind}", f"SELECT doc_id FROM documents WHERE doc_id {_in} ({_NEAR})")(
        lambda s, p, k=_kind: load_table(s, p, "documents").select("doc_id").join((lambda q: q.select(F.col("id_a").alias("doc_id")).union(q.select("id_b")))(_doc_pairs(s, p)), "doc_id", f"left_{k}")
    )
both("op_join_left_outer", "SELECT d.doc_id, l.quality, l.toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
add("op_join_full_outer", f"SELECT a.id AS bench, b.id AS chat FROM ({ITEM_SQL['benchwords']}) a FULL JOIN ({ITEM_SQL['chatwords']}) b ON a.id = b.id")(
    lambda s, p: ITEMS["benchwords"](s, p).select(F.col("id").alias("bench")).join(ITEMS["chatwords"](s, p).select(F.col("id").alias("chat")), F.col("bench") == F.col("chat"), "full")
)
add("op_join_lateral_explode", _WINDOWS2.replace("id, l, size, piece FROM (", "id, size, piece FROM (", 1))(lambda s, p: _windows2(s, p))


# aggregations
both(
    "op_agg_collect_sets",
    "SELECT o_custkey AS id, array_join(cast(array_sort(collect_set(l_suppkey)) AS array<string>), ',') AS members FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey",
    "SELECT o_custkey AS id, array_to_string(list_sort(list(DISTINCT l_suppkey)), ',') AS members FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey",
)
add("op_agg_partial_final", f"SELECT {R.group_of('id', 8)} AS g, count(*) AS n FROM ({ITEM_SQL['words']}) GROUP BY 1")(lambda s, p: _by_group(s, p))


def _by_group(s, p):
    from ..operators.triangle import group_of

    return W.words(s, p).groupBy(group_of("id", 8).cast("long").alias("g")).agg(F.count("*").alias("n"))


add("op_agg_distinct", f"SELECT size, count(DISTINCT piece) AS pieces, count(DISTINCT id) AS items FROM ({_WINDOWS2}) GROUP BY size")(
    lambda s, p: _windows2(s, p).groupBy("size").agg(F.countDistinct("piece").alias("pieces"), F.countDistinct("id").alias("items"))
)
# the sketch beside the exact number: within five standard errors of it
add("op_agg_approx_distinct", f"SELECT size, count(DISTINCT piece) AS pieces, true AS near FROM ({_WINDOWS2}) GROUP BY size")(
    lambda s, p: (lambda w: w.groupBy("size").agg(F.countDistinct("piece").alias("pieces")).join(w.groupBy("size").agg(F.approx_count_distinct("piece", 0.02).alias("sketch")), "size"))(_windows2(s, p))
    .select("size", "pieces", (F.abs(F.col("sketch") - F.col("pieces")) <= F.greatest(F.lit(1.0), 0.1 * F.col("pieces"))).alias("near"))
)
add("op_agg_percentiles", f"SELECT size, quantile_cont(n, 0.5) AS median, quantile_cont(n, 0.9) AS p90, quantile_cont(n, 0.99) AS p99, true AS near FROM ({_LOADS}) GROUP BY size")(
    lambda s, p: _percentiles(_loads(s, p))
)


def _percentiles(loads):
    """Exact percentiles, and whether the sketch of the median keeps to its error of a ten-thousandth in rank: it is one of the values, so
    where the two middle values lie apart it is not near the median between them."""
    found = loads.groupBy("size").agg(F.percentile("n", 0.5).alias("median"), F.percentile("n", 0.9).alias("p90"), F.percentile("n", 0.99).alias("p99"), F.percentile_approx("n", 0.5, 10000).alias("sketch"))
    ranks = loads.join(F.broadcast(found), "size").groupBy("size", "median", "p90", "p99").agg(F.count("*").alias("all"), F.count_if(F.col("n") < F.col("sketch")).alias("below"), F.count_if(F.col("n") <= F.col("sketch")).alias("upto"))
    middle, slack = F.ceil(F.col("all") / 2), F.ceil(F.col("all") / 10000)
    return ranks.select("size", "median", "p90", "p99", ((F.col("below") < middle + slack) & (F.col("upto") >= middle - slack)).alias("near"))


_LANG_WORDS = r"(SELECT DISTINCT lang, w, CAST(length(w) AS INT) AS n FROM (SELECT lang, unnest(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+')) AS w FROM documents) WHERE regexp_full_match(w, '[a-z0-9]+'))"


def _lang_words(s, p):
    """(lang, w, n): distinct words of each language and their lengths."""
    words = load_table(s, p, "documents").select("lang", F.explode(F.split(F.lower("text"), r"[^\p{L}\p{N}]+")).alias("w")).filter(F.col("w").rlike("^[a-z0-9]+$")).distinct()
    return words.withColumn("n", F.length("w"))


add("op_agg_rollup", f"SELECT lang, n, count(*) AS words FROM {_LANG_WORDS} GROUP BY ROLLUP (lang, n)")(lambda s, p: _lang_words(s, p).rollup("lang", "n").agg(F.count("*").alias("words")))
add("op_agg_cube", f"WITH {_RUNS} SELECT method, threshold, CAST(sum(records) AS BIGINT) AS records FROM runs GROUP BY CUBE (method, threshold)")(lambda s, p: _runs(s, p).cube("method", "threshold").agg(F.sum("records").alias("records")))
add("op_agg_grouping_sets", f"WITH {_RUNS} SELECT method, threshold, CAST(max(compared) AS BIGINT) AS compared FROM runs GROUP BY GROUPING SETS ((method), (threshold), ())")(lambda s, p: _sets_of_groups(s, p))


def _sets_of_groups(s, p):
    _runs(s, p).createOrReplaceTempView("runs")
    return s.sql("SELECT method, threshold, max(compared) AS compared FROM runs GROUP BY GROUPING SETS ((method), (threshold), ())")


add("op_agg_pivot", f"WITH {_RUNS} SELECT threshold, CAST(sum(records) FILTER (method = 'triangle') AS BIGINT) AS triangle, CAST(sum(records) FILTER (method = 'windows') AS BIGINT) AS windows FROM runs GROUP BY threshold")(
    lambda s, p: _runs(s, p).groupBy("threshold").pivot("method", ["triangle", "windows"]).agg(F.sum("records"))
)
add("op_agg_max_by", f"SELECT lang, first(w ORDER BY n DESC, w DESC) AS longest FROM {_LANG_WORDS} GROUP BY lang")(lambda s, p: _lang_words(s, p).groupBy("lang").agg(F.max_by("w", F.struct("n", "w")).alias("longest")))
# windows and sorts
_NEAREST = f"pairs AS MATERIALIZED ({R.jaccard_pairs(R.ENTRIES['docs'], 80, 100)}), near AS (SELECT id_a AS id, id_b AS other, similarity FROM pairs UNION ALL SELECT id_b, id_a, similarity FROM pairs)"
add("op_window_row_number", f"WITH {_NEAREST} SELECT id, other, r FROM (SELECT id, other, row_number() OVER (PARTITION BY id ORDER BY similarity DESC, other) AS r FROM near) WHERE r <= 2")(
    lambda s, p: apps.symmetric(_doc_pairs(s, p).select("id_a", "id_b", "similarity")).withColumn("r", F.row_number().over(Window.partitionBy("id").orderBy(F.desc("similarity"), "other"))).filter("r <= 2").select("id", "other", "r")
)
add("op_window_rank", f"SELECT size, piece, n, rank() OVER (PARTITION BY size ORDER BY n DESC) AS r, dense_rank() OVER (PARTITION BY size ORDER BY n DESC) AS d FROM ({_LOADS})")(
    lambda s, p: (lambda w: _loads(s, p).select("size", "piece", "n", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d")))(Window.partitionBy("size").orderBy(F.desc("n")))
)
add("op_window_ntile", f"SELECT size, piece, n, ntile(4) OVER (PARTITION BY size ORDER BY n, piece) AS quarter FROM ({_LOADS})")(
    lambda s, p: _loads(s, p).select("size", "piece", "n", F.ntile(4).over(Window.partitionBy("size").orderBy("n", "piece")).alias("quarter"))
)
add("op_window_lag", f"WITH {_RUNS} SELECT method, threshold, records, lag(records) OVER w AS before, lead(records) OVER w AS after FROM runs WINDOW w AS (PARTITION BY method ORDER BY threshold)")(
    lambda s, p: (lambda w: _runs(s, p).select("method", "threshold", "records", F.lag("records").over(w).alias("before"), F.lead("records").over(w).alias("after")))(Window.partitionBy("method").orderBy("threshold"))
)
add("op_window_running_sum", f"SELECT n, edits, CAST(sum(pairs) OVER (PARTITION BY n ORDER BY edits ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS total FROM (SELECT CAST(length(id_a) AS INT) AS n, edits, count(*) AS pairs FROM ({_PAIRS2}) GROUP BY ALL)")(
    lambda s, p: _pairs2(s, p).groupBy(F.length("id_a").alias("n"), "edits").agg(F.count("*").alias("pairs"))
    .select("n", "edits", F.sum("pairs").over(Window.partitionBy("n").orderBy("edits").rowsBetween(Window.unboundedPreceding, Window.currentRow)).alias("total"))
)
both("op_window_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL '6' HOUR PRECEDING AND CURRENT ROW) AS recent FROM events")
_HOT = f"SELECT x, count(*) AS sets FROM ({R.ENTRIES['docs']}) GROUP BY x ORDER BY sets DESC, x"
_hottest = lambda s, p: W.doc_entries(s, p).groupBy(F.col("token").alias("x")).agg(F.count("*").alias("sets")).orderBy(F.desc("sets"), "x")
add("op_sort_topk", f"{_HOT} LIMIT 10")(lambda s, p: _hottest(s, p).limit(10))
add("op_sort_limit_offset", f"{_HOT} LIMIT 10 OFFSET 10")(lambda s, p: _hottest(s, p).offset(10).limit(10))
# sets of rows
for _n, _op in (("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT")):
    add(f"op_set_{_n}", f"SELECT id FROM ({ITEM_SQL['benchwords']}) {_op} SELECT id FROM ({ITEM_SQL['chatwords']})")(
        lambda s, p, n=_n: (lambda a, b: a.union(b).distinct() if n == "union" else a.intersect(b) if n == "intersect" else a.exceptAll(b))(ITEMS["benchwords"](s, p).select("id"), ITEMS["chatwords"](s, p).select("id"))
    )
# functions
add("op_str_functions", ITEM_SQL["strands"])(lambda s, p: ITEMS["strands"](s, p))
# every pair of sizes that the nations' sets have: the most edits and the least overlap at a similarity of four fifths
_SIZES = f"SELECT DISTINCT n FROM (SELECT count(*) AS n FROM ({R.ENTRIES['nations']}) GROUP BY id)"
add("op_math_functions", f"WITH z AS ({_SIZES}) SELECT CAST(a.n AS INT) AS n_a, CAST(b.n AS INT) AS n_b, CAST((a.n + b.n) * 20 // 180 AS BIGINT) AS budget, CAST(ceil((a.n + b.n) * 80 / 180) AS BIGINT) AS least, CAST(floor((a.n + b.n) / 2) AS BIGINT) AS half, CAST((a.n + b.n) % 7 AS INT) AS rest FROM z a JOIN z b ON a.n <= b.n")(lambda s, p: _size_pairs(s, p))


def _size_pairs(s, p):
    sizes = tables.sets_from_entries(W.nation_entries(s, p)).select(F.size("item").alias("n")).distinct()
    both_ = sizes.select(F.col("n").alias("n_a")).join(sizes.select(F.col("n").alias("n_b")), F.col("n_a") <= F.col("n_b")).withColumn("both", F.col("n_a") + F.col("n_b"))
    return both_.select("n_a", "n_b", F.expr("(both * 20) div 180").alias("budget"), F.ceil(F.col("both") * 80 / 180).alias("least"), F.floor(F.col("both") / 2).alias("half"), F.pmod("both", F.lit(7)).alias("rest"))


add("op_bit_functions", f"WITH v AS ({R.SIGNS}) SELECT a.id AS id_a, b.id AS id_b, CAST(hamming(a.item, b.item) AS INT) AS apart FROM v a JOIN v b ON b.id = a.id + 1")(lambda s, p: _next_word(s, p))


def _next_word(s, p):
    words = W.sign_bits(s, p)
    a, b = (words.select(F.col("id").alias(f"id_{x}"), F.col("item").alias(x)) for x in "ab")
    return a.join(b, F.col("id_b") == F.col("id_a") + 1).select("id_a", "id_b", F.bit_count(F.col("a").bitwiseXOR(F.col("b"))).alias("apart"))


add("op_array_functions", f"SELECT id_a, id_b, overlap, sz_a + sz_b - overlap AS together FROM ({R.jaccard_pairs(R.ENTRIES['events'], 30, 100)})")(lambda s, p: _arrays(s, p))


def _arrays(s, p):
    """Pairs by shared blocks. Arrays are sorted, cut and folded into words, set by set; pairs of sets that these hold take overlap and union
    from the words, as every two users meet, and wider sets take ``array_intersect``."""
    met = candidates.universe_block_join(tables.sets_from_entries(SETS["events"](s, p)), 30, 100, dedup="pairs_first")
    return met.select("id_a", "id_b", "overlap", (F.col("sz_a") + F.col("sz_b") - F.col("overlap")).alias("together"))


add("op_map_functions", f"SELECT id, CAST((x - 1) // 5 AS INT) AS block, CAST(count(*) AS INT) AS n FROM ({R.ENTRIES['nations']}) GROUP BY ALL")(lambda s, p: _maps(s, p))


def _maps(s, p):
    blocks = W.nation_entries(s, p).groupBy("id", F.expr("cast((x - 1) div 5 as int)").alias("block")).agg(F.count("*").cast("int").alias("n"))
    maps = blocks.groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("block", "n"))).alias("m"))
    return maps.select("id", F.explode(F.map_entries("m")).alias("e")).select("id", F.col("e.key").alias("block"), F.col("e.value").alias("n"))


both("op_json_functions", "SELECT event_id, cast(get_json_object(props, '$.k') AS INT) AS k FROM events", "SELECT event_id, CAST(json_extract(props, '$.k') AS INT) AS k FROM events")
both(
    "op_date_functions",
    "SELECT date_trunc('DAY', ts) AS day, array_join(cast(array_sort(collect_set(user_id)) AS array<string>), ',') AS users FROM events GROUP BY date_trunc('DAY', ts)",
    "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, array_to_string(list_sort(list(DISTINCT user_id)), ',') AS users FROM events GROUP BY ALL",
)
_PATHS = r"SELECT DISTINCT regexp_extract(url, '^https?://[^/?#]+([^?#]*)', 1) AS id, regexp_extract(url, '^https?://[^/?#]+([^?#]*)', 1) AS item FROM pages"
add("op_url_functions", R.edit_pairs(_PATHS, 2))(lambda s, p: candidates.window_split_join(_paths(s, p), 2))


def _paths(s, p):
    path = F.coalesce(F.parse_url("url", F.lit("PATH")), F.lit(""))
    return load_table(s, p, "pages").select(path.alias("id"), path.alias("item")).distinct()


add("op_sample_hash", f"SELECT id FROM ({ITEM_SQL['strands']}) WHERE CAST('0x' || substr(md5(CAST(id AS VARCHAR)), 1, 4) AS BIGINT) % 2 = 0")(lambda s, p: W.hash_sample(ITEMS["strands"](s, p), 2).select("id"))
# user-defined functions and SQL text
add("op_udf_indel", f"SELECT id_a, id_b, CAST(sz_a + sz_b - 2 * overlap AS INT) AS edits FROM ({R.jaccard_pairs(R.ENTRIES['nations'], 90, 100)})")(lambda s, p: _indel(s, p))


def _indel(s, p):
    """Candidates by shared blocks; the user-defined function decides."""
    i, spec = tables.sets_from_entries(SETS["nations"](s, p)), JoinSpec("jaccard", num=90, den=100)
    met = candidates.with_items(candidates.piece_join(i, spec, lambda c: P.universe_blocks(c, P.block_width(90, 100)), verify=False), i, i)
    budget = M.edit_budget(F.size("item_a"), F.size("item_b"), 90, 100).cast("int")
    return met.select("id_a", "id_b", udx.indel_within("item_a", "item_b", budget).alias("edits")).filter("edits >= 0")


_PAIRS = R.jaccard_pairs(R.ENTRIES["docs"], 80, 100)
add("op_udaf_closest", f"SELECT id_a, max(similarity) AS best FROM ({_PAIRS}) GROUP BY id_a")(lambda s, p: _doc_pairs(s, p).groupBy("id_a").agg(udx.largest_similarity("similarity").alias("best")))
add("op_udtf_windows", SQL["op_join_lateral_explode"])(lambda s, p: _table_function(s, p, "SELECT id, w.size, w.piece FROM items, LATERAL simjoin_edit_windows(item, 2) w", ITEMS["benchwords"]))
add("op_udtf_blocks", f"SELECT id, CAST((x - 1) // 5 + 1 AS INT) AS block, array_to_string(list_sort(list(x)), ',') AS members FROM ({R.ENTRIES['nations']}) GROUP BY ALL".replace("GROUP BY ALL", "GROUP BY id, (x - 1) // 5"))(
    lambda s, p: _table_function(s, p, "SELECT id, w.block, array_join(cast(w.members as array<string>), ',') AS members FROM items, LATERAL simjoin_universe_blocks(item, 5) w", lambda s, p: tables.sets_from_entries(W.nation_entries(s, p).select("id", F.col("x").cast("int").alias("x"))))
)


def _table_function(s, p, sql: str, items):
    udx.register(s)
    items(s, p).createOrReplaceTempView("items")
    return s.sql(sql)


add("op_sql_surface", R.edit_pairs(ITEM_SQL["benchwords"], 1))(lambda s, p: _in_sql(s, p))


def _in_sql(s, p):
    udx.register(s)
    ITEMS["benchwords"](s, p).createOrReplaceTempView("items")
    return s.sql(
        "WITH s AS (SELECT item, length(item) AS n, simjoin_short_window(length(item), 1) AS small FROM items), "
        "c AS (SELECT item, n, c FROM s LATERAL VIEW explode(array_distinct(array(small, cast(floor(n / 2) AS INT)))) AS c), "
        "k AS (SELECT item, c, substring(item, p, c) AS piece FROM c LATERAL VIEW explode(if(c = 0, array(1), sequence(1, greatest(1, n - c + 1)))) AS p) "
        "SELECT DISTINCT a.item AS id_a, b.item AS id_b, cast(levenshtein(a.item, b.item) AS BIGINT) AS edits FROM k a JOIN k b ON a.c = b.c AND a.piece = b.piece AND a.item < b.item WHERE levenshtein(a.item, b.item, 1) >= 0"
    )


# streams over what is there; a last row far in the future closes all windows, so that appended output, which stays out of the driver, is complete
for _kind in ("tumbling", "sliding", "session"):
    _step = "30 minutes" if _kind == "sliding" else "1 hour"
    _sql = (
        "WITH g AS (SELECT *, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 10 MINUTE OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), h AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, min(ts) AS begin, max(ts) + INTERVAL 10 MINUTE AS \"end\", count(*) AS n FROM h GROUP BY user_id, k"
        if _kind == "session" else f"SELECT event_type, begin, count(*) AS n FROM (SELECT event_type, unnest({'[time_bucket(INTERVAL 30 MINUTE, ts), time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE]' if _kind == 'sliding' else '[time_bucket(INTERVAL 1 HOUR, ts)]'}) AS begin FROM events) GROUP BY ALL"
    )
    add(f"op_stream_{_kind}", _sql)(lambda s, p, k=_kind: stream.run_available(stream.counts_by_window(stream.event_stream(s, p, ended=True), k), f"{k}-{uuid.uuid4().hex}").withColumn("begin", F.col("begin").cast("timestamp_ntz")).transform(lambda d: d.withColumn("end", F.col("end").cast("timestamp_ntz")) if "end" in d.columns else d))


@add("op_stream_static_pieces", R.two_table_edit(ITEM_SQL["benchwords"], ITEM_SQL["chatwords"], 1))
def _arriving(s, p):
    path = _scratch(s, "arriving")
    ITEMS["benchwords"](s, p).write.parquet(path)
    arriving = s.readStream.schema("id string, item string").parquet(path)
    return stream.run_available(stream.match_against_index(arriving, ITEMS["chatwords"](s, p), 1), f"static-{uuid.uuid4().hex}")


# two streams of events that share a block of the universe within an hour
_K = "(CAST(json_extract(props, '$.k') AS INT) // 5)"
add("op_stream_stream_pieces", f"SELECT a.event_id AS id_a, b.event_id AS id_b FROM events a JOIN events b ON {_K.replace('props', 'a.props')} = {_K.replace('props', 'b.props')} AND a.event_id <> b.event_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")(
    lambda s, p: (lambda e: stream.run_available(stream.close_events(e(), e(), "block"), f"close-{uuid.uuid4().hex}"))(lambda: stream.with_block(stream.event_stream(s, p), 5))
)
add("op_stream_dedup_pairs", f"WITH i AS MATERIALIZED ({ITEM_SQL['benchwords']}), w AS ({R.windows('SELECT * FROM i', 1)}) SELECT DISTINCT x.id AS id_a, y.id AS id_b FROM w x JOIN w y ON x.size = y.size AND x.piece = y.piece AND x.id < y.id AND abs(x.l - y.l) <= 1")(
    lambda s, p: _pairs_across_batches(s, p)
)


def _arrivals(s, rows, label: str, files: int = 4):
    """``rows`` as a file stream of several batches, with event times a second apart and a watermark."""
    path = _scratch(s, label)
    rows.withColumn("ts", F.timestamp_seconds(F.lit(1_700_000_000) + F.pmod(F.xxhash64(*rows.columns), F.lit(60)))).repartition(files).write.parquet(path)
    return s.readStream.schema(s.read.parquet(path).schema).option("maxFilesPerTrigger", 1).parquet(path).withWatermark("ts", stream.LATE)


def _pairs_across_batches(s, p):
    """A pair that meets under several windows arrives as often, in whatever batch, and leaves once."""
    met = candidates.met_pairs(candidates.keyed_items(ITEMS["benchwords"](s, p), edit(1), lambda c: P.edit_windows(c, 1), item=False), edit(1))
    arriving = _arrivals(s, met.select("key", F.least("id_1", "id_2").alias("id_a"), F.greatest("id_1", "id_2").alias("id_b")), "met")
    return stream.run_available(stream.first_of_each(arriving, ["id_a", "id_b"]).select("id_a", "id_b"), f"first-{uuid.uuid4().hex}")


add("op_stream_stateful_index", R.edit_pairs(ITEM_SQL["benchwords"], 1))(
    lambda s, p: stream.run_available(stream.incremental_piece_join(_arrivals(s, ITEMS["benchwords"](s, p), "arriving"), 1).filter("NOT late").select("id_a", "id_b", "edits"), f"index-{uuid.uuid4().hex}")
)
