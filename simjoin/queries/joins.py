"""Queries of the joins over the workloads, with brute-force SQL.

A string workload of d edits has SQL where brute force (or, for one and two edits, deletion neighbourhoods) is feasible on the
whole table; the others are held against brute force on small fixtures by the tests.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import apps, baselines, candidates, triangle
from ..operators.components import written
from ..operators.spec import JoinSpec
from ..plans import costs, planner
from ..sources import workloads as W
from ..sources.tables import load_table, sets_from_entries
from . import recipes as R

QUERIES: dict = {}
SQL: dict[str, str] = {}
GENOME = "ACGTN"


def add(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def edit(d: int) -> JoinSpec:
    return JoinSpec("edit", d=d)


def _chat_strands(s, p):
    return W.strands(s, p, "conversations", "conv_id")


ITEM_SQL = {
    "words": R.words("documents"), "benchwords": R.words("benchmark"), "chatwords": R.words("conversations"),
    "strands": R.strands("conversations", "(conv_id * 100 + turn)"), "benchstrands": R.strands("benchmark", "item_id"),
    "benchreads": R.strands("benchmark", "item_id", 2), "benchreads3": R.strands("benchmark", "item_id", 3), "benchreads4": R.strands("benchmark", "item_id", 4), "benchragged": R.strands("benchmark", "item_id", 3, True),
}
ITEM_SQL["strandshalf"] = R.half(ITEM_SQL["strands"])
ITEMS = {
    "words": W.words, "benchwords": lambda s, p: W.words(s, p, "benchmark"), "chatwords": lambda s, p: W.words(s, p, "conversations"),
    "strands": _chat_strands, "benchstrands": lambda s, p: W.strands(s, p, "benchmark", "item_id"),
    "benchreads": lambda s, p: W.strands(s, p, "benchmark", "item_id", 2), "benchreads3": lambda s, p: W.strands(s, p, "benchmark", "item_id", 3), "benchreads4": lambda s, p: W.strands(s, p, "benchmark", "item_id", 4),
    "benchragged": lambda s, p: W.strands(s, p, "benchmark", "item_id", 3, True), "strandshalf": lambda s, p: W.hash_sample(_chat_strands(s, p), 2),
}
SETS = {"docs": W.doc_entries, "baskets": W.baskets, "suppliers": W.supplier_entries, "nations": W.nation_entries, "signs": W.sign_entries, "events": W.event_entries}


def sets(kind: str):
    return W.doc_sets if kind == "docs" else lambda s, p: sets_from_entries(SETS[kind](s, p))


# Edit distance: which thresholds each workload is swept over by both methods. No two strands of the benchmark are near: a test of emptiness.
_SWEEPS = {
    "words": (range(1, 3), range(1, 2)), "benchwords": (range(1, 7), range(1, 7)), "chatwords": (range(1, 3), range(1, 3)), "strands": (range(1, 9), range(1, 9)), "strandshalf": (range(1, 9), range(1, 9)),
    "benchstrands": (range(1, 2), range(1, 2)), "benchreads": (range(4, 6), range(4, 6)), "benchreads3": (range(6, 7), range(6, 7)), "benchragged": ((5, 7), (5,)), "benchreads4": ((8,), ()),
}
for _name, (_triangle, _window) in _SWEEPS.items():
    for _d in sorted({*_triangle, *_window}):
        _sql = R.deletion_pairs(ITEM_SQL[_name], _d) if _name in ("words", "chatwords") else R.edit_pairs(ITEM_SQL[_name], _d, letters="" if "words" in _name else GENOME)
        if _d in _triangle:
            add(f"triangle_edit_{_name}_d{_d}", _sql)(lambda s, p, n=_name, d=_d: triangle.triangle_join(ITEMS[n](s, p), edit(d)))
        if _d in _window:
            add(f"window_edit_{_name}_d{_d}", _sql)(lambda s, p, n=_name, d=_d: candidates.window_split_join(ITEMS[n](s, p), d))

# pairs within each threshold, of one join on the grid or a join by windows for each
for _name, _top in (("benchwords", 6), ("strands", 8), ("strandshalf", 8)):
    _sql = R.by_threshold(R.edit_pairs(ITEM_SQL[_name], _top, letters="" if "words" in _name else GENOME), range(1, _top + 1))
    add(f"sweep_triangle_{_name}", _sql)(lambda s, p, n=_name, d=_top: costs.pairs_by_threshold(triangle.triangle_join(ITEMS[n](s, p), edit(d)), range(1, d + 1)))
# strands of all documents by windows: at one edit the answer is that of the deletion neighbourhood
add("window_edit_docstrands_d1", R.deletion_pairs(R.strands("documents", "doc_id"), 1))(lambda s, p: candidates.window_split_join(W.strands(s, p), 1))
add("window_edit_docstrands_d2")(lambda s, p: candidates.window_split_join(W.strands(s, p), 2))  # too many strings for a neighbourhood in SQL

# variants of the same join
_D2 = R.edit_pairs(ITEM_SQL["benchwords"], 2)
for _n, _how in {"first_key": {"dedup": "first_key"}, "pairs_first": {"dedup": "pairs_first"}, "id_payload": {"payload": "id"}, "hot_split": {"hot_limit": 40}, "merge": {"strategy": "merge"}, "repeated_windows": {"distinct": False}}.items():
    add(f"window_variant_{_n}", _D2)(lambda s, p, how=_how: candidates.window_split_join(ITEMS["benchwords"](s, p), 2, **how))
add("window_variant_length_bands", _D2)(lambda s, p: candidates.length_banded_window_join(ITEMS["benchwords"](s, p), 2))
add("triangle_variant_cogroup", _D2)(lambda s, p: triangle.triangle_join(ITEMS["benchwords"](s, p), edit(2), 3, physical="cogroup"))
add("triangle_variant_merge", _D2)(lambda s, p: triangle.triangle_join(ITEMS["benchwords"](s, p), edit(2), 5, strategy="merge"))
add("triangle_variant_xxhash", _D2)(lambda s, p: triangle.triangle_join(ITEMS["benchwords"](s, p), edit(2), 5, rule="xxhash64"))
add("planner_edit_benchwords_d2", _D2)(lambda s, p: planner.similarity_join(ITEMS["benchwords"](s, p), edit(2)))
add("brute_edit_benchwords_d2", _D2)(lambda s, p: baselines.brute_force_join(ITEMS["benchwords"](s, p), edit(2)))
# insertions and deletions alone: at one edit the strings' lengths differ by it, and substitutions cannot help
_INDEL = f"SELECT * FROM ({R.edit_pairs(ITEM_SQL['benchwords'], 1)}) WHERE length(id_a) <> length(id_b)"
add("window_indel_benchwords_d1", _INDEL)(lambda s, p: candidates.window_split_join(ITEMS["benchwords"](s, p), 1, measure="indel"))
for _d in (2, 3):
    add(f"window_indel_benchwords_d{_d}", R.indel_pairs(ITEM_SQL["benchwords"], _d))(lambda s, p, d=_d: candidates.window_split_join(ITEMS["benchwords"](s, p), d, measure="indel"))
# what meets under a window, not verified
_MET = f"WITH i AS MATERIALIZED ({ITEM_SQL['benchwords']}), w AS ({R.windows('SELECT * FROM i', 2)}) SELECT DISTINCT x.id AS id_a, y.id AS id_b FROM w x JOIN w y ON x.size = y.size AND x.piece = y.piece AND x.id < y.id AND abs(x.l - y.l) <= 2"
add("window_candidates_benchwords_d2", _MET)(lambda s, p: candidates.window_split_join(ITEMS["benchwords"](s, p), 2, verify=False))

# Jaccard similarity
for _t in range(50, 100, 5):
    _sql = R.jaccard_pairs(R.ENTRIES["docs"], _t, 100)
    add(f"triangle_jaccard_docs_t{_t}", _sql)(lambda s, p, t=_t: triangle.triangle_join(W.doc_sets(s, p), JoinSpec("jaccard", num=t, den=100)))
    add(f"block_jaccard_docs_t{_t}", _sql)(lambda s, p, t=_t: (lambda i: candidates.universe_block_join(i, t, 100, "universe", W.universe_size(i), dedup="pairs_first"))(W.doc_sets(s, p)))
    if _t in (50, 80, 95):
        add(f"block_jaccard_docs_tight_t{_t}", _sql)(lambda s, p, t=_t: candidates.universe_block_join(W.doc_sets(s, p), t, 100, dedup="pairs_first"))
        add(f"prefix_jaccard_docs_t{_t}", _sql)(lambda s, p, t=_t: candidates.prefix_join(W.doc_sets(s, p), t, 100))
for _kind, _t, _u in (("nations", 80, 25), ("nations", 90, 25), ("suppliers", 50, None), ("signs", 50, 64), ("events", 50, 100), ("baskets", 8, None)):
    _sql = R.jaccard_pairs(R.ENTRIES[_kind], _t, 100)
    add(f"block_jaccard_{_kind}_t{_t}", _sql)(lambda s, p, k=_kind, t=_t, u=_u: (lambda i: candidates.universe_block_join(i, t, 100, "universe" if 3 * t > 100 else "tight", u or W.universe_size(i), dedup="pairs_first"))(sets(k)(s, p) if u else written(sets(k)(s, p), "sets")))
    add(f"triangle_jaccard_{_kind}_t{_t}", _sql)(lambda s, p, k=_kind, t=_t: triangle.triangle_join(sets(k)(s, p), JoinSpec("jaccard", num=t, den=100)))
    add(f"block_jaccard_{_kind}_maxsize_t{_t}", _sql)(lambda s, p, k=_kind, t=_t: candidates.universe_block_join(sets(k)(s, p), t, 100, "max_size", dedup="pairs_first")) if _kind == "signs" else None
add("block_jaccard_events_tight_t30", R.jaccard_pairs(R.ENTRIES["events"], 30, 100))(lambda s, p: candidates.universe_block_join(sets("events")(s, p), 30, 100, dedup="pairs_first"))
add("block_jaccard_baskets_t50", R.jaccard_pairs(R.ENTRIES["baskets"], 50, 100))(lambda s, p: (lambda i: candidates.universe_block_join(i, 50, 100, "universe", W.universe_size(i), dedup="pairs_first"))(written(sets("baskets")(s, p), "sets")))
for _t in (80, 90):
    add(f"sequence_window_jaccard_nations_t{_t}", R.jaccard_pairs(R.ENTRIES["nations"], _t, 100))(lambda s, p, t=_t: candidates.sequence_window_join(sets("nations")(s, p), t, 100, dedup="pairs_first"))
add("triangle_jaccard_cogroup_nations_t90", R.jaccard_pairs(R.ENTRIES["nations"], 90, 100))(lambda s, p: triangle.triangle_join(sets("nations")(s, p), JoinSpec("jaccard", num=9, den=10), 4, physical="cogroup"))
_CANDIDATES, _HASHES = R.minhash_candidates(R.DOC_POSITIONS, baselines.minhash_coefficients(8), baselines.MINHASH_PRIME)
MINHASH_SQL = f"WITH {_HASHES}, c AS ({_CANDIDATES}) SELECT j.* FROM ({R.jaccard_pairs(R.ENTRIES['docs'], 80, 100)}) j JOIN c USING (id_a, id_b)"
add("minhash_jaccard_docs_t80", MINHASH_SQL)(lambda s, p: baselines.minhash_join(W.doc_sets(s, p), 80, 100))

# Hamming distance and substitutions
for _d in (12, 16, 18, 20):  # no two vectors are within 12: a test of emptiness
    _sql = R.edit_pairs(R.SIGNS, _d, "hamming")
    add(f"triangle_hamming_signs_d{_d}", _sql)(lambda s, p, d=_d: triangle.triangle_join(W.sign_bits(s, p), JoinSpec("hamming", d=d)))
    add(f"fixed_chunk_hamming_signs_d{_d}", _sql)(lambda s, p, d=_d: candidates.fixed_chunk_join(W.sign_bits(s, p), d, "hamming"))
add("ball_half_hamming_signs_d2", R.edit_pairs(R.SIGNS, 2, "hamming"))(lambda s, p: baselines.ball_join(W.sign_bits(s, p), 2, mode="half"))
_LETTERS = R.letter_bits(ITEM_SQL["benchwords"])
for _d in (1, 2, 4):
    _sql = R.edit_pairs(_LETTERS, _d, "hamming")
    add(f"triangle_hamming_letters_d{_d}", _sql)(lambda s, p, d=_d: triangle.triangle_join(W.letter_bits(ITEMS["benchwords"](s, p)), JoinSpec("hamming", d=d)))
    add(f"fixed_chunk_hamming_letters_d{_d}", _sql)(lambda s, p, d=_d: candidates.fixed_chunk_join(W.letter_bits(ITEMS["benchwords"](s, p)), d, "hamming"))
for _mode in ("full", "half"):
    add(f"ball_{_mode}_hamming_letters_d2", R.edit_pairs(_LETTERS, 2, "hamming"))(lambda s, p, m=_mode: baselines.ball_join(W.letter_bits(ITEMS["benchwords"](s, p)), 2, mode=m))
for _d in range(1, 5):
    add(f"fixed_chunk_substitution_strands_d{_d}", R.edit_pairs(ITEM_SQL["strands"], _d, "hamming"))(lambda s, p, d=_d: candidates.fixed_chunk_join(_chat_strands(s, p), d))
add("fixed_chunk_size8_substitution_strands_d3", R.edit_pairs(ITEM_SQL["strands"], 3, "hamming"))(lambda s, p: candidates.fixed_chunk_join(_chat_strands(s, p), 3, size=8))
add("triangle_substitution_strands_d2", R.edit_pairs(ITEM_SQL["strands"], 2, "hamming"))(lambda s, p: triangle.triangle_join(_chat_strands(s, p), JoinSpec("substitution", d=2)))

# Two inputs
_TWO = R.two_table_edit(ITEM_SQL["benchwords"], ITEM_SQL["chatwords"], 1)
add("grid_edit_benchmark_conversations_d1", _TWO)(lambda s, p: triangle.grid_join(ITEMS["benchwords"](s, p), ITEMS["chatwords"](s, p), edit(1)))
add("piece_edit_benchmark_conversations_d1", _TWO)(lambda s, p: candidates.piece_join_two(ITEMS["benchwords"](s, p), ITEMS["chatwords"](s, p), edit(1), lambda c: candidates.P.edit_windows(c, 1)))
_PASSAGES = R.DOC_ENTRIES.replace("documents", "benchmark").replace("doc_id", "item_id")


def _token_sets(s, p, table: str, key: str):
    tokens = load_table(s, p, table).select(F.col(key).alias("id"), F.explode(F.split(F.lower("text"), r"[^\p{L}\p{N}]+")).alias("x")).filter("x <> ''").distinct()
    return sets_from_entries(tokens)


add("grid_jaccard_benchmark_documents", R.two_table_jaccard(_PASSAGES, R.DOC_ENTRIES, 1, 5))(
    lambda s, p: triangle.grid_join(_token_sets(s, p, "benchmark", "item_id"), _token_sets(s, p, "documents", "doc_id"), JoinSpec("jaccard", num=1, den=5))
)
add("exact_join_strands", f"WITH i AS ({R.strands('documents', 'doc_id')}) SELECT a.id AS id_a, b.id AS id_b FROM i a JOIN i b ON a.item = b.item AND a.id < b.id")(lambda s, p: baselines.exact_join(W.strands(s, p)))
add("exact_classes_strands", f"SELECT id, min(id) OVER (PARTITION BY item) AS class_id, count(*) OVER (PARTITION BY item) - 1 AS links FROM ({R.strands('documents', 'doc_id')})")(lambda s, p: baselines.exact_classes(W.strands(s, p)))

# Uses of pairs: near-copy documents at a similarity of 0.8
_PAIRS = R.jaccard_pairs(R.ENTRIES["docs"], 80, 100)
_BOTH = f"pairs AS MATERIALIZED ({_PAIRS}), near AS (SELECT id_a AS id, id_b AS other, similarity FROM pairs UNION ALL SELECT id_b, id_a, similarity FROM pairs)"


def _doc_pairs(s, p):
    return candidates.prefix_join(W.doc_sets(s, p), 80, 100)


_REACH = f"WITH RECURSIVE {_BOTH}, r(id, g) AS (SELECT id, id FROM near UNION SELECT r.id, near.other FROM r JOIN near ON near.id = r.g), c AS (SELECT id, min(g) AS g FROM r GROUP BY id)"
add("app_entity_groups", f"{_REACH} SELECT doc_id AS id, coalesce(c.g, doc_id) AS group_id FROM documents LEFT JOIN c ON c.id = doc_id")(
    lambda s, p: apps.entity_groups(_doc_pairs(s, p), load_table(s, p, "documents").select(F.col("doc_id").alias("id")))
)
add("app_representatives", f"{_REACH} SELECT doc_id AS id FROM documents LEFT JOIN c ON c.id = doc_id WHERE coalesce(c.g, doc_id) = doc_id")(
    lambda s, p: apps.keep_representatives(apps.entity_groups(_doc_pairs(s, p), load_table(s, p, "documents").select(F.col("doc_id").alias("id"))))
)
add("app_top_similar", f"WITH {_BOTH} SELECT id, rank, other, similarity FROM (SELECT *, row_number() OVER (PARTITION BY id ORDER BY similarity DESC, other) AS rank FROM near) WHERE rank <= 3")(lambda s, p: apps.top_similar(_doc_pairs(s, p), 3))
add("app_label_vote", f"WITH {_BOTH} SELECT id, count(*) AS voters, avg(CAST(quality AS DOUBLE)) AS vote FROM near JOIN labels ON doc_id = other WHERE quality IS NOT NULL GROUP BY id")(
    lambda s, p: apps.label_vote(_doc_pairs(s, p), load_table(s, p, "labels"), "quality")
)
add(
    "app_neighbour_recommend",
    f"WITH pairs AS MATERIALIZED ({R.jaccard_pairs(R.ENTRIES['nations'], 90, 100)}), near AS (SELECT id_a AS id, id_b AS other FROM pairs UNION ALL SELECT id_b, id_a FROM pairs), e AS ({R.ENTRIES['nations']}), "
    "o AS (SELECT near.id, e.x, count(*) AS votes FROM near JOIN e ON e.id = near.other GROUP BY ALL), f AS (SELECT * FROM o WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.id = o.id AND e.x = o.x)) "
    "SELECT id, rank, x, votes FROM (SELECT *, row_number() OVER (PARTITION BY id ORDER BY votes DESC, x) AS rank FROM f) WHERE rank <= 3",
)(lambda s, p: apps.recommend(candidates.universe_block_join(sets("nations")(s, p), 9, 10, dedup="pairs_first"), W.nation_entries(s, p), 3))
