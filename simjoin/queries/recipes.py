"""DuckDB SQL of the workload recipes and of ground truths."""

from __future__ import annotations

from ..sources.workloads import GENOME

LETTERS = "abcdefghijklmnopqrstuvwxyz"


def words(table: str) -> str:
    return rf"SELECT DISTINCT w AS id, w AS item FROM (SELECT unnest(regexp_split_to_array(lower(text), '[^\p{{L}}\p{{N}}]+')) AS w FROM {table}) WHERE regexp_full_match(w, '[a-z0-9]+')"


def strands(table: str, number: str, step: int = 32, ragged: bool = False) -> str:
    size = "32 - p % 2" if ragged else "32"
    return (
        f"SELECT n * 100000 + p AS id, substr(s, (p - 1) * {step} + 1, {size}) AS item FROM (SELECT n, s, unnest(range(1, (length(s) - 32) // {step} + 2)) AS p FROM "
        f"(SELECT {number} AS n, translate(regexp_replace(lower(text), '[^a-z]', '', 'g'), '{LETTERS}', '{GENOME}') AS s FROM {table}) WHERE length(s) >= 32)"
    )


DOC_ENTRIES = r"SELECT DISTINCT id, x FROM (SELECT doc_id AS id, unnest(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+')) AS x FROM documents) WHERE x <> ''"
#: The same sets over positions: tokens numbered in their order from 1, as the vocabulary does.
DOC_POSITIONS = f"SELECT id, dense_rank() OVER (ORDER BY x) AS x FROM ({DOC_ENTRIES})"
_BOUGHT = "SELECT o_custkey AS id, l_partkey, l_suppkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey"
ENTRIES = {
    "docs": DOC_ENTRIES,
    "baskets": f"SELECT DISTINCT id, l_partkey + 1 AS x FROM ({_BOUGHT})",
    "suppliers": f"SELECT DISTINCT id, l_suppkey + 1 AS x FROM ({_BOUGHT})",
    "nations": f"SELECT DISTINCT id, s_nationkey + 1 AS x FROM ({_BOUGHT}) JOIN supplier ON l_suppkey = s_suppkey",
    "signs": "SELECT id, p AS x FROM (SELECT vec_id AS id, unnest(embedding) AS v, unnest(range(1, len(embedding) + 1)) AS p FROM embeddings) WHERE v > 0",
    "events": "SELECT DISTINCT user_id AS id, CAST(json_extract(props, '$.k') AS INT) + 1 AS x FROM events WHERE json_extract(props, '$.k') IS NOT NULL",
}


def edit_pairs(items: str, d: int, measure: str = "levenshtein", letters: str = "") -> str:
    """All pairs by brute force; strings are ASCII, so bytes are characters. With ``letters``, strings whose numbers of these letters
    differ by more than 2 * d in all are not compared: an edit changes two of them by one at most."""
    if letters:
        counts = ", ".join(f"CAST(length(item) - length(replace(item, '{c}', '')) AS INT) AS n{k}" for k, c in enumerate(letters))
        apart = " + ".join(f"abs(a.n{k} - b.n{k})" for k in range(len(letters)))
        return (
            f"WITH i AS MATERIALIZED (SELECT id, item, {counts} FROM ({items})) SELECT a.id AS id_a, b.id AS id_b, CAST({measure}(a.item, b.item) AS BIGINT) AS edits "
            f"FROM i a JOIN i b ON a.id < b.id AND abs(length(a.item) - length(b.item)) <= {d} AND {apart} <= {2 * d} WHERE {measure}(a.item, b.item) <= {d}"
        )
    alike = "AND length(a.item) = length(b.item)" if measure == "hamming" else f"AND abs(length(a.item) - length(b.item)) <= {d}"
    return (
        f"WITH i AS MATERIALIZED ({items}) SELECT a.id AS id_a, b.id AS id_b, CAST({measure}(a.item, b.item) AS BIGINT) AS edits "
        f"FROM i a JOIN i b ON a.id < b.id {alike} WHERE {measure}(a.item, b.item) <= {d}"
    )


def deletion_pairs(items: str, d: int) -> str:
    """Pairs within edit distance 1 or 2: such strings share a string that is reached by that many deletions at most."""
    once = "SELECT DISTINCT id, item, v FROM (SELECT id, item, v FROM {0} UNION ALL SELECT id, item, substr(v, 1, p - 1) || substr(v, p + 1) FROM (SELECT id, item, v, unnest(range(1, length(v) + 1)) AS p FROM {0}))"
    steps = ", ".join(f"v{k} AS ({once.format(f'v{k - 1}')})" for k in range(1, d + 1))
    return (
        f"WITH i AS ({items}), v0 AS (SELECT id, item, item AS v FROM i), {steps}, c AS (SELECT DISTINCT a.id AS id_a, b.id AS id_b, a.item AS x, b.item AS y FROM v{d} a JOIN v{d} b ON a.v = b.v AND a.id < b.id) "
        f"SELECT id_a, id_b, CAST(levenshtein(x, y) AS BIGINT) AS edits FROM c WHERE levenshtein(x, y) <= {d}"
    )


def two_table_edit(left: str, right: str, d: int) -> str:
    return f"WITH l AS MATERIALIZED ({left}), r AS MATERIALIZED ({right}) SELECT l.id AS id_a, r.id AS id_b, CAST(levenshtein(l.item, r.item) AS BIGINT) AS edits FROM l JOIN r ON abs(length(l.item) - length(r.item)) <= {d} WHERE levenshtein(l.item, r.item) <= {d}"


def jaccard_pairs(entries: str, num: int, den: int) -> str:
    """Pairs of sets by counting shared elements, threshold in whole numbers."""
    return (
        f"WITH e AS MATERIALIZED ({entries}), z AS (SELECT id, count(*) AS n FROM e GROUP BY id), "
        f"m AS (SELECT a.id AS id_a, b.id AS id_b, count(*) AS overlap FROM e a JOIN e b ON a.x = b.x AND a.id < b.id GROUP BY ALL) "
        f"SELECT id_a, id_b, overlap, p.n AS sz_a, q.n AS sz_b, overlap / (p.n + q.n - overlap) AS similarity FROM m JOIN z p ON p.id = id_a JOIN z q ON q.id = id_b "
        f"WHERE overlap * {den} >= {num} * (p.n + q.n - overlap)"
    )


def two_table_jaccard(left: str, right: str, num: int, den: int) -> str:
    return (
        f"WITH l AS MATERIALIZED ({left}), r AS MATERIALIZED ({right}), p AS (SELECT id, count(*) AS n FROM l GROUP BY id), q AS (SELECT id, count(*) AS n FROM r GROUP BY id), "
        f"m AS (SELECT l.id AS id_a, r.id AS id_b, count(*) AS overlap FROM l JOIN r USING (x) GROUP BY ALL) "
        f"SELECT id_a, id_b, overlap, p.n AS sz_a, q.n AS sz_b, overlap / (p.n + q.n - overlap) AS similarity FROM m JOIN p ON p.id = id_a JOIN q ON q.id = id_b "
        f"WHERE overlap * {den} >= {num} * (p.n + q.n - overlap)"
    )


BITS = "SELECT vec_id AS id, list_sum(list_transform(range(1, 65), lambda p: CASE WHEN embedding[p] > 0 THEN CAST(1 AS UHUGEINT) << CAST(p - 1 AS UHUGEINT) ELSE CAST(0 AS UHUGEINT) END)) AS item FROM embeddings"
SIGNS = "SELECT vec_id AS id, array_to_string(list_transform(embedding, lambda v: CASE WHEN v > 0 THEN '1' ELSE '0' END), '') AS item FROM embeddings"



def letter_bits(items: str) -> str:
    return f"SELECT id, array_to_string(list_transform(string_split('{LETTERS}', ''), lambda c: CASE WHEN contains(item, c) THEN '1' ELSE '0' END), '') AS item FROM ({items})"


def windows(items: str, d: int, distinct: bool = True) -> str:
    """(id, len, size, piece): the windows of both sizes, the empty one where a size is 0."""
    kind = "DISTINCT" if distinct else ""
    return (
        f"SELECT {kind} id, l, size, piece FROM (SELECT id, l, c AS size, substr(item, p, c) AS piece, p FROM (SELECT *, unnest(CASE WHEN c = 0 THEN [1] ELSE range(1, l - c + 2) END) AS p FROM "
        f"(SELECT id, item, length(item) AS l, unnest(list_distinct([greatest(0, CAST(floor((length(item) - {d}) / {d + 1}) AS INT)), length(item) // {d + 1}])) AS c FROM ({items}))))"
    )


def group_of(column: str, k: int) -> str:
    return f"(CAST('0x' || substr(md5(CAST({column} AS VARCHAR)), 1, 8) AS BIGINT) % {k})"


def half(items: str, column: str = "id") -> str:
    """Rows whose id's digest is even: the workloads' half sample."""
    return f"SELECT * FROM ({items}) WHERE CAST('0x' || substr(md5(CAST({column} AS VARCHAR)), 1, 4) AS BIGINT) % 2 = 0"


def indel_pairs(items: str, d: int) -> str:
    """Pairs within ``d`` insertions and deletions: both reach a string by deletions alone, by ``d`` of them at most together."""
    steps = ", ".join(
        f"v{k} AS (SELECT DISTINCT id, substr(v, 1, p - 1) || substr(v, p + 1) AS v, {k} AS n FROM (SELECT id, v, unnest(range(1, length(v) + 1)) AS p FROM v{k - 1}))" for k in range(1, d + 1)
    )
    every = " UNION ALL ".join(f"SELECT id, v, n FROM v{k}" for k in range(d + 1))
    return (
        f"WITH i AS ({items}), v0 AS (SELECT id, item AS v, 0 AS n FROM i), {steps}, w AS ({every}) "
        f"SELECT a.id AS id_a, b.id AS id_b, CAST(min(a.n + b.n) AS BIGINT) AS edits FROM w a JOIN w b ON a.v = b.v AND a.id < b.id AND a.n + b.n <= {d} GROUP BY ALL"
    )


def by_threshold(pairs: str, thresholds: range) -> str:
    return f"WITH p AS MATERIALIZED ({pairs}) SELECT CAST(t AS INT) AS threshold, (SELECT count(*) FROM p WHERE edits <= t) AS pairs FROM (SELECT unnest(range({thresholds.start}, {thresholds.stop})) AS t)"


def minhash_candidates(positions: str, coefficients: list[tuple[int, int]], prime: int) -> str:
    """Pairs of sets of positions that agree in one of the minimum hashes."""
    tables = ", ".join(f"({n}, {a}, {b})" for n, (a, b) in enumerate(coefficients))
    return (
        f"SELECT DISTINCT a.id AS id_a, b.id AS id_b FROM h a JOIN h b ON a.n = b.n AND a.least = b.least AND a.id < b.id",
        f"h AS MATERIALIZED (SELECT id, n, min(((x + 1) * a + b) % {prime}) AS least FROM ({positions}), (VALUES {tables}) AS t(n, a, b) GROUP BY id, n)",
    )
