"""Strings of a cell compared in Arrow memory: pairs within an edit distance, without looking at every pair.

Strings are taken by length. One of a pair is cut into d + 1 segments; d edits leave a segment as it is, and among those there is one with i
edits at most before it, where i segments are before it, and the rest of the edits behind it. So a segment is looked up in the other string
at few places only. What meets is compared by outlines and then letter by letter. Where segments meet a large share of all pairs, all
pairs are compared instead, by outlines first. Either way is exact.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

#: Pairs that are compared at a time, at most, and letters of theirs.
PAIRS, LETTERS = 1 << 16, 1 << 21
#: All pairs are compared where segments would meet more than one in so many of them.
SHARE = 8


def by_length(items: list[str]) -> dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """For each length the places of its strings in ``items``, their letters (a row for each) and outlines."""
    if not items:
        return {}
    lengths = np.fromiter(map(len, items), np.int64, len(items))
    order = np.argsort(lengths, kind="stable")
    out = {}
    for part in np.split(order, np.flatnonzero(np.diff(lengths[order])) + 1):
        n = int(lengths[part[0]])
        letters = np.array([items[i] for i in part.tolist()], f"U{max(1, n)}").view(np.uint32).reshape(len(part), -1)[:, :n]
        letters = letters.astype(np.uint8) if letters.max(initial=0) < 256 else letters
        out[n] = part, letters, outlines(letters)
    return out


def outlines(letters: np.ndarray) -> np.ndarray:
    """Counts of letters in one word: eight classes of letters, a bit for each letter of a class, eight at most."""
    words = np.zeros(len(letters), np.uint64)
    for c in range(8):
        held = np.minimum((letters & 7 == c).sum(axis=1), 8).astype(np.uint64)
        words |= ((np.uint64(1) << held) - np.uint64(1)) << np.uint64(8 * c)
    return words


def edits_within(a: np.ndarray, b: np.ndarray, d: int) -> np.ndarray:
    """Edit distances of the rows of ``a`` and ``b`` (letters), all pairs in step; above ``d`` any number above it. Of the table only the
    diagonals are filled that a path of ``d`` edits can reach."""
    n, (p, q), above = len(a), (a.shape[1], b.shape[1]), d + 1
    spare = (d - abs(q - p)) // 2
    low, high = min(0, q - p) - spare, max(0, q - p) + spare
    a, b = np.ascontiguousarray(a.T), np.ascontiguousarray(b.T)
    full = lambda v: np.full(n, min(v, above), np.uint8)
    row = [full(k if 0 <= k <= q else above) for k in range(low, high + 1)]
    for r in range(1, p + 1):
        new = []
        for at, k in enumerate(range(low, high + 1)):
            c = r + k
            if not 0 < c <= q:
                new.append(full(r if c == 0 else above))
                continue
            best = row[at] + (a[r - 1] != b[c - 1])
            for other in ([row[at + 1]] if k < high else []) + ([new[-1]] if at else []):
                np.minimum(best, other + np.uint8(1), out=best)
            new.append(np.minimum(best, np.uint8(above), out=best))
        row = new
    return row[q - p - low].astype(np.int64)


def _keys(letters: np.ndarray, start: int, width: int) -> np.ndarray:
    """A hash of each row's letters from ``start`` on; equal ones are compared anyway."""
    keys = np.zeros(len(letters), np.uint64)
    for c in range(start, start + width):
        keys = (keys ^ letters[:, c].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        keys ^= keys >> np.uint64(29)
    return keys


def _probes(p: int, q: int, d: int) -> Iterator[tuple[int, int, int]]:
    """(start in the first string, start in the second, width) of the segments that strings of lengths ``p`` and ``q`` may share."""
    cuts = [i * p // (d + 1) for i in range(d + 2)]
    for i, (start, stop) in enumerate(zip(cuts, cuts[1:], strict=False)):
        for shift in range(max(-i, q - p - d + i), min(i, q - p + d - i) + 1):
            if 0 <= start + shift and stop + shift <= q:
                yield start, start + shift, stop - start


def _meetings(a: np.ndarray, b: np.ndarray, d: int) -> Iterator[tuple[np.ndarray, np.ndarray]] | None:
    """Rows of ``a`` and ``b`` that share a segment, some of them again; None where these are too many."""
    tables, met = [], 0
    for start, other, width in _probes(a.shape[1], b.shape[1], d):
        x, y = _keys(a, start, width), _keys(b, other, width)
        i, j = np.argsort(x), np.argsort(y)
        x, y = x[i], y[j]
        low = np.searchsorted(y, x, "left")
        count = np.searchsorted(y, x, "right") - low
        met += int(count.sum())
        if met * SHARE > len(a) * len(b):
            return None
        own = np.flatnonzero(count)
        tables.append((i[own], low[own], count[own], j))

    def expanded() -> Iterator[tuple[np.ndarray, np.ndarray]]:
        for i, low, count, j in tables:
            ends = np.cumsum(count)
            total = int(ends[-1]) if len(ends) else 0
            for at in range(0, total, PAIRS):
                n = np.arange(at, min(at + PAIRS, total))
                of = np.searchsorted(ends, n, "right")
                yield i[of], j[low[of] + n - (ends[of] - count[of])]

    return expanded()


def _all(n: int, m: int, x: np.ndarray, y: np.ndarray, bits: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All pairs of rows whose outlines differ in ``bits`` at most."""
    wide, tall = min(m, 16 * PAIRS), max(1, 16 * PAIRS // max(1, m))
    for s in range(0, n, tall):
        for t in range(0, m, wide):
            i, j = np.nonzero(np.bitwise_count(x[s : s + tall, None] ^ y[t : t + wide]) <= bits)
            yield i + s, j + t


def near_pairs(left: list[str], right: list[str] | None, d: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(i, j, edits) of the strings of ``left`` and ``right`` within ``d`` edits, each pair once; without ``right`` those of ``left``
    among themselves, i < j or j < i."""
    first = by_length(left)
    second = first if right is None else by_length(right)
    for p, (rows, a, x) in first.items():
        for q in range(p if right is None else max(0, p - d), p + d + 1):
            if q not in second:
                continue
            others, b, y = second[q]
            bits, same = 2 * d - abs(p - q), right is None and p == q
            segments = _meetings(a, b, d)
            pairs = _all(len(a), len(b), x, y, bits) if segments is None else segments
            step = max(1, min(PAIRS, LETTERS // max(1, p, q)))
            held: list[tuple[np.ndarray, ...]] = []
            for i, j in pairs:
                kept = np.bitwise_count(x[i] ^ y[j]) <= bits
                if same:
                    kept &= i < j
                i, j = i[kept], j[kept]
                for at in range(0, len(i), step):
                    u, v = i[at : at + step], j[at : at + step]
                    e = edits_within(a[u], b[v], d)
                    near = e <= d
                    found = u[near], v[near], e[near].astype(np.uint8)
                    if segments is not None:
                        held.append(found)
                    elif near.any():
                        yield rows[found[0]], others[found[1]], found[2]
            if held:  # a pair may share several segments
                i, j, e = (np.concatenate(c) for c in zip(*held, strict=True))
                _, once = np.unique(i * len(b) + j, return_index=True)
                for at in range(0, len(once), PAIRS):
                    part = once[at : at + PAIRS]
                    yield rows[i[part]], others[j[part]], e[part]
