"""Levenshtein distances of many strings to many: prefixes in common are worked out once on both sides.

Each side is a trie. The distance of two prefixes follows from those of the prefixes that are a letter shorter, so that a
pair of nodes costs three lookups in arrays of small numbers, whatever the length of the strings.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np


class Trie:
    """Strings as nodes level by level: ``levels`` has (parent's place in the level above, letter) of all nodes of a level.

    ``weights`` has for each level the summed weights of the strings that end at its nodes, ``length`` and ``place`` the level
    of each string's node and its place there."""

    def __init__(self, strings: list[str], weights: np.ndarray):
        length = np.fromiter(map(len, strings), np.int64, len(strings))
        letters = np.frombuffer("".join(strings).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
        start = np.cumsum(length) - length
        weights = np.asarray(weights, np.float64)
        node = np.zeros(len(strings), np.int64)
        self.levels, self.weights = [], [np.array([weights[length == 0].sum()])]
        for depth in range(1, int(length.max(initial=0)) + 1):
            on = np.flatnonzero(length >= depth)
            keys, place = np.unique(node[on] << 32 | letters[start[on] + depth - 1], return_inverse=True)
            node[on] = place
            self.levels.append((keys >> 32, (keys & 0xFFFFFFFF).astype(np.uint32)))
            ends = length[on] == depth
            self.weights.append(np.bincount(place[ends], weights[on][ends], len(keys)))
        self.length, self.place = length, node

    def rows(self) -> np.ndarray:
        """The nodes of the strings, counted level by level."""
        return np.cumsum([0, 1, *(len(p) for p, _ in self.levels)])[self.length] + self.place


def distances(one: Trie, two: Trie) -> Iterator[tuple[int, np.ndarray]]:
    """For each level of ``two`` the distances of all nodes of ``one`` (rows, level by level) to its nodes (columns)."""
    most = len(one.levels) + len(two.levels)
    kind = np.uint8 if most < 255 else np.uint16 if most < 65535 else np.uint32
    begin = np.cumsum([0, 1, *(len(p) for p, _ in one.levels)])
    above = np.repeat(np.arange(len(begin) - 1), np.diff(begin)).astype(kind)[:, None]  # to the empty string: the length
    yield 0, above
    for depth, (parent, letter) in enumerate(two.levels, 1):
        above = np.take(above, parent, axis=1)
        now = np.empty_like(above)
        now[0] = depth
        known, code = np.unique(np.concatenate([letter, *(other for _, other in one.levels)]), return_inverse=True)
        differs = (np.arange(len(known))[:, None] != code[: len(letter)][None, :]).astype(kind)  # a row for each letter
        code = code[len(letter) :]
        for k, (place, other) in enumerate(one.levels, 1):
            shorter, here = begin[k - 1] + place, slice(begin[k], begin[k + 1])
            fewest = np.take(now, shorter, axis=0)
            np.minimum(fewest, above[here], out=fewest)
            fewest += 1
            replaced = np.take(above, shorter, axis=0)
            replaced += np.take(differs, code[begin[k] - 1 : begin[k + 1] - 1], axis=0)
            np.minimum(fewest, replaced, out=now[here])
        yield depth, now
        above = now


#: Distances counted at a time: so few that they stay in a core's cache.
AT_ONCE = 1 << 17


def counts(one: Trie, two: Trie) -> np.ndarray:
    """At place d the pairs of strings at distance d, weight times weight."""
    out = np.zeros(len(one.levels) + len(two.levels) + 1)
    weights = np.concatenate(one.weights)
    ends = np.flatnonzero(weights)
    for depth, table in distances(one, two):
        columns = np.flatnonzero(two.weights[depth])
        step = max(1, AT_ONCE // max(len(columns), 1))
        for i in range(0, len(ends) if len(columns) else 0, step):
            rows = ends[i : i + step]
            some = np.take(table, rows, axis=0)
            if len(columns) < table.shape[1]:
                some = some[:, columns]
            out += np.bincount(some.ravel(), np.outer(weights[rows], two.weights[depth][columns]).ravel(), len(out))
    return out


def counts_by_row(one: Trie, two: Trie) -> np.ndarray:
    """For each string of ``one`` a row with the weight of the strings of ``two`` at each distance."""
    most = max(len(one.levels), len(two.levels)) + 1
    rows = one.rows()
    out = np.zeros((len(rows), most))
    for depth, table in distances(one, two):
        columns = np.flatnonzero(two.weights[depth])
        weights = two.weights[depth][columns]
        step = max(1, AT_ONCE // max(len(columns), 1))
        for i in range(0, len(rows) if len(columns) else 0, step):
            some = np.take(table, rows[i : i + step], axis=0)
            if len(columns) < table.shape[1]:
                some = some[:, columns]
            keys = some + (np.arange(len(some)) * most)[:, None]
            out[i : i + step] += np.bincount(keys.ravel(), np.broadcast_to(weights, some.shape).ravel(), len(some) * most).reshape(-1, most)
    return out


def close(one: Trie, two: Trie, limit: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Strings of ``one`` and of ``two``, by number, and their distances, where these are within the limit of the one."""
    rows = one.rows()
    for depth, table in distances(one, two):
        strings = np.flatnonzero(two.length == depth)
        step = max(1, AT_ONCE // max(len(strings), 1))
        most = np.minimum(limit, np.iinfo(table.dtype).max).astype(table.dtype)
        for i in range(0, len(rows) if len(strings) else 0, step):
            some = np.take(table, rows[i : i + step], axis=0)[:, two.place[strings]]
            a, b = np.nonzero(some <= most[i : i + step, None])
            if len(a):
                yield a + i, strings[b], some[a, b]
