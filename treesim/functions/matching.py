"""Positional matching of branches, and the bounds that come from it. Plain functions on sorted vectors.

Two nodes of the same branch may be paired at range r if their preorder numbers differ by at most r and so do
their postorder numbers. ``exact`` finds the largest pairing; ``pre`` and ``post`` look at one order only, where
two pointers are optimal, and ``relaxed`` takes the smaller of the two for each branch. Each of them is at least as
large as the true one, so a bound made with it stays a lower bound, and each grows with the range.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator, Sequence

import numpy as np

MODES = ("pre", "post", "relaxed", "exact")


def groups(b: Sequence[int], pre: Sequence[int], post: Sequence[int]) -> dict[int, tuple[list[int], list[int]]]:
    """branch -> (ascending preorder numbers, postorder numbers of the same nodes)."""
    out: dict[int, tuple[list[int], list[int]]] = defaultdict(lambda: ([], []))
    for k, i, j in zip(b, pre, post, strict=True):
        x = out[k]
        x[0].append(i)
        x[1].append(j)
    return out


def pointers(x: list[int], y: list[int], reach: int) -> int:
    """The largest pairing of two ascending lists whose partners differ by at most ``reach``."""
    if len(x) == 1 and len(y) == 1:
        return int(-reach <= x[0] - y[0] <= reach)
    i = j = paired = 0
    m, n = len(x), len(y)
    while i < m and j < n:
        d = x[i] - y[j]
        if d > reach:
            j += 1
        elif d < -reach:
            i += 1
        else:
            i, j, paired = i + 1, j + 1, paired + 1
    return paired


def augmenting(a: tuple[list[int], list[int]], b: tuple[list[int], list[int]], reach: int) -> int:
    """The largest pairing with both orders, by augmenting paths (searched without recursion)."""
    options = [[j for j in range(len(b[0])) if abs(a[0][i] - b[0][j]) <= reach and abs(a[1][i] - b[1][j]) <= reach] for i in range(len(a[0]))]
    partner = [-1] * len(b[0])
    paired = 0
    for i in range(len(options)):
        came: dict[int, tuple[int, int]] = {}
        todo, end = [i], -1
        while todo and end < 0:
            at = todo.pop()
            for j in options[at]:
                if j in came:
                    continue
                came[j] = (at, -1)
                if partner[j] < 0:
                    end = j
                    break
                todo.append(partner[j])
        if end >= 0:
            paired += 1
            j = end
            while j >= 0:
                at = came[j][0]
                before = next((k for k in range(len(partner)) if partner[k] == at), -1)
                partner[j] = at
                if at == i:
                    break
                j = before
    return paired


def matched(a: dict, b: dict, reach: int, mode: str = "relaxed") -> int:
    """The number of paired nodes over all branches that both trees have."""
    if len(b) < len(a):
        a, b = b, a
    total = 0
    for k, x in a.items():
        y = b.get(k)
        if y is None:
            continue
        if mode == "exact":
            total += augmenting(x, y, reach)
            continue
        if mode != "post":
            first = pointers(x[0], y[0], reach)
            if mode == "pre" or not first:
                total += first
                continue
        second = pointers(sorted(x[1]), sorted(y[1]), reach)
        total += second if mode == "post" else min(first, second)
    return total


def positional_distance(a: dict, n_a: int, b: dict, n_b: int, reach: int, mode: str = "relaxed") -> int:
    return n_a + n_b - 2 * matched(a, b, reach, mode)


def optimistic(a: dict, n_a: int, b: dict, n_b: int, c: int, mode: str = "relaxed", search: str = "bisect") -> int:
    """The smallest range m, from the size gap on, whose positional distance is at most c * m."""
    low, high = abs(n_a - n_b), max(n_a, n_b)
    holds = lambda m: positional_distance(a, n_a, b, n_b, m, mode) <= c * m
    if holds(low):
        return low
    if search == "scan":
        return next(m for m in range(low + 1, high + 1) if holds(m))
    low += 1
    while low < high:
        middle = (low + high) // 2
        if holds(middle):
            high = middle
        else:
            low = middle + 1
    return low


#: Trees of a shelf, and bytes of its bits.
TREES = 8192
SPACE = 1 << 25


class Shelf:
    """The vectors of many trees as bits, a bit for each tree: at each place in one order (from 1) and for each branch, the trees
    that have it there."""

    def __init__(self, b: list[np.ndarray], order: list[np.ndarray]):
        self.count = len(b)
        self.size = np.array([len(x) for x in b], dtype=np.int64)
        self.words = -(-self.count // 64)
        owner = np.repeat(np.arange(self.count), self.size)
        keys, places = (np.concatenate(x) if len(x) else np.zeros(0, np.int64) for x in (b, order))
        at = np.lexsort((keys, places))
        keys, places, owner = keys[at], places[at], owner[at]
        fresh = np.flatnonzero(np.concatenate([[True], (keys[1:] != keys[:-1]) | (places[1:] != places[:-1])])) if len(keys) else np.zeros(0, np.int64)
        row = np.repeat(np.arange(len(fresh)), np.diff(np.append(fresh, len(keys))))
        self.bits = np.zeros((len(fresh) + 1, self.words), np.uint64)
        np.bitwise_or.at(self.bits, (row, owner // 64), np.uint64(1) << (owner % 64).astype(np.uint64))
        self.rows = dict(zip(zip(places[fresh].tolist(), keys[fresh].tolist(), strict=True), range(len(fresh)), strict=True))

    def at(self, place: int, branch: int) -> np.ndarray:
        return self.bits[self.rows.get((place, branch), -1)]  # the last row is empty


def shelves(b: list[np.ndarray], pre: list[np.ndarray], post: list[np.ndarray]) -> Iterator[tuple[int, int, tuple[Shelf, Shelf]]]:
    """(from, to, shelf by preorder, by postorder), of as many trees as there is space for."""
    todo = [(i, min(i + TREES, len(b))) for i in range(0, len(b), TREES)][::-1]
    while todo:
        i, j = todo.pop()
        places = [np.concatenate([k.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + o.astype(np.uint64) for k, o in zip(b[i:j], order[i:j], strict=True)]) for order in (pre, post)]
        if j - i > 64 and max(len(np.unique(x)) for x in places) * (j - i) > SPACE * 8:
            todo += [((i + j) // 2, j), (i, (i + j) // 2)]
        else:
            yield i, j, (Shelf(b[i:j], pre[i:j]), Shelf(b[i:j], post[i:j]))


def shelf_matched(branches: list[int], shelf: Shelf, reach: int) -> dict[int, list[np.ndarray]]:
    """branches: of a tree, in one order. For each of them the number of ``pointers`` with every tree of the shelf, as binary
    digits: an array of bits for each digit, the lowest first.

    Places are walked in order. Of a branch, only nodes of one of both trees can be waiting for a partner, up to ``reach`` places
    back; the one that waits longest is taken, as the two pointers do. What a query node does is the same bit
    arithmetic for all trees, and at a place a tree has one node."""
    every = np.full(shelf.words, np.uint64(2**64 - 1))
    known = len(branches)
    last = int(shelf.size.max(initial=0)) + reach
    counts: dict[int, list[np.ndarray]] = {}
    waiting: dict[int, tuple[int, np.ndarray]] = {}  # place -> (branch of the query's node, trees where it has no partner)
    free: dict[int, dict[int, np.ndarray]] = {}  # place -> branch -> trees whose node there has no partner

    def add(branch: int, more: np.ndarray) -> None:
        digits = counts.setdefault(branch, [])
        for d in range(len(digits)):
            digits[d], more = digits[d] ^ more, digits[d] & more
            if not more.any():
                return
        if more.any():
            digits.append(more)

    for place in range(1, min(max(known, 1), last) + reach + 1):
        near = range(max(1, place - reach), place)
        wanted = set(branches[max(0, place - reach - 1) : place + reach])  # no others are near
        mine = {key: shelf.at(place, key) for key in wanted if (place, key) in shelf.rows}
        for j in near:  # nodes of the query that wait, the longest first
            if j in waiting and waiting[j][0] in mine:
                key, open_ = waiting[j]
                met = open_ & mine[key]
                add(key, met)
                waiting[j] = key, open_ & ~met
                mine[key] = mine[key] & ~met
        if place <= known:
            key, open_ = branches[place - 1], every
            for j in near:
                theirs = free.get(j, {}).get(key)
                if theirs is not None:
                    met = open_ & theirs
                    add(key, met)
                    open_ = open_ & ~met
                    free[j][key] = theirs & ~met
            if key in mine:
                met = open_ & mine[key]
                add(key, met)
                open_ = open_ & ~met
                mine[key] = mine[key] & ~met
            waiting[place] = key, open_
        free[place] = mine
        waiting.pop(place - reach, None)
        free.pop(place - reach, None)
    return counts


def shelf_distances(b: np.ndarray, pre: np.ndarray, post: np.ndarray, shelves: tuple[Shelf, Shelf], reach: int, mode: str) -> np.ndarray:
    """The positional distance of one tree to every tree of a shelf (by preorder, by postorder); mode pre, post or relaxed."""
    total = np.zeros(shelves[0].words * 64, np.int32)
    found = []
    for order, shelf, wanted in ((pre, shelves[0], mode != "post"), (post, shelves[1], mode != "pre")):
        if wanted:
            found.append(shelf_matched(b[np.argsort(order)].tolist(), shelf, reach))
    for branch in found[0]:
        digits = found[0][branch]
        if len(found) == 2:
            digits = least(digits, found[1].get(branch, []))
        for d, bits in enumerate(digits):
            total += np.left_shift(np.unpackbits(bits.view(np.uint8), bitorder="little"), d, dtype=np.int32)
    return len(b) + shelves[0].size - 2 * total[: shelves[0].count]


def least(x: list[np.ndarray], y: list[np.ndarray]) -> list[np.ndarray]:
    """The smaller of two numbers in binary digits, for each bit place."""
    width = max(len(x), len(y))
    none = np.zeros_like((x + y)[0]) if width else None
    x, y = (v + [none] * (width - len(v)) for v in (x, y))
    below = none  # where x is smaller in the digits so far
    for p, q in zip(x, y, strict=True):
        below = (~p & q) | (~(p ^ q) & below)
    return [(below & p) | (~below & q) for p, q in zip(x, y, strict=True)]
