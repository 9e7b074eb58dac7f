"""Independent, slow definitions to test against."""

import random
from functools import lru_cache

from treesim.functions.encode import shape
from treesim.sources.markup import parse_brackets

FILL = ""


def tree(text, tree_id=0):
    return shape(tree_id, *parse_brackets(text))


def random_tree(n, labels, rng):
    depths = [0]
    for _ in range(n - 1):
        depths.append(rng.randint(1, depths[-1] + 1))
    return shape(0, [rng.choice(labels) for _ in range(n)], depths)


def forest(t):
    _, n, label, _, size, _ = t

    def sub(i):
        kids, j = [], i + 1
        while j < i + size[i]:
            kids.append(sub(j))
            j += size[j]
        return (label[i], tuple(kids))

    return (sub(0),)


@lru_cache(None)
def weight(f):
    return sum(1 + weight(c) for _, c in f)


@lru_cache(None)
def edit(a, b):
    """Forest recursion on the rightmost roots."""
    if not a:
        return weight(b)
    if not b:
        return weight(a)
    (x, kx), (y, ky) = a[-1], b[-1]
    return min(edit(a[:-1] + kx, b) + 1, edit(a, b[:-1] + ky) + 1, edit(a[:-1], b[:-1]) + edit(kx, ky) + (x != y))


def distance(s, t):
    return edit(forest(s), forest(t))


def links(t):
    _, n, _, parent, size, _ = t
    left = [i + 1 if size[i] > 1 else -1 for i in range(n)]
    right = [i + size[i] if parent[i] >= 0 and i + size[i] < parent[i] + size[parent[i]] else -1 for i in range(n)]
    return left, right


def positioned(t, q):
    """(branch, pre, post) of every node."""
    _, n, label, _, size, depth = t
    left, right = links(t)

    def of(i, level):
        if i < 0:
            return (FILL,) * (2**level - 1)
        return (label[i],) if level == 1 else (label[i], *of(left[i], level - 1), *of(right[i], level - 1))

    return [(of(i, q), i + 1, i + size[i] - depth[i]) for i in range(n)]


def largest_matching(xs, ys, reach):
    """By recursion over all choices; small inputs only."""

    @lru_cache(None)
    def go(i, used):
        if i == len(xs):
            return 0
        best = go(i + 1, used)
        for j, (p, o) in enumerate(ys):
            if not used >> j & 1 and abs(xs[i][0] - p) <= reach and abs(xs[i][1] - o) <= reach:
                best = max(best, 1 + go(i + 1, used | 1 << j))
        return best

    return go(0, 0)


def rng(seed):
    return random.Random(seed)
