"""Golden example, properties and traps of the plain functions."""

import pytest

from treesim.functions import matching
from treesim.functions import ted as distances
from treesim.functions.branches import factor
from treesim.functions.encode import shape
from treesim.functions.ted import edit_distance
from treesim.sources import synthetic
from treesim.sources.markup import parse_brackets, parse_html, parse_xml, to_brackets

from . import brute

T1, T2 = brute.tree("a(b(c,d),b(c,d),e)"), brute.tree("a(b(c,d,b(e)),c,d,e)")


def groups(t, q=2):
    return matching.groups(*zip(*[(hash(b), i, j) for b, i, j in brute.positioned(t, q)], strict=True))


def bag(s, t, q=2):
    return s[1] + t[1] - 2 * matching.matched(groups(s, q), groups(t, q), 10**6)


def ted(s, t, **k):
    return edit_distance((s[2], s[4], s[5]), (t[2], t[4], t[5]), **k)


def test_golden():
    assert [bag(T1, T2, q) for q in (1, 2, 3, 4)] == [1, 9, 15, 15]
    assert [matching.positional_distance(groups(T1), 8, groups(T2), 9, r) for r in (0, 1, 2, 9)] == [15, 11, 9, 9]
    assert matching.optimistic(groups(T1), 8, groups(T2), 9, 5) == 2
    assert ted(T1, T2) == brute.distance(T1, T2) == 3


@pytest.mark.parametrize("a,b,d", [("a(a,a(a))", "a(a(a,a))", 2), ("a(a,a)", "a(b,b)", 2), ("a", "b", 1), ("a", "a", 0), ("a(b(c(d(e))))", "a", 4), ("a(b,c,d,e)", "a(e)", 3)])
def test_small_pairs(a, b, d):
    s, t = brute.tree(a), brute.tree(b)
    assert ted(s, t) == d
    for mode in matching.MODES:
        assert matching.optimistic(groups(s), s[1], groups(t), t[1], 5, mode) <= d


def test_zero_bag_distance_is_not_identity():
    s, t = brute.tree("a(a,a(a))"), brute.tree("a(a(a,a))")
    assert bag(s, t, 2) == 0 and bag(s, t, 3) == 4 and ted(s, t) == 2


def test_first_true_range():
    s, t = brute.tree("a(a,a)"), brute.tree("a(b,b)")
    assert matching.optimistic(groups(s), 3, groups(t), 3, 5) == matching.optimistic(groups(s), 3, groups(t), 3, 5, search="scan") <= 2


def test_edit_distance_and_bounds_on_random_trees():
    r = brute.rng(1)
    for _ in range(500):
        s, t = brute.random_tree(r.randint(1, 8), "abc", r), brute.random_tree(r.randint(1, 8), "abc", r)
        d = brute.distance(s, t)
        assert ted(s, t) == d == ted(t, s)
        for limit in (0, 1, 3, 20):
            assert ted(s, t, limit=limit) == min(d, limit + 1)
        assert abs(s[1] - t[1]) <= d
        before = 0
        for q in (1, 2, 3, 4):
            x = bag(s, t, q)
            assert x <= factor(q) * d and x >= before
            before = x
            for mode in matching.MODES:
                last = 10**9
                for reach in range(9):
                    p = matching.positional_distance(groups(s, q), s[1], groups(t, q), t[1], reach, mode)
                    assert x <= p <= last
                    last = p
                o = matching.optimistic(groups(s, q), s[1], groups(t, q), t[1], factor(q), mode)
                assert o == matching.optimistic(groups(s, q), s[1], groups(t, q), t[1], factor(q), mode, "scan")
                assert -(-x // factor(q)) <= o <= d
                assert (matching.positional_distance(groups(s, q), s[1], groups(t, q), t[1], d, mode) <= factor(q) * d)


def test_triangle():
    r = brute.rng(2)
    for _ in range(200):
        s, t, u = (brute.random_tree(r.randint(1, 9), "ab", r) for _ in range(3))
        assert bag(s, u) <= bag(s, t) + bag(t, u) and bag(s, t) == bag(t, s) and bag(s, s) == 0
        assert ted(s, u) <= ted(s, t) + ted(t, u)


def test_exact_matching_is_largest():
    r = brute.rng(3)
    for _ in range(300):
        xs = sorted((r.randint(1, 9), r.randint(1, 9)) for _ in range(r.randint(1, 5)))
        ys = sorted((r.randint(1, 9), r.randint(1, 9)) for _ in range(r.randint(1, 5)))
        a, b = tuple(map(list, zip(*xs, strict=True))), tuple(map(list, zip(*ys, strict=True)))
        for reach in (0, 1, 3):
            want = brute.largest_matching(xs, ys, reach)
            assert matching.augmenting(a, b, reach) == want
            assert matching.matched({1: a}, {1: b}, reach) >= want


def test_costs():
    assert ted(brute.tree("a(b)"), brute.tree("a(c)"), costs=(5, 1, 1)) == 2
    assert ted(brute.tree("a(b)"), brute.tree("a(b,c)"), costs=(1, 3, 1)) == 3


def test_q_is_checked():
    for q in (0, 7):
        with pytest.raises(ValueError):
            factor(q)


def test_mutations_bound_the_distance():
    s = synthetic.Shape(size=12, labels=3, decay=0.2)
    r = brute.rng(4)
    for _ in range(60):
        root = synthetic.seed_tree(s, r)
        new, log = synthetic.mutate(root, s, r)
        a, b = (brute.shape(0, *synthetic.flatten(x)) for x in (root, new))
        assert ted(a, b) <= len(log)
        assert bag(a, b) <= sum(4 if op == "relabel" else 5 for op in log)


def test_generator_statistics():
    s = synthetic.Shape(fanout=4, size=50, labels=8, decay=0.05)
    r = brute.rng(5)
    trees = [synthetic.flatten(synthetic.seed_tree(s, r)) for _ in range(100)]
    assert 48 < sum(len(x) for x, _ in trees) / 100 < 52
    assert {x for labels, _ in trees for x in labels} == {f"L{i}" for i in range(8)}
    ops = sum(len(synthetic.mutate(synthetic.seed_tree(s, r), s, r)[1]) for _ in range(100))
    assert 0.035 < ops / 5000 < 0.065
    assert list(synthetic.chain(s, 3, 7, 1)) == list(synthetic.chain(s, 3, 7, 1))


def test_brackets_round_trip():
    r = brute.rng(6)
    for _ in range(100):
        t = brute.random_tree(r.randint(1, 12), ["a", "b(", "c,d", "é\\", ")"], r)
        assert parse_brackets(to_brackets(t[2], t[5])) == (t[2], t[5])
    assert parse_brackets("") == (["∅"], [0]) and parse_brackets("a(,b)") == (["a", "∅", "b"], [0, 1, 1])


def test_markup():
    labels, depths = parse_html("<div><p>one<p>two<br><ul><li>x<li>y</ul></div></b><img>")
    assert labels == ["#doc", "div", "p", "p", "br", "ul", "li", "li", "img"]
    assert depths == [0, 1, 2, 2, 3, 2, 3, 3, 1]
    assert parse_html(None) == (["#doc"], [0])
    assert parse_html("<p>text", text=True)[0] == ["#doc", "p", "#text0"]
    assert parse_xml("<a><b/><c><d/></c></a>") == (["a", "b", "c", "d"], [0, 1, 1, 2])
    assert parse_xml("<a>") == (["#error"], [0])


def test_distances_in_batches():
    """Many pairs at once, with any costs and limits, equal one pair at a time."""
    import random

    rng = random.Random(12)
    trees = []
    for _ in range(45):
        depths = [0]
        for _ in range(rng.randint(0, 11)):
            depths.append(rng.randint(1, depths[-1] + 1))
        row = shape(0, [rng.choice("abc") for _ in depths], depths)
        trees.append((row[2], row[4], row[5]))
    pairs = [(a, b) for a in trees for b in trees[:30]]
    for costs in ((1, 1, 1), (3, 1, 2), (1, 2, 2)):
        limits = [rng.choice([None, 0, 3, 8]) for _ in pairs]
        want = [distances.edit_distance(a, b, m, costs) for (a, b), m in zip(pairs, limits, strict=True)]
        assert distances.edit_distances(pairs, costs, limits).tolist() == want
        assert distances.edit_distances([(b, a) for a, b in pairs[:200]], costs).tolist() == [distances.edit_distance(b, a, None, costs) for a, b in pairs[:200]]
    assert len(distances.edit_distances([])) == 0


def test_mix_of_operations_bounds_the_bag_distance():
    """A relabelled node changes the bag by 4 at most, an inserted or deleted one by 5."""
    import random
    from collections import Counter

    from treesim.sources.synthetic import Shape, flatten, mutate, seed_tree

    rng = random.Random(3)
    for _ in range(150):
        s = Shape(size=16, labels=3, decay=0.15)
        tree = seed_tree(s, rng)
        other, log = mutate(tree, s, rng)
        bags = [Counter(tuple(b) for b, *_ in brute.positioned(shape(0, *flatten(t)), 2)) for t in (tree, other)]
        assert sum(((bags[0] - bags[1]) + (bags[1] - bags[0])).values()) <= sum(4 if op == "relabel" else 5 for op in log)
