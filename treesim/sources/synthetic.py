"""Synthetic trees: seeds grown breadth-first, then chains of mutations.

A seed has a target size drawn from N(size); its nodes, taken breadth-first, get a number of children drawn
from N(fanout), rounded and at least zero, and uniform labels, until the target is reached; a tree that dies out
keeps its smaller size. In a chain each node of a tree is altered with the probability ``decay``, by an insert,
a delete or a new label, equally likely, and the product is the next one's origin. The root is never deleted. An
inserted node takes a uniform run of consecutive children. All randomness is seeded by (seed, chain), so the
partitioning doesn't matter. The second number of N(a, b) is a standard deviation.
"""

from __future__ import annotations

import random
from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..functions.encode import ARROW_TREE, TREE, TREE_DDL, shape


@dataclass(frozen=True)
class Shape:
    fanout: float = 4
    fanout_dev: float = 0.5
    size: float = 50
    size_dev: float = 2
    labels: int = 8
    decay: float = 0.05


class Node:
    __slots__ = ("label", "children")

    def __init__(self, label: str):
        self.label, self.children = label, []


def seed_tree(s: Shape, rng: random.Random) -> Node:
    target = max(1, round(rng.gauss(s.size, s.size_dev)))
    draw = lambda: f"L{rng.randrange(s.labels)}"
    root = Node(draw())
    count, level = 1, [root]
    while level and count < target:
        below = []
        for node in level:
            for _ in range(max(0, round(rng.gauss(s.fanout, s.fanout_dev)))):
                if count == target:
                    break
                child = Node(draw())
                node.children.append(child)
                below.append(child)
                count += 1
        level = below
    return root


def copy(root: Node) -> Node:
    top = Node(root.label)
    todo = [(root, top)]
    while todo:
        a, b = todo.pop()
        for c in a.children:
            d = Node(c.label)
            b.children.append(d)
            todo.append((c, d))
    return top


def mutate(root: Node, s: Shape, rng: random.Random) -> tuple[Node, list[str]]:
    """A mutated copy, and the operations applied: at most that many separate the two trees."""
    root = copy(root)
    nodes: list[tuple[Node, Node | None]] = []
    todo: list[tuple[Node, Node | None]] = [(root, None)]
    while todo:
        node, parent = todo.pop()
        nodes.append((node, parent))
        todo += [(c, node) for c in reversed(node.children)]
    parent_of = {id(n): p for n, p in nodes}
    log = []
    for node, _ in nodes:
        if rng.random() >= s.decay:
            continue
        op, parent = rng.choice(("insert", "delete", "relabel")), parent_of[id(node)]
        if op == "relabel":
            node.label = f"L{rng.randrange(s.labels)}"
        elif op == "insert":
            a = rng.randint(0, len(node.children))
            b = rng.randint(a, len(node.children))
            new = Node(f"L{rng.randrange(s.labels)}")
            new.children = node.children[a:b]
            node.children[a:b] = [new]
            parent_of[id(new)] = node
            for c in new.children:
                parent_of[id(c)] = new
        elif parent is None:
            continue
        else:
            at = parent.children.index(node)
            parent.children[at : at + 1] = node.children
            for c in node.children:
                parent_of[id(c)] = parent
            node.children = []
        log.append(op)
    return root, log


def flatten(root: Node) -> tuple[list[str], list[int]]:
    labels, depths, todo = [], [], [(root, 0)]
    while todo:
        node, d = todo.pop()
        labels.append(node.label)
        depths.append(d)
        todo += [(c, d + 1) for c in reversed(node.children)]
    return labels, depths


def chain(s: Shape, steps: int, seed: int, number: int) -> Iterator[tuple[list[str], list[int]]]:
    rng = random.Random(f"{seed}/{number}")
    tree = seed_tree(s, rng)
    for _ in range(steps):
        yield flatten(tree)
        tree, _ = mutate(tree, s, rng)


def synthetic_trees(spark: SparkSession, s: Shape, count: int = 2000, seeds: int = 10, seed: int = 7) -> DataFrame:
    """count trees in so many independent chains; a task works on whole chains."""
    import pyarrow as pa

    steps = -(-count // seeds)

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for number in batch.column(0).to_pylist():
                rows = [shape(i, *t) for k, t in enumerate(chain(s, steps, seed, number)) if (i := number * steps + k) < count]
                if rows:
                    yield pa.RecordBatch.from_pydict(dict(zip(TREE.fieldNames(), map(list, zip(*rows, strict=True)), strict=True)), schema=ARROW_TREE())

    return spark.range(seeds).repartition(min(seeds, 64)).mapInArrow(run, TREE_DDL)
