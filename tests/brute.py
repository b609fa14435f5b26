"""Counting by hand, without Spark: nested lists of (label, children)."""

from __future__ import annotations

import random


def matches(node, twig, at=0):
    """Ways to map ``twig`` (labels and children) below a data node."""
    if node[0] != twig.labels[at]:
        return 0
    out = 1
    for child in twig.children[at]:
        out *= sum(matches(c, twig, child) for c in node[1])
    return out


def count(node, twig):
    return matches(node, twig) + sum(count(c, twig) for c in node[1])


def random_tree(seed: int, size: int = 30, labels: str = "abcd"):
    rng = random.Random(seed)
    nodes = [(rng.choice(labels), [])]
    for _ in range(rng.randint(1, size) - 1):
        one = (rng.choice(labels), [])
        rng.choice(nodes)[1].append(one)
        nodes.append(one)
    return nodes[0]


def flat(tree):
    """(labels, parents) in pre-order."""
    labels, parents, stack = [], [], [(tree, -1)]
    while stack:
        (label, kids), up = stack.pop()
        labels.append(label)
        parents.append(up)
        stack += [(k, len(labels) - 1) for k in reversed(kids)]
    return tuple(labels), tuple(parents)
