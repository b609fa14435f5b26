"""Join orders for twig matching, from estimated counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigstat.functions.decompose import Estimator
from twigstat.functions.twig import Twig


#: Twigs of at most so many nodes are planned over all orders.
EXACT_NODES = 12


def order(twig: Twig, estimator: Estimator) -> list[int]:
    """Nodes in the order they should be joined, so that the estimated partial matches of all steps add up to
    least: over all connected sets of nodes up to EXACT_NODES, beyond them greedily from the rarest label."""
    cost = lambda nodes: estimator.peel(twig.part(nodes))
    if len(twig) > EXACT_NODES:
        done = [min(range(len(twig)), key=lambda i: (cost((i,)), i))]
        while len(done) < len(twig):
            near = [v for v in range(len(twig)) if v not in done and twig.is_connected((*done, v))]
            done.append(min(near, key=lambda v: (cost((*done, v)), v)))
        return done
    best: dict[frozenset[int], tuple[float, list[int]]] = {frozenset((i,)): (cost((i,)), [i]) for i in range(len(twig))}
    for _ in range(len(twig) - 1):
        more: dict[frozenset[int], tuple[float, list[int]]] = {}
        for nodes, (paid, sequence) in best.items():
            for v in range(len(twig)):
                grown = nodes | {v}
                if v not in nodes and twig.is_connected(grown):
                    found = (paid + cost(tuple(grown)), [*sequence, v])
                    if grown not in more or found < more[grown]:
                        more[grown] = found
        best = more
    return next(iter(best.values()))[1]


def match(nodes: DataFrame, twig: Twig, sequence: list[int]) -> DataFrame:
    """All matches as columns n0, n1, ... (node ids by pre-order place), joined in the given order."""
    out = None
    for i in sequence:
        own = nodes.where(F.col("label") == twig.labels[i]).select(F.col("node_id").alias(f"n{i}"), F.col("parent_id").alias(f"p{i}"), F.col("mult").alias(f"m{i}"))
        if out is None:
            out = own
            continue
        up = twig.parents[i]
        if up >= 0 and f"n{up}" in out.columns:
            out = out.join(own, F.col(f"n{up}") == F.col(f"p{i}"))
        else:
            child = next(c for c in twig.children[i] if f"n{c}" in out.columns)
            out = out.join(own, F.col(f"n{i}") == F.col(f"p{child}"))
    return out.select(*(f"n{i}" for i in range(len(twig))), *(f"m{i}" for i in range(len(twig))))
