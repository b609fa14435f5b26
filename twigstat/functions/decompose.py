"""Estimates of a twig's count from the counts of small twigs.

``Estimator`` looks twigs of at most k nodes up in a summary and splits larger ones: ``peel``
removes two outer nodes and recurses, ``cover`` slides pieces of k nodes over the pre-order,
``path`` multiplies along a path. Equal sub-twigs are estimated once.
"""

from __future__ import annotations

import math
import statistics
from collections.abc import Callable, Mapping
from itertools import combinations, product

from twigstat.functions.twig import Twig, parse

VOTES: dict[str, Callable[[list[float]], float]] = {
    "mean": statistics.fmean,
    "median": statistics.median,
    "trimmed": lambda v: statistics.fmean(sorted(v)[1:-1] if len(v) > 2 else v),
    "geomean": lambda v: math.exp(statistics.fmean(map(math.log, v))) if min(v) > 0 else 0.0,
}
#: Products of more factors are summed as logarithms.
DIRECT_FACTORS = 8


def combine(left: float, right: float, common: float) -> float:
    """The count of a union of two twigs, if what they add to their common part is independent."""
    return left * right / common if common else 0.0


def ratio(above: list[float], below: list[float]) -> float:
    """The product of ``above`` over the product of ``below``; 0 if a factor is 0."""
    if not all(above) or not all(below):
        return 0.0
    if len(above) > DIRECT_FACTORS:
        return math.exp(math.fsum(map(math.log, above)) - math.fsum(map(math.log, below)))
    return math.prod(above) / math.prod(below)


def cover_pieces(twig: Twig, k: int, fill: str = "ancestor", choice: Callable | None = None) -> list[tuple[tuple[int, ...], tuple[int, ...]]]:
    """(piece, overlap) node sets: the first k nodes in pre-order, then for each later node v a
    connected piece of v and k - 1 nodes covered before. ``ancestor`` goes up from v first, then
    takes covered neighbours, latest first; ``rightmost`` always takes the latest covered
    neighbour; ``choice`` picks among all pieces."""
    out = [(tuple(range(min(k, len(twig)))), ())]
    for v in range(k, len(twig)):
        if choice:
            options = [s for s in combinations(range(v), k - 1) if twig.is_connected((*s, v))]
            overlap = choice(options, v)
        else:
            piece = [v, twig.parents[v]] if k > 1 else [v]
            if fill == "ancestor":
                while len(piece) < k and twig.parents[piece[-1]] >= 0:
                    piece.append(twig.parents[piece[-1]])
            while len(piece) < k:
                near = [c for c in range(v) if c not in piece and (twig.parents[c] in piece or any(twig.parents[p] == c for p in piece))]
                piece.append(max(near))
            overlap = tuple(sorted(piece[1:]))
        out.append((tuple(sorted((*overlap, v))), overlap))
    return out


class Estimator:
    """Estimates over one summary (code -> count).

    In a full summary an absent twig of at most k nodes occurs nowhere. In a pruned one (``pruned``)
    an absent twig of three or more nodes is derived again; twigs known to occur nowhere are stored
    with a count of 0.
    """

    def __init__(self, summary: Mapping[str, float], k: int, pruned: bool = False, pick: str = "last", fill: str = "ancestor", max_covers: int = 64):
        self.summary, self.k, self.pruned, self.pick, self.fill, self.max_covers = summary, k, pruned, pick, fill, max_covers
        self.lookups = self.votes = 0
        self._memo: dict[tuple[str, str | None], float] = {}

    def known(self, twig: Twig) -> float | None:
        """The stored count; 0 if absence means that; None if it must be derived."""
        if len(twig) > self.k:
            return None
        self.lookups += 1
        found = self.summary.get(twig.code)
        return 0.0 if found is None and (len(twig) <= 2 or not self.pruned) else found

    def pairs(self, twig: Twig) -> list[tuple[int, int]]:
        return list(combinations(twig.peelable(), 2))

    def _chosen(self, twig: Twig) -> tuple[int, int]:
        pairs = self.pairs(twig)
        if self.pick == "last":
            nodes = twig.peelable()
            return (nodes[0], nodes[-1]) if twig.is_path else (nodes[-2], nodes[-1])
        if self.pick in ("first", "root_first"):
            return pairs[0] if self.pick == "first" or 0 in pairs[0] else pairs[-1]
        if self.pick == "max_common_sigma":
            return max(pairs, key=lambda p: (self.peel(twig.without(*p)), p))
        raise ValueError(f"no pair rule {self.pick!r}")

    def step(self, twig: Twig, pair: tuple[int, int], vote: str | None) -> float:
        parts = [twig.without(pair[0]), twig.without(pair[1]), twig.without(*pair)]
        return combine(*(self.peel(p, vote) for p in parts))

    def peel(self, twig: Twig, vote: str | None = None) -> float:
        if (twig.code, vote) in self._memo:
            return self._memo[twig.code, vote]
        value = self.known(twig)
        if value is None:
            if vote:
                options = [self.step(twig, pair, vote) for pair in self.pairs(twig)]
                self.votes += len(options)
                value = VOTES[vote](options)
            else:
                value = self.step(twig, self._chosen(twig), None)
        self._memo[twig.code, vote] = float(value)
        return float(value)

    def spread(self, twig: Twig, vote: str = "mean") -> tuple[float, float]:
        """The smallest and largest vote at the top."""
        known = self.known(twig)
        options = [known] if known is not None else [self.step(twig, pair, vote) for pair in self.pairs(twig)]
        return min(options), max(options)

    def _piece(self, twig: Twig, nodes: tuple[int, ...]) -> float:
        part = twig.part(nodes)
        value = self.known(part)
        return self.peel(part) if value is None else value

    def _product(self, twig: Twig, pieces) -> float:
        return ratio([self._piece(twig, p) for p, _ in pieces], [self._piece(twig, o) for _, o in pieces if o])

    def cover(self, twig: Twig, vote: str | None = None) -> float:
        if len(twig) <= self.k:
            return self._piece(twig, tuple(range(len(twig))))
        if self.fill == "max_sigma":
            pick = lambda options, v: max(options, key=lambda s: (self._piece(twig, s), s))
            return self._product(twig, cover_pieces(twig, self.k, choice=pick))
        if not vote:
            return self._product(twig, cover_pieces(twig, self.k, self.fill))
        options = [[s for s in combinations(range(v), self.k - 1) if twig.is_connected((*s, v))] for v in range(self.k, len(twig))]
        number = math.prod(map(len, options))
        if number > self.max_covers:
            self.votes += number
            return self._folded(twig, options, vote)
        values = []
        for overlaps in product(*options):
            pieces = [(tuple(range(self.k)), ()), *((tuple(sorted((*o, v))), o) for v, o in enumerate(overlaps, self.k))]
            values.append(self._product(twig, pieces))
        self.votes += len(values)
        return VOTES[vote](values)

    def _folded(self, twig: Twig, options: list[list[tuple[int, ...]]], vote: str) -> float:
        """The vote of all covers, node by node: the mean of the products is the product of the means."""
        if vote not in ("mean", "geomean"):
            raise ValueError(f"over {self.max_covers} covers: a {vote} vote needs each of them")
        value = self._piece(twig, tuple(range(self.k)))
        for v, overlaps in enumerate(options, self.k):
            value *= VOTES[vote]([ratio([self._piece(twig, tuple(sorted((*o, v))))], [self._piece(twig, o)]) for o in overlaps])
        return value

    def path(self, twig: Twig) -> float:
        """The order-k path formula; ``twig`` must be a path."""
        if not twig.is_path:
            raise ValueError(f"{twig.code} is not a path")
        n, k = len(twig), self.k
        if n <= k:
            return self._piece(twig, tuple(range(n)))
        above = [self._piece(twig, tuple(range(i, i + k))) for i in range(n - k + 1)]
        below = [self._piece(twig, tuple(range(i, i + k - 1))) for i in range(1, n - k + 1)] if k > 1 else []
        return ratio(above, below)

    def combine_uneven(self, first: Twig, second: Twig) -> float:
        """The count of the union of two rooted twigs whose common part is one node smaller than the smaller one."""
        common = first.intersection(second)
        if common is None or len(common) != min(len(first), len(second)) - 1:
            raise ValueError("the common part must be one node smaller than the smaller twig")
        return combine(self.peel(first), self.peel(second), self.peel(common))

    def run(self, code: str, method: str) -> tuple[float, int, int]:
        """(estimate, lookups, votes) of one query by method name: peel, peel_vote, peel_<vote>, cover, cover_vote, path, direct."""
        twig = parse(code)
        before = self.lookups, self.votes
        name, _, vote = method.partition("_")
        vote = {"": None, "vote": "mean"}.get(vote, vote)
        value = {"peel": self.peel, "cover": self.cover}[name](twig, vote) if name in ("peel", "cover") else self.path(twig) if name == "path" else float(self.summary.get(twig.code, 0))
        return value, self.lookups - before[0], self.votes - before[1]
