"""Pruning a summary: twigs that smaller ones predict closely enough are left out.

``prune_levels`` decides level by level with joins, for summaries that stay distributed; the other
functions decide on the driver, for summaries that fit there, with every method. With a tolerance of
0 both compare whole numbers: what a 0-pruned summary derives is exact, so true counts may stand
for derived ones.
"""

from __future__ import annotations

from collections.abc import Mapping
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twigstat.functions.decompose import Estimator, cover_pieces
from twigstat.functions.storage import Tables
from twigstat.functions.twig import Twig, parse
from twigstat.operators import summary as store
from twigstat.operators.estimate import combine, steps

SCHEMA = "code string, size int, sigma long"


def is_derivable(sigma: Column, left: Column, right: Column, common: Column, delta: float) -> Column:
    """Whether left * right / common is within ``delta`` (relative) of sigma; without floats if delta is 0."""
    wide = lambda c: c.cast("decimal(19,0)")
    if delta == 0:
        return wide(left) * wide(right) == wide(sigma) * wide(common)
    return F.abs(sigma - left.cast("double") * right / common) <= delta * sigma


def _sizes(summary: Mapping[str, int]) -> dict[int, list[tuple[str, int]]]:
    out: dict[int, list[tuple[str, int]]] = {}
    for code, sigma in sorted(summary.items()):
        out.setdefault(len(parse(code)), []).append((code, sigma))
    return out


def _exactly(code: str, summary: Mapping[str, int], method: str) -> bool | None:
    """Whether a method's estimate from true counts one and two nodes below is the count itself, in whole
    numbers; None for a method that needs roots."""
    twig, own = parse(code), Estimator(summary, len(parse(code)) - 1)
    if method == "cover":
        (first, _), (piece, overlap) = cover_pieces(twig, len(twig) - 1)
        votes = [(twig.part(first).code, twig.part(piece).code, twig.part(overlap).code)]
    elif method in ("peel", "peel_vote"):
        pairs = own.pairs(twig) if method == "peel_vote" else [own._chosen(twig)]
        votes = [(twig.without(a).code, twig.without(b).code, twig.without(a, b).code) for a, b in pairs]
    else:
        return None
    return sum(Fraction(summary[x] * summary[y], summary[z]) for x, y, z in votes) == summary[code] * len(votes)


def _within(code: str, summary: Mapping[str, int], own: Estimator, method: str, delta: float, error: str) -> bool:
    exact = _exactly(code, summary, method) if delta == 0 else None
    if exact is not None:
        return exact
    gap, sigma = abs(summary[code] - own.run(code, method)[0]), summary[code]
    return gap <= (delta * {"relative": sigma, "absolute": 1, "bounded": max(10, sigma)}[error] if delta else 1e-9 * max(sigma, 1))


def pruned(summary: Mapping[str, int], delta: float = 0.0, method: str = "peel", error: str = "relative") -> dict[str, int]:
    """The kept part of a summary: sizes 1 and 2, and what the kept part below misses by more than ``delta``."""
    levels = _sizes(summary)
    top = max(levels, default=0)
    kept = {code: sigma for size in (1, 2) for code, sigma in levels.get(size, ())}
    for size in range(3, top + 1):
        own = Estimator(kept, size - 1, pruned=True)
        more = {code: sigma for code, sigma in levels.get(size, ()) if not _within(code, summary, own, method, delta, error)}
        kept |= more
    return kept


def zero_border(summary: Mapping[str, int], kept: Mapping[str, int], method: str = "peel") -> dict[str, int]:
    """Twigs that occur nowhere, though all their parts one node smaller do, and that ``kept`` would not
    estimate as 0: they are stored with a count of 0, so pruning changes no answer within the summary."""
    levels = _sizes(summary)
    edges: dict[str, set[str]] = {}
    for code, _ in levels.get(2, ()):
        twig = parse(code)
        edges.setdefault(twig.labels[0], set()).add(twig.labels[1])
    out: dict[str, int] = {}
    for size in range(3, max(levels, default=0) + 1):
        seen = set()
        own = Estimator({**kept, **out}, size, pruned=True)
        for code, _ in levels.get(size - 1, ()):
            twig = parse(code)
            for i in range(len(twig)):
                taken = {twig.labels[c] for c in twig.children[i]}
                for label in edges.get(twig.labels[i], set()) - taken:
                    more = Twig.of([*twig.labels, label], [*twig.parents, i])
                    if more.code in seen or more.code in summary:
                        continue
                    seen.add(more.code)
                    if all(more.without(v).code in summary for v in more.peelable()) and own.run(more.code, method)[0] > 0:
                        out[more.code] = 0
    return out


def prune_levels(summary: DataFrame, delta: float = 0.0) -> DataFrame:
    """(code, size, sigma, kept, value) of a full summary (code, size, sigma): whether the peel estimate from what
    is kept below misses it by more than ``delta``, and what the kept part says of it.

    Three joins for each level above two, of rows that are twigs and never data nodes; a level is
    written to the shared folder, since the levels above read it.
    """
    tables = Tables(summary.sparkSession, "pruned")
    out, top = None, summary.agg(F.max("size")).first()[0] or 0
    for size in range(1, top + 1):
        own = summary.where(F.col("size") == size).select("code", "size", "sigma")
        if size <= 2:
            level = own.select("*", F.lit(True).alias("kept"), F.col("sigma").cast("double").alias("value"))
        else:
            below = {name: out.where(F.col("size") == s).select(F.col("code").alias(name), F.col("sigma").alias(f"{name}_sigma"), F.col("value").alias(f"{name}_value")) for name, s in (("left", size - 1), ("right", size - 1), ("common", size - 2))}
            joined = own.join(steps(own, False).select("code", "left", "right", "common"), "code")
            for name, part in below.items():
                joined = joined.join(part, name)
            guess = combine(F.col("left_value"), F.col("right_value"), F.col("common_value"))
            exact = [F.col(c) for c in ("sigma", "left_sigma", "right_sigma", "common_sigma")]
            close = is_derivable(*exact, delta) if delta == 0 else F.abs(F.col("sigma") - guess) <= delta * F.col("sigma")
            level = joined.select("code", "size", "sigma", (~close).alias("kept"), F.when(close & (F.lit(delta) > 0), guess).otherwise(F.col("sigma").cast("double")).alias("value"))
        level = tables.add(level, f"level{size}")
        out = level if out is None else out.unionByName(level)
    return out


def prune(summary: DataFrame, delta: float = 0.0, method: str = "peel", error: str = "relative", border: bool = True) -> DataFrame:
    """A pruned summary as a table: by joins for the plain peel estimate without a border, else on the
    driver, where a summary fits that is bounded by its alphabet."""
    if method == "peel" and error == "relative" and not border:
        return prune_levels(summary, delta).where("kept").select("code", "size", "sigma")
    counts = store.as_dict(summary)
    kept = pruned(counts, delta, method, error)
    if border:
        kept |= zero_border(counts, kept, method)
    rows = [(code, len(parse(code)), sigma) for code, sigma in sorted(kept.items())]
    return summary.sparkSession.createDataFrame(rows, SCHEMA)


def expected(code: str, summary: Mapping[str, int], method: str = "peel") -> float:
    """What the levels below a twig predict for it."""
    return Estimator(summary, len(parse(code)) - 1).run(code, method)[0]


def nbytes(summary: Mapping[str, int]) -> int:
    return sum(len(code.encode()) + 8 for code in summary)


def fit_budget(summary: Mapping[str, int], max_bytes: int, delta: float = 0.0) -> dict[str, int]:
    """Levels 1 and 2, then kept twigs by size and falling error until the budget is full."""
    kept = pruned(summary, delta)
    out = {c: s for c, s in kept.items() if len(parse(c)) <= 2}
    used = nbytes(out)
    misses = []
    for c, s in kept.items():
        if len(parse(c)) > 2:
            misses.append((len(parse(c)), -float(abs(Fraction(s) - Fraction(expected(c, summary))) / max(s, 1)), c, s))
    for _, _, c, s in sorted(misses):
        if used + len(c.encode()) + 8 > max_bytes:
            break
        out[c] = s
        used += len(c.encode()) + 8
    return out
