"""The summary: every twig of at most m nodes that occurs, with its count, level by level.

A pattern rooted at a node grows by one branch whose label follows its last branch's, so each
pattern is made exactly once, and only from branches that exist below the node. Counts of
branches below a node are summed before they are joined, so matches are never enumerated.

A row with ``per`` above 1 stands for that many nodes of one label which differ in the children of one
label at most; its counts and those of its children are sums over them, and each further branch divides by ``per``.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twigstat.functions.storage import Tables

SUMMARY = "code string, size int, sigma long"


def _escaped(label: str) -> Column:
    return F.regexp_replace(F.col(label), r"([\\(),])", r"\\$1")


def _seed(nodes: DataFrame, wide: bool = False) -> DataFrame:
    one = F.col("per") if "per" in nodes.columns else F.lit(1)
    return nodes.select("node_id", "parent_id", "mult", "weight", *_per(nodes), _escaped("label").alias("code"), "label", F.lit("").alias("last"), one.cast("decimal(38,0)" if wide else "long").alias("c"))


def _per(nodes: DataFrame) -> list[str]:
    return ["per"] if "per" in nodes.columns else []


def _times(count: Column, copies: str, wide: bool) -> Column:
    return (count * F.col(copies)).cast("decimal(38,0)") if wide else count * F.col(copies)


def _lift(rooted: DataFrame, wide: bool = False) -> DataFrame:
    """Counts of each branch below each parent."""
    lifted = rooted.where("parent_id is not null").groupBy(F.col("parent_id").alias("node_id"), F.col("label").alias("branch"), F.col("code").alias("branch_code"))
    return lifted.agg(F.sum(_times(F.col("c"), "mult", wide)).alias("s"))


def _extend(rooted: DataFrame, below: DataFrame, wide: bool = False) -> DataFrame:
    grown = F.when(F.col("last") == "", F.concat("code", F.lit("("), "branch_code", F.lit(")"))).otherwise(F.concat(F.expr("substring(code, 1, length(code) - 1)"), F.lit(","), "branch_code", F.lit(")")))
    found = _times(F.col("c"), "s", wide).alias("c")
    shared = _per(rooted)
    out = rooted.join(below, "node_id").where("branch > last").select("node_id", "parent_id", "mult", "weight", *shared, grown.alias("code"), "label", F.col("branch").alias("last"), found)
    return out.withColumn("c", F.expr("c div per").cast(out.schema["c"].dataType)) if shared else out


def _count(rooted: DataFrame, size: int, wide: bool = False) -> DataFrame:
    sigma = F.sum(_times(F.col("c"), "weight", wide)).cast("decimal(38,0)" if wide else "long")
    return rooted.groupBy("code").agg(sigma.alias("sigma")).select("code", F.lit(size).alias("size"), "sigma")


def relational_summary(nodes: DataFrame, m: int, max_bytes: int | None = None, wide: bool = False) -> DataFrame:
    """The summary by joins. Rooted patterns of a size and their sums below parents are written to the
    shared folder, where all larger sizes read them, and deleted at the end; so are the levels' counts,
    which are returned and stay. ``max_bytes`` ends it before the first level that would exceed it;
    ``wide`` counts in DECIMAL(38,0) where products of fan-outs pass a BIGINT.
    """
    work, out = Tables(nodes.sparkSession, "mine"), Tables(nodes.sparkSession, "summary")
    counts, used = None, 0
    try:
        rooted, lifted = [_seed(work.add(nodes.select("node_id", "parent_id", "mult", "weight", "label", *_per(nodes)), "nodes"), wide)], []
        for size in range(1, m + 1):
            if size > 1:
                lifted.append(work.add(_lift(rooted[-1], wide), f"below{size - 1}"))
                grown = None
                for a in range(1, size):
                    part = _extend(rooted[a - 1], lifted[size - a - 1], wide)
                    grown = part if grown is None else grown.unionByName(part)
                # the last level is only counted
                rooted.append(work.add(grown, f"rooted{size}") if size < m else grown)
            level = out.add(_count(rooted[-1], size, wide), f"level{size}")
            if max_bytes is not None:
                used += level.agg(F.coalesce(F.sum(F.octet_length("code") + 8), F.lit(0))).first()[0]
                if used > max_bytes and size > 1:
                    break
            counts = level if counts is None else counts.unionByName(level)
    finally:
        work.drop()
    return counts


Counts = dict[tuple[str, int], int]
Below = dict[int, dict[str, Counts]]


def mine_rows(nodes: list[tuple], m: int, given: Below | None = None) -> tuple[Counts, dict[int, Counts]]:
    """Counts of the (code, size) patterns of at most m nodes in trees given as (node_id, parent_id, label, mult,
    weight) rows, with ``per`` in a sixth place or 1, and those that each root without a parent row roots.

    ``given``: by node, what is already known of children that are not among the rows: label ->
    (code, size) -> count of branches.
    """
    below: dict[int | None, list[int]] = {}
    row = {}
    for n in nodes:
        row[n[0]] = n
        below.setdefault(n[1], []).append(n[0])
    out: Counts = {}
    tops = [n[0] for n in nodes if n[1] not in row]
    order, stack = [], [*tops]
    while stack:
        i = stack.pop()
        order.append(i)
        stack += below.get(i, ())
    rooted: dict[int, Counts] = {}
    for i in reversed(order):
        _, _, label, _, weight, *more = row[i]
        per = more[0] if more else 1
        name = label.replace("\\", "\\\\").replace("(", "\\(").replace(")", "\\)").replace(",", "\\,")
        branches: dict[str, Counts] = {k: dict(v) for k, v in given.get(i, {}).items()} if given else {}
        for c in below.get(i, ()):
            mine = branches.setdefault(row[c][2], {})
            for key, n in rooted.pop(c).items():
                mine[key] = mine.get(key, 0) + n * row[c][3]
        found = {("", 1): per}
        for branch in sorted(branches):
            for (code, size), n in [*found.items()]:
                for (sub, k), s in branches[branch].items():
                    if size + k <= m:
                        key = (f"{code},{sub}" if code else sub, size + k)
                        found[key] = found.get(key, 0) + n * s // per
        rooted[i] = {(f"{name}({code})" if code else name, size): n for (code, size), n in found.items()}
        for key, n in rooted[i].items():
            out[key] = out.get(key, 0) + n * weight
    return out, {i: rooted[i] for i in tops}


_ROWS = ("node_id", "parent_id", "label", "mult", "weight")


def _rows(t: pa.Table) -> list[tuple]:
    return [*zip(*(t.column(c).to_pylist() for c in (*_ROWS, *(["per"] if "per" in t.column_names else []))), strict=True)]


def _summary_table(found: Counts) -> pa.Table:
    return pa.table({"code": pa.array([c for c, _ in found], pa.string()), "size": pa.array([k for _, k in found], pa.int32()), "sigma": pa.array(found.values(), pa.int64())})


def per_document_summary(nodes: DataFrame, m: int) -> DataFrame:
    """The same summary, one tree at a time in one worker, then one small aggregation. For forests
    of trees that fit in memory.

    Where rows have a ``unit_id``, a unit (a document of a source, say) is what one worker reads: what
    the units' roots root is summed by parent and pattern, and only the rows without a unit, with
    these sums, are gathered by tree. So a tree may be as large as the corpus.
    """
    if "unit_id" in nodes.columns:
        return _by_units(nodes, m)
    found = nodes.groupBy("tree_id").applyInArrow(lambda t: _summary_table(mine_rows(_rows(t), m)[0]), SUMMARY)
    return found.groupBy("code", "size").agg(F.sum("sigma").alias("sigma")).select("code", "size", "sigma")


def _by_units(nodes: DataFrame, m: int) -> DataFrame:
    """One pass over the units; rows (up, branch, code, size, n): totals have no ``up``, the others are
    branches below the node ``up``."""

    def unit(t: pa.Table) -> pa.Table:
        rows = _rows(t)
        totals, roots = mine_rows(rows, m)
        of = {r[0]: r for r in rows}
        out = [(None, None, code, size, n) for (code, size), n in totals.items()]
        for i, found in roots.items():
            out += [(of[i][1], of[i][2], code, size, n * of[i][3]) for (code, size), n in found.items() if of[i][1] is not None and size < m]
        columns = [*zip(*out, strict=True)] or [()] * 5
        return pa.table([pa.array(c, k) for c, k in zip(columns, (pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int64()), strict=True)], names=["up", "branch", "code", "size", "n"])

    def crown(own: pa.Table, sums: pa.Table) -> pa.Table:
        given: Below = {}
        for up, branch, code, size, n in zip(*(sums.column(c).to_pylist() for c in ("up", "branch", "code", "size", "n")), strict=True):
            given.setdefault(up, {}).setdefault(branch, {})[code, size] = n
        return _summary_table(mine_rows(_rows(own), m, given)[0])

    work = Tables(nodes.sparkSession, "units")
    out = Tables(nodes.sparkSession, "summary")
    try:
        parts = work.add(nodes.where("unit_id is not null").groupBy("unit_id").applyInArrow(unit, "up long, branch string, code string, size int, n long").groupBy("up", "branch", "code", "size").agg(F.sum("n").alias("n")), "parts")
        top = nodes.where("unit_id is null")
        sums = parts.where("up is not null").join(top.select(F.col("node_id").alias("up"), F.col("tree_id").alias("tree")), "up")
        upper = top.groupBy("tree_id").cogroup(sums.groupBy("tree")).applyInArrow(crown, SUMMARY)
        every = upper.unionByName(parts.where("up is null").select("code", "size", F.col("n").alias("sigma")))
        return out.add(every.groupBy("code", "size").agg(F.sum("sigma").alias("sigma")).select("code", "size", "sigma"), "counts")
    finally:
        work.drop()


#: Trees of at most so many rows are mined one by one.
TREE_ROWS = 1_000_000


def build_summary(nodes: DataFrame, m: int, mode: str = "auto", max_bytes: int | None = None) -> DataFrame:
    """(code, size, sigma) of every twig of at most m nodes.

    ``mode``: relational, per_document, or auto (per document if no tree or unit is large). With
    ``max_bytes`` the summary ends before the first level with which codes and counts would exceed it.
    """
    if mode == "auto":
        unit = F.coalesce("unit_id", "node_id") if "unit_id" in nodes.columns else F.col("tree_id")
        largest = nodes.groupBy(unit).count().agg(F.max("count")).first()[0] or 0
        mode = "per_document" if largest <= TREE_ROWS and nodes.select("tree_id").distinct().limit(2).count() > 1 else "relational"
    if mode == "relational":
        return relational_summary(nodes, m, max_bytes)
    found = per_document_summary(nodes, m)
    if max_bytes is None:
        return found
    found = Tables(nodes.sparkSession, "summary").add(found, "counts")
    used, last = 0, 1
    for size, n in sorted(found.groupBy("size").agg(F.sum(F.octet_length("code") + 8)).collect()):
        used += n
        if used > max_bytes and size > 1:
            break
        last = size
    return found.where(F.col("size") <= last)
