"""The graph synopsis that the estimators are compared with: clusters of equal-label nodes, and
the average number of children along each edge. Our own reading of a masked method."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twigstat.functions.storage import Tables
from twigstat.functions.twig import Twig, parse


def by_label(nodes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The coarsest synopsis: (label, n) vertices and (src, dst, avg_children) edges."""
    vertices = nodes.groupBy("label").agg(F.sum("weight").cast("long").alias("n"))
    return vertices, edges(nodes, vertices)


def edges(nodes: DataFrame, vertices: DataFrame) -> DataFrame:
    parents = nodes.select(F.col("node_id").alias("parent_id"), F.col("label").alias("src"))
    pairs = nodes.where("parent_id is not null").join(parents, "parent_id").groupBy("src", F.col("label").alias("dst")).agg(F.sum("weight").alias("pairs"))
    return pairs.join(F.broadcast(vertices.withColumnRenamed("label", "src")), "src").select("src", "dst", (F.col("pairs") / F.col("n")).alias("avg_children"))


def edge_variance(nodes: DataFrame) -> DataFrame:
    """(src, dst, mean, variance) of the number of dst children over the src nodes that have one or none."""
    own = nodes.select("node_id", F.col("label").alias("src"), "weight")
    kids = nodes.where("parent_id is not null").groupBy(F.col("parent_id").alias("node_id"), F.col("label").alias("dst")).agg(F.sum("mult").alias("a"))
    sums = kids.join(own, "node_id").groupBy("src", "dst").agg(F.sum(F.col("a") * F.col("weight")).alias("s1"), F.sum(F.col("a") * F.col("a") * F.col("weight")).alias("s2"))
    n = own.groupBy("src").agg(F.sum("weight").alias("n"))
    mean = F.col("s1") / F.col("n")
    return sums.join(F.broadcast(n), "src").select("src", "dst", F.round(mean, 6).alias("mean"), F.round(F.col("s2") / F.col("n") - mean * mean, 6).alias("variance"))


@dataclass
class Synopsis:
    """Clusters (label, size) and the average children of each from one to another."""

    label: dict[int, str] = field(default_factory=dict)
    size: dict[int, float] = field(default_factory=dict)
    out: dict[int, dict[int, float]] = field(default_factory=dict)

    @property
    def nbytes(self) -> int:
        return 12 * len(self.label) + 12 * sum(map(len, self.out.values()))

    def estimate(self, twig: Twig) -> float:
        """The root clusters' sizes times the edge averages, over all ways to place the twig on clusters;
        what a cluster has below it for a node of the twig is worked out once."""
        memo: dict[tuple[int, int], float] = {}

        def below(i: int, c: int) -> float:
            if (i, c) not in memo:
                value = 1.0
                for child in twig.children[i]:
                    value *= sum(a * below(child, d) for d, a in self.out.get(c, {}).items() if self.label[d] == twig.labels[child])
                    if not value:
                        break
                memo[i, c] = value
            return memo[i, c]

        return sum(self.size[c] * below(0, c) for c, label in self.label.items() if label == twig.labels[0])


def from_frames(vertices: DataFrame, edge_rows: DataFrame) -> Synopsis:
    rows = sorted(vertices.collect())
    place = {r.label: i for i, r in enumerate(rows)}
    out = Synopsis({i: r.label for r, i in zip(rows, range(len(rows)), strict=True)}, {i: float(r.n) for i, r in enumerate(rows)}, {})
    for e in edge_rows.collect():
        out.out.setdefault(place[e.src], {})[place[e.dst]] = e.avg_children
    return out


#: Structure classes of one label at one depth before merging, and of all labels together.
LABEL_CLASSES, MAX_CLASSES = 256, 6_000
#: So many rows of a level are looked at first, and so many shapes without children are sent to every task.
FIRST_ROWS, SENT_SHAPES = 20_000, 100_000
#: The first rung that counts children by label; so many labels of children at most are counted without a list of them.
BY_LABEL, COUNTED_LABELS = 3, 8
INSIDE = "array<struct<class:bigint,label:string,n:bigint,w:bigint>>"


def _exact(n: Column) -> Column:
    return n


def _power(n: Column) -> Column:
    return F.floor(F.log2(n)).cast("long")


def _any(n: Column) -> Column:
    return F.lit(1).cast("long")


def _by_class(rung) -> Column:
    return F.transform("inside", lambda x: F.struct(x["class"], rung(x["n"])))


def _by_label(rung) -> Column:
    total = lambda label: F.aggregate(F.filter("inside", lambda x: x["label"] == label), F.lit(0).cast("long"), lambda a, x: a + x["n"])
    return F.transform(F.sort_array(F.array_distinct(F.transform("inside", lambda x: x["label"]))), lambda label: F.struct(label, rung(total(label))))


def _rungs() -> list[Column]:
    """What tells the nodes of a label apart, the finest first: how many children of each class they have, then of each
    label; exactly, by powers of two, or whether any."""
    return [kinds(rung) for kinds in (_by_class, _by_label) for rung in (_exact, _power, _any)]


def _picked(told: list[Column], rung: dict[str, int]) -> Column:
    """The value on the rung of each row's label; on the first where none is given."""
    out = told[0]
    for i in sorted({*rung.values()} - {0}):
        out = F.when(F.col("label").isin([x for x, r in rung.items() if r == i]), told[i]).otherwise(out)
    return out


def _told() -> list[Column]:
    return [F.xxhash64("label", kinds) for kinds in _rungs()] + [F.xxhash64("label")]


def _least_rung(shaped: DataFrame, start: int = 0) -> dict[str, int]:
    """The first of what tells the rows of a label apart, from ``start``, that has at most LABEL_CLASSES values in these rows."""
    told = [*enumerate(_told())][start:]
    few = shaped.groupBy("label").agg(*(F.count_distinct(c).alias(f"r{i}") for i, c in told)).collect()
    return {r.label: next((i for i, _ in told if r[f"r{i}"] <= LABEL_CLASSES), told[-1][0]) for r in few}


def _classed(shaped: DataFrame, tables: Tables, name: str) -> DataFrame:
    """``shaped`` with the ``class`` of each row: of what tells the rows of a label apart the first that has at most
    LABEL_CLASSES values in all rows. What has more in the first rows alone has more in all, and is not tried."""
    told = _told()
    rung = _least_rung(shaped.limit(FIRST_ROWS))
    for attempt in range(len(told)):
        classed = tables.add(shaped.withColumn("class", _picked(told, rung)), f"{name}-{attempt}")
        found = classed.groupBy("label").agg(F.count_distinct("class").alias("n")).collect()
        over = {r.label: rung.get(r.label, 0) + 1 for r in found if r.n > LABEL_CLASSES and rung.get(r.label, 0) < len(told) - 1}
        if not over:
            break
        rung |= over
    return classed


def _shape() -> Column:
    return F.xxhash64("label", "leaves")


def _leaves() -> Column:
    return F.transform("leaves", lambda x: F.struct(F.xxhash64(x).alias("class"), x.alias("label"), F.lit(1).cast("long").alias("n"), F.col("weight").alias("w")))


def _sent(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= SENT_SHAPES else df


def _with_inside(own: DataFrame, kids: DataFrame) -> DataFrame:
    """The rows with what each has below it, by class."""
    found = kids.groupBy("node_id", "class", "label").agg(F.sum("mult").alias("n"), F.sum("weight").alias("w")).groupBy("node_id").agg(F.collect_list(F.struct("class", "label", "n", "w")).alias("found"))
    inside = F.sort_array(F.concat(F.coalesce("found", F.array().cast(INSIDE)), _leaves()))
    return own.join(found, "node_id", "left").select("parent_id", "label", "mult", "weight", "leaves", inside.alias("inside"))


def _counted(own: DataFrame, kids: DataFrame) -> tuple[list[str], list[str]]:
    """Labels of a long level that no number of children by class tells apart, as its first rows show, and all labels of
    children; none where these are many."""
    if own.limit(FIRST_ROWS + 1).count() <= FIRST_ROWS:
        return [], []
    below = sorted(r.label for r in kids.select("label").distinct().limit(COUNTED_LABELS + 1).collect() if r.label is not None)
    if not 0 < len(below) <= COUNTED_LABELS:
        return [], []
    labels = [r.label for r in own.select("label").distinct().limit(COUNTED_LABELS).collect() if r.label is not None]
    first = reduce(DataFrame.unionByName, (own.where(F.col("label") == x).limit(FIRST_ROWS) for x in labels), own.limit(0)).persist()
    try:
        few = kids.join(F.broadcast(first.select("node_id")), "node_id", "left_semi")
        rung = _least_rung(_with_inside(first, few))
    finally:
        first.unpersist()
    return [label for label, r in rung.items() if r >= BY_LABEL], below


def _by_counts(own: DataFrame, kids: DataFrame, below: list[str], tables: Tables, name: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Classes by the numbers of children of each label, without a list of them: the classes of the shapes (leaves and
    numbers) with their ``inside``, the rows (parent_id, class, label, mult, weight), and (src, dst, pairs) of children that are rows."""
    number = [f"n{i}" for i in range(len(below))]
    totals = kids.groupBy("node_id").agg(*(F.sum("mult" if len(below) == 1 else F.when(F.col("label") == x, F.col("mult"))).alias(n) for n, x in zip(number, below, strict=True)))
    rows = own.select("node_id", "parent_id", "mult", "weight", _shape().alias("shape")).join(totals, "node_id", "left")
    rows = tables.add(rows.select("node_id", "parent_id", "mult", "weight", F.xxhash64("shape", *(F.coalesce(n, F.lit(0)) for n in number)).alias("key"), "shape", *number), f"{name}-rows")
    shapes = own.select("label", "leaves").distinct().withColumn("shape", _shape())
    alike = rows.groupBy("key", "shape", *number).agg(F.sum("weight").alias("weight")).join(_sent(shapes), "shape")
    there = F.filter(F.array(*(F.struct(F.lit(0).cast("long").alias("class"), F.lit(x).alias("label"), F.col(n).alias("n"), F.lit(0).cast("long").alias("w")) for n, x in zip(number, below, strict=True))), lambda x: x["n"].isNotNull())
    shaped = tables.add(alike.select("key", "label", "weight", "leaves", F.concat(there, _leaves()).alias("inside")), f"{name}-shapes")
    classed = tables.add(shaped.withColumn("class", _picked(_told(), _least_rung(shaped, BY_LABEL))), f"{name}-classes").withColumn("inside", _leaves())
    rows = rows.join(_sent(classed.select("key", "class", "label")), "key").select("node_id", "parent_id", "class", "label", "mult", "weight")
    joined = kids.select("node_id", F.col("class").alias("dst"), "weight").join(rows.select("node_id", F.col("class").alias("src")), "node_id")
    return classed, rows.drop("node_id"), joined.groupBy("src", "dst").agg(F.sum("weight").alias("pairs"))


def _levels(nodes: DataFrame, tables: Tables) -> list[DataFrame]:
    """The rows of each depth, from the roots down, none with leaves of its own."""
    depth = nodes.agg(F.max("depth")).first()[0] or 0
    nodes = tables.add(nodes.select("node_id", "parent_id", "label", "depth", "mult", "weight"), "nodes")
    return [nodes.where(F.col("depth") == level).drop("depth").withColumn("leaves", F.array().cast("array<string>")) for level in range(depth + 1)]


def structure_classes(nodes: DataFrame | list[DataFrame], tables: Tables) -> tuple[DataFrame, DataFrame]:
    """(class, label, n) and (src, dst, pairs): nodes of equal label and equal children, from the deepest level up.

    ``nodes`` is a forest, or the rows of each of its depths (``trees.commerce_levels``): node_id, parent_id (an id of
    the level above), label, mult, weight and ``leaves``, the labels of children that are no rows. These differ in a row,
    occur once each and are labels of leaves alone; rows of a label have each kind of leaf at one place, or a null there.

    Where the nodes of a label differ in more than LABEL_CLASSES ways at a depth, they are told apart
    by the finest of ``_rungs`` that leaves no more classes (at last by the label alone). One rule
    at every size: a few aggregations and a join for each depth, and classes bounded by the labels. Rows of the
    deepest level have no children but leaves: they are told apart by their few shapes.
    """
    levels = nodes if isinstance(nodes, list) else _levels(nodes, tables)
    kids, sizes, pairs = None, [], []
    for level, own in reversed([*enumerate(levels)]):
        classes, rows = [], []
        if kids is None:
            shaped = own.groupBy("label", "leaves").agg(F.sum("weight").alias("weight")).withColumn("inside", F.sort_array(_leaves()))
            classes.append(_classed(tables.add(shaped, f"shapes{level}"), tables, f"classes{level}"))
            shapes = classes[0].select(_shape().alias("shape"), "class", "label")
            rows.append(own.select("parent_id", "mult", "weight", _shape().alias("shape")).join(_sent(shapes), "shape"))
        else:
            counted, below = _counted(own, kids) if levels is nodes else ([], [])
            if counted:
                alike, its, linked = _by_counts(own.where(F.col("label").isin(counted)), kids, below, tables, f"counts{level}")
                classes.append(alike)
                rows.append(its)
                pairs.append(linked)
                own = own.where(~F.coalesce(F.col("label").isin(counted), F.lit(False)))
                kids = kids.join(own.where("node_id is not null").select("node_id"), "node_id", "left_semi")
            classes.append(_classed(tables.add(_with_inside(own, kids), f"shapes{level}"), tables, f"classes{level}"))
            rows.append(classes[-1])
        for classed in classes:
            sizes.append(classed.select("class", "label", "weight"))
            if levels is nodes:
                sizes.append(classed.select("weight", F.explode("leaves").alias("label")).select(F.xxhash64("label").alias("class"), "label", "weight"))
            pairs.append(classed.select(F.col("class").alias("src"), F.explode("inside").alias("x")).groupBy("src", F.col("x.class").alias("dst")).agg(F.sum("x.w").alias("pairs")))
        kids = reduce(DataFrame.unionByName, (x.where("parent_id is not null").select(F.col("parent_id").alias("node_id"), "class", "label", "mult", "weight") for x in rows))
        if len(levels) > 1 and level == len(levels) - 1:
            kids = tables.add(kids, f"below{level}")
    counted = [x.groupBy("class", "label").agg(F.sum("weight").alias("n")) for x in sizes]
    return _sums(counted, ["class", "label"], "n"), _sums(pairs, ["src", "dst"], "pairs")


def _sums(parts: list[DataFrame], keys: list[str], value: str) -> DataFrame:
    return reduce(DataFrame.unionByName, parts).groupBy(*keys).agg(F.sum(value).alias(value))


class _Merger:
    """Clusters as rows of a matrix of average children, and for each label the squared distances between its rows."""

    def __init__(self, labels: list[str], sizes: list[float], links: dict[tuple[int, int], float]):
        self.size = np.array(sizes, float)
        self.average = np.zeros((len(labels), len(labels)))
        for (a, b), n in links.items():
            self.average[a, b] = n / sizes[a]
        self.rows: dict[str, np.ndarray] = {x: np.array([i for i, y in enumerate(labels) if y == x]) for x in dict.fromkeys(labels)}
        self.apart = {x: ((self.average[rows][:, None] - self.average[rows][None]) ** 2).sum(axis=2) if len(rows) <= 256 else self._apart(rows) for x, rows in self.rows.items()}
        self.best = {x: self._least(x) for x in self.rows}
        self.nbytes = 12 * (len(labels) + int(np.count_nonzero(self.average)))

    def _apart(self, rows: np.ndarray) -> np.ndarray:
        return np.stack([((self.average[rows] - self.average[i]) ** 2).sum(axis=1) for i in rows])

    def _least(self, label: str) -> tuple[float, int, int]:
        """The least squared deviation that a merge within a label adds, and the two rows."""
        rows = self.rows[label]
        if len(rows) < 2:
            return np.inf, -1, -1
        size = self.size[rows]
        cost = self.apart[label] * (size[:, None] * size) / (size[:, None] + size)
        cost[np.tril_indices(len(rows))] = np.inf
        i, j = divmod(int(cost.argmin()), len(rows))
        return float(cost[i, j]), int(rows[i]), int(rows[j])

    def step(self) -> bool:
        """Merge the two clusters of a label that cost least; false if each label has one."""
        label = min(self.best, key=lambda x: (self.best[x][0], x))
        _, a, b = self.best[label]
        if a < 0:
            return False
        before = np.count_nonzero(self.average[[a, b]]) + np.count_nonzero(self.average[:, [a, b]]) - np.count_nonzero(self.average[np.ix_([a, b], [a, b])])
        share = self.size[[a, b]] / self.size[[a, b]].sum()
        changed = {label}
        for x, rows in self.rows.items():  # the columns a and b become one
            left, right = self.average[rows, a], self.average[rows, b]
            if left.any() and right.any():
                self.apart[x] += 2 * (left[:, None] - left) * (right[:, None] - right)
                changed.add(x)
        self.average[:, a] += self.average[:, b]
        self.average[a] = share[0] * self.average[a] + share[1] * self.average[b]
        self.average[:, b] = self.average[b] = 0
        self.size[a] += self.size[b]
        rows = self.rows[label]
        keep = np.flatnonzero(rows != b)
        rows = self.rows[label] = rows[keep]
        self.apart[label] = self.apart[label][np.ix_(keep, keep)]
        at = int(np.flatnonzero(rows == a)[0])
        self.apart[label][at] = self.apart[label][:, at] = ((self.average[rows] - self.average[a]) ** 2).sum(axis=1)
        after = np.count_nonzero(self.average[a]) + np.count_nonzero(self.average[:, a]) - bool(self.average[a, a])
        self.nbytes += 12 * (after - before - 1)
        for x in changed:
            self.best[x] = self._least(x)
        return True


def merged(labels: list[str], sizes: list[float], links: dict[tuple[int, int], float], max_bytes: int) -> Synopsis:
    """A synopsis of at most ``max_bytes``, or of one cluster a label: of all pairs of clusters of one label the one
    whose merge adds the least squared deviation of child averages is merged, again and again."""
    own = _Merger(labels, sizes, links)
    while own.nbytes > max_bytes and own.step():
        pass
    kept = [int(i) for rows in own.rows.values() for i in rows]
    return Synopsis({i: labels[i] for i in kept}, {i: float(own.size[i]) for i in kept}, {i: {int(j): float(own.average[i, j]) for j in np.flatnonzero(own.average[i])} for i in kept})


def build(nodes: DataFrame | list[DataFrame], max_bytes: int = 50_000) -> Synopsis:
    """A synopsis of at most ``max_bytes``: nodes (a forest or its levels, see ``structure_classes``) of alike structure
    first, then merges at least cost.

    The classes are bounded by the labels and depths, whatever the number of nodes; a forest with
    more than MAX_CLASSES of them raises an error.
    """
    tables = Tables((nodes[0] if isinstance(nodes, list) else nodes).sparkSession, "synopsis")
    try:
        sizes, pairs = structure_classes(nodes, tables)
        rows = sorted(sizes.limit(MAX_CLASSES + 1).collect())
        if len(rows) > MAX_CLASSES:
            raise ValueError(f"over {MAX_CLASSES} structure classes")
        place = {r["class"]: i for i, r in enumerate(rows)}
        links = {(place[e.src], place[e.dst]): float(e.pairs) for e in pairs.collect()}
    finally:
        tables.drop()
    return merged([r.label for r in rows], [float(r.n) for r in rows], links, max_bytes)


def estimates(queries: DataFrame, own: Synopsis) -> DataFrame:
    """(code, method, sigma_hat) for every distinct code of ``queries``; the synopsis is at most its budget and goes to the tasks."""

    @F.arrow_udf("double")
    def guess(codes: pa.Array) -> pa.Array:
        return pa.array([float(own.estimate(parse(c))) for c in codes.to_pylist()], pa.float64())

    return queries.select("code").distinct().select("code", F.lit("synopsis").alias("method"), guess("code").alias("sigma_hat"))
