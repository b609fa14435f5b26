"""Forests: every source becomes rows of one node schema.

tree_id, node_id, parent_id (null at roots), label, depth, mult (how many equal copies of this
subtree the parent has) and weight (how many real nodes the row stands for). Collapsing equal
siblings keeps wide fan-outs small without changing any count.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from twigstat.functions.storage import Tables
from twigstat.functions.twig import Twig
from twigstat.sources.html import elements

NODE = "tree_id long, node_id long, parent_id long, label string, depth int, mult long, weight long"
COLUMNS = ["tree_id", "node_id", "parent_id", "label", "depth", "mult", "weight"]


def read(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)


def _id(*parts) -> Column:
    return F.xxhash64(*(F.lit(p) if isinstance(p, str) and p.startswith("#") else F.col(p) if isinstance(p, str) else p for p in parts))


def _node(df: DataFrame, tree, node: Column, parent: Column | None, label: Column, depth: int, mult: Column | None = None, weight: Column | None = None, **more: Column) -> DataFrame:
    one = F.lit(1).cast("long")
    return df.select(
        tree.cast("long").alias("tree_id"), node.alias("node_id"), (F.lit(None).cast("long") if parent is None else parent).alias("parent_id"), label.alias("label"),
        F.lit(depth).alias("depth"), (one if mult is None else mult).alias("mult"), (one if weight is None else weight).alias("weight"), *(c.alias(name) for name, c in more.items()),
    )


def _all(*parts: DataFrame) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def commerce_forest(spark: SparkSession, sf_dir: str, units: bool = False) -> DataFrame:
    """region > nation > supplier, customer > segment, order > status, priority, item > flag, line, type.

    Equal items of an order (same flag, line status and part type) are one row. All of it is one tree;
    with ``units`` a column ``unit_id`` names the customer or supplier that a row belongs to (null
    above them), which takes one more join.
    """
    region, nation = read(spark, sf_dir, "region", "r_regionkey"), read(spark, sf_dir, "nation", "n_nationkey", "n_regionkey")
    supplier, customer = read(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey"), read(spark, sf_dir, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
    orders = read(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    part = read(spark, sf_dir, "part", "p_partkey", "p_type")
    lines = read(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_returnflag", "l_linestatus")
    items = lines.join(part, lines.l_partkey == part.p_partkey).groupBy("l_orderkey", "l_returnflag", "l_linestatus", "p_type").agg(F.count("*").alias("n"))
    if units:
        items = items.join(orders.select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    n, zero = F.col("n"), F.lit(0)
    item = _id("#item", "l_orderkey", "l_returnflag", "l_linestatus", "p_type")
    upper = F.lit(None).cast("long")
    of = lambda unit: {"unit_id": unit} if units else {}

    def leaf(df: DataFrame, parent: Column, kind: str, value: Column, depth: int, unit: Column, weight: Column | None = None) -> DataFrame:
        label = F.concat(F.lit(kind + ":"), value)
        return _node(df, zero, F.xxhash64(parent, label), parent, label, depth, None, weight, **of(unit))

    order, cust, buyer, seller = _id("#order", "o_orderkey"), _id("#customer", "c_custkey"), _id("#customer", "o_custkey"), _id("#supplier", "s_suppkey")
    return _all(
        _node(region, zero, _id("#region", "r_regionkey"), None, F.lit("region"), 0, **of(upper)),
        _node(nation, zero, _id("#nation", "n_nationkey"), _id("#region", "n_regionkey"), F.lit("nation"), 1, **of(upper)),
        _node(supplier, zero, seller, _id("#nation", "s_nationkey"), F.lit("supplier"), 2, **of(seller)),
        _node(customer, zero, cust, _id("#nation", "c_nationkey"), F.lit("customer"), 2, **of(cust)),
        leaf(customer, cust, "seg", F.col("c_mktsegment"), 3, cust),
        _node(orders, zero, order, buyer, F.lit("order"), 3, **of(buyer)),
        leaf(orders, order, "status", F.col("o_orderstatus"), 4, buyer),
        leaf(orders, order, "prio", F.substring("o_orderpriority", 1, 1), 4, buyer),
        _node(items, zero, item, _id("#order", "l_orderkey"), F.lit("item"), 4, n, n, **of(buyer)),
        leaf(items, item, "flag", F.col("l_returnflag"), 5, buyer, n),
        leaf(items, item, "line", F.col("l_linestatus"), 5, buyer, n),
        leaf(items, item, "type", F.col("p_type"), 5, buyer, n),
    )


def commerce_units(spark: SparkSession, sf_dir: str) -> DataFrame:
    return commerce_forest(spark, sf_dir, units=True)


#: A table of at most so many bytes is sent to every task that joins it.
SENT_BYTES = 32 << 20


def _sent(df: DataFrame, row_bytes: int) -> DataFrame:
    return F.broadcast(df) if df.count() * row_bytes <= SENT_BYTES else df


def _repeats(df: DataFrame, key: str) -> bool:
    return bool(df.where(F.col(key).isNotNull()).groupBy(key).count().where("count > 1").limit(1).count())


def _named(df: DataFrame, names: DataFrame, key: str) -> DataFrame:
    """The rows with what their code stands for; those without a code stay."""
    return df.join(_sent(names, 64), key, "left")


def commerce_merged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The commerce forest for mining, with alike nodes as one row: the suppliers of a nation, its customers of a segment,
    their orders of a status and priority, and the items of these of a flag, line status and part type.

    The members of a row differ in the children of one label at most, in which counts are linear, so
    ``per`` (the number of members) and sums over them are all that counts need; ``mult`` and ``weight`` are 1.
    The rows are bounded by the labels and nations: one join and one sum of the items, whatever their
    number. Orders without a customer and items without an order stay as roots. Where a key of a customer
    or an order repeats, the forest comes as it is, since its nodes have several parents.
    """
    customer = read(spark, sf_dir, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
    orders = read(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    if _repeats(customer, "c_custkey") or _repeats(orders, "o_orderkey"):
        return commerce_units(spark, sf_dir)
    region, nation, supplier = read(spark, sf_dir, "region", "r_regionkey"), read(spark, sf_dir, "nation", "n_nationkey", "n_regionkey"), read(spark, sf_dir, "supplier", "s_nationkey")
    part = read(spark, sf_dir, "part", "p_partkey", "p_type")
    lines = read(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_returnflag", "l_linestatus")
    n = F.count("*").alias("n")
    buyer, kind = ["bought", "c_nationkey", "c_mktsegment"], ["o_orderstatus", "priority"]
    marked = lambda *columns: [F.struct(*(F.coalesce(F.col(c).cast("string"), F.lit("")) for c in columns), *(F.col(c).isNull() for c in columns))]
    # rows on their way to a join carry codes of these few texts, which come back after the sums
    bands, types = ["l_returnflag", "l_linestatus"], ["p_type"]
    code = lambda name, columns: F.xxhash64(*marked(*columns)).alias(name)
    tables = Tables(spark, "merged")
    buyers = tables.add(customer.withColumn("bought", F.lit(True)).groupBy(*buyer).agg(n), "buyers")
    coded = customer.withColumn("bought", F.lit(True)).select("c_custkey", code("buyer", buyer))
    bought = orders.join(_sent(coded, 32), F.col("o_custkey") == F.col("c_custkey"), "left").select("o_orderkey", "buyer", "o_orderstatus", F.substring("o_orderpriority", 1, 1).alias("priority"))
    carts = tables.add(_named(bought.groupBy("buyer", *kind).agg(n), buyers.select(code("buyer", buyer), *buyer), "buyer").select(*buyer, *kind, "n", code("cart", ["buyer", *kind])), "orders")
    typed = lines.join(_sent(part.select("p_partkey", code("type", types)), 24), F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", code("band", bands), "type")
    sold = typed.join(bought.select("o_orderkey", code("cart", ["buyer", *kind])), F.col("l_orderkey") == F.col("o_orderkey"), "left").groupBy("cart", "band", "type").agg(n)
    sold = _named(sold, lines.select(*bands).distinct().select(code("band", bands), *bands), "band")
    sold = _named(sold, part.select(*types).distinct().select(code("type", types), *types), "type")
    items = tables.add(_named(sold, carts.select("cart", F.lit(True).alias("ordered"), *buyer, *kind), "cart").select("ordered", *buyer, *kind, *bands, *types, "n"), "items")
    sellers = supplier.groupBy("s_nationkey").agg(n)

    zero, size, upper = F.lit(0), F.col("n"), F.lit(None).cast("long")
    cust, cart = _id("#buyers", *marked(*buyer)), _id("#carts", *marked("ordered", *buyer, *kind))
    carts = carts.withColumn("ordered", F.lit(True))
    item, seller = _id("#items", *marked("ordered", *buyer, *kind, "l_returnflag", "l_linestatus", "p_type")), _id("#sellers", "s_nationkey")

    def row(df: DataFrame, node: Column, parent: Column | None, label: Column, depth: int, unit: Column, per: Column = size) -> DataFrame:
        return _node(df, zero, node, parent, label, depth, unit_id=unit, per=per)

    def leaf(df: DataFrame, parent: Column, name: str, value: str, depth: int, unit: Column) -> DataFrame:
        label = F.concat(F.lit(name + ":"), value)
        return row(df, F.xxhash64(parent, label), parent, label, depth, unit)

    one = F.lit(1).cast("long")
    return _all(
        row(region, _id("#region", "r_regionkey"), None, F.lit("region"), 0, upper, one),
        row(nation, _id("#nation", "n_nationkey"), _id("#region", "n_regionkey"), F.lit("nation"), 1, upper, one),
        row(sellers, seller, _id("#nation", "s_nationkey"), F.lit("supplier"), 2, seller),
        row(buyers, cust, _id("#nation", "c_nationkey"), F.lit("customer"), 2, cust),
        leaf(buyers, cust, "seg", "c_mktsegment", 3, cust),
        row(carts, cart, cust, F.lit("order"), 3, cust),
        leaf(carts, cart, "status", "o_orderstatus", 4, cust),
        leaf(carts, cart, "prio", "priority", 4, cust),
        row(items, item, cart, F.lit("item"), 4, cust),
        leaf(items, item, "flag", "l_returnflag", 5, cust),
        leaf(items, item, "line", "l_linestatus", 5, cust),
        leaf(items, item, "type", "p_type", 5, cust),
    )


def commerce_levels(spark: SparkSession, sf_dir: str) -> DataFrame | list[DataFrame]:
    """The commerce forest for its synopsis: the rows of each depth from the regions down, with the labels of their leaf
    children in ``leaves`` (see ``synopsis.structure_classes``). No leaf is a row, and keys stay as they are.

    Keys that are null meet no other. Where a key of a customer or an order repeats, the forest comes as it is,
    as in ``commerce_merged``.
    """
    customer = read(spark, sf_dir, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
    orders = read(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    if _repeats(customer, "c_custkey") or _repeats(orders, "o_orderkey"):
        return commerce_forest(spark, sf_dir)
    part = read(spark, sf_dir, "part", "p_partkey", "p_type")
    lines = read(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_returnflag", "l_linestatus")
    items = lines.join(_sent(part, 24), F.col("l_partkey") == F.col("p_partkey"))

    def rows(df: DataFrame, node: str | None, parent: str | None, label: str, **leaves: str) -> DataFrame:
        key = lambda column: (F.lit(None) if column is None else F.col(column)).cast("long")
        one, kinds = F.lit(1).cast("long"), F.array(*(F.concat(F.lit(kind + ":"), value) for kind, value in leaves.items()))
        return df.select(key(node).alias("node_id"), key(parent).alias("parent_id"), F.lit(label).alias("label"), one.alias("mult"), one.alias("weight"), kinds.cast("array<string>").alias("leaves"))

    orders = orders.withColumn("priority", F.substring("o_orderpriority", 1, 1))
    return [
        rows(read(spark, sf_dir, "region", "r_regionkey"), "r_regionkey", None, "region"),
        rows(read(spark, sf_dir, "nation", "n_nationkey", "n_regionkey"), "n_nationkey", "n_regionkey", "nation"),
        _all(rows(read(spark, sf_dir, "supplier", "s_nationkey"), None, "s_nationkey", "supplier"), rows(customer, "c_custkey", "c_nationkey", "customer", seg="c_mktsegment")),
        rows(orders, "o_orderkey", "o_custkey", "order", status="o_orderstatus", prio="priority"),
        rows(items, None, "l_orderkey", "item", flag="l_returnflag", line="l_linestatus", type="p_type"),
    ]


def session_nodes(events: DataFrame) -> DataFrame:
    """user > day > event type > k0 to k4, from rows of (user_id, day, event_type, k)."""
    groups = events.groupBy("user_id", "day", "event_type", "k").agg(F.count("*").alias("n"))
    n, tree = F.col("n"), F.col("user_id")
    day, kind = _id("#day", "user_id", "day"), _id("#event", "user_id", "day", "event_type", "k")
    label = F.concat(F.lit("k"), F.col("k").cast("string"))
    return _all(
        _node(groups.select("user_id").distinct(), tree, _id("#user", "user_id"), None, F.lit("user"), 0),
        _node(groups.select("user_id", "day").distinct(), tree, day, _id("#user", "user_id"), F.lit("day"), 1),
        _node(groups, tree, kind, day, F.col("event_type"), 2, n, n),
        _node(groups, tree, F.xxhash64(kind, label), kind, label, 3, None, n),
    )


def session_rows(events: DataFrame) -> DataFrame:
    return events.select("user_id", F.to_date("ts").alias("day"), "event_type", F.floor(F.get_json_object("props", "$.k").cast("int") / 20).cast("int").alias("k"))


def session_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return session_nodes(session_rows(read(spark, sf_dir, "events", "user_id", "ts", "event_type", "props")))


def reply_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """conv > first turn > second turn and so on, labelled by role: paths only."""
    turns = read(spark, sf_dir, "conversations", "conv_id", "turn", "role")
    order = F.row_number().over(_turns())
    turns = turns.withColumn("at", order)
    return _all(
        _node(turns.select("conv_id").distinct(), F.col("conv_id"), _id("#conv", "conv_id"), None, F.lit("conv"), 0),
        turns.select(
            F.col("conv_id").alias("tree_id"), _id("#turn", "conv_id", "at").alias("node_id"),
            F.when(F.col("at") == 1, _id("#conv", "conv_id")).otherwise(_id("#turn", "conv_id", F.col("at") - 1)).alias("parent_id"),
            F.col("role").alias("label"), F.col("at").cast("int").alias("depth"), F.lit(1).cast("long").alias("mult"), F.lit(1).cast("long").alias("weight"),
        ),
    )


def _turns():
    from pyspark.sql import Window

    return Window.partitionBy("conv_id").orderBy("turn")


def prose_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """source > language > doc > quality, toxicity (where rated), paragraph > length class.

    A tree is a whole source; ``unit_id`` names the document of a row (null above documents).
    """
    docs = read(spark, sf_dir, "documents", "doc_id", "source", "lang", "text")
    labels = read(spark, sf_dir, "labels", "doc_id", "quality", "toxic")
    rated = docs.select("doc_id", "source").join(labels, "doc_id")
    tree = F.xxhash64("source")
    doc = _id("#doc", "doc_id")
    words = F.size(F.regexp_extract_all("line", F.lit(r"(\S+)"), 1))
    size = F.when(words < 20, 0).when(words < 100, 20).when(words < 500, 100).otherwise(500)
    lines = docs.select("doc_id", "source", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", "source", size.alias("size"), words.alias("words"))
    paras = lines.where("words > 0").groupBy("doc_id", "source", "size").agg(F.count("*").alias("n"))
    para, n = _id("#para", "doc_id", "size"), F.col("n")
    upper = F.lit(None).cast("long")
    parts = [
        _node(docs.select("source").distinct(), tree, _id("#source", "source"), None, F.lit("source"), 0, unit_id=upper),
        _node(docs.select("source", "lang").distinct(), tree, _id("#lang", "source", "lang"), _id("#source", "source"), F.concat(F.lit("lang:"), "lang"), 1, unit_id=upper),
        _node(docs, tree, doc, _id("#lang", "source", "lang"), F.lit("doc"), 2, unit_id=doc),
        _node(paras, tree, para, doc, F.lit("para"), 3, n, n, unit_id=doc),
        _node(paras, tree, _id("#len", "doc_id", "size"), para, F.concat(F.lit("len:"), F.col("size").cast("string")), 4, None, n, unit_id=doc),
    ]
    for name in ("quality", "toxic"):
        parts.append(_node(rated, tree, _id(f"#{name}", "doc_id"), doc, F.concat(F.lit(name + ":"), F.col(name).cast("string")), 3, unit_id=doc))
    return _all(*parts)


def dom_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The HTML element tree of every page."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for page, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rows = elements(text or "")
                yield pa.RecordBatch.from_pydict({
                    "page_id": pa.array([page] * len(rows), pa.int64()), "at": pa.array([r[0] for r in rows], pa.int64()), "up": pa.array([r[1] for r in rows], pa.int64()),
                    "tag": pa.array([r[2] for r in rows], pa.string()), "depth": pa.array([r[3] for r in rows], pa.int32()),
                })

    rows = read(spark, sf_dir, "pages", "page_id", "html").mapInArrow(run, "page_id long, at long, up long, tag string, depth int")
    one = F.lit(1).cast("long")
    return rows.select(
        F.col("page_id").alias("tree_id"), _id("#el", "page_id", "at").alias("node_id"), F.when(F.col("up") >= 0, _id("#el", "page_id", "up")).alias("parent_id"), F.col("tag").alias("label"), "depth", one.alias("mult"), one.alias("weight")
    )


def literal_forest(spark: SparkSession, *trees: Twig) -> DataFrame:
    """A forest of given trees; they may have equal siblings."""
    rows = []
    for t, tree in enumerate(trees):
        depths: list[int] = []
        for i, p in enumerate(tree.parents):
            depths.append(0 if p < 0 else depths[p] + 1)
            rows.append((t, 1000 * t + i, None if p < 0 else 1000 * t + p, tree.labels[i], depths[i], 1, 1))
    return spark.createDataFrame(rows, NODE)


def collapse_leaves(nodes: DataFrame) -> DataFrame:
    """Equal leaf siblings as one row."""
    inner = nodes.select(F.col("parent_id").alias("node_id")).where("node_id is not null").distinct()
    leaves = nodes.join(inner, "node_id", "left_anti").groupBy("tree_id", "parent_id", "label", "depth").agg(F.min("node_id").alias("node_id"), F.sum("mult").alias("mult"), F.sum("weight").alias("weight"))
    return nodes.join(inner, "node_id", "left_semi").select(COLUMNS).unionByName(leaves.select(COLUMNS))


def profile(nodes: DataFrame) -> DataFrame:
    """Elements, labels, depth and trees of a forest."""
    return nodes.agg(
        F.sum("weight").cast("long").alias("elements"), F.count_distinct("label").alias("labels"), F.max("depth").cast("long").alias("depth"), F.count_distinct("tree_id").alias("trees"), F.sum(F.octet_length("label") * F.col("weight")).cast("long").alias("label_bytes")
    )


CARRIERS = {"commerce": commerce_forest, "session": session_forest, "reply": reply_forest, "prose": prose_forest, "dom": dom_forest}
