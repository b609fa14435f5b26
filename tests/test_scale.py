"""Plans that stay small, bounded units, least-cost choices, and estimators against a naive version of themselves."""

import statistics
import time
from itertools import combinations, permutations

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.brute import count, flat, random_tree
from twigstat import registry
from twigstat.functions import sql
from twigstat.functions.decompose import Estimator
from twigstat.functions.storage import Tables
from twigstat.functions.twig import Twig, parse
from twigstat.operators import exact, feedback, mine, paths, prune, synopsis, workload
from twigstat.plans import experiments, planner
from twigstat.sources import html, trees

TREES = [random_tree(s, 36) for s in range(100, 130)]


@pytest.fixture(scope="module")
def forest(spark):
    return trees.literal_forest(spark, *(Twig(*flat(t)) for t in TREES)).cache()


@pytest.fixture(scope="module")
def counts(forest):
    return {r.code: r.sigma for r in mine.per_document_summary(forest, 8).collect()}


def peeled(code, counts, k, vote):
    """The peel estimate without a memo, by its rules."""
    twig = parse(code)
    if len(twig) <= k:
        return counts.get(code, 0)
    nodes = twig.peelable()
    last = (nodes[0], nodes[-1]) if twig.is_path else (nodes[-2], nodes[-1])
    votes = []
    for a, b in combinations(nodes, 2) if vote else [last]:
        below = peeled(twig.without(a, b).code, counts, k, vote)
        votes.append(peeled(twig.without(a).code, counts, k, vote) * peeled(twig.without(b).code, counts, k, vote) / below if below else 0)
    return statistics.fmean(votes)


def covered(code, counts, k):
    """The cover estimate: the first k nodes, then each node with its ancestors and the latest neighbours."""
    twig = parse(code)
    if len(twig) <= k:
        return counts.get(code, 0)
    value = counts.get(twig.part(range(k)).code, 0)
    for v in range(k, len(twig)):
        own = {v}
        while len(own) < k and twig.parents[min(own)] >= 0:
            own.add(twig.parents[min(own)])
        while len(own) < k:
            own.add(max(c for c in range(v) if c not in own and (twig.parents[c] in own or any(twig.parents[x] == c for x in own))))
        below = counts.get(twig.part(own - {v}).code, 0)
        value = value * counts.get(twig.part(own).code, 0) / below if below else 0
    return value


def test_estimates_of_large_twigs_by_hand(counts):
    own = Estimator(counts, 4)
    for size in range(5, 9):
        for code in [c for c in sorted(counts) if len(parse(c)) == size][:: 1 + sum(len(parse(c)) == size for c in counts) // 25]:
            assert own.run(code, "peel")[0] == pytest.approx(peeled(code, counts, 4, False))
            assert own.run(code, "peel_vote")[0] == pytest.approx(peeled(code, counts, 4, True))
            assert own.run(code, "cover")[0] == pytest.approx(covered(code, counts, 4))


def test_the_plan_of_a_height_does_not_grow(forest, monkeypatch):
    sizes = []
    add = exact.Tables.add
    monkeypatch.setattr(exact.Tables, "add", lambda self, df, name: (sizes.append(df._jdf.queryExecution().optimizedPlan().toString().count("Aggregate")), add(self, df, name))[1])
    for height in range(1, 8):
        sizes.clear()
        code = "".join(f"{'abcd'[i % 4]}(" for i in range(height)) + "a" + ")" * height
        got = exact.count_many(forest, [parse(code)]).first().sigma
        assert got == sum(count(t, parse(code)) for t in TREES) and max(sizes) <= 4


def test_units_and_joins_mine_the_same(spark, small):
    for carrier in ("prose", "commerce"):
        assert experiments.census_modes(spark, small, carrier, 4).count() == 0
    units = experiments.unit_forest(spark, small, "prose")
    assert units.where("unit_id is not null").groupBy("unit_id").count().agg(F.max("count")).first()[0] < 40
    assert units.where("unit_id is null").where("depth > 1").count() == 0


def test_alike_nodes_as_one_row_count_the_same(spark, small, tmp_path):
    """Also with orders of no customer, items of no order, a customer of no nation and orders with a null key; a repeated key keeps the forest as it is."""
    odd = {
        "customer": "select * from {t} where c_custkey > 40 union all select * from {t} where c_custkey = 1 union all select 1000000, c_name, null, c_acctbal, c_mktsegment from {t} where c_custkey = 2",
        "orders": "select * from {t} where o_orderkey % 7 > 0 union all select o_orderkey, null, o_orderstatus, o_totalprice, o_orderdate, o_orderpriority from {t} where o_orderkey = 7",
    }
    for name in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"):
        spark.read.parquet(f"{small}/{name}.parquet").createOrReplaceTempView("t")
        spark.sql(odd.get(name, "select * from {t}").format(t="t")).coalesce(1).write.parquet(f"{tmp_path}/{name}.parquet")
    merged = trees.commerce_merged(spark, str(tmp_path)).cache()
    want = {tuple(r) for r in mine.relational_summary(trees.commerce_forest(spark, str(tmp_path)), 4).collect()}
    assert {tuple(r) for r in mine.relational_summary(merged, 4).collect()} == want == {tuple(r) for r in mine.per_document_summary(merged, 4).collect()}
    kinds = merged.groupBy("label").agg(F.count("*").alias("rows"), F.sum("per").alias("nodes")).where("label in ('customer', 'order')").collect()
    assert all(r.nodes > r.rows for r in kinds) and len(kinds) == 2
    spark.read.parquet(f"{small}/customer.parquet").where("c_custkey = 50").coalesce(1).write.mode("append").parquet(f"{tmp_path}/customer.parquet")
    spark.catalog.refreshByPath(f"{tmp_path}/customer.parquet")
    assert "per" not in trees.commerce_merged(spark, str(tmp_path)).columns


def test_levels_of_commerce_have_the_classes_of_its_forest(spark, small, tmp_path, monkeypatch):
    """Also with orders of no customer, items of no order, a customer of no nation, and where labels come down the ladder
    although the first rows rule little out; leaves are no rows. A repeated key keeps the forest as it is."""
    odd = {
        "customer": "select * from {t} where c_custkey > 40 union all select 1000000, c_name, null, c_acctbal, c_mktsegment from {t} where c_custkey = 2",
        "orders": "select * from {t} where o_orderkey % 7 > 0 union all select o_orderkey, null, o_orderstatus, o_totalprice, o_orderdate, o_orderpriority from {t} where o_orderkey = 7",
    }
    for name in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"):
        spark.read.parquet(f"{small}/{name}.parquet").createOrReplaceTempView("t")
        spark.sql(odd.get(name, "select * from {t}").format(t="t")).coalesce(1).write.parquet(f"{tmp_path}/{name}.parquet")
    levels = trees.commerce_levels(spark, str(tmp_path))
    assert {r.label for own in levels for r in own.select("label").distinct().collect()} == {"region", "nation", "supplier", "customer", "order", "item"}
    monkeypatch.setattr(synopsis, "LABEL_CLASSES", 40)
    want = [{tuple(r) for r in x.collect()} for x in synopsis.structure_classes(trees.commerce_forest(spark, str(tmp_path)), Tables(spark, "test"))]
    monkeypatch.setattr(synopsis, "FIRST_ROWS", 50)
    got = [{tuple(r) for r in x.collect()} for x in synopsis.structure_classes(levels, Tables(spark, "test"))]
    assert got == want
    assert 15 < sum(label == "order" for _, label, _ in got[0]) <= 40
    spark.read.parquet(f"{small}/customer.parquet").where("c_custkey = 50").coalesce(1).write.mode("append").parquet(f"{tmp_path}/customer.parquet")
    spark.catalog.refreshByPath(f"{tmp_path}/customer.parquet")
    assert not isinstance(trees.commerce_levels(spark, str(tmp_path)), list)


def test_wide_counts(spark):
    far = trees.literal_forest(spark, parse("a(b)")).withColumn("mult", F.when(F.col("label") == "b", F.lit(4 * 10**18)).otherwise(1)).withColumn("weight", F.lit(5))
    rows = {r.code: int(r.sigma) for r in mine.relational_summary(far, 2, wide=True).collect()}
    assert rows["a(b)"] == 2 * 10**19


def test_mining_by_joins_stops_at_the_byte_limit(forest):
    limit = mine.relational_summary(forest, 2).agg(F.sum(F.octet_length("code") + 8)).first()[0]
    assert mine.build_summary(forest, 4, "relational", max_bytes=limit).agg({"size": "max"}).first()[0] == 2


def test_negatives_looked_up_and_counted_agree(spark, forest, counts):
    frame = spark.createDataFrame([(c, len(parse(c)), s) for c, s in counts.items()], mine.SUMMARY)
    asked = workload.positive(frame, "w", range(4, 7), 40)
    found = workload.negative(forest, asked, "w", summary=frame).collect()
    assert found == workload.negative(forest, asked, "w").collect() and len(found) > 5 and not any(r.code in counts for r in found)


def test_long_levels_are_classed_by_numbers_of_children(spark, small, tmp_path, monkeypatch):
    """Orders and customers get the classes and links that lists of their children give them, and no list is made; texts that are null count as others do."""
    odd = {
        "customer": "select c_custkey, c_name, c_nationkey, c_acctbal, if(c_custkey % 9 = 0, null, c_mktsegment) c_mktsegment from {t} where c_custkey > 20",
        "orders": "select o_orderkey, if(o_orderkey % 11 = 0, null, o_custkey) o_custkey, if(o_orderkey % 5 = 0, null, o_orderstatus) o_orderstatus, o_totalprice, o_orderdate, o_orderpriority from {t} where o_orderkey % 7 > 0",
        "part": "select p_partkey, p_name, p_brand, if(p_partkey % 4 = 0, null, p_type) p_type, p_size, p_retailprice from {t}",
    }
    for name in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"):
        spark.read.parquet(f"{small}/{name}.parquet").createOrReplaceTempView("t")
        spark.sql(odd.get(name, "select * from {t}").format(t="t")).coalesce(1).write.parquet(f"{tmp_path}/{name}.parquet")
    listed, counted = [], []
    inside, by_counts = synopsis._with_inside, synopsis._by_counts
    monkeypatch.setattr(synopsis, "FIRST_ROWS", 100)
    monkeypatch.setattr(synopsis, "_with_inside", lambda own, kids: listed.append(own) or inside(own, kids))
    monkeypatch.setattr(synopsis, "_by_counts", lambda own, *more: counted.append(own) or by_counts(own, *more))
    got = {}
    monkeypatch.setattr(synopsis, "LABEL_CLASSES", 60)
    for labels in (0, 8):
        listed.clear()
        monkeypatch.setattr(synopsis, "COUNTED_LABELS", labels)
        got[labels] = [sorted(x.collect(), key=str) for x in synopsis.structure_classes(trees.commerce_levels(spark, str(tmp_path)), Tables(spark, "test"))]
        if labels:
            assert max(own.where("label in ('order', 'customer')").count() for own in listed) <= 100
    assert got[0] == got[8]
    assert {r.label for own in counted for r in own.select("label").distinct().collect()} == {"order", "customer"}
    labels = lambda nodes, n: {tuple(r) for r in nodes.groupBy("label").agg(F.sum(n)).collect()}
    assert labels(trees.commerce_merged(spark, str(tmp_path)), "per") == labels(trees.commerce_forest(spark, str(tmp_path)), "weight")


def naive_merges(labels, sizes, links, steps):
    """Least-cost merges, every cost worked out anew."""
    n = len(labels)
    average = np.zeros((n, n))
    for (a, b), x in links.items():
        average[a, b] = x / sizes[a]
    size, alive = np.array(sizes, float), [*range(n)]
    for _ in range(steps):
        options = [(((average[a] - average[b]) ** 2).sum() * size[a] * size[b] / (size[a] + size[b]), a, b) for a, b in combinations(alive, 2) if labels[a] == labels[b]]
        if not options:
            break
        _, a, b = min(options)
        average[:, a] += average[:, b]
        average[a] = (average[a] * size[a] + average[b] * size[b]) / (size[a] + size[b])
        average[:, b] = average[b] = 0
        size[a] += size[b]
        alive.remove(b)
    return {i: (size[i], {j: average[i, j] for j in np.flatnonzero(average[i])}) for i in alive}


def test_merges_cost_least():
    rng = np.random.default_rng(4)
    labels = [str(x) for x in rng.choice(["a", "b", "c"], 24)]
    sizes = [float(x) for x in rng.integers(1, 50, 24)]
    links = {(int(a), int(b)): float(rng.integers(1, 200)) for a, b in rng.integers(0, 24, (90, 2))}
    for bytes_ in (1200, 800, 500, 0):
        got = synopsis.merged(labels, sizes, links, bytes_)
        want = naive_merges(labels, sizes, links, 24 - len(got.label))
        assert got.size.keys() == want.keys() and (got.nbytes <= bytes_ or len(got.label) == 3)
        for i, (size, out) in want.items():
            assert got.size[i] == pytest.approx(size) and got.out[i] == pytest.approx(out)


def test_a_synopsis_keeps_all_nodes_and_raises_beyond_its_bound(spark, forest, monkeypatch):
    for limit in (10**6, 400):
        built = synopsis.build(forest, limit)
        assert sum(built.size.values()) == sum(len(flat(t)[0]) for t in TREES) and {*built.label.values()} == {*"abcd"}
    exact_one = synopsis.build(trees.literal_forest(spark, parse("r(a(x),b(x(y),z))")), 10**6)
    assert exact_one.estimate(parse("r(a(x),b(x(y)))")) == 1 and exact_one.estimate(parse("a(x(y))")) == 0
    monkeypatch.setattr(synopsis, "MAX_CLASSES", 3)
    with pytest.raises(ValueError):
        synopsis.build(forest)


def test_pruning_by_joins_and_on_the_driver_agree(spark, counts):
    small = {c: s for c, s in counts.items() if len(parse(c)) <= 5}
    frame = spark.createDataFrame([(c, len(parse(c)), s) for c, s in small.items()], mine.SUMMARY)
    for delta in (0.0, 0.05, 0.3):
        assert {r.code: r.sigma for r in prune.prune(frame, delta, border=False).collect()} == prune.pruned(small, delta)
    huge = {"a": 3 * 10**9 + 1, "b": 1, "c": 1, "a(b)": 3 * 10**9, "a(c)": 3 * 10**9, "a(b,c)": 3 * 10**9}
    assert "a(b,c)" in prune.pruned(huge), "a miss of one in 10 ** 10 is a miss"


def test_plans_cost_least(counts):
    own = Estimator(counts, 4)
    for code in [c for c in sorted(counts) if len(parse(c)) == 6][:6]:
        twig = parse(code)
        paid = lambda order: sum(own.peel(twig.part(order[: i + 1])) for i in range(len(order)))  # noqa: B023, E731
        orders = [p for p in permutations(range(6)) if all(twig.is_connected(p[: i + 1]) for i in range(6))]
        assert paid(planner.order(twig, own)) == pytest.approx(min(map(paid, orders)))


def test_budgets_are_kept(spark):
    rows = [(f"x(y{i:04d})" if i % 2 else f"x(y{i:04d}(z))", 2 + (i + 1) % 2, 1 + i * i % 997) for i in range(400)]
    frame = spark.createDataFrame(rows, mine.SUMMARY)
    kept = feedback.absorb(frame.limit(0), frame, max_bytes=6000).collect()
    order = sorted(rows, key=lambda r: (r[1] > 2, -r[2], r[0]))
    used, want = 0, set()
    for code, size, _ in order:
        used += len(code) + 8
        if used <= 6000 or size <= 2:
            want.add(code)
    assert {r.code for r in kept} == want


def test_path_tables_estimate_paths(spark, forest, counts):
    asked = spark.createDataFrame([(c,) for c in counts if len(parse(c)) == 5 and "," not in c], "code string")
    got = {r.code: r.sigma_hat for r in paths.table_estimates(asked, paths.path_table(forest, 3, 10**4), 3).collect()}
    own = Estimator(counts, 3)
    assert got == {c: pytest.approx(own.run(c, "path")[0]) for c in got} and got


def test_sql_functions(spark):
    sql.register(spark)
    assert spark.sql("SELECT twig_code('c(b,a)'), twig_size('c(b,a)'), twig_code(NULL)").first()[:] == ("c(a,b)", 3, None)
    assert {r.code for r in spark.sql("SELECT * FROM twig_subtwigs('a(b(c),d)', 2)").collect()} == {"a(b)", "a(d)", "b(c)"}
    assert [(r.piece, r.overlap) for r in spark.sql("SELECT * FROM twig_pieces('a(b(c),d)', 3) ORDER BY place").collect()] == [("a(b(c))", ""), ("a(b,d)", "a(b)")]
    maps = spark.createDataFrame([(1, {"a": 2, "b": 1}), (1, {"a": 5}), (2, None), (None, {"a": 1})], "k long, m map<string,long>")
    assert {(r.key, r.code, r.n) for r in sql.pattern_sum(maps, "k", "m").collect()} == {(1, "a", 7), (1, "b", 1), (None, "a", 1)}


def test_approximate_distinct_counts(spark, small):
    for r in registry.QUERIES["agg_approx_distinct"](spark, small).collect():
        assert r is not None
    events = spark.read.parquet(f"{small}/events.parquet")
    n, near = events.agg(F.count_distinct("event_id"), F.approx_count_distinct("event_id", 0.02)).first()
    assert abs(near - n) <= 0.05 * n


def test_scripts_take_linear_time():
    began = time.perf_counter()
    assert len(html.elements("<script>x</script>" * 20_000)) == 20_001
    assert time.perf_counter() - began < 5


def test_the_worked_forest(spark, small):
    row = experiments.worked_example(spark, small).first()
    assert (row.edge_weight, row.truth) == (3.5, 48) and row.synopsis_error > 0.9 > 0.3 > row.summary_error
    assert sum(count(_nested(t), parse(experiments.WORKED_QUERY)) for t in experiments.worked_trees()) == 48


def _nested(twig, i=0):
    return twig.labels[i], [_nested(twig, c) for c in twig.children[i]]
