import random

import pytest

from tests.brute import count, flat, random_tree
from twigstat.functions.decompose import Estimator
from twigstat.functions.twig import Twig, parse
from twigstat.operators import estimate, exact, feedback, mine, paths, prune, summary as store, synopsis, workload
from twigstat.plans import experiments, planner
from twigstat.sources import trees
from twigstat.sources.html import elements

TREES = [random_tree(s) for s in range(40)]


@pytest.fixture(scope="module")
def forest(spark):
    return trees.literal_forest(spark, *(Twig(*flat(t)) for t in TREES)).cache()


@pytest.fixture(scope="module")
def summary(spark, forest):
    return spark.createDataFrame(mine.per_document_summary(forest, 5).collect(), mine.SUMMARY).cache()


def test_mining_agrees_with_counting_by_hand(forest, summary):
    rows = summary.collect()
    assert len({r.code for r in rows}) == len(rows)
    for r in random.Random(1).sample(rows, 150):
        assert r.sigma == sum(count(t, parse(r.code)) for t in TREES) and r["size"] == len(parse(r.code))


def test_both_ways_of_mining_agree(forest, summary):
    assert {tuple(r) for r in mine.relational_summary(forest, 4).collect()} == {tuple(r) for r in summary.where("size <= 4").collect()}


def test_mining_stops_at_the_byte_limit(forest):
    limit = store.nbytes(mine.per_document_summary(forest, 2)).first()[0]
    assert mine.build_summary(forest, 4, "per_document", max_bytes=limit).agg({"size": "max"}).first()[0] == 2


def test_exact_counts_of_a_workload(forest, summary):
    codes = [r.code for r in summary.where("size >= 3").limit(25).collect()]
    got = {r.code: r.sigma for r in exact.count_many(forest, [parse(c) for c in [*codes, "zzz(a)"]]).collect()}
    assert got == {c: sum(count(t, parse(c)) for t in TREES) for c in [*codes, "zzz(a)"]}
    assert exact.count_matches(forest, parse(codes[0])).first().sigma == got[codes[0]]


def test_equal_copies_change_no_count(spark, forest):
    assert sorted(mine.relational_summary(trees.collapse_leaves(forest), 3).collect()) == sorted(mine.relational_summary(forest, 3).collect())


def test_multiplicities_add_up(forest):
    rows = exact.multiplicity_profile(forest, parse("a"), "b").collect()
    assert sum(r.i * r.sigma for r in rows) == exact.count_matches(forest, parse("a(b)")).first().sigma


def test_independent_edges_are_estimated_exactly(spark):
    """Every node with i x-children and j y-children, once for each i and j."""
    own = [Twig.of(["t", *["x"] * i, *["y"] * j], [-1, *[0] * (i + j)], "homomorphism") for i in range(4) for j in range(3)]
    counts = store.as_dict(mine.relational_summary(trees.literal_forest(spark, *own), 3))
    assert Estimator(counts, 2).peel(parse("t(x,y)")) == counts["t(x,y)"]


def test_relational_estimators_agree_with_the_local_ones(summary):
    asked, small = summary.where("size = 5"), summary.where("size <= 3")
    local = {(r.code, r.method): r.sigma_hat for r in estimate.estimates(asked, small, 3).collect()}
    for method, got in (("peel", estimate.peel_relational(asked, small, 3)), ("peel_vote", estimate.peel_relational(asked, small, 3, True)), ("cover", estimate.cover_relational(asked, small, 3))):
        for r in got.collect():
            assert r.sigma_hat == pytest.approx(local[r.code, method])


def test_paths_have_one_estimate(summary):
    asked = summary.where("size > 3 and instr(code, ',') = 0")
    got = {}
    for r in estimate.estimates(asked, summary.where("size <= 3"), 3, ("peel", "peel_vote", "cover", "path")).collect():
        got.setdefault(r.code, []).append(r.sigma_hat)
    assert got and all(v == pytest.approx([v[0]] * 4) for v in got.values())


def test_zero_pruning_changes_no_answer(summary):
    full = store.as_dict(summary.where("size <= 4"))
    kept = prune.pruned(full, 0.0)
    a, b = Estimator(full, 4), Estimator(kept, 4, pruned=True)
    assert len(kept) < len(full)
    for code in store.as_dict(summary):
        assert a.peel(parse(code)) == pytest.approx(b.peel(parse(code)), rel=1e-6)


def test_pruning_the_toy_tree(spark):
    full = store.as_dict(mine.relational_summary(trees.literal_forest(spark, experiments.TOY), 3))
    kept = prune.pruned(full, 0.0)
    assert len(full) == 16 and len(kept) == 12 and "b(c,d)" in kept
    assert prune.zero_border(full, kept) == {"a(b,e)": 0}
    sizes = [len(prune.pruned(full, d)) for d in (0, 0.1, 0.3, 1)]
    assert sizes == sorted(sizes, reverse=True)
    assert prune.nbytes(prune.fit_budget(full, prune.nbytes(kept))) <= prune.nbytes(kept)


def test_synopsis(spark, forest, summary):
    whole = synopsis.build(forest, 10**9)
    for r in summary.where("size <= 4").limit(60).collect():
        assert whole.estimate(parse(r.code)) == pytest.approx(r.sigma)
    small = synopsis.build(forest, 600)
    assert small.nbytes < whole.nbytes and sum(small.size.values()) == pytest.approx(sum(whole.size.values()))
    toy = synopsis.from_frames(*synopsis.by_label(trees.literal_forest(spark, experiments.TOY)))
    assert toy.estimate(parse("r(a(b(c,d)))")) == pytest.approx(2)


def test_negative_queries_occur_nowhere(forest, summary):
    got = workload.negative(forest, workload.positive(summary, "w", range(4, 5), 60), "w").collect()
    assert got and all(sum(count(t, parse(r.code)) for t in TREES) == 0 for r in got)
    assert workload.mutated("a(b)", [("b", 1)]) in (None, "b(b)")


def test_planned_joins_find_all_matches(forest, summary):
    own = Estimator(store.as_dict(summary), 4)
    for r in summary.where("size = 4").limit(5).collect():
        found = planner.match(forest, parse(r.code), planner.order(parse(r.code), own))
        assert found.count() == r.sigma


def test_feedback_keeps_the_budget(summary):
    base, seen = summary.where("size <= 2"), summary.where("size = 3")
    limit = store.nbytes(base).first()[0] + 100
    got = feedback.absorb(base, seen, limit)
    assert store.nbytes(got).first()[0] <= limit and got.where("size <= 2").count() == base.count()
    assert feedback.absorb(base, seen, paths_only=True).where("code like '%,%'").count() == 0


def test_summary_store(spark, summary, tmp_path):
    store.save(summary, str(tmp_path / "s"))
    assert sorted(store.load(spark, str(tmp_path / "s"), 3).collect()) == sorted(summary.where("size = 3").collect())
    asked = summary.where("size = 2").select("code").union(spark.createDataFrame([("no(no)",)], "code string"))
    assert sorted(store.lookup(asked, summary).collect()) == sorted(store.lookup_prefix(asked, summary).collect())


def test_path_table_estimates(forest):
    table = {(r.path, r["size"]): r.sigma for r in paths.path_table(forest, 2, 1000).collect()}
    assert paths.table_estimate(table, ["a", "b"], 2) == table["a/b", 2]
    rest = paths.path_table(forest, 2, 5).where("path = '*'").collect()
    assert rest and paths.table_estimate({("*", r["size"]): r.sigma for r in rest}, ["a", "b"], 2) > 0


def test_broken_pages():
    page = "<html><body><p><b>x<br><p>y<script>'</p>'</script><ul><li>a</ul></q></body>"
    assert [(r[2], r[3]) for r in elements(page)] == [("#doc", 0), ("html", 1), ("body", 2), ("p", 3), ("b", 4), ("br", 5), ("p", 3), ("script", 4), ("ul", 3), ("li", 4)]
