"""The experiments as queries: (spark, sf_dir) -> DataFrame, by name."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twigstat.functions import sql, storage
from twigstat.functions.decompose import Estimator
from twigstat.functions.twig import Twig, parse
from twigstat.operators import estimate, exact, feedback, metrics, mine, paths, prune, synopsis, workload
from twigstat.operators import summary as store
from twigstat.plans import planner
from twigstat.sources import trees

CARRIERS = tuple(trees.CARRIERS)
#: Smallest and largest twigs of the workloads; the richer pruned summary is asked one size more.
SMALLEST, LARGEST, RICHEST = 4, 8, 9
DELTAS = (0.0, 0.01, 0.05, 0.1, 0.2, 0.3)


def forest(spark: SparkSession, sf_dir: str, carrier: str) -> DataFrame:
    return trees.CARRIERS[carrier](spark, sf_dir)


def unit_forest(spark: SparkSession, sf_dir: str, carrier: str) -> DataFrame:
    """The forest as it is mined unit by unit: no worker reads more than a group of customers, a document, page or session."""
    return trees.commerce_merged(spark, sf_dir) if carrier == "commerce" else forest(spark, sf_dir, carrier)


def synopsis_forest(spark: SparkSession, sf_dir: str, carrier: str) -> DataFrame | list[DataFrame]:
    """The forest as its synopsis is built: of commerce, the rows of each depth without leaves of their own."""
    return trees.commerce_levels(spark, sf_dir) if carrier == "commerce" else forest(spark, sf_dir, carrier)


#: Summaries and synopses that this Spark application has made: by (application, folder, carrier).
_MINED: dict[tuple[str, str, str], tuple[int, list[tuple[str, int, int]]]] = {}
_BUILT: dict[tuple[str, str, str], synopsis.Synopsis] = {}


def mined(spark: SparkSession, sf_dir: str, carrier: str, m: int) -> DataFrame:
    """The summary as a local table. Its size is checked, and it is mined once in an application:
    the experiments ask for the same levels again and again."""
    key = (spark.sparkContext.applicationId, sf_dir, carrier)
    if key not in _MINED or _MINED[key][0] < m:
        found = mine.per_document_summary(unit_forest(spark, sf_dir, carrier), m).persist()
        if not store.fits(found):
            raise ValueError("the summary is too large for the driver")
        _MINED[key] = (m, sorted((r.code, r["size"], r.sigma) for r in found.collect()))
        found.unpersist()
    return spark.createDataFrame([r for r in _MINED[key][1] if r[1] <= m], mine.SUMMARY)


def built(spark: SparkSession, sf_dir: str, carrier: str) -> synopsis.Synopsis:
    """The synopsis at its budget of 50 KB, built once in an application."""
    key = (spark.sparkContext.applicationId, sf_dir, carrier)
    if key not in _BUILT:
        _BUILT[key] = synopsis.build(synopsis_forest(spark, sf_dir, carrier))
    return _BUILT[key]


def positives(summary: DataFrame, carrier: str, lo: int, hi: int) -> DataFrame:
    return workload.positive(summary, carrier, range(lo, hi + 1))


def profile(spark, sf_dir, carrier):
    return trees.profile(forest(spark, sf_dir, carrier))


def level_counts(spark, sf_dir, carrier, m):
    """(code, size, sigma) of every twig of at most m nodes."""
    nodes = unit_forest(spark, sf_dir, carrier)
    found = mine.relational_summary(nodes, m) if carrier == "commerce" else mine.per_document_summary(nodes, m)
    return found.select("code", F.col("size").cast("long").alias("size"), "sigma")


def census(spark, sf_dir, carrier, m):
    return store.census(level_counts(spark, sf_dir, carrier, m))


def census_modes(spark, sf_dir, carrier, m):
    """Twigs that the relational and the per-document mode count differently (none)."""
    nodes = unit_forest(spark, sf_dir, carrier)
    a, b = mine.relational_summary(nodes, m), mine.per_document_summary(nodes, m)
    return a.exceptAll(b).unionByName(b.exceptAll(a))


def exact_twig(spark, sf_dir, carrier, code):
    return exact.count_matches(forest(spark, sf_dir, carrier), parse(code))


def exact_workload(spark, sf_dir, carrier, codes):
    return exact.count_many(forest(spark, sf_dir, carrier), [parse(c) for c in codes])


def multiplicity(spark, sf_dir, base, label):
    return exact.multiplicity_profile(forest(spark, sf_dir, "commerce"), parse(base), label)


def growth(spark, sf_dir, base, label):
    return exact.growth_probability(forest(spark, sf_dir, "commerce"), parse(base), label)


def theorem_union(spark, sf_dir, root):
    """(left, right, sigma_hat, sigma) of every two edges below a root label, joined by independence."""
    nodes = forest(spark, sf_dir, "commerce")
    own = nodes.where(F.col("label") == root).select("node_id", "weight")
    kids = nodes.groupBy(F.col("parent_id").alias("node_id"), "label").agg(F.sum("mult").alias("n")).join(own, "node_id").persist()
    total = own.agg(F.sum("weight").alias("total"))
    single = kids.groupBy("label").agg(F.sum(F.col("n") * F.col("weight")).alias("s"))
    both = kids.alias("x").join(kids.alias("y"), "node_id").where("x.label < y.label").groupBy(F.col("x.label").alias("left"), F.col("y.label").alias("right")).agg(F.sum(F.expr("x.n * y.n * x.weight")).cast("long").alias("sigma"))
    one = single.select(F.col("label").alias("left"), F.col("s").alias("s1"))
    two = single.select(F.col("label").alias("right"), F.col("s").alias("s2"))
    return both.join(one, "left").join(two, "right").crossJoin(F.broadcast(total)).select("left", "right", F.round(estimate.combine(F.col("s1"), F.col("s2"), F.col("total")), 6).alias("sigma_hat"), "sigma")


def estimated(spark, sf_dir, carrier, method, k, size):
    """(code, sigma, sigma_hat) of the twigs of one size."""
    summary = mined(spark, sf_dir, carrier, size)
    asked = summary.where(F.col("size") == size)
    got = estimate.estimates(asked, summary.where(F.col("size") <= k), k, (method,))
    return asked.join(got, "code").select("code", "sigma", F.round("sigma_hat", 6).alias("sigma_hat"))


def estimated_relational(spark, sf_dir, carrier, method, k, size):
    summary = mined(spark, sf_dir, carrier, size)
    asked, small = summary.where(F.col("size") == size), summary.where(F.col("size") <= k)
    got = estimate.cover_relational(asked, small, k) if method == "cover" else estimate.peel_relational(asked, small, k, method == "peel_vote")
    return asked.join(got, "code").select("code", "sigma", F.round("sigma_hat", 6).alias("sigma_hat"))


def path_estimates(spark, sf_dir, carrier, k, lo, hi):
    """(code, sigma, sigma_hat) of path twigs by the order-k formula."""
    summary = mined(spark, sf_dir, carrier, hi)
    asked = summary.where((F.col("size") >= lo) & ~F.col("code").contains(","))
    got = paths.path_estimate(asked, summary.where(F.col("size") <= k), k)
    return asked.join(got, "code").select("code", "sigma", F.round("sigma_hat", 6).alias("sigma_hat"))


def scores(spark, sf_dir, carrier, k, lo, hi, with_synopsis=False, methods=estimate.METHODS):
    summary = mined(spark, sf_dir, carrier, hi)
    asked = positives(summary, carrier, lo, hi)
    got = estimate.estimates(asked, summary.where(F.col("size") <= k), k, methods).select("code", "method", "sigma_hat")
    if with_synopsis:
        got = got.unionByName(synopsis.estimates(asked, built(spark, sf_dir, carrier)))
    return metrics.scored(asked, got)


def avg_error(spark, sf_dir, carrier, k, lo, hi, with_synopsis=False):
    found = metrics.summarise(scores(spark, sf_dir, carrier, k, lo, hi, with_synopsis))
    return found.select("workload", F.col("size").cast("long").alias("size"), "method", "s", "n", "avg_err", "p50", "p90", "p99")


def error_cdf(spark, sf_dir, carrier, k, lo, hi, with_synopsis=False):
    return metrics.error_cdf(scores(spark, sf_dir, carrier, k, lo, hi, with_synopsis))


def outlier_share(spark, sf_dir, carrier, k, lo, hi, with_synopsis=False):
    return metrics.outliers(scores(spark, sf_dir, carrier, k, lo, hi, with_synopsis))


def sanity(spark, sf_dir, carrier, lo, hi):
    asked = positives(mined(spark, sf_dir, carrier, hi), carrier, lo, hi)
    return metrics.sanity_bound(asked, "size").select(F.col("size").cast("long").alias("size"), "s")


def level_ablation(spark, sf_dir, carrier):
    """The average error of the largest size that every level below it leaves to estimate."""
    size = LARGEST
    summary = mined(spark, sf_dir, carrier, size)
    asked = positives(summary, carrier, size, size)
    out = None
    for k in range(2, size):
        got = estimate.estimates(asked, summary.where(F.col("size") <= k), k).select("code", "method", "sigma_hat")
        part = metrics.summarise(metrics.scored(asked, got)).select(F.lit(k).alias("k"), "size", "method", "avg_err")
        out = part if out is None else out.unionByName(part)
    return out


def work_counters(spark, sf_dir, carrier, k, lo, hi):
    """Lookups and votes for each query size and method: response time without the machine."""
    summary = mined(spark, sf_dir, carrier, hi)
    asked = positives(summary, carrier, lo, hi)
    got = estimate.estimates(asked, summary.where(F.col("size") <= k), k, fresh=True)
    return asked.select("code", "size").join(got, "code").groupBy("size", "method").agg(F.count("*").alias("n"), F.avg("n_lookup").alias("lookups"), F.avg("n_vote").alias("votes"))


def response_time(spark, sf_dir, carrier, k, lo, hi):
    """Mean seconds a query, by size and method, with the synopsis beside; every query starts afresh."""
    summary = mined(spark, sf_dir, carrier, hi)
    small = {r.code: r.sigma for r in summary.where(F.col("size") <= k).collect()}
    syn = built(spark, sf_dir, carrier)
    asked: dict[int, list[str]] = {}
    for r in positives(summary, carrier, lo, hi).select("code", "size").collect():
        asked.setdefault(r["size"], []).append(r.code)
    rows = []
    for size, codes in sorted(asked.items()):
        for method in (*estimate.METHODS, "synopsis"):
            run = (lambda: [syn.estimate(parse(c)) for c in codes]) if method == "synopsis" else (lambda: [Estimator(small, k).run(c, method) for c in codes])  # noqa: B023
            rows.append((size, method, metrics.timed(run)[1] / len(codes)))
    return spark.createDataFrame(rows, "size int, method string, seconds double")


def build_cost(spark, sf_dir, carrier, m):
    """Seconds to build and bytes of the summary and of the synopsis at 50 KB, both from the tables, none kept from before."""
    summary, seconds = metrics.timed(lambda: mine.per_document_summary(unit_forest(spark, sf_dir, carrier), m).collect())
    syn, syn_seconds = metrics.timed(lambda: synopsis.build(synopsis_forest(spark, sf_dir, carrier)))
    rows = [("summary", seconds, sum(len(r.code.encode()) + 8 for r in summary)), ("synopsis", syn_seconds, syn.nbytes)]
    return spark.createDataFrame(rows, "what string, seconds double, bytes long")


def summary_size(spark, sf_dir, carrier, m):
    """(size, n, bytes) of each level."""
    return level_counts(spark, sf_dir, carrier, m).groupBy("size").agg(F.count("*").alias("n"), F.sum(F.octet_length("code") + 8).cast("long").alias("bytes"))


def prune_levels(spark, sf_dir, carrier, m, deltas):
    """(delta, size, n, kept, bytes, kept_bytes) for each tolerance, decided by joins."""
    summary = mined(spark, sf_dir, carrier, m)
    size_of = F.octet_length("code") + 8
    out = None
    for delta in deltas:
        found = prune.prune_levels(summary, delta).groupBy(F.col("size").cast("long").alias("size")).agg(
            F.count("*").alias("n"), F.count_if("kept").alias("kept"), F.sum(size_of).cast("long").alias("bytes"), F.coalesce(F.sum(F.when(F.col("kept"), size_of)), F.lit(0)).cast("long").alias("kept_bytes")
        )
        part = found.select(F.lit(float(delta)).alias("delta"), *found.columns)
        out = part if out is None else out.unionByName(part)
    return out


def prune_savings(spark, sf_dir, carrier, m):
    found = prune_levels(spark, sf_dir, carrier, m, DELTAS)
    return found.groupBy("delta").agg(F.sum("n").alias("n"), F.sum("kept").alias("kept"), F.round(1 - F.sum("kept_bytes") / F.sum("bytes"), 6).alias("saved"))


def prune_quality(spark, sf_dir, carrier, m, size):
    """The average error of peel with votes over summaries pruned at each tolerance."""
    summary = mined(spark, sf_dir, carrier, size)
    asked = positives(summary, carrier, size, size)
    full = store.as_dict(summary.where(F.col("size") <= m))
    out = None
    for delta in DELTAS:
        kept = prune.pruned(full, delta, "peel_vote")
        got = estimate.estimates(asked, kept, m, ("peel_vote",), pruned=True).select("code", "method", "sigma_hat")
        part = metrics.summarise(metrics.scored(asked, got)).select(F.lit(delta).alias("delta"), F.lit(len(kept)).alias("kept"), "size", "method", "avg_err")
        out = part if out is None else out.unionByName(part)
    return out


def pruned_lossless(spark, sf_dir, carrier, m):
    """Occurring twigs up to two nodes above the summary that a 0-pruned summary answers differently (none)."""
    summary = mined(spark, sf_dir, carrier, m + 2)
    full = store.as_dict(summary.where(F.col("size") <= m))
    a, b = Estimator(full, m), Estimator(prune.pruned(full, 0.0), m, pruned=True)
    rows = [(c, a.run(c, "peel")[0], b.run(c, "peel")[0]) for c in store.as_dict(summary)]
    return spark.createDataFrame([r for r in rows if abs(r[1] - r[2]) > 1e-6 * max(1, r[1])], "code string, full double, pruned double")


def zero_border(spark, sf_dir, carrier, m):
    """Non-occurring twigs that a 0-pruned summary must store as 0."""
    full = store.as_dict(mined(spark, sf_dir, carrier, m))
    rows = [(c, len(parse(c))) for c in prune.zero_border(full, prune.pruned(full, 0.0))]
    return spark.createDataFrame(rows, "code string, size int")


def budget(spark, sf_dir, carrier, low, high, largest):
    """A full summary of ``low`` levels, a pruned one of ``high`` levels in the same bytes, and the synopsis at 50 KB."""
    summary = mined(spark, sf_dir, carrier, largest)
    counts = store.as_dict(summary)
    full = {c: s for c, s in counts.items() if len(parse(c)) <= low}
    rich = prune.fit_budget({c: s for c, s in counts.items() if len(parse(c)) <= high}, prune.nbytes(full))
    asked = positives(summary, carrier, low + 1, largest)
    a = estimate.estimates(asked, full, low, ("peel_vote",)).withColumn("method", F.lit("full"))
    b = estimate.estimates(asked, rich, high, ("peel_vote",), pruned=True).withColumn("method", F.lit("pruned"))
    syn = built(spark, sf_dir, carrier)
    every = a.unionByName(b).select("code", "method", "sigma_hat").unionByName(synopsis.estimates(asked, syn))
    size_of = F.when(F.col("method") == "full", prune.nbytes(full)).when(F.col("method") == "pruned", prune.nbytes(rich)).otherwise(syn.nbytes)
    return metrics.summarise(metrics.scored(asked, every)).select("size", "method", "n", "avg_err").withColumn("bytes", size_of)


def negatives(spark, sf_dir, carrier, lo, hi):
    summary = mined(spark, sf_dir, carrier, hi)
    return workload.negative(forest(spark, sf_dir, carrier), positives(summary, carrier, lo, hi), carrier, summary=summary)


def zero_answers(spark, sf_dir, carrier, k, lo, hi):
    """The share of negative queries answered 0, by size, from a full summary, a 0-pruned one and one with its zero border."""
    asked = negatives(spark, sf_dir, carrier, lo, hi)
    full = store.as_dict(mined(spark, sf_dir, carrier, hi).where(F.col("size") <= k))
    kept = prune.pruned(full, 0.0)
    kinds = {"full": (full, False), "pruned": (kept, True), "bordered": (kept | prune.zero_border(full, kept), True)}
    out = None
    for name, (counts, is_pruned) in kinds.items():
        got = asked.select("code", "size").join(estimate.estimates(asked, counts, k, pruned=is_pruned), "code")
        part = metrics.zero_share(got, "size").select(F.lit(name).alias("summary"), "size", "method", "n", "zero_share")
        out = part if out is None else out.unionByName(part)
    return out


def synopsis_edges(spark, sf_dir, carrier):
    """(src, dst, n_src, avg_children) of the label synopsis."""
    vertices, edges = synopsis.by_label(forest(spark, sf_dir, carrier))
    return edges.join(vertices, edges.src == vertices.label).select("src", "dst", F.col("n").alias("n_src"), F.round("avg_children", 6).alias("avg_children"))


def synopsis_variance(spark, sf_dir, carrier):
    return synopsis.edge_variance(forest(spark, sf_dir, carrier))


def synopsis_estimates(spark, sf_dir, carrier, size):
    """(code, sigma, sigma_hat) from the label synopsis."""
    summary = mined(spark, sf_dir, carrier, size)
    syn = synopsis.from_frames(*synopsis.by_label(forest(spark, sf_dir, carrier)))
    rows = [(r.code, r.sigma, round(syn.estimate(parse(r.code)), 6)) for r in summary.where(F.col("size") == size).collect()]
    return spark.createDataFrame(rows, "code string, sigma long, sigma_hat double")


def synopsis_budget(spark, sf_dir, carrier):
    """Clusters and bytes of the synopsis at several budgets."""
    rows = []
    for limit in (1_000, 5_000, 50_000):
        syn = synopsis.build(synopsis_forest(spark, sf_dir, carrier), limit)
        rows.append((limit, len(syn.label), syn.nbytes, sum(syn.size.values())))
    return spark.createDataFrame(rows, "max_bytes long, clusters long, bytes long, elements double")


def path_table(spark, sf_dir, carrier, m, max_rows):
    return paths.path_table(forest(spark, sf_dir, carrier), m, max_rows).select("path", "size", F.round("sigma", 6).alias("sigma"))


def path_table_estimates(spark, sf_dir, carrier, m, max_rows, size):
    """(code, sigma, sigma_hat) of path twigs from the path table."""
    summary = mined(spark, sf_dir, carrier, size)
    asked = summary.where((F.col("size") == size) & ~F.col("code").contains(","))
    got = paths.table_estimates(asked.select("code"), paths.path_table(forest(spark, sf_dir, carrier), m, max_rows), m)
    return asked.join(got, "code").select("code", "sigma", F.round("sigma_hat", 6).alias("sigma_hat"))


def plan_order(spark, sf_dir, code):
    """The join order of a twig's nodes and the estimated matches after each step."""
    twig = parse(code)
    own = Estimator(store.as_dict(mined(spark, sf_dir, "commerce", 3)), 3)
    sequence = planner.order(twig, own)
    rows = [(step, i, twig.labels[i], own.peel(twig.part(sequence[: step + 1]))) for step, i in enumerate(sequence)]
    return spark.createDataFrame(rows, "step int, node int, label string, matches double")


def plan_matches(spark, sf_dir, code):
    """The number of matches found by joining in the planned order."""
    twig = parse(code)
    own = Estimator(store.as_dict(mined(spark, sf_dir, "commerce", 3)), 3)
    found = planner.match(forest(spark, sf_dir, "commerce"), twig, planner.order(twig, own))
    copies = F.lit(1).cast("long")
    for i in range(len(twig)):
        copies = copies * F.col(f"m{i}")
    return found.agg(F.coalesce(F.sum(copies), F.lit(0)).cast("long").alias("sigma")).select(F.lit(twig.code).alias("code"), "sigma")


def approx_count(spark, sf_dir, text):
    return estimate.approx_count(mined(spark, sf_dir, "commerce", 3), text, 3).select("code", F.round("sigma_hat", 6).alias("sigma_hat"))


def vote_spread(spark, sf_dir, carrier, k, size):
    summary = mined(spark, sf_dir, carrier, size)
    return estimate.intervals(summary.where(F.col("size") == size), summary.where(F.col("size") <= k), k)


def vote_schemes(spark, sf_dir, carrier, k, size):
    methods = ("peel", "peel_vote", "peel_median", "peel_trimmed", "peel_geomean", "cover", "cover_vote", "cover_median")
    return metrics.summarise(scores(spark, sf_dir, carrier, k, size, size, methods=methods)).select("size", "method", "n", "avg_err")


def pair_rules(spark, sf_dir, carrier, k, size):
    """The average error of each rule for choosing what to peel, and of each way to fill pieces."""
    summary = mined(spark, sf_dir, carrier, size)
    asked, small = positives(summary, carrier, size, size), store.as_dict(summary.where(F.col("size") <= k))
    out = None
    for option, method, values in (("pick", "peel", ("last", "first", "root_first", "max_common_sigma")), ("fill", "cover", ("ancestor", "rightmost", "max_sigma"))):
        for value in values:
            got = estimate.estimates(asked, small, k, (method,), **{option: value}).select("code", "method", "sigma_hat")
            part = metrics.summarise(metrics.scored(asked, got)).select(F.lit(f"{method} {value}").alias("rule"), "size", "n", "avg_err")
            out = part if out is None else out.unionByName(part)
    return out


def absorbed(spark, sf_dir, carrier, paths_only):
    """A two-level summary fed with the observed counts of twigs of three nodes."""
    summary = mined(spark, sf_dir, carrier, 3)
    found = feedback.absorb(summary.where("size <= 2"), summary.where("size = 3"), paths_only=paths_only)
    return found.select("code", F.col("size").cast("long").alias("size"), "sigma")


def shared_labels(spark, sf_dir):
    """The summary of two disjoint halves of a forest merged: the same as of the whole."""
    nodes = forest(spark, sf_dir, "session")
    halves = [mine.per_document_summary(nodes.where(F.pmod("tree_id", F.lit(2)) == i), 3) for i in (0, 1)]
    return feedback.merge(*halves).select("code", F.col("size").cast("long").alias("size"), "sigma")


TOY = parse("r(a(b(c,c,d,d)),a(b(c),b),a(e))", "homomorphism")


def toy(spark, sf_dir):
    """(code, size, sigma) of the worked tree's twigs of at most four nodes."""
    found = mine.relational_summary(trees.literal_forest(spark, TOY), 4)
    return found.select("code", F.col("size").cast("long").alias("size"), "sigma")


def toy_estimates(spark, sf_dir):
    """Estimates of the worked tree's twigs by every method and level."""
    summary = mine.relational_summary(trees.literal_forest(spark, TOY), 5).persist()
    out = None
    for k in (2, 3):
        got = estimate.estimates(summary.where(F.col("size") > k), summary.where(F.col("size") <= k), k)
        part = summary.join(got, "code").select(F.lit(k).alias("k"), "code", "sigma", "method", F.round("sigma_hat", 6).alias("sigma_hat"))
        out = part if out is None else out.unionByName(part)
    return out


#: Children d, children e and grandchildren f (below e) of each of four nodes c, two below each of two nodes a(b(..)). The
#: edge averages are those that are printed: 1, 2, 3, 3.5 and 2.3 (rounded), with two roots and a true count of 48.
WORKED = ((1, 4, 26), (0, 4, 2), (0, 4, 2), (11, 2, 2))
WORKED_QUERY = "a(b(c(d,e(f))))"


def worked_trees() -> list[Twig]:
    def c(d: int, e: int, f: int) -> str:
        under = [f // e + (i < f % e) for i in range(e)]
        return f"c({','.join(['d'] * d + ['e' + (f'({chr(44).join(chr(102) * n)})' if n else '') for n in under])})"

    return [parse(f"a(b({c(*x)},{c(*y)}))", "homomorphism") for x, y in (WORKED[:2], WORKED[2:])]


def worked_example(spark, sf_dir):
    """One query over a small forest with uneven fan-outs: by the label synopsis, by the summary of five levels, and the truth."""
    nodes = trees.literal_forest(spark, *worked_trees())
    query = parse(WORKED_QUERY)
    syn = synopsis.from_frames(*synopsis.by_label(nodes))
    at = {label: i for i, label in syn.label.items()}
    own = Estimator(store.as_dict(mine.relational_summary(nodes, 5)), 5)
    truth = exact.count_matches(nodes, query).first().sigma
    by_synopsis, by_summary = syn.estimate(query), own.peel(query)
    rows = [(syn.out[at["c"]][at["e"]], round(by_synopsis, 6), round(by_summary, 6), float(truth), round(abs(by_synopsis - truth) / truth, 6), round(abs(by_summary - truth) / truth, 6))]
    return spark.createDataFrame(rows, "edge_weight double, synopsis double, summary double, truth double, synopsis_error double, summary_error double")


def edge_cases(spark, sf_dir):
    """Counts and estimates of the sessions where there is nothing: no row, an unknown label, a common part that never occurs."""
    nodes = forest(spark, sf_dir, "session")
    told = lambda what, df: df.select(F.lit(what).alias("what"), F.col("sigma").cast("double").alias("value"))
    count = lambda code, name: exact.count_matches(nodes, parse(code)).select(F.col("sigma").alias(name))
    common = count("day(view)", "l").crossJoin(count("day(click)", "r")).crossJoin(count("zzz", "c")).select(F.lit("common is 0").alias("what"), estimate.combine(F.col("l"), F.col("r"), F.col("c")).alias("value"))
    return told("empty forest", exact.count_matches(nodes.limit(0), parse("day(view)"))).unionByName(told("unknown label", exact.count_matches(nodes, parse("zzz(view)")))).unionByName(common)


def lookups(spark, sf_dir, prefix):
    """The order twigs of a summary found again, and one that it lacks, by hash or by prefix steps."""
    summary = mined(spark, sf_dir, "commerce", 2)
    asked = summary.where(F.col("code").startswith("order")).select("code").unionByName(spark.createDataFrame([("order(zzz)",)], "code string"))
    return (store.lookup_prefix if prefix else store.lookup)(asked, summary)


def summary_roundtrip(spark, sf_dir):
    """One level of a summary that was written by size and read back."""
    folder = f"{storage.shared_dir(spark)}/roundtrip-{uuid.uuid4().hex}"
    store.save(mined(spark, sf_dir, "session", 3), folder)
    return store.load(spark, folder, 2).select("code", F.col("size").cast("long").alias("size"), "sigma")


def text_sinks(spark, sf_dir):
    """The nations written as CSV, JSON and lines of text, and read back."""
    folder = f"{storage.shared_dir(spark)}/sinks-{uuid.uuid4().hex}"
    rows = trees.read(spark, sf_dir, "nation", "n_nationkey", "n_name").select(F.col("n_nationkey").cast("long").alias("n_nationkey"), "n_name")
    schema = "n_nationkey long, n_name string"
    rows.write.option("header", True).csv(f"{folder}/csv")
    rows.write.json(f"{folder}/json")
    rows.select(F.concat_ws("\t", "n_nationkey", "n_name")).write.text(f"{folder}/text")
    parts = F.split("value", "\t")
    back = {
        "csv": spark.read.schema(schema).option("header", True).csv(f"{folder}/csv"), "json": spark.read.schema(schema).json(f"{folder}/json"),
        "text": spark.read.text(f"{folder}/text").select(F.get(parts, F.lit(0)).cast("long").alias("n_nationkey"), F.get(parts, F.lit(1)).alias("n_name")),
    }
    out = None
    for kind, part in back.items():
        part = part.select(F.lit(kind).alias("kind"), "*")
        out = part if out is None else out.unionByName(part)
    return out


def node_views(spark, sf_dir):
    """Labels with their summary counts and their nodes, through views of both."""
    forest(spark, sf_dir, "session").createOrReplaceTempView("node")
    mined(spark, sf_dir, "session", 1).createOrReplaceTempView("summary")
    return spark.sql("SELECT label, any_value(sigma) AS sigma, sum(weight) AS nodes FROM node JOIN summary ON code = label GROUP BY label")


TEXTS = "VALUES ('b(a,c)'), ('b(c,a)'), ('r(z(y),x)') AS t(text)"


def _sql(query):
    def run(spark, sf_dir):
        sql.register(spark)
        return spark.sql(query)

    return run


def summed_maps(spark, sf_dir):
    """Event types counted by user as maps, and the maps added up by the last digit of the user."""
    counts = trees.read(spark, sf_dir, "events", "user_id", "event_type").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    maps = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("counts"))
    return sql.pattern_sum(maps.withColumn("digit", F.col("user_id") % 10), "digit", "counts")


DEEP = "nation(customer(order(item(flag:A),status:O),seg:BUILDING),supplier)"
SESSION_TWIG = "user(day(click(k0),purchase,view))"
FORK = "order(item(flag:R),prio:1,status:F)"


def registered() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    out: dict[str, Callable] = {
        "label_counts_commerce": partial(level_counts, carrier="commerce", m=1),
        "edge_counts_commerce": partial(level_counts, carrier="commerce", m=2),
        "dom_edge_counts": partial(level_counts, carrier="dom", m=2),
        "exact_order_fork": partial(exact_twig, carrier="commerce", code=FORK),
        "exact_customer_deep": partial(exact_twig, carrier="commerce", code=DEEP),
        "exact_workload_commerce": partial(exact_workload, carrier="commerce", codes=(FORK, DEEP, "customer(order)", "order(item)")),
        "multiplicity_order_item": partial(multiplicity, base="order", label="item"),
        "growth_order_item": partial(growth, base="order", label="item"),
        "theorem_union_commerce": partial(theorem_union, root="order"),
        "markov_reply": partial(path_estimates, carrier="reply", k=3, lo=4, hi=7),
        "markov_commerce": partial(path_estimates, carrier="commerce", k=3, lo=4, hi=4),
        "path_table_commerce": partial(path_table, carrier="commerce", m=3, max_rows=40),
        "planner_order_commerce": partial(plan_order, code=DEEP),
        "planner_match_commerce": partial(plan_matches, code=FORK),
        "path_table_estimate_commerce": partial(path_table_estimates, carrier="commerce", m=3, max_rows=40, size=4),
        "sink_summary_roundtrip": summary_roundtrip,
        "sink_csv_json": text_sinks,
        "view_node_sql": node_views,
        "udf_twig_code": _sql(f"SELECT text, twig_code(text) AS code, twig_size(text) AS size FROM {TEXTS}"),
        "udf_twig_size": _sql(f"SELECT text, twig_size(text) AS size FROM {TEXTS}"),
        "udaf_pattern_sum": summed_maps,
        "udtf_twig_subtwigs": _sql("SELECT * FROM twig_subtwigs('a(b(c),d)', 2)"),
        "udtf_twig_pieces": _sql("SELECT * FROM twig_pieces('a(b(c),d)', 3)"),
        "session_exact_twig": partial(exact_twig, carrier="session", code=SESSION_TWIG),
        "dom_census3": partial(census, carrier="dom", m=3),
        "session_census3": partial(census, carrier="session", m=3),
        "approx_count_commerce": partial(approx_count, text="customer[seg:BUILDING]/order[prio:1]/status:F"),
        "budget_dom": partial(budget, carrier="dom", low=4, high=6, largest=RICHEST),
        "prune_delta_session": partial(prune_levels, carrier="session", m=3, deltas=DELTAS),
        "prune_quality_session": partial(prune_quality, carrier="session", m=4, size=6),
        "merge_session": shared_labels,
        "lookup_hash": partial(lookups, prefix=False),
        "lookup_prefix": partial(lookups, prefix=True),
        "toy_summary": toy,
        "toy_estimates": toy_estimates,
        "toy_worked_example": worked_example,
        "edge_cases": edge_cases,
    }
    for c in CARRIERS:
        top = RICHEST if c == "dom" else LARGEST
        out |= {
            f"bench_response_{c}": partial(response_time, carrier=c, k=4, lo=5, hi=LARGEST),
            f"bench_build_{c}": partial(build_cost, carrier=c, m=4),
            f"profile_{c}": partial(profile, carrier=c),
            f"census_{c}": partial(census, carrier=c, m=5),
            f"{c}_summary3": partial(level_counts, carrier=c, m=3),
            f"workload_pos_{c}": lambda s, d, c=c: positives(mined(s, d, c, RICHEST if c == "dom" else LARGEST), c, SMALLEST, RICHEST if c == "dom" else LARGEST),
            f"workload_neg_{c}": partial(negatives, carrier=c, lo=SMALLEST, hi=LARGEST),
            f"zero_share_{c}": partial(zero_answers, carrier=c, k=4, lo=5, hi=LARGEST),
            f"sanity_bound_{c}": partial(sanity, carrier=c, lo=SMALLEST, hi=LARGEST),
            f"avg_error_{c}": partial(avg_error, carrier=c, k=3, lo=4, hi=4),
            f"error_cdf_{c}": partial(error_cdf, carrier=c, k=3, lo=4, hi=4),
            f"outliers_{c}": partial(outlier_share, carrier=c, k=3, lo=4, hi=4),
            f"accuracy_{c}": partial(avg_error, carrier=c, k=4, lo=5, hi=top, with_synopsis=True),
            f"distribution_{c}": partial(error_cdf, carrier=c, k=4, lo=5, hi=top, with_synopsis=True),
            f"level_ablation_{c}": partial(level_ablation, carrier=c),
            f"work_counters_{c}": partial(work_counters, carrier=c, k=3, lo=SMALLEST, hi=top),
            f"summary_size_{c}": partial(summary_size, carrier=c, m=4),
            f"prune_zero_{c}": partial(prune_levels, carrier=c, m=3, deltas=(0.0,)),
            f"prune_savings_{c}": partial(prune_savings, carrier=c, m=4),
            f"synopsis_{c}": partial(synopsis_edges, carrier=c),
            f"synopsis_variance_{c}": partial(synopsis_variance, carrier=c),
            f"synopsis_estimate_{c}": partial(synopsis_estimates, carrier=c, size=4),
            f"independence_{c}": partial(estimated, carrier=c, method="peel", k=2, size=4),
        }
        for method in estimate.METHODS:
            out[f"{method}_{c}"] = partial(estimated, carrier=c, method=method, k=3, size=4)
    for method in estimate.METHODS:
        out[f"{method}_relational_session"] = partial(estimated_relational, carrier="session", method=method, k=3, size=5)
    out["mode_parity_commerce"] = partial(census_modes, carrier="commerce", m=4)
    for c in ("session", "prose"):
        out |= {
            f"vote_schemes_{c}": partial(vote_schemes, carrier=c, k=3, size=5),
            f"pair_rules_{c}": partial(pair_rules, carrier=c, k=3, size=5),
            f"vote_spread_{c}": partial(vote_spread, carrier=c, k=3, size=5),
            f"mode_parity_{c}": partial(census_modes, carrier=c, m=4),
            f"prune_lossless_{c}": partial(pruned_lossless, carrier=c, m=4),
            f"zero_border_{c}": partial(zero_border, carrier=c, m=4),
            f"synopsis_budget_{c}": partial(synopsis_budget, carrier=c),
            f"feedback_{c}": partial(absorbed, carrier=c, paths_only=False),
            f"feedback_paths_{c}": partial(absorbed, carrier=c, paths_only=True),
        }
    return out


__all__ = ["CARRIERS", "registered", "Twig"]
