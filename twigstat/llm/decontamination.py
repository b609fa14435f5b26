"""Benchmark decontamination by spaced seeds.

A seed looks at some of the words in a window and ignores the others, so a substituted word
does not hide a passage from every seed. The hashed words that each mask keeps are joined
between benchmark items and documents; around each hit the words on the same alignment are
compared one by one, and a document is contaminated if enough of them agree, or enough of a
stretch of ``QUOTE`` words or more within them: a quote from inside a longer item.

Items of under ``SHORT`` words are also met by runs of a few words, one of which any copy that
still agrees enough must keep; the whole item is compared then, so none of their copies is missed.
Longer items have so many windows that one of the masks fits nearly every copy. Items shorter than
a spaced mask are found where all their words stand in a row.

Scale: one narrow pass makes the documents' seeds inside generated code and meets the
benchmark's seeds by a broadcast join. Seeds carry a place, not words: a hit takes the words around
it from the document, then meets its item's words. Where the seeds are too many to be broadcast,
both sides are shuffled on the seed, and the documents that were hit are read again. All of it is
DataFrame expressions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twigstat.llm import common

#: Words that each seed keeps (1) or ignores (0); all masks have one span.
MASKS = ("11011010111", "11101100111", "10110111011")
SPAN = len(MASKS[0])
#: Runs for items of under SHORT words; their numbers follow those of the masks.
RUNS = ("1", "11", "111", "1111")
SHORT = 64
#: Words compared on either side of a hit, and the share of them that must agree, in percent.
REACH, AGREEING = 16, 80
#: Fewest words of a quote from inside an item; its first and last words agree.
QUOTE = 13
#: Bytes of a seed of the benchmark when it is broadcast, at most.
SEED_BYTES = 64

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def hashed_words(text: Column) -> Column:
    """Hashes of the lower-cased words of a text; one without words has a single hash, of nothing."""
    plain = F.btrim(F.translate(F.coalesce(text, F.lit("")), _UPPER, _LOWER), F.lit(" \t\n\x0b\x0c\r"))
    return F.transform(F.split(plain, r"[\x20\x09-\x0D]+"), lambda w: F.xxhash64(w))


def seeds(frame: DataFrame, words: str, place: str, used: list[int]) -> DataFrame:
    """One row for each mask of ``used`` and window of ``words``: the columns of ``frame``, the window's first word, the
    mask's number and the seed (null where the window would pass the end)."""
    starts = F.when(F.size(words) > 0, F.sequence(F.lit(0), F.size(words) - 1)).otherwise(F.array().cast("array<int>"))
    keys = []
    for m in used:
        mask = (MASKS + RUNS)[m]
        key = F.xxhash64(F.lit(m), *(F.get(words, F.col(place) + i) for i, kept in enumerate(mask) if kept == "1"))
        keys.append(F.struct(F.lit(m).alias("mask"), F.when(F.col(place) + len(mask) <= F.size(words), key).alias("seed")))
    return frame.select("*", F.explode(starts).alias(place)).select("*", F.inline(F.array(*keys)))


def item_words(benchmark: DataFrame) -> DataFrame:
    """(item_id, item): hashed words of the items that have an id; of items that share one, each text."""
    item = F.filter(hashed_words(F.col("text")), lambda w: w != F.xxhash64(F.lit("")))
    return benchmark.select("item_id", item.alias("item")).where("item_id is not null").distinct()


def item_seeds(items: DataFrame, percent: int) -> DataFrame:
    """(item_id, n, item_at, mask, seed): spaced seeds, and the runs of the short items; n is the item's length.

    If ``agree`` of n words must agree, the n - agree others part them into n - agree + 1 runs at
    most, so one run has the words computed here; an item under SPAN must agree whole.
    """
    n = F.size("item")
    agree = F.ceil(n * percent / 100)
    run = F.when(n < SPAN, n).otherwise(F.greatest(F.lit(1), F.ceil(agree / (n - agree + 1))))
    short = (n < SHORT) & ((n >= SPAN) | (F.col("item_at") == 0)) & (F.col("mask") == len(MASKS) - 1 + F.least(run, F.lit(len(RUNS))))
    known = seeds(items, "item", "item_at", [*range(len(MASKS + RUNS))])
    return known.where(F.col("seed").isNotNull() & ((F.col("mask") < len(MASKS)) | short)).select("item_id", n.alias("n"), "item_at", "mask", "seed").distinct()


def hits(docs: DataFrame, benchmark: DataFrame, percent: int = AGREEING) -> DataFrame:
    """(ROW, item_id, share, quoted) for every seed that a row of ``docs`` (ROW, text) shares with an item:
    percent of the words around it (or of a short item) that agree, and only if those are too few of
    the stretch of QUOTE words or more that agrees most."""
    items = common.stored(item_words(benchmark), "items")
    known = common.stored(item_seeds(items, percent), "seeds")
    number, used = known.agg(F.count("*"), F.sort_array(F.collect_set("mask"))).first()
    narrow = number * SEED_BYTES <= common.BROADCAST_BYTES
    texts = docs.select(common.ROW, hashed_words(F.col("text")).alias("words"))
    own = seeds(texts, "words", "at", used or [0]).drop("mask")
    if narrow:
        met = own.join(F.broadcast(known), "seed")
    else:
        met = common.stored(own.drop("words").where("seed is not null").join(known, "seed"), "met").join(texts, common.ROW)
    shift, whole = F.col("at") - F.col("item_at"), F.col("mask") >= len(MASKS)
    first = F.when(whole, 0).otherwise(F.greatest(F.lit(0), -shift, F.col("item_at") - REACH))
    end = F.when(whole, F.col("n")).otherwise(F.least(F.col("n"), F.size("words") - shift, F.col("item_at") + SPAN + REACH))
    around = F.transform(F.sequence(first, end - 1), lambda i: F.get("words", i + shift))
    met = met.select(common.ROW, "item_id", "mask", "n", first.alias("first"), around.alias("around"))
    # an id with two texts meets both: a text of another length is another item
    met = met.join(common.small(items.withColumnRenamed("item_id", "id"), _item_bytes(items)), (F.col("item_id") == F.col("id")) & (F.col("n") == F.size("item")))
    equal = F.transform("around", lambda w, i: F.coalesce(w == F.get("item", F.col("first") + i), F.lit(False)).cast("int"))
    met = met.select(common.ROW, "item_id", "mask", "n", equal.alias("equal"))
    agreeing = F.aggregate("equal", F.lit(0), lambda a, x: a + x)
    share = F.when((F.col("n") < SPAN) & F.array_contains("equal", 0), 0).otherwise(F.floor(100 * agreeing / F.size("equal")))
    quoted = F.when((F.col("mask") < len(MASKS)) & (F.col("share") < percent), best_stretch(F.col("equal")))
    return met.select(common.ROW, "item_id", "mask", "equal", share.alias("share")).select(common.ROW, "item_id", "share", quoted.alias("quoted"))


def _item_bytes(items: DataFrame) -> int:
    """The bytes of a row of ``items`` on average, rounded up."""
    return int(items.agg(F.coalesce(F.ceil(F.avg(F.size("item") * 8 + 64)), F.lit(64))).first()[0])


def best_stretch(equal: Column) -> Column:
    """The largest percentage of ones in QUOTE or more consecutive values from a one to a one; null if there are none."""
    sums = F.aggregate(equal, F.array(F.lit(0)), lambda a, x: F.concat(a, F.array(F.element_at(a, -1) + x)))

    def best(a: Column) -> Column:
        one = lambda i: F.get(a, i + 1) > F.get(a, i)
        share = lambda i, k: F.when(one(i) & one(i + k - 1), F.floor(100 * (F.get(a, i + k) - F.get(a, i)) / k))
        from_here = lambda i: F.array_max(F.transform(F.sequence(F.lit(QUOTE), F.size(a) - 1 - i), lambda k: share(i, k)))
        return F.array_max(F.transform(F.sequence(F.lit(0), F.size(a) - 1 - QUOTE), from_here))

    # an array of one, so that the sums are made once
    return F.when(F.size(equal) >= QUOTE, F.get(F.transform(F.array(sums), best), F.lit(0)))


def _found(docs: DataFrame, benchmark: DataFrame, percent: int) -> DataFrame:
    """(ROW, items, share) of the contaminated rows of ``docs`` (with ROW)."""
    # the shares are compared after their aggregation: a condition on them would move into the
    # join and take it out of generated code
    best = hits(docs, benchmark, percent).groupBy(common.ROW, "item_id").agg(F.max("share").alias("around"), F.max("quoted").alias("quoted"))
    by_item = best.select(common.ROW, "item_id", F.when(F.col("around") >= percent, F.col("around")).otherwise(F.col("quoted")).alias("share")).where(F.col("share") >= percent)
    return by_item.groupBy(common.ROW).agg(F.array_sort(F.collect_set("item_id")).alias("items"), F.max("share").alias("share"))


def judge(docs: DataFrame, benchmark: DataFrame, percent: int = AGREEING) -> DataFrame:
    """doc_id, contaminated, n_items, item_ids (text, ascending) and best_percent of every row.

    A document is contaminated by an item if around some hit ``percent`` of the compared words
    agree, or ``percent`` of QUOTE or more words in a row among them. Of an item shorter than a
    spaced seed all words must stand in the document in a row, be they only one. Texts without
    words, null ones too, have no seed and no hit; items without an item_id don't count. Every row
    is judged by its own text, whether or not it has a doc_id or shares it. Empty tables give no
    rows, or clean ones. Extra columns are ignored. best_percent is that of the words around a hit,
    and a quote's only where those are too few.
    """
    docs = common.keyed(docs)
    found = _found(docs, benchmark, percent)
    return docs.select("doc_id", common.ROW).join(found, common.ROW, "left").select(
        "doc_id",
        F.col("items").isNotNull().alias("contaminated"),
        F.coalesce(F.size("items"), F.lit(0)).cast("long").alias("n_items"),
        F.coalesce(F.array_join(F.col("items").cast("array<string>"), ","), F.lit("")).alias("item_ids"),
        F.coalesce("share", F.lit(0)).cast("long").alias("best_percent"),
    )


def clean(docs: DataFrame, benchmark: DataFrame, percent: int = AGREEING) -> DataFrame:
    """The rows of ``docs`` that ``judge`` doesn't call contaminated, with all their columns."""
    docs = common.keyed(docs)
    return common.without(docs, _found(docs, benchmark, percent))


def query(spark, sf_dir: str) -> DataFrame:
    return judge(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))


def _kept(mask: str) -> str:
    return " || ' ' || ".join("w" if not i else f"lead(w, {i}) OVER spot" for i, kept in enumerate(mask) if kept == "1")


ORACLE = rf"""
WITH lists AS (
  SELECT doc_id AS id, 'd' AS side, translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}') AS t FROM documents
  UNION ALL SELECT item_id, 'i', translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}') FROM benchmark WHERE item_id IS NOT NULL
), words AS (SELECT row_number() OVER () AS r, id, side, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS w FROM lists
), flat AS (SELECT r, side, unnest(w) AS w, unnest(range(0, len(w))) AS p FROM words
), seeds AS ({" UNION ALL ".join(f"SELECT r, side, p, '{m} ' || {_kept(mask)} AS seed FROM flat WINDOW spot AS (PARTITION BY r ORDER BY p)" for m, mask in enumerate(MASKS))}
), met AS (
  SELECT DISTINCT d.r AS dr, i.r AS ir, d.p - i.p AS shift, i.p AS q FROM seeds d JOIN seeds i ON d.seed = i.seed WHERE d.side = 'd' AND i.side = 'i'
), ranged AS (
  SELECT d.id AS doc_id, i.id AS item_id, d.w AS dw, i.w AS iw, shift, greatest(0, -shift, q - {REACH}) AS lo, least(len(i.w), len(d.w) - shift, q + {SPAN + REACH}) AS hi
  FROM met JOIN words d ON d.r = dr JOIN words i ON i.r = ir
), shares AS (
  SELECT doc_id, item_id, 100 * len(list_filter(range(lo, hi), lambda i: dw[i + shift + 1] = iw[i + 1])) // (hi - lo) AS share FROM ranged
), found AS (
  SELECT doc_id, list_sort(list_distinct(list(item_id))) AS ids, max(share) AS share FROM shares WHERE share >= {AGREEING} GROUP BY doc_id
)
SELECT d.doc_id, f.ids IS NOT NULL AS contaminated, CAST(coalesce(len(f.ids), 0) AS BIGINT) AS n_items, coalesce(array_to_string(f.ids, ','), '') AS item_ids, CAST(coalesce(f.share, 0) AS BIGINT) AS best_percent
FROM documents d LEFT JOIN found f ON d.doc_id IS NOT DISTINCT FROM f.doc_id
"""
