"""Quality rules: base counts of a text, and its divergence from language references.

A reference has, for one language, the shares of character classes and of common words in
texts that people rated good. A document is compared with every reference by Jensen-Shannon
distance (base 2, so 0 to 1) and keeps its best one. A text may have words enough for the base
rules and yet too few bytes, or too few words of letters, for a histogram to mean anything (a table
of numbers): the guards leave that histogram out.

The references are fitted on at most ``per_language`` rated texts of each language. The limits are
taken from all rated texts, in a narrow pass that leaves a histogram of distances; everything else
is one narrow pass over whole texts.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigstat.llm import common

#: Bound of the fitting sample, texts of each language.
PER_LANGUAGE = 300
COMMON_WORDS = 50
#: Guards: fewer words of letters than the first make no word histogram, fewer bytes than the second no class histogram.
MIN_LETTER_WORDS, MIN_BYTES = 30, 200
#: No limit is so low that fewer of the texts rated good are within it.
QUANTILE = 0.99
#: Distances are counted in so many steps from 0 to 1.
STEPS = 1000

# Character classes of ASCII bytes (2 and up); 0 is the inner bytes of longer characters, 1 their first bytes.
_CLASS = np.full(256, 8, np.uint8)
_CLASS[0x80:0xC0] = 0
_CLASS[0xC0:] = 1
for _i, _chars in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" \t\n\x0b\x0c\r", b".,;:!?'\"()-", b"#*$%&|<>"), 2):
    _CLASS[[*_chars]] = _i
CLASSES = 8
_SYMBOL = np.zeros(256, bool)
_SYMBOL[[*b"#*$%&|<>"]] = True
_PLAIN = np.full(256, 0x20, np.uint8)
_PLAIN[0x80:] = np.arange(0x80, 0x100)
_PLAIN[[*b"abcdefghijklmnopqrstuvwxyz"]] = [*b"abcdefghijklmnopqrstuvwxyz"]
_PLAIN[[*b"ABCDEFGHIJKLMNOPQRSTUVWXYZ"]] = [*b"abcdefghijklmnopqrstuvwxyz"]
_BLANKS = b" \t\n\x0b\x0c\r"


@dataclass(frozen=True)
class References:
    """Class shares (languages x CLASSES), hashes and shares of common words, and the limits."""

    classes: np.ndarray
    word_hashes: np.ndarray
    word_shares: np.ndarray
    max_class: float = 1.0
    max_word: float = 1.0


def distance(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Jensen-Shannon distances between the rows of p and q, by broadcasting."""
    m = (p + q) / 2

    def part(x):
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(x > 0, x * np.log2(x / m), 0).sum(axis=-1)

    return np.sqrt(np.clip((part(p) + part(q)) / 2, 0, 1))


def _sums(flags: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    return np.diff(np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])[bounds])


def _class_counts(raw: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    n = len(bounds) - 1
    cells = np.repeat(np.arange(n) * 9, np.diff(bounds)) + _CLASS[raw]
    return np.bincount(cells, minlength=9 * n).reshape(n, 9)[:, 1:]


def _shares(counts: np.ndarray) -> np.ndarray:
    return counts / np.maximum(counts.sum(axis=-1, keepdims=True), 1)


def _word_counts(raw: np.ndarray, bounds: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Counts of the known words (languages x words, hashed) in every text, all others last."""
    _, _, words, first = common.hashed_words(_PLAIN[raw], bounds, lower=False)
    n, (languages, width) = len(bounds) - 1, known.shape
    out = np.zeros((n, languages, width + 1))
    text = np.repeat(np.arange(n), np.diff(first))
    for i in range(languages):
        order = np.argsort(known[i])
        at = np.minimum(np.searchsorted(known[i][order], words), width - 1)
        place = np.where(known[i][order][at] == words, order[at], width)
        out[:, i] = np.bincount(text * (width + 1) + place, minlength=n * (width + 1)).reshape(n, width + 1)
    return out


def base(raw: np.ndarray, bounds: np.ndarray) -> dict[str, np.ndarray]:
    """The base counts of the texts that lie end to end in ``raw``."""
    _, _, words, first = common.hashed_words(raw, bounds, lower=False)
    n = len(bounds) - 1
    text = np.repeat(np.arange(n), np.diff(first))
    repeated = np.zeros(len(words), bool)
    if len(words) > 2:
        inside = np.flatnonzero(text[:-2] == text[2:])
        window = words * common._ODD[0]
        for j in (1, 2):
            window[:-j] += words[j:] * common._ODD[j]
        keys = common.mix(window[inside] + text[inside].astype(np.uint64) * common._ODD[3])
        _, which, counts = np.unique(keys, return_inverse=True, return_counts=True)
        again = inside[counts[which] > 1]
        for j in range(3):
            repeated[again + j] = True
    lines = np.zeros(n, np.int64)
    for i in np.flatnonzero(_sums(raw == 0x0A, bounds)):
        kept = [x for x in raw[bounds[i] : bounds[i + 1]].tobytes().split(b"\n") if x.strip(_BLANKS)]
        lines[i] = len(kept) - len({*kept})
    return {
        "n_words": np.diff(first),
        "word_chars": _sums((_CLASS[raw] != 0) & ~common._SEPARATOR[raw], bounds),
        "n_symbols": _sums(_SYMBOL[raw], bounds),
        "n_dup_lines": lines,
        "n_repeat_words": _sums(repeated, first),
    }


def divergence(raw: np.ndarray, bounds: np.ndarray, refs: References) -> tuple[np.ndarray, np.ndarray]:
    """Distances of class and word histograms from the reference whose words are nearest, or whose
    classes are if the text has too few words of letters; a histogram of too little has distance 0."""
    n = len(bounds) - 1
    if not len(refs.classes):
        return np.zeros(n), np.zeros(n)
    counts = _word_counts(raw, bounds, refs.word_hashes)
    words = distance(_shares(counts), refs.word_shares[None])
    classes = distance(_shares(_class_counts(raw, bounds))[:, None], refs.classes[None])
    told = counts[:, 0].sum(axis=1) >= MIN_LETTER_WORDS
    best = np.where(told, words.argmin(axis=1), classes.argmin(axis=1))
    every = np.arange(n)
    return np.where(np.diff(bounds) >= MIN_BYTES, classes[every, best], 0.0), np.where(told, words[every, best], 0.0)


def _pieces(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    offsets, raw = common.string_buffers(column)
    for lo, hi in common.steps(offsets):
        yield raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]


def fit(docs: DataFrame, labels: DataFrame, per_language: int = PER_LANGUAGE) -> References:
    """References and limits from texts rated good: rows of (doc_id, text, lang) that ``labels``
    (doc_id, quality) gives a 1. Without such rows there is no reference and nothing diverges."""
    with common.scratch(docs.sparkSession):
        refs = _references(docs, labels, per_language)
    return References(refs.classes, refs.word_hashes, refs.word_shares, *limits(docs, labels, refs)) if len(refs.classes) else refs


def _references(docs: DataFrame, labels: DataFrame, per_language: int) -> References:
    good = labels.where("quality = 1").select("doc_id").distinct()
    rows = docs.select("doc_id", "lang", "text").where("doc_id is not null and lang is not null and text is not null")
    rated = common.stored(rows.select("doc_id", "lang").join(good, "doc_id", "left_semi"), "rated-ids")
    ids = common.stored(common.lowest(common.thinned(rated, "lang", ["doc_id"], per_language), "lang", per_language), "chosen-ids")
    texts = rows.join(common.small(ids, 64), ["doc_id", "lang"], "left_semi").withColumn("_hash", F.xxhash64("doc_id", "text"))
    chosen = common.stored(common.lowest(texts, "lang", per_language), "rated")

    def profile(t: pa.Table) -> pa.Table:
        classes, counts = np.zeros(CLASSES), {}
        for raw, bounds in _pieces(t.column("text")):
            classes += _class_counts(raw, bounds).sum(axis=0)
            _, _, words, _ = common.hashed_words(_PLAIN[raw], bounds, lower=False)
            for w, c in zip(*(x.tolist() for x in np.unique(words.view(np.int64), return_counts=True)), strict=True):
                counts[w] = counts.get(w, 0) + c
        top = sorted(counts.items(), key=lambda x: (-x[1], x[0]))[:COMMON_WORDS]
        shares = [c / max(sum(counts.values()), 1) for _, c in top]
        return pa.table({"lang": [t.column("lang")[0].as_py()], "classes": [classes.tolist()], "words": [[w for w, _ in top]], "shares": [shares]})

    got = sorted(chosen.groupBy("lang").applyInArrow(profile, "lang string, classes array<double>, words array<long>, shares array<double>").collect())
    got = [r for r in got if len(r.words) == COMMON_WORDS]
    if not got:
        return References(np.zeros((0, CLASSES)), np.zeros((0, COMMON_WORDS), np.uint64), np.zeros((0, COMMON_WORDS + 1)))
    shares = np.array([r.shares for r in got])
    return References(_shares(np.array([r.classes for r in got])), np.array([r.words for r in got], np.int64).view(np.uint64), np.hstack([shares, 1 - shares.sum(axis=1, keepdims=True)]))


def limits(docs: DataFrame, labels: DataFrame, refs: References) -> tuple[float, float]:
    """Limits of the class and the word distance from all rated texts that pass the base rules: of
    those that QUANTILE of the good ones keep, the one that parts good from bad best. A text
    without any common word is always beyond the word limit. Histograms that the guards leave out have distance 0."""
    rated = labels.where("quality in (0, 1)").groupBy("doc_id").agg((F.max("quality") == 1).alias("good"))
    found = judge(docs, refs).where("not base_failed")
    step = lambda x: F.least(F.floor(F.col(x) * STEPS), F.lit(STEPS - 1))
    kinds = F.array(F.struct(F.lit(0).alias("kind"), step("class_distance").alias("step")), F.struct(F.lit(1).alias("kind"), step("word_distance").alias("step")))
    counted = found.select("doc_id", F.inline(kinds)).join(rated, "doc_id").groupBy("kind", "good", "step").count().collect()
    counts = np.zeros((2, 2, STEPS))
    for r in counted:
        counts[r.kind, int(r.good), r.step] = r["count"]
    chosen = []
    for bad, good in counts:
        if not good.sum():
            chosen.append(1.0)
            continue
        kept = np.cumsum(good) / good.sum()
        gain = np.where(kept >= QUANTILE, kept - np.cumsum(bad) / max(bad.sum(), 1), -2)
        chosen.append(float((gain.argmax() if bad.sum() else (kept >= QUANTILE).argmax()) + 1) / STEPS)
    none = np.zeros(refs.word_shares.shape[1])
    none[-1] = 1
    return chosen[0], min(chosen[1], float(distance(none[None], refs.word_shares).min()) * (1 - 1e-9))


def judge(docs: DataFrame, refs: References) -> DataFrame:
    """Base counts, base_failed, kept and the two distances of every row.

    A null text has no words and fails. ``kept`` is false if the base rules fail, or if a histogram
    that the guards let stand lies beyond its limit. Rows that repeat are each judged; an empty
    table gives no rows; extra columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = 0
            for raw, bounds in _pieces(batch.column(1)):
                n = len(bounds) - 1
                counts = base(raw, bounds)
                classes, words = divergence(raw, bounds, refs)
                failed = (counts["n_words"] < 50) | (100 * counts["n_repeat_words"] > 50 * counts["n_words"])
                far = (classes > refs.max_class) | (words > refs.max_word)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(at, n), *(pa.array(c.astype(np.int64)) for c in counts.values()), pa.array(failed), pa.array(~failed & ~far), pa.array(classes), pa.array(words)],
                    names=["doc_id", *counts, "base_failed", "kept", "class_distance", "word_distance"],
                )
                at += n

    counts = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long"
    return docs.select("doc_id", common.text_or_empty().alias("text")).mapInArrow(common.tidy(run), f"doc_id long, {counts}, base_failed boolean, kept boolean, class_distance double, word_distance double")


def query(spark, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    return judge(docs, fit(docs, common.table(spark, sf_dir, "labels")))
