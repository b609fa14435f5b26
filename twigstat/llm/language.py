"""Language identification with hyperdimensional profiles.

Each letter has a fixed random vector of +1 and -1. A letter n-gram is bound by multiplying its
letters' vectors, each rotated by its place, and a text is the sum (bundle) of its n-grams. A
language prototype bundles the unit-length bundles of its training texts; a text takes the
language whose prototype has the largest cosine with it.

Training reads at most ``per_language`` different texts of each language (those with the lowest hash
of doc_id and text), so a model costs the same at every size; prediction is one narrow pass over the
corpus, and the prototypes (languages x DIMENSIONS numbers) travel in the task.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigstat.llm import common

DIMENSIONS = 1024
#: Symbols: 0 is any run of non-letters, 1-26 a to z; other letters share the rest by hash.
SYMBOLS = 128
#: Bound of the training sample, texts of each language.
PER_LANGUAGE = 500
#: A cosine below this is no language that was learned, if the text has letters enough to tell.
REJECT_BELOW, TELLING_LETTERS = 0.1, 20
UNDETERMINED = "und"
_CHUNK_CHARS = 250_000

_letters = (np.random.Generator(np.random.PCG64(7)).integers(0, 2, (SYMBOLS, DIMENSIONS), dtype=np.int8) * 2 - 1).astype(np.int8)
_first, _second = np.roll(_letters, 2, axis=1), np.roll(_letters, 1, axis=1)
_symbol_table: list[np.ndarray] = []


def _symbols() -> np.ndarray:
    if not _symbol_table:
        points = np.arange(sys.maxunicode + 1, dtype=np.int64)
        letter = np.fromiter((chr(i).isalpha() for i in range(sys.maxunicode + 1)), bool, sys.maxunicode + 1)
        other = 27 + (points * 2654435761 >> 7) % (SYMBOLS - 27)
        _symbol_table.append(np.where(letter, np.where((points >= 97) & (points <= 122), points - 96, other), 0).astype(np.int32))
    return _symbol_table[0]


def _grams(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Codes of the letter trigrams of all texts, one after the other, and where each text begins.

    A run of non-letters is one blank; trigrams have a letter in the middle.
    """
    lowered = [t.lower() for t in texts]
    points = np.frombuffer("".join(lowered).encode("utf-32-le", "surrogatepass"), np.uint32)
    cuts = np.cumsum([0, *map(len, lowered)])
    symbols = np.insert(_symbols()[points], cuts, 0)
    cuts = cuts + np.arange(len(cuts))
    keep = np.ones(len(symbols), bool)
    keep[1:] = (symbols[1:] != 0) | (symbols[:-1] != 0)
    keep[cuts] = True
    place = np.cumsum(keep) - 1
    symbols = symbols[keep]
    codes = (symbols[:-2] * SYMBOLS + symbols[1:-1]) * SYMBOLS + symbols[2:]
    middle = symbols[1:-1] != 0
    before = np.concatenate([[0], np.cumsum(middle)])
    at = np.minimum(place[cuts], len(before) - 1)
    return codes[middle], before[at]


def bundles(texts: list[str]) -> np.ndarray:
    """The bundle of every text, as rows."""
    codes, begin = _grams(texts)
    seen = np.zeros(SYMBOLS**3, bool)
    seen[codes] = True
    kinds = np.flatnonzero(seen)
    column = np.zeros(SYMBOLS**3, np.int32)
    column[kinds] = np.arange(len(kinds), dtype=np.int32)
    cells = np.repeat(np.arange(len(texts)) * len(kinds), np.diff(begin)) + column[codes]
    counts = np.bincount(cells, minlength=len(texts) * len(kinds)).reshape(len(texts), len(kinds)).astype(np.float32)
    out = np.zeros((len(texts), DIMENSIONS), np.float32)
    for lo in range(0, len(kinds), 2048):
        k = kinds[lo : lo + 2048]
        bound = _first[k // SYMBOLS**2] * _second[k // SYMBOLS % SYMBOLS] * _letters[k % SYMBOLS]
        out += counts[:, lo : lo + 2048] @ bound.astype(np.float32)
    return out


def _unit(rows: np.ndarray) -> np.ndarray:
    length = np.linalg.norm(rows, axis=1, keepdims=True)
    return np.divide(rows, length, out=np.zeros_like(rows), where=length > 0)


def _chunks(texts: list[str]) -> Iterator[list[str]]:
    part, size = [], 0
    for t in texts:
        if part and size + len(t) > _CHUNK_CHARS:
            yield part
            part, size = [], 0
        part.append(t)
        size += len(t)
    if part:
        yield part


@dataclass(frozen=True)
class Profiles:
    languages: tuple[str, ...]
    prototypes: np.ndarray

    def predict(self, texts: list[str]) -> tuple[list[str], np.ndarray]:
        rows = _unit(bundles(texts))
        blank = ~rows.any(axis=1)
        if not self.languages:
            return [UNDETERMINED] * len(texts), np.zeros(len(texts))
        cosines = rows @ self.prototypes.T
        best = cosines.argmax(axis=1)
        score = np.clip(cosines[np.arange(len(texts)), best].astype(np.float64), 0, 1)
        return [UNDETERMINED if b else self.languages[i] for i, b in zip(best, blank, strict=True)], np.where(blank, 0.0, score)


def fit(labelled: DataFrame, per_language: int = PER_LANGUAGE) -> Profiles:
    """Prototypes from rows of (doc_id, text, lang); rows where one of them is null don't count, and
    rows that repeat count once."""
    rows = labelled.select(F.col("doc_id").alias("id"), "lang", "text").where("id is not null and lang is not null and text is not null")
    chosen = common.lowest(common.thinned(rows, "lang", ["id", "text"], per_language), "lang", per_language)

    def bundle(t: pa.Table) -> pa.Table:
        total = np.zeros(DIMENSIONS)
        for part in _chunks(t.column("text").to_pylist()):
            total += _unit(bundles(part)).sum(axis=0)
        return pa.table({"lang": [t.column("lang")[0].as_py()], "profile": [total.tolist()]})

    got = chosen.groupBy("lang").applyInArrow(bundle, "lang string, profile array<double>").collect()
    got = sorted(r for r in got if any(r.profile))
    return Profiles(tuple(r.lang for r in got), _unit(np.array([r.profile for r in got], np.float32).reshape(-1, DIMENSIONS)))


def predict(docs: DataFrame, profiles: Profiles) -> DataFrame:
    """doc_id, lang_pred and score (the cosine, 0 to 1) of every row; ``und`` and 0 where the text is null or has no letter."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            langs, scores = [], []
            for lo in range(0, batch.num_rows, 512):
                for part in _chunks(batch.column(1).slice(lo, 512).to_pylist()):
                    got, score = profiles.predict(part)
                    langs += got
                    scores.append(score)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(langs, pa.string()), pa.array(np.concatenate([np.zeros(0), *scores]))], names=["doc_id", "lang_pred", "score"])

    return docs.select("doc_id", common.text_or_empty().alias("text")).mapInArrow(common.tidy(run), "doc_id long, lang_pred string, score double")


def accepted(docs: DataFrame, profiles: Profiles, below: float = REJECT_BELOW) -> DataFrame:
    """The rows in a learned language: not ``und``, and with a cosine of ``below`` or more or too few letters
    to tell. All columns stay."""
    place = docs.columns.index("text")
    learned = lambda text, lang, score: lang != UNDETERMINED and (score >= below or sum(map(str.isalpha, text)) < TELLING_LETTERS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                rows = batch.slice(lo, 512)
                keep = []
                for part in _chunks([t or "" for t in rows.column(place).to_pylist()]):
                    langs, scores = profiles.predict(part)
                    keep += [learned(*x) for x in zip(part, langs, scores, strict=True)]
                yield rows.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(common.tidy(run), docs.schema)


def held_out(column: str = "doc_id") -> F.Column:
    """A quarter of the documents, by a checksum of their id; false where it is null."""
    return F.coalesce(F.crc32(F.col(column).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def identify(docs: DataFrame, per_language: int = PER_LANGUAGE) -> DataFrame:
    """doc_id, held_out, lang_pred and score of every row, from profiles of the rows not held out.

    Rows that repeat are each returned; extra columns are ignored; without labelled rows every
    text is ``und``.
    """
    profiles = fit(docs.where(~held_out()), per_language)
    return predict(docs, profiles).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def query(spark, sf_dir: str) -> DataFrame:
    return identify(common.table(spark, sf_dir, "documents"))
