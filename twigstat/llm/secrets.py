"""Secret scans: three fixed patterns, and strings that a tokenizer's vocabulary cannot compress.

Ordinary words and identifiers take few tokens for their length; random strings take one token
for every one or two characters. A candidate (a run of 16 or more key characters with letters among
them) is a secret if it has fewer than ``MAX_CHARS_PER_TOKEN`` characters a token, unless it is a
known digest (hexadecimal of a usual length), a UUID or an identifier made of short numbers and of
words under 20 letters. Where fixed patterns cover a part of it, the rest decides and the whole is
the secret.
"""

from __future__ import annotations

import base64
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigstat.llm import common

KINDS = ("assign", "access", "hex", "random")
MAX_CHARS_PER_TOKEN = 2.1
#: Characters of a candidate, and letters in a row that no word of an identifier has.
MIN_CANDIDATE, MIN_LETTERS = 16, 20
_ROWS = 512

# The patterns.
ASSIGN = re.compile(r"""((?ai:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{16,}")
CANDIDATE = re.compile(r"[A-Za-z0-9+/_-]{%d,}={0,2}" % MIN_CANDIDATE)
DIGEST = re.compile(r"(?:[0-9a-f]{32}|[0-9a-f]{40}|[0-9a-f]{56}|[0-9a-f]{64}|[0-9a-f]{96}|[0-9a-f]{128})\Z", re.IGNORECASE)
UUID = re.compile(r"[0-9a-f]{8}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{12}\Z", re.IGNORECASE)
#: Words of one case or capitalised, and numbers of up to eight digits, between _ - / or +.
IDENTIFIER = re.compile(r"(?:[a-z]+|[A-Z]+|[A-Z][a-z]+|[0-9]{1,8}|(?:[a-z]+|[A-Z]+|[A-Z][a-z]+)[0-9]{1,4})(?:[_/+-]+(?:[a-z]+|[A-Z]+|[A-Z][a-z]+|[0-9]{1,8}|(?:[a-z]+|[A-Z]+|[A-Z][a-z]+)[0-9]{1,4}))*\Z")
LETTERS = re.compile(r"[A-Za-z]{%d,}" % MIN_LETTERS)

SCHEMA = "doc_id long, kinds array<string>, starts array<long>, ends array<long>"


def default_path() -> str:
    from twigstat import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


_encodings: dict[str, object] = {}
common.kept_in_task.append(_encodings)


def encoding(path: str):
    if path not in _encodings:
        from twigstat import _tokenizer_assets
        import tiktoken

        with open(path, "rb") as lines:
            ranks = {base64.b64decode(piece): int(rank) for piece, rank in map(bytes.split, lines)}
        _encodings[path] = tiktoken.Encoding("secrets", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    return _encodings[path]


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the fixed patterns' matches that are long enough."""
    found = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 12]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 18]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(found)


def is_random(word: str, own, rest: list[str] | None = None) -> bool:
    """Whether a candidate is a random string; ``rest``: its parts outside the fixed patterns' spans, if these cover some."""
    if not any(c.isalpha() for c in word) or DIGEST.match(word) or UUID.match(word) or IDENTIFIER.match(word) and not LETTERS.search(word):
        return False
    parts = rest or [word]
    return sum(map(len, parts)) < MAX_CHARS_PER_TOKEN * sum(len(own.encode_ordinary(x)) for x in parts)


def _covered(base: list[tuple[int, int, int]]) -> list[tuple[int, int]]:
    """The stretches that spans sorted by start cover, in order and apart."""
    out: list[tuple[int, int]] = []
    for a, _, b in base:
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], b))
        else:
            out.append((a, b))
    return out


def all_spans(text: str, own) -> list[tuple[int, int, int]]:
    """The fixed patterns' spans and the random strings that these don't cover whole; one walk along the text."""
    base = base_spans(text)
    covered = _covered(base)
    more, i = [], 0
    for m in CANDIDATE.finditer(text):
        (lo, hi), rest = m.span(), []
        while i < len(covered) and covered[i][1] <= lo:
            i += 1
        at, j = lo, i
        while j < len(covered) and covered[j][0] < hi:
            rest += [text[at : covered[j][0]]] if at < covered[j][0] else []
            at = min(covered[j][1], hi)
            j += 1
        rest += [text[at:hi]] if at < hi else []
        if rest and is_random(m[0], own, rest):
            more.append((lo, 3, hi))
    return sorted(base + more)


def scan(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id with kinds, starts and ends (code points, end exclusive) of the secrets of every row.

    A null text is empty and has none; rows that repeat are each scanned; an empty table gives no rows.
    """
    path = path or default_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = encoding(path)
        for batch in batches:
            for lo in range(0, batch.num_rows, _ROWS):
                part = batch.slice(lo, _ROWS)
                spans = [all_spans(t, own) for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays(
                    [
                        part.column(0),
                        pa.array([[KINDS[k] for _, k, _ in s] for s in spans], pa.list_(pa.string())),
                        pa.array([[a for a, _, _ in s] for s in spans], pa.list_(pa.int64())),
                        pa.array([[b for _, _, b in s] for s in spans], pa.list_(pa.int64())),
                    ],
                    names=["doc_id", "kinds", "starts", "ends"],
                )

    return docs.select("doc_id", common.text_or_empty().alias("text")).mapInArrow(common.tidy(run), SCHEMA)


def redact(docs: DataFrame, path: str | None = None, mark: str = "[secret]") -> DataFrame:
    """The rows with every secret replaced by ``mark`` and n_chars counted anew; other columns stay.

    Rows without secrets stay as they are, a null text too; rows that repeat are each rewritten.
    """
    path = path or default_path()
    columns = docs.columns
    place = columns.index("text")

    def hidden(text: str | None, own) -> str | None:
        if not text or not (spans := all_spans(text, own)):
            return text
        out, at = [], 0
        for a, _, b in spans:
            if a >= at:
                out += [text[at:a], mark]
            at = max(at, b)
        return "".join(out) + text[at:]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = encoding(path)
        for batch in batches:
            for lo in range(0, batch.num_rows, _ROWS):
                part = batch.slice(lo, _ROWS)
                texts = pa.array([hidden(t, own) for t in part.column(place).to_pylist()], pa.string())
                yield pa.RecordBatch.from_arrays([texts if i == place else part.column(i) for i in range(len(columns))], names=columns)

    out = docs.mapInArrow(common.tidy(run), docs.schema)
    return out.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.char_length("text").cast("long")).otherwise(F.col("n_chars"))) if "n_chars" in columns else out


def digests(spans: DataFrame) -> DataFrame:
    """Counts by kind, a digest of the fixed patterns' spans, and all spans as text."""
    named = F.arrays_zip("kinds", "starts", "ends")
    shown = lambda part: F.array_join(F.transform(part, lambda x: F.concat_ws(":", x["kinds"], x["starts"].cast("string"), x["ends"].cast("string"))), ",")
    counted = [F.size(F.array_remove(F.transform("kinds", lambda k: k == name), False)).cast("long").alias(f"n_{name}") for name in KINDS]  # noqa: B023
    return spans.select("doc_id", *counted[:3], F.sha2(shown(F.filter(named, lambda x: x["kinds"] != KINDS[3])), 256).alias("base_sha256"), shown(named).alias("spans"), counted[3])


def query(spark, sf_dir: str) -> DataFrame:
    return digests(scan(common.table(spark, sf_dir, "documents")))
