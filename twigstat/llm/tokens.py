"""Byte-level BPE encoding and decoding through a table of distinct words and a table of pieces.

Text is cut at the vocabulary's special strings and by its word pattern. Each block of texts
(``BLOCK_BYTES`` or one longer text) becomes a list of its distinct words and, for every word of its
texts, that word's place in the list. The lists of all blocks make the table of distinct words. It is
dealt out by a hash of the word, so that each word is encoded once, in the task that has its part of
the table; the ids join the blocks again by block and place, and there the places become ids.
Decoding joins the distinct ids of a run of rows with the table of pieces, whose size is the
vocabulary's, and puts the pieces in the order of the ids.

Scale: what is shuffled is a block's list (some 5 to 15 % of its words), its ids on their way back
and the places, all packed (a row for each block and part of the table); no text is. The most
frequent word goes once for each block. A task holds its part of the table, a block, or a run of
rows. Blocks are made in two branches of the plan, so the rows must come in the same order when
they are read again, as those of a table do; a block that doesn't find all its words raises an error.
"""

from __future__ import annotations

import hashlib
import json
import re
import unicodedata
import zlib
from array import array
from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from twigstat.llm import common

#: Bytes of text in a block, and ids that are decoded at a time.
BLOCK_BYTES, RUN_IDS = 8 << 20, 1 << 19
#: Bytes of text that are cut at a time, and words that are dealt out at a time.
STEP_BYTES, DEALT_WORDS = 1 << 19, 1 << 14
#: Fewest and most parts of the table of distinct words; between them, the session's shuffle partitions.
MIN_PARTS, MAX_PARTS = 16, 4096
#: From this code point on two Unicode versions may class a character differently: the tokenizer itself cuts such texts.
_SETTLED = 0x240
_LETTER, _NUMBER, _SPACE, _OTHER = range(4)

# The classes of the vocabulary's word pattern and its contractions.
_BLANKS = "\t\n\x0b\x0c\r \x85\xa0"
_SHORT, _LONG = ("s", "t", "m", "d"), ("re", "ve", "ll")

_KIND = np.array([_SPACE if chr(i) in _BLANKS else {"L": _LETTER, "N": _NUMBER}.get(unicodedata.category(chr(i))[0], _OTHER) for i in range(_SETTLED)], np.uint8)
_FIRST_UNSETTLED = chr(_SETTLED).encode()[0]
_UNSETTLED = re.compile(f"[{chr(_SETTLED)}-\U0010ffff]")


def default_path() -> str:
    from twigstat import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def byte_letters() -> list[str]:
    """The letter that stands for each byte: itself if printable in Latin-1, else the next free one from 256."""
    printable = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in printable else chr(next(spare)) for b in range(256)]


def word_starts(raw: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Where words start in texts that lie end to end in ``raw``; every byte belongs to a word.

    A word is a run of letters, of numbers or of other characters, with the one blank before it; a
    contraction; or white space but for the last character before a word. Code points are settled.
    """
    at = np.flatnonzero((raw & 0xC0) != 0x80)
    char = raw[at].astype(np.uint16)
    wide = np.flatnonzero(char >= 0x80)
    char[wide] = (char[wide] & 0x1F) << 6 | raw[at[wide] + 1] & 0x3F
    kind = _KIND[char]
    opens = np.zeros(len(at) + 1, bool)
    opens[np.searchsorted(at, bounds)] = True
    start = opens.copy()
    start[1:-1] |= kind[1:] != kind[:-1]
    after = np.flatnonzero(start[1:-1] & ~opens[1:-1] & (kind[:-1] == _SPACE)) + 1
    start[after - 1] = True
    start[after[char[after - 1] == 0x20]] = False
    mark = np.flatnonzero((char[:-1] == ord("'")) & start[:-2] & ~opens[1:-1])
    short = mark[np.isin(char[mark + 1], [*map(ord, _SHORT)])]
    start[short + 1], start[short + 2] = False, True
    mark = mark[mark + 2 < len(at)]
    mark = mark[~opens[mark + 2]]
    pair = char[mark + 1].astype(np.int64) << 16 | char[mark + 2]
    long = mark[np.isin(pair, [ord(a) << 16 | ord(b) for a, b in _LONG])]
    start[long + 1], start[long + 3] = False, True
    return at[start[:-1]]


class Codec:
    """One vocabulary: cuts text into words, merges words, and has the pieces of ids.

    What a task doesn't use is not kept: workers live on and share an executor's memory.
    """

    def __init__(self, path: str):
        self._path = path
        with open(path, "rb") as file:
            self.special = {t["content"]: t["id"] for t in json.load(file)["added_tokens"]}
        found = "|".join(re.escape(s) for s in sorted(self.special, key=len, reverse=True))
        self._cut = re.compile(f"({found})") if found else None

    @cached_property
    def _tokenizer(self):
        from tokenizers import Tokenizer

        return Tokenizer.from_file(self._path)

    def pieces(self) -> dict[int, bytes]:
        """The bytes of every id."""
        byte_of = {c: b for b, c in enumerate(byte_letters())}
        with open(self._path, "rb") as file:
            vocabulary = json.load(file)["model"]["vocab"]
        every = {i: bytes(byte_of[c] for c in piece) for piece, i in vocabulary.items() if piece not in self.special}
        return every | {i: piece.encode() for piece, i in self.special.items()}

    def split(self, text: str) -> list[str]:
        """The words and special strings of a text, in order."""
        words: list[str] = []
        for part in self._cut.split(text) if self._cut else [text]:
            if part in self.special:
                words.append(part)
            elif _UNSETTLED.search(part):
                words += [part[a:b] for _, (a, b) in self._tokenizer.pre_tokenizer.pre_tokenize_str(part)]
            elif part:
                raw = part.encode()
                starts = word_starts(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))
                words += [raw[a:b].decode() for a, b in zip(starts, [*starts[1:], len(raw)], strict=True)]
        return words

    def words(self, raw: np.ndarray, bounds: np.ndarray) -> tuple[pa.Array, np.ndarray]:
        """The words of the texts that lie end to end in ``raw``, and how many each text has."""
        data = raw.tobytes()
        if not len(raw) or raw.max() < _FIRST_UNSETTLED and not (self._cut and self._cut.search(data.decode())):
            starts = word_starts(raw, bounds) if len(raw) else np.zeros(0, np.int64)
            ends = np.append(starts, len(raw)).astype(np.int64)
            return pa.LargeStringArray.from_buffers(len(starts), pa.py_buffer(ends), pa.py_buffer(data)), np.diff(np.searchsorted(starts, bounds))
        if len(bounds) == 2:
            found = self.split(data.decode())
            return pa.array(found, pa.large_string()), np.array([len(found)])
        each = [self.words(raw[a:b], np.array([0, b - a])) for a, b in zip(bounds, bounds[1:], strict=False)]
        return pa.concat_arrays([w for w, _ in each]), np.concatenate([n for _, n in each])

    @cached_property
    def _merge(self):
        """A function from a word to its ids.

        Where every merge makes a higher id than the merge before it, merging by rank is merging
        by id, for which the vocabulary's bytes are enough; else the tokenizer merges itself.
        """
        with open(self._path, "rb") as file:
            model = json.load(file)["model"]
        made = [model["vocab"]["".join(m if isinstance(m, list) else m.split(" "))] for m in model["merges"]]
        if made == sorted({*made}) and not model.get("ignore_merges"):
            import tiktoken

            own = {*self.special.values()}
            ranks = {piece: i for i, piece in self.pieces().items() if i not in own}
            return tiktoken.Encoding("words", pat_str=r"(?s).+", mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        own, letters = self._tokenizer.model, byte_letters()
        return lambda word: [t.id for t in own.tokenize("".join([letters[b] for b in word.encode()]))]

    def merge(self, word: str) -> list[int]:
        return [self.special[word]] if word in self.special else self._merge(word)


_codecs: dict[str, Codec] = {}
common.kept_in_task.append(_codecs)


def codec(path: str) -> Codec:
    if path not in _codecs:
        _codecs[path] = Codec(path)
    return _codecs[path]


def packed(places: np.ndarray) -> bytes:
    """Numbers as byte planes, compressed: how many bytes each has, then all lowest bytes and so on."""
    width = max(1, (int(places.max(initial=0)).bit_length() + 7) // 8)
    planes = places.astype("<u4").view(np.uint8).reshape(-1, 4)[:, :width].T
    return bytes([width]) + pa.compress(planes.tobytes(), codec="zstd", asbytes=True)


def unpacked(blob: bytes, n: int) -> np.ndarray:
    planes = np.zeros((n, 4), np.uint8)
    planes[:, : blob[0]] = np.frombuffer(pa.decompress(blob[1:], n * blob[0], codec="zstd", asbytes=True), np.uint8).reshape(blob[0], n).T
    return planes.reshape(-1).view("<u4").astype(np.int64)


class _Block:
    """Texts on their way into a block: each part's distinct words and places. Words stay in Arrow buffers, which
    take a fifth of the memory of a dictionary of strings; no text is kept."""

    def __init__(self):
        self.words: list[pa.Array] = []
        self.parts: list[tuple[np.ndarray, np.ndarray, pa.RecordBatch]] = []
        self.size = 0

    def add(self, words: pa.Array, counts: np.ndarray, rows: pa.RecordBatch, size: int) -> None:
        coded = words.dictionary_encode()
        self.words.append(coded.dictionary)
        self.parts.append((coded.indices.to_numpy().astype(np.uint32), counts, rows))
        self.size += size

    def close(self) -> tuple[int, int, pa.Array]:
        """The block's key and its words, the frequent ones first; the places follow that order."""
        ends = np.cumsum([0, *map(len, self.words)])
        coded = pa.concat_arrays(self.words).dictionary_encode()
        self.words = []
        own = coded.indices.to_numpy()
        many = np.zeros(len(coded.dictionary), np.int64)
        for (places, _, _), lo, hi in zip(self.parts, ends, ends[1:], strict=False):
            many += np.bincount(own[lo:hi], np.bincount(places, minlength=hi - lo), len(many)).astype(np.int64)
        order = np.argsort(-many, kind="stable")
        rank = np.empty(len(many), np.uint32)
        rank[order] = np.arange(len(many), dtype=np.uint32)
        for i, (places, counts, rows) in enumerate(self.parts):
            self.parts[i] = (rank[own[ends[i] : ends[i + 1]]][places], counts, rows)
        words = coded.dictionary.cast(pa.string()).take(pa.array(order))
        digest = hashlib.blake2b(digest_size=16)
        for buffer in words.buffers()[1:]:
            digest.update(buffer or b"")
        key = np.frombuffer(digest.digest(), np.int64)
        return int(key[0]), int(key[1]), words


def _blocks(batches: Iterator[pa.RecordBatch], own: Codec) -> Iterator[_Block]:
    """Blocks of rows whose last column is the text."""
    block = _Block()
    for batch in batches:
        offsets, raw = common.string_buffers(batch.column(batch.num_columns - 1))
        kept = batch.select(range(batch.num_columns - 1))
        for lo, hi in common.steps(offsets, STEP_BYTES):
            words, counts = own.words(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
            block.add(words, counts, kept.slice(lo, hi - lo), int(offsets[hi] - offsets[lo]))
            if block.size >= BLOCK_BYTES:
                yield block
                block = _Block()
    if block.parts:
        yield block


_KEY = "k1 long, k2 long"


def _block_words(docs: DataFrame, path: str, parts: int) -> DataFrame:
    """(part, k1, k2, places, words, sizes, n): the distinct words of every block that fall into each
    part of the table, and how far each one's place is from the one before."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block in _blocks(batches, codec(path)):
            a, b, words = block.close()
            if not len(words):
                continue
            part = np.fromiter((zlib.crc32(w.encode()) % parts for i in range(0, len(words), DEALT_WORDS) for w in words.slice(i, DEALT_WORDS).to_pylist()), np.int64, len(words))
            order = np.argsort(part, kind="stable")
            dealt = words.take(pa.array(order))
            ends, data = np.frombuffer(dealt.buffers()[1], np.int32)[: len(words) + 1], dealt.buffers()[2]
            found, first = np.unique(part[order], return_index=True)
            rows = []
            for p, lo, hi in zip(found.tolist(), first, [*first[1:], len(words)], strict=True):
                steps = np.diff(order[lo:hi], prepend=0)
                rows.append((p, a, b, packed(steps), pa.compress(data[ends[lo] : ends[hi]], codec="zstd", asbytes=True), packed(np.diff(ends[lo : hi + 1])), hi - lo))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.binary(), pa.int32()), strict=True)], names=["part", "k1", "k2", "places", "words", "sizes", "n"])

    return docs.mapInArrow(common.tidy(run), f"part int, {_KEY}, places binary, words binary, sizes binary, n int")


def _block_places(docs: DataFrame, path: str, schema: T.StructType) -> DataFrame:
    """(k1, k2, n, places, counts, rows): parts of blocks; n is the number of the block's words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block in _blocks(batches, codec(path)):
            a, b, words = block.close()
            for places, counts, rows in block.parts:
                kept = pa.StructArray.from_arrays(rows.columns, names=rows.schema.names)
                one = lambda values: pa.ListArray.from_arrays(pa.array([0, len(values)], pa.int32()), values)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([a]), pa.array([b]), pa.array([len(words)], pa.int32()), pa.array([packed(places)], pa.binary()), one(pa.array(counts, pa.int32())), one(kept)],
                    names=["k1", "k2", "n", "places", "counts", "rows"],
                )

    key = T.StructType.fromDDL(f"{_KEY}, n int, places binary, counts array<int>")
    return docs.mapInArrow(common.tidy(run), T.StructType([*key, T.StructField("rows", T.ArrayType(schema))]))


def _word_ids(words: DataFrame, path: str) -> DataFrame:
    """(k1, k2, places, n, counts, ids, distinct): the ids of the words of each block and part, and which
    ids these are. A task has all rows of its parts of the table, so it encodes every word once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path)
        table: dict[str, bytes] = {}
        for batch in batches:
            counts, ids, distinct = [], [], []
            for blob, lengths, n in zip(batch.column("words"), batch.column("sizes"), batch.column("n").to_pylist(), strict=True):
                ends = np.concatenate([[0], np.cumsum(unpacked(lengths.as_py(), n))])
                data = pa.decompress(blob.as_buffer(), int(ends[-1]), codec="zstd")
                met = pa.LargeStringArray.from_buffers(n, pa.py_buffer(ends.astype(np.int64)), data).to_pylist()
                lists = [table[w] if w in table else table.setdefault(w, array("I", own.merge(w)).tobytes()) for w in met]
                counts.append(packed(np.fromiter(map(len, lists), np.uint32, n) // 4))
                flat = np.frombuffer(b"".join(lists), np.uint32)
                ids.append(packed(flat))
                distinct.append(np.unique(flat).astype(np.int32))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("k1", "k2", "places", "n")), pa.array(counts, pa.binary()), pa.array(ids, pa.binary()), pa.array(distinct, pa.list_(pa.int32()))], names=["k1", "k2", "places", "n", "counts", "ids", "distinct"])

    return words.mapInArrow(common.tidy(run), f"{_KEY}, places binary, n int, counts binary, ids binary, distinct array<int>")


def _with_pieces(words: DataFrame, path: str) -> DataFrame:
    """``words`` with a row for each of their distinct ids after them: (k1, k2, id, piece), all else null."""
    ids = F.explode(F.concat(F.array(F.lit(None).cast("int")), "distinct")).alias("id")
    rows = words.select(*words.columns, ids)
    own = [F.when(F.col("id").isNull(), F.col(c)).alias(c) for c in ("places", "n", "counts", "ids")]
    return rows.select("k1", "k2", *own, "id").join(F.broadcast(piece_table(words.sparkSession, path)), "id", "left").select("k1", "k2", "places", "n", "counts", "ids", "id", "piece")


def _with_ids(left: pa.Table, right: pa.Table, names: list[str], decoded: bool) -> Iterator[pa.RecordBatch]:
    """The rows of a block with their ids, and with the text that these make if ``decoded``; ``left``: its
    parts, ``right``: ids by place, and the pieces of the block's ids."""
    n = left.column("n")[0].as_py() if len(left) else 0
    if decoded:
        known, first = np.unique(right.column("id").drop_null().to_numpy(), return_index=True)
        pieces = right.filter(pa.compute.is_valid(right.column("id"))).column("piece").combine_chunks().take(pa.array(first))
        right = right.filter(pa.compute.is_null(right.column("id")))
    many, begin, flat, at = np.full(n, -1), np.zeros(n, np.int64), [np.zeros(0, np.int64)], 0
    for steps, size, counts, ids in zip(right.column("places"), right.column("n").to_pylist(), right.column("counts"), right.column("ids"), strict=True):
        place, own = np.cumsum(unpacked(steps.as_py(), size)), unpacked(counts.as_py(), size)
        if place[-1] >= n:
            break
        many[place], begin[place] = own, at + np.cumsum(own) - own
        flat.append(unpacked(ids.as_py(), int(own.sum())))
        at += int(own.sum())
    if (many < 0).any() or len(flat) <= len(right):
        raise ValueError("a block was cut otherwise when its rows were read again; write them to a table first")
    every = np.concatenate(flat)
    for blob, counts, rows in zip(left.column("places"), left.column("counts"), left.column("rows"), strict=True):
        counts = counts.values.to_numpy()
        places = unpacked(blob.as_py(), int(counts.sum()))
        sizes = many[places]
        before = np.concatenate([[0], np.cumsum(sizes)])
        ids = every[np.repeat(begin[places] - before[:-1], sizes) + np.arange(before[-1])]
        to = before[np.concatenate([[0], np.cumsum(counts)])]
        columns = [*rows.values.flatten(), pa.ListArray.from_arrays(pa.array(to, pa.int32()), pa.array(ids, pa.int32()))]
        yield pa.RecordBatch.from_arrays([*columns, _texts(ids, to, known, pieces)] if decoded else columns, names=[*names, "ids", *(["text"] if decoded else [])])


def _encoded(docs: DataFrame, path: str, keep: tuple[str, ...], decoded: bool) -> DataFrame:
    """The columns ``keep`` and ``ids`` of every row, and ``text`` as decoded from the ids if asked.

    Both at once need one Python worker for a task, whose memory executors can spare.
    """
    rows = docs.select(*keep, common.text_or_empty().alias("text"))
    schema = T.StructType(rows.schema.fields[:-1])
    parts = min(max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), MIN_PARTS), MAX_PARTS)
    back = _word_ids(_block_words(rows, path, parts).repartition("part"), path)
    back = _with_pieces(back, path) if decoded else back.drop("distinct")
    names = [*keep]
    out = T.StructType([*schema.fields, T.StructField("ids", T.ArrayType(T.IntegerType())), *([T.StructField("text", T.StringType())] if decoded else [])])

    def joined(left: pa.Table, right: pa.Table) -> pa.Table:
        try:
            return pa.Table.from_batches(_with_ids(left, right, names, decoded))
        finally:
            common.give_back()

    return _block_places(rows, path, schema).groupBy("k1", "k2").cogroup(back.groupBy("k1", "k2")).applyInArrow(joined, out)


def encode(docs: DataFrame, path: str | None = None, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns ``keep`` and ``ids`` of every row, as the tokenizer encodes the whole text without
    adding special tokens.

    A null text is empty and has no ids; rows that repeat are each encoded; an empty table gives
    none. Other columns are ignored, one named ``ids`` too.
    """
    return _encoded(docs, path or default_path(), keep, decoded=False)


def piece_table(spark: SparkSession, path: str) -> DataFrame:
    """(id, piece) of the vocabulary; its size bounds the table."""
    pieces = codec(path).pieces()
    return spark.createDataFrame(pa.table({"id": pa.array(pieces, pa.int32()), "piece": pa.array(pieces.values(), pa.binary())}))


#: What a run adds to its rows: how many rows and ids it has, and the id of a row that stands for one.
_RUN = [T.StructField(name, T.IntegerType()) for name in ("_rows", "_ids", "_id")]


def _spread(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Runs of rows: first the rows, then one row for each of their distinct ids (column ``id``)."""
    lists = batch.column("ids").fill_null([])
    ends = lists.offsets.to_numpy().astype(np.int64)
    for lo, hi in common.steps(ends, RUN_IDS):
        part = batch.slice(lo, hi - lo)
        ids = np.unique(lists.slice(lo, hi - lo).flatten().to_numpy())
        n, m = hi - lo, len(ids)
        columns = [pa.concat_arrays([c, pa.nulls(m, c.type)]) for c in part.columns]
        counted = [pa.array(np.full(n + m, x, np.int32)) for x in (n, m)]
        yield pa.RecordBatch.from_arrays([*columns, *counted, pa.concat_arrays([pa.nulls(n, pa.int32()), pa.array(ids, pa.int32())])], names=[*batch.schema.names, "_rows", "_ids", "_id"])


def _texts(ids: np.ndarray, ends: np.ndarray, known: np.ndarray, pieces: pa.Array) -> pa.Array:
    """The texts that stretches of ids make: their pieces in a row. ``known`` is sorted; an id without a piece makes none."""
    found = pieces.fill_null(b"").cast(pa.large_binary()).take(pa.array(np.searchsorted(known, ids)))
    cuts = np.frombuffer(found.buffers()[1], np.int64)[ends] if len(ids) else np.zeros(len(ends), np.int64)
    texts = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(ends) - 1, [None, pa.py_buffer(cuts), found.buffers()[2] or pa.py_buffer(b"")])
    try:
        return texts.cast(pa.string())
    except pa.ArrowInvalid:  # ids that end within a character
        return pa.array([t.decode("utf-8", "replace") for t in texts.to_pylist()], pa.string())


def _sewn(run: pa.Table, n: int, names: list[str]) -> pa.RecordBatch:
    """The rows of a run with the text of their ids."""
    rows, pieces = run.slice(0, n), run.slice(n)
    lists = rows.column("ids").combine_chunks().fill_null([])
    ends = lists.offsets.to_numpy().astype(np.int64)
    texts = _texts(lists.flatten().to_numpy(), ends - ends[0], pieces.column("_id").to_numpy(), pieces.column("piece").combine_chunks())
    return pa.RecordBatch.from_arrays([*(rows.column(c).combine_chunks() for c in names), texts], names=[*names, "text"])


def decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """The rows with ``text``: the pieces of their ids, special ones included. Null ids are none; a
    column ``text`` is replaced, all others stay.

    The join with the pieces keeps the order of the rows, which is checked as they are put together.
    """
    encoded = encoded.drop("text")

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield from _spread(batch)

    fields, names = encoded.schema.fields, encoded.columns
    runs = encoded.mapInArrow(common.tidy(spread), T.StructType([*fields, *_RUN]))

    def sew(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None
        for batch in batches:
            held = pa.Table.from_batches([batch]) if held is None else pa.concat_tables([held, pa.Table.from_batches([batch])])
            while held.num_rows and held.num_rows >= (size := held.column("_rows")[0].as_py() + held.column("_ids")[0].as_py()):
                run, held = held.slice(0, size), held.slice(size)
                n = run.column("_rows")[0].as_py()
                if run.column("_id").null_count != n or len(pa.compute.unique(run.column("_ids"))) != 1:
                    raise ValueError("the rows of a run came in another order")
                yield _sewn(run, n, names)
        if held is not None and held.num_rows:
            raise ValueError("a run is not whole")

    met = runs.join(F.broadcast(piece_table(runs.sparkSession, path or default_path()).withColumnRenamed("id", "_id")), "_id", "left").select(*runs.columns, "piece")
    return met.mapInArrow(common.tidy(sew), T.StructType([*fields, T.StructField("text", T.StringType())]))


def tokenized(docs: DataFrame, path: str | None = None) -> DataFrame:
    """The rows with ``ids``, ``n_tokens`` and ``round_trip`` (the ids decode to the text) instead of
    their text; earlier columns of these names are replaced.

    A null text is empty: it has no ids, and its round trip is right. Rows that repeat stay; an
    empty table stays empty.
    """
    kept = [c for c in docs.columns if c not in ("text", "ids", "n_tokens", "round_trip")]
    digest = F.sha2(common.text_or_empty(), 256)
    both = _encoded(docs.select(*kept, "text", digest.alias("_sha256")), path or default_path(), (*kept, "_sha256"), decoded=True)
    return both.select(*kept, "ids", F.size("ids").cast("long").alias("n_tokens"), (F.sha2("text", 256) == F.col("_sha256")).alias("round_trip"))


def round_trip(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens and digests of the ids and of the text decoded from them."""
    both = _encoded(docs, path or default_path(), ("doc_id",), decoded=True)
    joined = F.array_join(F.col("ids").cast("array<string>"), ",")
    return both.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), F.sha2(joined, 256).alias("ids_sha256"), F.sha2("text", 256).alias("decoded_sha256"))


def query(spark, sf_dir: str) -> DataFrame:
    return round_trip(common.table(spark, sf_dir, "documents"))
