"""Helpers that the training-data operators share."""

from __future__ import annotations

import contextlib
import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Bytes of text that one vectorised step handles; a longer document is a step of its own.
STEP_BYTES = 1 << 20

_SEPARATOR = np.zeros(256, bool)
_SEPARATOR[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[ord("A") : ord("Z") + 1] += 32
_PRIME = np.uint64(0x9E3779B97F4A7C15 | 1)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_or_empty(column: str = "text") -> F.Column:
    return F.coalesce(F.col(column), F.lit(""))


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Only a local session that names none (tests, one machine) gets a temporary folder.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = tempfile.mkdtemp(prefix="twigstat-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


#: What ``stored`` wrote in the scratch blocks that are open, innermost last.
_scratch: list[list[str]] = []


def stored(df: DataFrame, label: str, keep: bool = False) -> DataFrame:
    """Write ``df`` as Parquet to the shared folder and read it back: the lineage ends
    there, and a lost executor takes nothing with it.

    The innermost ``scratch`` block deletes it when it ends; with ``keep``, for what the caller still
    reads, the one around it does.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    schema = df.schema
    df.write.parquet(path)
    if len(_scratch) > keep:
        _scratch[-1 - keep].append(path)
    return spark.read.schema(schema).parquet(path)


@contextlib.contextmanager
def scratch(spark: SparkSession) -> Iterator[list[str]]:
    """Deletes at its end what ``stored`` wrote within it and did not keep; yields the paths so far."""
    _scratch.append([])
    try:
        yield _scratch[-1]
    finally:
        for path in _scratch.pop():
            remove(spark, path)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder, on whatever file system it lies."""
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(folder, True)


#: Bytes that may be broadcast; beyond them a join shuffles.
BROADCAST_BYTES = 32 << 20


def small(df: DataFrame, row_bytes: int) -> DataFrame:
    """``df``, to be broadcast if its rows of at most ``row_bytes`` each are few enough; it is counted, so it should be stored."""
    return F.broadcast(df) if df.count() * row_bytes <= BROADCAST_BYTES else df


#: Column that tells the rows of a table apart, whatever they hold.
ROW = "_row_key"


def keyed(docs: DataFrame) -> DataFrame:
    """``docs`` with the column ROW, the place of each row: the same whenever the rows are read again.

    Rows of files are named by file and place; others are written to the shared folder with a number.
    """
    if ROW in docs.columns:
        return docs
    try:
        return docs.select("*", F.struct(F.xxhash64("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("place")).alias(ROW))
    except AnalysisException:
        number = F.struct(F.lit(0).cast("long").alias("file"), F.monotonically_increasing_id().alias("place"))
        return stored(docs.withColumn(ROW, number), "keyed")


def without(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """The rows of ``docs`` (with ROW) whose key is not in ``gone`` (ROW), without that column."""
    gone = stored(gone.select(ROW).distinct(), "gone")
    return docs.join(small(gone, 64), ROW, "left_anti").select([c for c in docs.columns if c != ROW])


#: Values of a grouping column (languages) that a model may have.
MAX_GROUPS = 10_000


def thinned(rows: DataFrame, group: str, key: list[str], most: int) -> DataFrame:
    """``rows`` with the hash of ``key`` as ``_hash``, less those whose hash is too high to be among the
    ``most`` lowest of their group: some ``4 * most`` distinct keys of each group are left, of however many.

    Distinct keys are counted by a sketch, so that rows which repeat push no others out; its error is a
    few percent, far within the factor of four.
    """
    rows = rows.withColumn("_hash", F.xxhash64(*key))
    counts = rows.groupBy(group).agg(F.approx_count_distinct("_hash")).limit(MAX_GROUPS + 1).collect()
    if len(counts) > MAX_GROUPS:
        raise ValueError(f"over {MAX_GROUPS} values of {group}")
    top = (1 << 63) - 1
    limits = [(r[0], top if r[1] <= 4 * most + 100 else int((4 * most + 100) / r[1] * (1 << 64)) - (1 << 63)) for r in counts]
    cut = rows.sparkSession.createDataFrame(limits, f"{group} {dict(rows.dtypes)[group]}, _limit long")
    return rows.join(F.broadcast(cut), group).where("_hash <= _limit").drop("_limit")


def lowest(rows: DataFrame, group: str, most: int) -> DataFrame:
    """The ``most`` rows of each group with the lowest ``_hash``, without it; rows of one hash are one row."""
    order = Window.partitionBy(group).orderBy("_hash")
    once = rows.dropDuplicates([group, "_hash"])
    return once.withColumn("_rank", F.row_number().over(order)).where(F.col("_rank") <= most).drop("_rank", "_hash")


def give_back() -> None:
    """Return freed memory to the system: workers live on between stages and would keep it."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


#: What modules keep between the batches of a partition: tables by name, emptied when it ends.
kept_in_task: list[dict] = []


def tidy(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``run`` for mapInArrow that drops its modules' tables and gives freed memory back when its partition ends."""

    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pa.set_memory_pool(pa.system_memory_pool())
        yield from run(batches)
        for table in kept_in_task:
            table.clear()
        give_back()

    return wrapped


def string_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(offsets, bytes) of an Arrow string column; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return offs, raw


def steps(offsets: np.ndarray, limit: int = STEP_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges whose texts take about ``limit`` bytes each."""
    n, lo = len(offsets) - 1, 0
    while lo < n:
        hi = int(np.searchsorted(offsets, offsets[lo] + limit, side="right")) - 1
        hi = min(n, max(hi, lo + 1))
        yield lo, hi
        lo = hi


_powers: dict[str, np.ndarray] = {}
kept_in_task.append(_powers)


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or len(_powers["up"]) < n:
        size = max(n, STEP_BYTES + 1)
        inverse = np.uint64(pow(int(_PRIME), -1, 1 << 64))
        for key, base in (("up", _PRIME), ("down", inverse)):
            steps_ = np.full(size, base, np.uint64)
            steps_[0] = 1
            _powers[key] = np.cumprod(steps_, dtype=np.uint64)
    return _powers["up"], _powers["down"]


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (shifts and odd multipliers)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def hashed_words(raw: np.ndarray, bounds: np.ndarray, lower: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words (runs without 0x20 and 0x09-0x0D) of the texts that lie end to end in ``raw``.

    ``bounds``: where each text starts, and the end. Returns start and end byte of each word,
    a 64-bit hash of it (A-Z lower-cased first if asked) and the number of words before each text.
    """
    n = len(raw)
    inside = np.zeros(n + 2, bool)
    inside[1:-1] = ~_SEPARATOR[raw]
    cut = np.zeros(n + 1, bool)
    cut[bounds] = True
    starts = np.flatnonzero(inside[1:-1] & (~inside[:-2] | cut[:-1]))
    ends = np.flatnonzero(inside[1:-1] & (~inside[2:] | cut[1:])) + 1
    up, down = _power_tables(n + 1)
    letters = (_LOWER[raw] if lower else raw).astype(np.uint64) + np.uint64(1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(letters * up[:n], out=total[1:])
    hashes = mix((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(np.uint64))
    return starts, ends, hashes, np.searchsorted(starts, bounds)


def shingles(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of the k-word shingles of one text, in order; a shorter text is one shingle."""
    n = len(words)
    if not n:
        return np.zeros(0, np.uint64)
    width = min(n, k)
    out = np.full(n - width + 1, np.uint64(width), np.uint64)
    for j in range(width):
        out = out + words[j : j + n - width + 1] * _ODD[j]
    return mix(out)


_ODD = np.array([mix(np.array([i + 1], np.uint64))[0] | np.uint64(1) for i in range(64)], np.uint64)
