"""Shard placement by a lookup table that the shards fill in turns.

Every shard has its own order of the table's slots (a start and a step, both hashed from its
name; the number of slots is prime, so each order visits all of them). The shards take turns,
each claiming the first free slot of its order, until none is free. A document belongs to the
shard that owns the slot its key hashes to. Shares differ by one slot at most, and adding or
removing a shard moves few other documents. The table's size is a parameter, so it is built
once on the driver and broadcast whatever the number of documents.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from twigstat.llm import common

SHARDS = tuple(f"shard-{i:03d}" for i in range(32))
SLOTS = 5003
#: Slots that may be broadcast; a larger table would not be a lookup table any more.
MAX_SLOTS = 1_000_003


def _is_prime(n: int) -> bool:
    return n > 1 and all(n % d for d in range(2, int(n**0.5) + 1))


def _number(text: str) -> int:
    """The first 60 bits of an MD5 digest."""
    return int(hashlib.md5(text.encode()).hexdigest()[:15], 16)


def lookup_table(shards: tuple[str, ...] = SHARDS, slots: int = SLOTS) -> list[int]:
    """The index of the shard that owns each slot."""
    if not shards or len({*shards}) < len(shards):
        raise ValueError("shards need distinct names, one at least")
    if not _is_prime(slots) or not len(shards) <= slots <= MAX_SLOTS:
        raise ValueError(f"the number of slots must be prime, {len(shards)} to {MAX_SLOTS}")
    place = [_number(f"start {s}") % slots for s in shards]
    step = [_number(f"step {s}") % (slots - 1) + 1 for s in shards]
    owner = [-1] * slots
    for turn in range(slots):
        i = turn % len(shards)
        while owner[place[i]] >= 0:
            place[i] = (place[i] + step[i]) % slots
        owner[place[i]] = i
    return owner


def table_frame(spark: SparkSession, shards: tuple[str, ...] = SHARDS, slots: int = SLOTS) -> DataFrame:
    """(slot, shard) rows of the table."""
    owners = F.split(F.lit(",".join(map(str, lookup_table(shards, slots)))), ",")
    names = F.split(F.lit("\n".join(shards)), "\n")
    rows = spark.range(1).select(F.posexplode(owners).alias("slot", "owner"))
    return rows.select("slot", F.get(names, F.col("owner").cast("int")).alias("shard"))


def slot_of(key: Column, slots: int = SLOTS) -> Column:
    """The slot of a key; a null key is placed as an empty one."""
    digest = F.md5(F.coalesce(key.cast("string"), F.lit("")).cast("binary"))
    return (F.conv(F.substring(digest, 1, 15), 16, 10).cast("long") % slots).cast("int")


def place(docs: DataFrame, key: str = "doc_id", shards: tuple[str, ...] = SHARDS, slots: int = SLOTS) -> DataFrame:
    """The rows of ``docs`` with their slot and shard (earlier columns of these names are replaced).

    Only the key column decides, so equal keys share a shard; no shuffle.
    """
    own = docs.drop("slot", "shard").withColumn("slot", slot_of(F.col(key), slots))
    return own.join(F.broadcast(table_frame(docs.sparkSession, shards, slots)), "slot").select(*own.columns, "shard")


def write_sharded(docs: DataFrame, path: str, key: str = "doc_id", shards: tuple[str, ...] = SHARDS, slots: int = SLOTS) -> None:
    """One folder of Parquet files for each shard. A shard is written by many tasks: slots, not shards, are dealt out."""
    place(docs, key, shards, slots).repartition("shard", "slot").write.partitionBy("shard").parquet(path)


def query(spark, sf_dir: str) -> DataFrame:
    return place(common.table(spark, sf_dir, "documents").select("doc_id")).select("doc_id", F.col("slot").cast("long").alias("slot"), "shard")


ORACLE = f"""
WITH RECURSIVE shards AS (
  SELECT i, 'shard-' || lpad(CAST(i AS VARCHAR), 3, '0') AS shard FROM range({len(SHARDS)}) t(i)
), orders AS (
  SELECT list(CAST('0x' || substr(md5('start ' || shard), 1, 15) AS BIGINT) % {SLOTS} ORDER BY i) AS a,
    list(CAST('0x' || substr(md5('step ' || shard), 1, 15) AS BIGINT) % {SLOTS - 1} + 1 ORDER BY i) AS b
  FROM shards
), powers AS (
  SELECT 0 AS k, list_transform(b, lambda x: CAST(1 AS BIGINT)) AS r, b AS base, CAST({SLOTS - 2} AS BIGINT) AS e FROM orders
  UNION ALL
  SELECT k + 1, CASE WHEN e % 2 = 1 THEN list_transform(list_zip(r, base), lambda p: p[1] * p[2] % {SLOTS}) ELSE r END,
    list_transform(base, lambda x: x * x % {SLOTS}), e // 2 FROM powers WHERE e > 0
), inverse AS (SELECT r AS b FROM powers WHERE e = 0
), turns AS (
  SELECT CAST(-1 AS BIGINT) AS turn, CAST(-1 AS BIGINT) AS slot, range({SLOTS}) AS free
  UNION ALL
  SELECT turn, slot, list_filter(free, lambda x: x <> slot) FROM (
    SELECT turn + 1 AS turn, free, list_aggregate(list_transform(free, lambda x: struct_pack(
        j := ((x - a[(turn + 1) % {len(SHARDS)} + 1] + {SLOTS}) % {SLOTS}) * inv % {SLOTS}, x := x)), 'min').x AS slot
    FROM (SELECT turns.*, a, inverse.b[(turn + 1) % {len(SHARDS)} + 1] AS inv FROM turns, orders, inverse WHERE turn + 1 < {SLOTS})
  )
)
SELECT doc_id, CAST(docs.slot AS BIGINT) AS slot, shard
FROM (SELECT doc_id, CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '')), 1, 15) AS BIGINT) % {SLOTS} AS slot FROM documents) docs
JOIN turns ON turns.slot = docs.slot JOIN shards ON shards.i = turns.turn % {len(SHARDS)}
"""
