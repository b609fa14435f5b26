"""Near duplicates by b-bit MinHash.

Every text becomes a set of word shingles. 128 minima of the set give 32 band keys of four
minima each, and a packed signature that keeps two low bits of each minimum. Texts that share
a band key are candidates; counting equal two-bit fields of two signatures and correcting for
chance collisions (one in four) estimates their similarity, and only pairs whose estimate can
still be a link are confirmed on their full sets.

Scale: equal sets are one node (one aggregation). A bucket never yields all its pairs: its
members are first compared with its hub, the member that shares most with the other buckets.
A bucket whose rest is one component is done. The few nodes of the others are gathered into
clusters (what shares a bucket, transitively), and each cluster is compared in blocks of
bounded size that only report links which join two components. So every pair of texts that
shares a bucket is either compared or already joined, whatever the bucket's size, and hot
buckets meet small tables in plain joins, which adaptive execution splits. Blocks of a
cluster of n nodes cost n * n / BLOCK rows: that is the price of losing no link.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from twigstat.llm import common

WORDS, BANDS, ROWS, BITS = 5, 32, 4, 2
#: A link's estimate has a deviation under 0.05: that of a pair at 0.75 is under 0.4 once in some 10 ** 12 pairs.
ESTIMATE_FLOOR = 0.4
#: Nodes of one block of a cluster, on average.
BLOCK = 256

_rng = np.random.Generator(np.random.PCG64(20240501))
_MULTIPLIER = _rng.integers(1, 1 << 63, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_ADDEND = _rng.integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64)
_BAND_ODD = _rng.integers(1, 1 << 63, ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BLOCK = 1024

SIGNATURE_SCHEMA = "n_shingles long, fp string, s0 long, s1 long, s2 long, s3 long, bands array<long>"


def minima(hashes: np.ndarray) -> np.ndarray:
    """The 128 minima of a set of 64-bit hashes, 32 bits each."""
    low = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(hashes), _BLOCK):
        moved = _MULTIPLIER[:, None] * hashes[None, at : at + _BLOCK]
        moved += _ADDEND[:, None]
        np.minimum(low, moved.min(axis=1), out=low)
    return (low >> np.uint64(32)).astype(np.uint32)


def packed(low: np.ndarray) -> np.ndarray:
    """Two low bits of each minimum, 32 minima in each of four words."""
    fields = (low & np.uint32(3)).astype(np.uint64).reshape(4, 32)
    return np.bitwise_or.reduce(fields << (np.arange(32, dtype=np.uint64) * np.uint64(2)), axis=1).view(np.int64)


def band_keys(low: np.ndarray) -> np.ndarray:
    rows = low.reshape(BANDS, ROWS).astype(np.uint64)
    return common.mix((rows * _BAND_ODD).sum(axis=1, dtype=np.uint64) + np.arange(BANDS, dtype=np.uint64)).view(np.int64)


def digest(one: np.ndarray) -> str:
    return hashlib.blake2b(one.tobytes(), digest_size=16).hexdigest()


def sets(column: pa.Array, k: int = WORDS) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of every text."""
    offsets, raw = common.string_buffers(column)
    for lo, hi in common.steps(offsets):
        bounds = offsets[lo : hi + 1] - offsets[lo]
        _, _, words, first = common.hashed_words(raw[offsets[lo] : offsets[hi]], bounds, lower=True)
        for i in range(hi - lo):
            yield np.unique(common.shingles(words[first[i] : first[i + 1]], k))


def signatures(docs: DataFrame, k: int = WORDS, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns ``keep`` with set size, a digest of the set, packed signature and band keys of every text.

    A null text and one without words have size 0, no digest and no bands.
    """
    rows = docs.select(*keep, common.text_or_empty().alias("text"))
    at = len(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, prints, packs, bands = [], [], [], []
            for one in sets(batch.column(at), k):
                sizes.append(len(one))
                if not len(one):
                    prints.append(None)
                    packs.append(np.zeros(4, np.int64))
                    bands.append(np.zeros(0, np.int64))
                    continue
                low = minima(one)
                prints.append(digest(one))
                packs.append(packed(low))
                bands.append(band_keys(low))
            four = np.array(packs, np.int64).reshape(-1, 4)
            ends = np.cumsum([0, *map(len, bands)]).astype(np.int32)
            flat = np.concatenate([np.zeros(0, np.int64), *bands])
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:at], pa.array(sizes, pa.int64()), pa.array(prints, pa.string()), *(pa.array(four[:, j]) for j in range(4)), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))],
                names=[*keep, "n_shingles", "fp", "s0", "s1", "s2", "s3", "bands"],
            )

    return rows.mapInArrow(common.tidy(run), T.StructType([*rows.schema.fields[:at], *T.StructType.fromDDL(SIGNATURE_SCHEMA)]))


def estimate(left: list[F.Column], right: list[F.Column]) -> F.Column:
    """Similarity from packed signatures: share of equal fields, less chance collisions."""
    odd = F.lit(0x5555555555555555)
    differing = sum((F.bit_count((x.bitwiseXOR(y)).bitwiseOR(F.shiftright(x.bitwiseXOR(y), 1)).bitwiseAND(odd)) for x, y in zip(left, right, strict=True)), F.lit(0))
    chance = 1 / (1 << BITS)
    return (1 - differing / F.lit(BANDS * ROWS) - chance) / (1 - chance)


def is_link(common_size, left_size, right_size, percent: int = 75):
    return 100 * common_size >= percent * (left_size + right_size - common_size)


def components(links: DataFrame) -> DataFrame:
    """(node, comp) for the ends of ``links`` (a, b) between different nodes: comp is one node of
    the component, the same for all of it.

    Every node points to itself or to the neighbour of the least hash, pointers are followed
    twice more, and the ends of the links are replaced by what they reach. Loops and repeats go,
    so every round has fewer nodes and links than the one before; hashes keep chains of pointers
    short whatever the order of the nodes. In the end the rounds' maps are put together, last first.
    """
    with common.scratch(links.sparkSession):
        return common.stored(_components(links), "labels", keep=True)


def _components(links: DataFrame) -> DataFrame:
    rank = lambda name: F.struct(F.xxhash64(name).alias("rank"), F.col(name).alias("to"))
    ordered = lambda left, right: (F.least(left, right).alias("a"), F.greatest(left, right).alias("b"))
    edges = common.stored(links.where("a <> b").select(*ordered("a", "b")).distinct(), "edges")
    rounds = []
    while not edges.isEmpty():
        both = edges.union(edges.select("b", "a")).toDF("node", "near")
        nearest = both.groupBy("node").agg(F.min(rank("near")).alias("near"))
        pointers = common.stored(nearest.select("node", F.least(rank("node"), "near")["to"].alias("to")), "pointers")
        above = pointers.toDF("to", "top")
        once = pointers.join(above, "to").select("node", F.col("top").alias("to"))
        rounds.append(common.stored(once.join(above, "to").select("node", F.col("top").alias("comp")), "maps"))
        moved = edges.join(rounds[-1].toDF("a", "x"), "a").join(rounds[-1].toDF("b", "y"), "b").where("x <> y")
        edges = common.stored(moved.select(*ordered("x", "y")).distinct(), "edges")
    found = rounds.pop() if rounds else edges.toDF("node", "comp")
    while rounds:
        found = rounds.pop().join(found.toDF("comp", "root"), "comp", "left").select("node", F.coalesce("root", "comp").alias("comp"))
    return found


def _texts_of(docs: DataFrame, nodes: DataFrame, k: int) -> DataFrame:
    """(node, n, hashes): the full set of each of ``nodes`` (node, ROW), read from the row it names."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            arrays = [one.view(np.int64) for one in sets(batch.column(1), k)]
            ends = np.cumsum([0, *map(len, arrays)]).astype(np.int32)
            flat = np.concatenate([np.zeros(0, np.int64), *arrays])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(ends).astype(np.int64)), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))], names=["node", "n", "hashes"])

    texts = docs.select(common.ROW, "text").join(common.small(nodes, 64), common.ROW).select("node", common.text_or_empty().alias("text"))
    return texts.mapInArrow(common.tidy(run), "node long, n long, hashes array<long>")


def _compare_block(table: pa.Table, percent: int) -> pa.Table:
    """Links of one block that join two components; a spanning forest of them."""
    nodes, comps, side = (table.column(c).to_numpy() for c in ("node", "comp", "side"))
    lists = table.column("hashes").combine_chunks()
    hashes, ends = lists.flatten().to_numpy(), lists.offsets.to_numpy()
    ends = ends - ends[0]
    n = np.diff(ends)
    overlap = np.zeros((len(n), len(n)), np.float32)
    order = np.argsort(hashes, kind="stable")
    # the ids are numbers of equal hashes in ascending order; a block of long texts has millions, so copies go at once
    row = np.repeat(np.arange(len(n), dtype=np.int32), n)[order]
    ids = hashes[order]
    del order
    fresh = ids[1:] != ids[:-1]
    ids = np.zeros(len(ids), np.int32)
    np.cumsum(fresh, dtype=np.int32, out=ids[1:])
    del fresh
    width = 4096
    for at in range(0, int(ids[-1]) + 1 if len(ids) else 0, width):
        lo, hi = np.searchsorted(ids, [at, at + width])
        part = np.zeros((len(n), width), np.float32)
        part[row[lo:hi], ids[lo:hi] - at] = 1
        overlap += part @ part.T
    linked = is_link(overlap.astype(np.int64), n[:, None], n[None, :], percent) & (comps[:, None] != comps[None, :])
    if side.max() > side.min():
        linked &= side[:, None] != side[None, :]
    root = {c: c for c in comps.tolist()}

    def find(c):
        while root[c] != c:
            root[c] = root[root[c]]
            c = root[c]
        return c

    a, b = [], []
    for i, j in zip(*np.nonzero(np.triu(linked, 1)), strict=True):
        x, y = find(int(comps[i])), find(int(comps[j]))
        if x != y:
            root[max(x, y)] = min(x, y)
            a.append(int(nodes[i]))
            b.append(int(nodes[j]))
    return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})


#: Bytes of a block after which its worker gives freed memory back.
LARGE_BLOCK = 1 << 20


def _links_of_block(table: pa.Table, percent: int) -> pa.Table:
    """``_compare_block``; what a large block took is not kept by the worker, which lives on in the next stages."""
    found = _compare_block(table, percent)
    if table.nbytes >= LARGE_BLOCK:
        common.give_back()
    return found


def _rest(open_rows: DataFrame, comps: DataFrame, full: DataFrame, percent: int) -> DataFrame:
    """Links between the components that still meet in a bucket; ``open_rows``: (key, node)."""
    first = open_rows.groupBy("key").agg(F.min("node").alias("b"))
    clusters = components(open_rows.join(first, "key").select(F.col("node").alias("a"), "b").where("a <> b"))
    sizes = clusters.groupBy(F.col("comp").alias("cluster")).agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"))
    placed = clusters.withColumnRenamed("comp", "cluster").join(sizes, "cluster").withColumn("block", F.pmod(F.hash("node"), "blocks"))
    placed = placed.join(comps, "node", "left").withColumn("comp", F.coalesce("comp", "node")).join(full, "node")
    spread = placed.select("*", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    spread = spread.select("cluster", F.least("block", "other").alias("b1"), F.greatest("block", "other").alias("b2"), "node", "comp", (F.col("block") > F.col("other")).cast("int").alias("side"), "hashes")
    return spread.groupBy("cluster", "b1", "b2").applyInArrow(lambda t: _links_of_block(t, percent), "a long, b long")


def _grouped(docs: DataFrame, k: int, percent: int, nameless: bool) -> DataFrame:
    """doc_id, ROW, n_shingles and ``first`` of every row of ``docs`` (with ROW): ``first`` is the (nameless,
    doc_id, ROW) of the first row of its group, those without a doc_id last; null where a row is in none.

    ``nameless``: whether rows without a doc_id take part.
    """
    place = F.struct(F.col("doc_id").isNull().alias("nameless"), "doc_id", common.ROW)
    sig = common.stored(signatures(docs.withColumn("doc_id", F.col("doc_id").cast("long")), k, ("doc_id", common.ROW)), "signatures", keep=True)
    named = sig.where("n_shingles > 0" if nameless else "n_shingles > 0 and doc_id is not null")
    one = named.groupBy("fp").agg(F.min(place).alias("first"), F.count("*").alias("copies"), *(F.first(c).alias(c) for c in ("n_shingles", "s0", "s1", "s2", "s3", "bands")))
    nodes = common.stored(one.withColumn("node", F.monotonically_increasing_id()), "nodes")

    rows = nodes.select("node", F.explode("bands").alias("key"))
    shared = rows.groupBy("key").agg(F.count("*").alias("size")).where("size > 1")
    rows = common.stored(rows.join(shared, "key"), "buckets")
    weight = rows.groupBy("node").agg(F.sum("size").alias("weight"))
    hubs = common.stored(rows.join(weight, "node").groupBy("key").agg(F.max_by("node", F.struct("weight", -F.col("node"))).alias("hub")), "hubs")
    rows = rows.join(hubs, "key").where("node <> hub").select("key", "node", "hub")

    pairs = rows.select("node", "hub").distinct()
    marks = [F.col(c) for c in ("s0", "s1", "s2", "s3")]
    own = nodes.select("node", F.col("n_shingles").alias("n"), *marks)
    hub = nodes.select(F.col("node").alias("hub"), F.col("n_shingles").alias("hub_n"), *(c.alias(f"h{i}") for i, c in enumerate(marks)))
    likely = estimate(marks, [F.col(f"h{i}") for i in range(4)]) >= ESTIMATE_FLOOR
    pairs = pairs.join(own, "node").join(hub, "hub").where(likely & (100 * F.least("n", "hub_n") >= percent * F.greatest("n", "hub_n"))).select("node", "hub", "n", "hub_n")

    candidates = nodes.join(rows.select("node").union(hubs.select("hub")).distinct(), "node").select("node", F.col("first")[common.ROW].alias(common.ROW))
    full = common.stored(_texts_of(docs, common.stored(candidates, "candidates"), k), "sets")
    there = pairs.join(full.select("node", "hashes"), "node").join(full.select(F.col("node").alias("hub"), F.col("hashes").alias("hub_hashes")), "hub")
    links = there.where(is_link(F.size(F.array_intersect("hashes", "hub_hashes")), F.col("n"), F.col("hub_n"), percent)).select(F.col("node").alias("a"), F.col("hub").alias("b"))
    links = common.stored(links, "links")

    comps = components(links)
    at = rows.join(comps, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    mixed = at.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo <> hi").select("key")
    open_rows = common.stored(at.join(mixed, "key").select("key", "node"), "open")
    if not open_rows.isEmpty():
        more = common.stored(_rest(open_rows, comps, full.select("node", "hashes"), percent), "links")
        if not more.isEmpty():
            comps = components(links.union(more))

    labelled = nodes.select("node", "fp", "first", "copies").join(comps, "node", "left").where("comp is not null or copies > 1").withColumn("comp", F.coalesce("comp", "node"))
    least = labelled.groupBy("comp").agg(F.min("first").alias("least"))
    final = common.stored(labelled.join(least, "comp").select(F.col("fp").alias("fp2"), "least"), "groups", keep=True)
    met = sig.fp == final.fp2 if nameless else (sig.fp == final.fp2) & sig.doc_id.isNotNull()
    return sig.join(final, met, "left").select("doc_id", common.ROW, "n_shingles", F.col("least").alias("first"))


def link_groups(docs: DataFrame, k: int = WORDS, percent: int = 75) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest doc_id that links reach) and kept of every row.

    Texts without words have size 0 and are linked with nothing. Rows with equal texts are
    linked. Rows without a doc_id take part in no group and are kept. Rows that repeat a doc_id
    are each returned and judged by their own text. Extra columns are ignored; an empty table gives
    no rows.
    """
    docs = common.keyed(docs)
    with common.scratch(docs.sparkSession):
        found = _grouped(docs, k, percent, nameless=False)
    group = F.coalesce(F.col("first.doc_id"), "doc_id")
    return found.select("doc_id", "n_shingles", group.alias("component_id"), F.coalesce(F.col("doc_id") == group, F.lit(True)).alias("kept"))


def one_of_each(docs: DataFrame, k: int = WORDS, percent: int = 75) -> DataFrame:
    """The rows of ``docs``, of every group of near duplicates only the first: that with the smallest
    doc_id, of rows that share it the first in the table.

    Unlike in ``link_groups`` a row stands for itself and not for its doc_id: rows without one take
    part (and give way to any other), one of several equal rows stays, and of rows that share a
    doc_id but not a text each text is judged alone. Texts without words all stay. All columns stay.
    """
    docs = common.keyed(docs)
    with common.scratch(docs.sparkSession):
        found = _grouped(docs, k, percent, nameless=True)
    return common.without(docs, found.where(F.col("first")[common.ROW] != F.col(common.ROW)))


ORACLE = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents
), sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) END AS s
  FROM words
), sized AS (SELECT doc_id, CAST(len(s) AS BIGINT) AS n, s FROM sets
), reps AS (SELECT min(doc_id) AS rep, any_value(n) AS n, list_sort(s) AS s FROM sized WHERE n > 0 GROUP BY list_sort(s)
), flat AS (SELECT rep, n, unnest(s) AS g FROM reps
), frequency AS (SELECT g FROM flat GROUP BY g HAVING count(*) > 1
), few AS (SELECT flat.* FROM flat JOIN frequency USING (g)
), links AS (
  SELECT a.rep AS x, b.rep AS y FROM few a JOIN few b ON a.g = b.g AND a.rep <> b.rep
  GROUP BY a.rep, b.rep, a.n, b.n HAVING 100 * count(*) >= 75 * (a.n + b.n - count(*))
), reach AS (
  SELECT rep AS x, rep AS y FROM reps
  UNION
  SELECT reach.x, links.y FROM reach JOIN links ON reach.y = links.x
), least AS (SELECT x, min(y) AS c FROM reach GROUP BY x
), classes AS (SELECT rep, s, c FROM reps JOIN least ON rep = x)
SELECT sized.doc_id, sized.n AS n_shingles, coalesce(c, sized.doc_id) AS component_id, sized.doc_id = coalesce(c, sized.doc_id) AS kept
FROM sized LEFT JOIN classes ON list_sort(sized.s) = classes.s AND sized.n > 0
"""


def query(spark, sf_dir: str) -> DataFrame:
    return link_groups(common.table(spark, sf_dir, "documents"))
