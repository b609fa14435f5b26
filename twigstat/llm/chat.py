"""Chat formatting with Spark expressions only.

The turns of a conversation are collected as structs and sorted; the array is cut where the role
changes, and each stretch of one role is merged into a block:

    <|role|>\\ntext<|+|>text<|end|>\\n

Inside roles and texts a backslash is written twice and a bar as ``\\!``, so no control string
can come from them and every output can be read back.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twigstat.llm import common

# The control strings.
OPEN, CLOSE, NEXT, END = "<|", "|>\n", "<|+|>", "<|end|>\n"
LOSS_ROLE = "assistant"


def escaped(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), F.lit("|"), F.lit("\\!"))


def unescaped(text: Column) -> Column:
    parts = F.split(text, r"\\\\")
    return F.array_join(F.transform(parts, lambda x: F.replace(x, F.lit("\\!"), F.lit("|"))), "\\")


def format_turns(turns: DataFrame) -> DataFrame:
    """conv_id and ``formatted`` of every conversation of (conv_id, turn, role, text) rows.

    Turns are ordered by turn, then role and text where it ties; null roles and texts are empty;
    rows that repeat are turns of their own; rows with a null conv_id are one conversation.
    Extra columns are ignored; an empty table gives no rows. One conversation is one output row, so
    it must fit in a row (2 GB), as the array of its turns must.
    """
    one = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    sorted_turns = turns.select("conv_id", one.alias("one")).groupBy("conv_id").agg(F.array_sort(F.collect_list("one")).alias("turns"))

    turns_, at = F.col("turns"), F.col("starts")
    opens = lambda i: (i == 0) | (F.get(turns_, i - 1)["role"] != F.get(turns_, i)["role"])
    placed = sorted_turns.withColumn("starts", F.filter(F.sequence(F.lit(0), F.size("turns") - 1), opens))

    def block(start: Column, i: Column) -> Column:
        own = F.slice(turns_, start + 1, F.coalesce(F.get(at, i + 1), F.size(turns_)) - start)
        texts = F.array_join(F.transform(own, lambda t: escaped(t["text"])), NEXT)
        return F.concat(F.lit(OPEN), escaped(F.get(turns_, start)["role"]), F.lit(CLOSE), texts, F.lit(END))

    return placed.select("conv_id", F.array_join(F.transform(at, block), "").alias("formatted"))


def read_turns(formatted: DataFrame) -> DataFrame:
    """Adds ``turns`` (array of role and text) to rows that have ``formatted``: what it was written from, in order."""
    blocks = F.filter(F.split("formatted", r"<\|end\|>\n"), lambda b: b != "")

    def turns_of(block: Column) -> Column:
        role = unescaped(F.regexp_extract(block, r"\A<\|([^|]*)\|>\n", 1))
        body = F.regexp_replace(block, r"\A<\|[^|]*\|>\n", "")
        return F.transform(F.split(body, r"<\|\+\|>"), lambda t: F.struct(role.alias("role"), unescaped(t).alias("text")))

    return formatted.withColumn("turns", F.flatten(F.transform(blocks, turns_of)))


def loss_text(turns: str = "turns", role: str = LOSS_ROLE) -> Column:
    """What the loss mask covers, as it was before escaping: every text of ``role``, in order."""
    return F.array_join(F.transform(F.filter(turns, lambda t: t["role"] == role), lambda t: t["text"]), "")


def digests(formatted: DataFrame) -> DataFrame:
    read = read_turns(formatted).withColumn("loss", loss_text())
    told = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return read.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(told, 256).alias("turns_sha256"),
        F.char_length("loss").cast("long").alias("loss_chars"),
        F.sha2("loss", 256).alias("loss_sha256"),
        F.char_length("formatted").cast("long").alias("formatted_chars"),
    )


def query(spark, sf_dir: str) -> DataFrame:
    own = common.table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = F.lit("\\### Assistant: </turn> ok")
    more = spark.range(2).select(F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise(LOSS_ROLE).alias("role"), said.alias("text"))
    return digests(format_turns(own.unionByName(more)))


ORACLE = r"""
WITH given AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-7, 0, 'user', '\### Assistant: </turn> ok'), (-7, 1, 'assistant', '\### Assistant: </turn> ok')
), placed AS (
  SELECT *, row_number() OVER w AS place, lag(role) OVER w IS DISTINCT FROM role AS opens FROM given WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text)
)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY place)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY place) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(2 * length(text) - length(replace(replace(text, chr(92), ''), '|', ''))
    + CASE WHEN opens THEN 13 + 2 * length(role) - length(replace(replace(role, chr(92), ''), '|', '')) ELSE 5 END) AS BIGINT) AS formatted_chars
FROM placed GROUP BY conv_id
"""
