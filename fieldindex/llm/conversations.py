"""Chat formatting after collapsing cumulative snapshots, with DataFrame functions alone.

A conversation logged after each turn leaves snapshots that are prefixes of longer ones. Each turn gets a
hash of all turns up to it, rolled along the conversation; a conversation whose last hash is the hash of a
shorter place in another is such a prefix and goes. What remains is rendered.

Defined results: turns are ordered by turn number, nulls first, then role and text; null roles and texts
are told apart from empty ones when comparing and rendered as empty; rows without a conversation id are no
conversation; equal conversations are kept once, under the smallest id, with their number; an empty table
gives no rows; texts of any length are hashed and rendered whole; other columns are not read, whatever their
names. Equality is that of two 64-bit hashes over all turns so far.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ._shared import table, written

START, END = "<|im_start|>", "<|im_end|>"


def _turn_order() -> list[Column]:
    return [F.col("turn").asc_nulls_first(), F.col("role").asc_nulls_first(), F.col("text").asc_nulls_first()]


def prefixes(turns: DataFrame) -> DataFrame:
    """conv_id, place (1..), h1, h2 and role, text: two 64-bit hashes of the turns up to each place. A turn's
    hash holds its place, so the running exclusive-or depends on the order."""
    own = W.partitionBy("conv_id").orderBy(*_turn_order())
    placed = turns.where(F.col("conv_id").isNotNull()).select(
        F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"),
    ).withColumn("place", F.row_number().over(own))
    said = [F.col("role").isNull(), F.col("role"), F.col("text").isNull(), F.col("text"), F.col("place")]
    each = placed.withColumn("g1", F.xxhash64(F.lit("a"), *said)).withColumn("g2", F.xxhash64(*reversed(said), F.lit("b")))
    run = W.partitionBy("conv_id").orderBy("place").rowsBetween(W.unboundedPreceding, 0)
    return each.select("conv_id", "place", "role", "text", F.bit_xor("g1").over(run).alias("h1"), F.bit_xor("g2").over(run).alias("h2"))


def maximal(prefixed: DataFrame) -> DataFrame:
    """conv_id, n_turns, copies of the conversations that are no proper prefix of another."""
    length = W.partitionBy("conv_id")
    placed = prefixed.select("conv_id", "place", "h1", "h2").withColumn("n", F.max("place").over(length))
    whole = placed.where(F.col("place") == F.col("n")).groupBy("n", "h1", "h2").agg(F.min("conv_id").alias("conv_id"), F.count("*").alias("copies"))
    inner = placed.where(F.col("place") < F.col("n")).groupBy(F.col("place").alias("n"), "h1", "h2").agg(F.lit(1).alias("_"))
    kept = whole.join(inner, ["n", "h1", "h2"], "left_anti")
    return kept.select("conv_id", F.col("n").cast("long").alias("n_turns"), "copies")


def rendered(prefixed: DataFrame, kept: DataFrame, start: str = START, end: str = END) -> DataFrame:
    """conv_id, n_turns, copies, text of the kept conversations, a line of each marker around a turn."""
    line = F.concat(F.lit(start), F.coalesce("role", F.lit("")), F.lit("\n"), F.coalesce("text", F.lit("")), F.lit(end + "\n"))
    said = prefixed.select("conv_id", "place", line.alias("line")).join(kept, "conv_id")
    whole = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("place", "line"))), lambda t: t["line"]), "")
    return said.groupBy("conv_id", "n_turns", "copies").agg(whole.alias("text"))


def collapse_and_render(turns: DataFrame) -> DataFrame:
    prefixed = written(prefixes(turns), "turn-prefixes")
    return rendered(prefixed, written(maximal(prefixed), "maximal"))


def op10_conversations(spark, sf_dir: str) -> DataFrame:
    """Every conversation, collapsed and rendered."""
    return collapse_and_render(table(spark, sf_dir, "conversations"))


ORACLE = f"""
WITH c AS (
  SELECT conv_id, list({{'r': role, 't': text}} ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS said,
         string_agg('{START}' || coalesce(role, '') || chr(10) || coalesce(text, '') || '{END}' || chr(10), '' ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS text
  FROM conversations WHERE conv_id IS NOT NULL GROUP BY conv_id),
d AS (SELECT said, min(conv_id) AS conv_id, count(*) AS copies, any_value(text) AS text FROM c GROUP BY said),
p AS (SELECT DISTINCT said[1:k] AS said FROM (SELECT said, unnest(range(1, len(said))) AS k FROM d))
SELECT conv_id, CAST(len(said) AS BIGINT) AS n_turns, copies, text FROM d WHERE said NOT IN (SELECT said FROM p)
"""
