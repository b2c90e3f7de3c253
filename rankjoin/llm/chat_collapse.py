"""Cumulative-snapshot collapse of logged conversations, with DataFrame functions only.

Every turn gets a hash of (position, role, text); the exclusive-or of the hashes up to a position is the
rolling hash of that prefix. A conversation goes if its whole hash is the hash of a proper prefix of a
longer one, or if an equal conversation has a smaller conv_id.

Positions and rolling hashes are made in blocks of ``BLOCK`` turn numbers: sums over blocks, then inside a block, so
that one very long conversation is spread over tasks. Only hashes move until the kept
conversations are rendered.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankjoin.llm.common import cut, table

BLOCK = 256


def _content(seed: int) -> Column:
    return F.xxhash64(F.lit(seed), F.col("role").isNull(), F.col("role"), F.col("text").isNull(), F.col("text"))


def prefix_hashes(turns: DataFrame) -> DataFrame:
    """conv_id, pos (from 1), last (the conversation's length), and two 64-bit rolling hashes."""
    x = turns.select("conv_id", "turn", F.floor(F.coalesce(F.col("turn"), F.lit(0)) / BLOCK).alias("_b"), F.col("turn").isNull().alias("_nt"), _content(1).alias("_c"), _content(2).alias("_d"))
    block = Window.partitionBy("conv_id", "_nt", "_b")
    inner = block.orderBy("turn", "_c", "_d")
    earlier = Window.partitionBy("_id").orderBy(F.col("_knt").desc(), "_kb").rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy("_id")

    def keyed(df: DataFrame, *aggs: Column) -> DataFrame:
        return df.groupBy("conv_id", "_nt", "_b").agg(*aggs).withColumnsRenamed({"conv_id": "_id", "_nt": "_knt", "_b": "_kb"})

    def with_blocks(df: DataFrame, sums: DataFrame) -> DataFrame:
        on = F.col("conv_id").eqNullSafe(F.col("_id")) & (F.col("_nt") == F.col("_knt")) & (F.col("_b") == F.col("_kb"))
        return df.join(sums, on).drop("_id", "_knt", "_kb")

    counts = keyed(x, F.count(F.lit(1)).alias("_n"))
    counts = counts.select("_id", "_knt", "_kb", F.coalesce(F.sum("_n").over(earlier), F.lit(0)).alias("_off"), F.sum("_n").over(whole).alias("last"))
    x = with_blocks(x.withColumn("_r", F.row_number().over(inner)), counts)
    x = x.withColumn("pos", (F.col("_r") + F.col("_off")).cast("long"))
    x = x.withColumns({"_h1": F.xxhash64("pos", "_c", "_d"), "_h2": F.xxhash64(F.lit(3), "pos", "_d", "_c")})
    x = x.select("conv_id", "_nt", "_b", "pos", "last", "_h1", "_h2")
    sums = keyed(x, F.bit_xor("_h1").alias("_s1"), F.bit_xor("_h2").alias("_s2"))
    sums = sums.select("_id", "_knt", "_kb", *[F.coalesce(F.bit_xor(s).over(earlier), F.lit(0).cast("long")).alias(p) for s, p in (("_s1", "_p1"), ("_s2", "_p2"))])
    running = block.orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    x = x.withColumns({"_q1": F.bit_xor("_h1").over(running), "_q2": F.bit_xor("_h2").over(running)})
    x = with_blocks(x, sums)
    return x.select("conv_id", "pos", "last", F.col("_q1").bitwiseXOR(F.col("_p1")).alias("h1"), F.col("_q2").bitwiseXOR(F.col("_p2")).alias("h2"))


def maximal(turns: DataFrame) -> DataFrame:
    """conv_id and n_turns of the conversations that stay, and n_same: how many equal ones each stands for.

    A null conv_id is one conversation; null roles and texts equal only nulls; turns with one number are ordered
    by their hashes; an empty table gives an empty result.
    """
    hashes = cut(prefix_hashes(turns), "chat-prefixes")
    whole = hashes.filter(F.col("pos") == F.col("last")).groupBy("pos", "h1", "h2").agg(F.min("conv_id").alias("conv_id"), F.count(F.lit(1)).alias("n_same"))
    inner = hashes.filter(F.col("pos") < F.col("last")).select("pos", "h1", "h2").distinct()
    return whole.join(inner, ["pos", "h1", "h2"], "left_anti").select("conv_id", F.col("pos").alias("n_turns"), "n_same")


def rendered_turn() -> Column:
    return F.concat(F.lit("<|"), F.coalesce(F.col("role"), F.lit("")), F.lit("|>\n"), F.coalesce(F.col("text"), F.lit("")), F.lit("\n"))


def render(turns: DataFrame, kept: DataFrame) -> DataFrame:
    """One row a kept conversation with its whole rendered text; turns in order of number, ties by role and text."""
    k = kept.withColumnRenamed("conv_id", "_kept")
    rows = turns.select("conv_id", "turn", "role", rendered_turn().alias("_t")).join(k, F.col("conv_id").eqNullSafe(F.col("_kept")))
    whole = rows.groupBy("conv_id", "n_turns", "n_same").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "_t"))).alias("_all"))
    return whole.select("conv_id", "n_turns", "n_same", F.array_join(F.col("_all._t"), "").alias("rendered"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    return render(turns, maximal(turns))


ORACLE = r"""
WITH t AS (
  SELECT conv_id, role, text, CAST(row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS BIGINT) AS pos, turn FROM conversations),
p AS (
  SELECT conv_id, pos, count(*) OVER (PARTITION BY conv_id) AS n,
    list(md5(coalesce('r' || role, 'n') || chr(1) || coalesce('t' || text, 'n'))) OVER (PARTITION BY conv_id ORDER BY pos) AS pre FROM t),
h AS (SELECT conv_id, pos, n, md5(array_to_string(pre, ',')) AS hash FROM p),
w AS (SELECT min(conv_id) AS conv_id, n AS n_turns, count(*) AS n_same, hash FROM h WHERE pos = n GROUP BY n, hash),
k AS (SELECT * FROM w WHERE hash NOT IN (SELECT hash FROM h WHERE pos < n))
SELECT k.conv_id, k.n_turns, k.n_same,
  string_agg('<|' || coalesce(role, '') || '|>' || chr(10) || coalesce(text, '') || chr(10), '' ORDER BY pos) AS rendered
FROM k JOIN t ON k.conv_id IS NOT DISTINCT FROM t.conv_id GROUP BY k.conv_id, k.n_turns, k.n_same
"""
