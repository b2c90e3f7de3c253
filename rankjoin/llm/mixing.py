"""Mixing sources to target weights by systematic sampling, with DataFrame functions only.

Within a source the documents stand in order of size. Each has the same expected number of copies,
target / source size. The running sum of expected copies, moved by one offset per source that is drawn
from the seed and the source's name, crosses an integer so many times inside a document: that is how
often the document is emitted. Neighbours in the order have nearly the same size, so the words
taken differ from the target by about one document.

The running sum is a rank times a constant, so it needs ranks only: documents are counted by
(source, size band, slot), the counts are summed up over that small table, and ranks inside a cell are
added. A source or a size that holds a third of all rows is spread over ``SLOTS`` cells.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankjoin.llm.common import cut, table

WEIGHTS = (5, 2, 1)
CAP = 3
SLOTS = 251
WORD = r"[^\x20\x09-\x0D]+"


def doc_size(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def size_band(size: Column) -> Column:
    """Sizes below 100 are bands of their own; above, a band is the count of digits and the first two of them."""
    digits = size.cast("string")
    return F.when(size < 100, size).otherwise(F.length(digits) * 100 + F.substring(digits, 1, 2).cast("long")).cast("long")


def offset(source: Column, seed: int) -> Column:
    """A number in [0, 1) that depends on the seed and the source only."""
    name = F.concat(F.lit(f"{seed}:"), F.coalesce(F.concat(F.lit("s"), source), F.lit("n")))
    return F.conv(F.substring(F.md5(name.cast("binary")), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def targets(sources: DataFrame, weights=WEIGHTS, cap: int = CAP) -> DataFrame:
    """``sources``: source, source_size, one row a source. Adds target: shares of the total by weight, none above
    cap x its size, the excess going to the others by weight.

    Sources fill up in the order of size / weight. The first that does not fill up ends the filled ones, so
    running sums over that order settle all of it without iteration. The table has one row a source.
    """
    n = len(weights)
    by_name = Window.orderBy(F.col("source").isNull(), F.col("source"))
    index = (F.row_number().over(by_name) - 1) % n
    weight = F.element_at(F.array(*[F.lit(int(w)) for w in weights]), (index + 1).cast("int")).cast("long")
    scale = 1
    for w in weights:
        scale *= int(w)
    wide = "decimal(38,0)"
    ordered = Window.orderBy(F.col("_key"), F.col("source").isNull(), F.col("source"))
    before = ordered.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing).orderBy(F.col("_key"))
    x = sources.withColumn("_w", weight)
    x = x.withColumn("_key", F.col("source_size").cast(wide) * F.expr(f"{scale} div _w"))
    total, weighed = F.sum("source_size").over(everything), F.sum("_w").over(everything)
    x = x.withColumn("_rem", total - cap * F.coalesce(F.sum("source_size").over(before), F.lit(0)))
    x = x.withColumn("_left", weighed - F.coalesce(F.sum("_w").over(before), F.lit(0)))
    full = (F.col("_w").cast("decimal(19,0)") * F.col("_rem")) > (F.col("source_size").cast("decimal(19,0)") * F.col("_left") * cap)
    x = x.withColumn("_full", full)
    x = x.withColumn("_rem", total - cap * F.sum(F.when(F.col("_full"), F.col("source_size")).otherwise(0)).over(everything))
    x = x.withColumn("_left", weighed - F.sum(F.when(F.col("_full"), F.col("_w")).otherwise(0)).over(everything))
    share = (F.col("_w") * F.col("_rem")).cast("double") / F.col("_left").cast("double")
    x = x.withColumn("target", F.when(F.col("_full"), (F.col("source_size") * cap).cast("double")).otherwise(share))
    return x.select("source", "source_size", "target")


def copies(docs: DataFrame, weights=WEIGHTS, cap: int = CAP, seed: int = 17) -> DataFrame:
    """Rows of ``docs`` (any columns; needs doc_id, text, source) reduced to doc_id, source, size, source_size, target, copies.

    Null text has size 0; a null source is a source of its own, last; repeated rows and ids are rows of their own;
    an empty table gives an empty result.
    """
    slim = docs.select("doc_id", "source", doc_size(F.col("text")).alias("size"))
    slim = slim.withColumns({"_band": size_band(F.col("size")), "_slot": F.pmod(F.coalesce(F.col("doc_id"), F.lit(0)), F.lit(SLOTS)).cast("long")})
    slim = cut(slim, "mixing-sizes")
    cells = slim.groupBy("source", "_band", "_slot").agg(F.count(F.lit(1)).alias("_n"), F.sum("size").alias("_words"))
    goals = targets(cells.groupBy("source").agg(F.sum("_words").alias("source_size")), weights, cap)
    earlier = Window.partitionBy("source").orderBy("_band", "_slot").rowsBetween(Window.unboundedPreceding, -1)
    cells = cells.withColumn("_before", F.coalesce(F.sum("_n").over(earlier), F.lit(0))).select("source", "_band", "_slot", "_before")
    cells = cells.alias("c").join(goals.alias("g"), F.col("c.source").eqNullSafe(F.col("g.source"))).select("c.*", "g.source_size", "g.target")
    cells = cells.withColumnRenamed("source", "_source").withColumnRenamed("_band", "_cband").withColumnRenamed("_slot", "_cslot")
    inside = Window.partitionBy("source", "_band", "_slot").orderBy(F.col("size"), F.col("doc_id").asc_nulls_first())
    ranked = slim.withColumn("_rank", F.row_number().over(inside))
    same = F.col("source").eqNullSafe(F.col("_source")) & (F.col("_band") == F.col("_cband")) & (F.col("_slot") == F.col("_cslot"))
    x = ranked.join(cells, same)
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size").cast("double")).otherwise(F.lit(0.0))
    x = x.withColumns({"_rate": rate, "_r": (F.col("_rank") + F.col("_before")).cast("double"), "_u": offset(F.col("source"), seed)})
    crossed = F.floor(F.col("_r") * F.col("_rate") + F.col("_u")) - F.floor((F.col("_r") - 1.0) * F.col("_rate") + F.col("_u"))
    return x.select("doc_id", "source", "size", "source_size", "target", F.least(crossed, F.lit(cap)).cast("long").alias("copies"))


def mix(docs: DataFrame, weights=WEIGHTS, cap: int = CAP, seed: int = 17) -> DataFrame:
    """The mixed corpus: each document as often as it is drawn, with ``copy_no`` from 1.

    Documents meet their counts by doc_id, source and size; rows that are equal in all three are told apart by the order of their texts'
    hashes, so reruns agree. Own columns of any name stay, but for ``copy_no``, which is replaced.
    """
    names = [c for c in docs.columns if c != "copy_no"]
    own = {c: f"_own_{c}" for c in names if c not in ("doc_id", "text", "source")}
    docs = docs.select(*names).withColumnsRenamed(own)
    drawn = copies(docs, weights, cap, seed)
    key = [F.col("doc_id"), F.col("source"), F.col("_size")]
    number = Window.partitionBy("doc_id", "source", "_size").orderBy(F.col("_order"))
    left = docs.withColumn("_size", doc_size(F.col("text"))).withColumn("_order", F.xxhash64("text", *sorted(own.values()))).withColumn("_nth", F.row_number().over(number))
    right = drawn.withColumnRenamed("size", "_size").withColumn("_order", F.col("copies")).withColumn("_nth", F.row_number().over(number))
    right = right.select(*[c.alias(n) for c, n in zip(key, ("_d", "_s", "_z"), strict=True)], F.col("_nth").alias("_m"), "copies")
    on = F.col("doc_id").eqNullSafe(F.col("_d")) & F.col("source").eqNullSafe(F.col("_s")) & (F.col("_size") == F.col("_z")) & (F.col("_nth") == F.col("_m"))
    out = left.join(right.filter("copies > 0"), on).withColumn("copy_no", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    return out.select(*[F.col(own.get(c, c)).alias(c) for c in names], "copy_no")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = copies(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return x.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


ORACLE = r"""
WITH sized AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size FROM documents),
per AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source),
named AS (SELECT *, [5, 2, 1][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3] AS w FROM per),
keyed AS (SELECT *, source_size * (10 // w) AS k FROM named),
run AS (
  SELECT *, (sum(source_size) OVER ()) AS tot, (sum(w) OVER ()) AS wtot,
    coalesce(sum(source_size) OVER (ORDER BY k, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS sb,
    coalesce(sum(w) OVER (ORDER BY k, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS wb
  FROM keyed),
filled AS (SELECT *, w * (tot - 3 * sb) > 3 * source_size * (wtot - wb) AS f FROM run),
goal AS (
  SELECT source, source_size, CASE WHEN f THEN CAST(3 * source_size AS DOUBLE)
    ELSE CAST(w * (tot - 3 * sum(CASE WHEN f THEN source_size ELSE 0 END) OVER ()) AS DOUBLE)
       / CAST(wtot - sum(CASE WHEN f THEN w ELSE 0 END) OVER () AS DOUBLE) END AS target
  FROM filled),
ranked AS (
  SELECT doc_id, s.source, size, source_size, target,
    CAST(row_number() OVER (PARTITION BY s.source ORDER BY
      CASE WHEN size < 100 THEN size ELSE length(CAST(size AS VARCHAR)) * 100 + CAST(substr(CAST(size AS VARCHAR), 1, 2) AS BIGINT) END,
      (coalesce(doc_id, 0) % 251 + 251) % 251, size, doc_id NULLS FIRST) AS DOUBLE) AS r,
    CAST(CAST('0x' || substr(md5('17:' || coalesce('s' || s.source, 'n')), 1, 8) AS BIGINT) AS DOUBLE) / 4294967296.0 AS u,
    CASE WHEN source_size > 0 THEN target / CAST(source_size AS DOUBLE) ELSE 0.0 END AS rate
  FROM sized s JOIN goal g ON s.source IS NOT DISTINCT FROM g.source)
SELECT doc_id, size, source_size, target,
  size * least(CAST(floor(r * rate + u) - floor((r - 1.0) * rate + u) AS BIGINT), 3) AS taken
FROM ranked
"""
