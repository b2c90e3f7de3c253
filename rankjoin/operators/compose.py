"""Unions, outer joins and theta joins on top of the ranked joins."""

from __future__ import annotations

import warnings
from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rankjoin.functions.dioid import MAX_PLUS, Dioid
from rankjoin.operators.bags import topk_cq
from rankjoin.operators.binary import oneshot_topk, tiered_topk
from rankjoin.relation import SCORE, QueryError, Relation, TopKQuery


def best_rows(df: DataFrame, k: int, dioid: Dioid, output: Sequence[str]) -> DataFrame:
    return df.orderBy(dioid.order(F.col("score")), *[F.col(a).asc_nulls_last() for a in output]).limit(k)


def topk_union(queries: Sequence[TopKQuery], k: int | None = None, *, all: bool = False, method: str = "auto", **options) -> DataFrame:
    """The k best of a union: the k best of each member, one row for equal tuples (the best), unless ``all``."""
    output, dioid = queries[0].output, queries[0].dioid
    if any(q.output != output or q.dioid != dioid for q in queries):
        raise QueryError("members of a union must agree in output and dioid")
    k = queries[0].k if k is None else k
    parts = [topk_cq(q, method, **options) for q in queries]
    x = reduce(DataFrame.unionByName, parts)
    if not all:
        x = x.groupBy(*output).agg(dioid.plus(F.col("score")).alias("score"))
    return best_rows(x, k, dioid, output)


def _inner(r: Relation, s: Relation, k: int, dioid: Dioid, method: str) -> DataFrame:
    return tiered_topk(r, s, k, dioid) if method == "tiered" else oneshot_topk(r, s, k, dioid)


def _alone(r: Relation, s: Relation, output: Sequence[str], null_weight, dioid: Dioid) -> DataFrame:
    """Rows of ``r`` without a partner in ``s``, combined with the score of the null partner."""
    shared = [a for a in r.attrs if a in s.attrs]
    types = {f.name: f.dataType for f in s.df.schema.fields}
    x = r.df.join(s.df.select(*shared), shared, "left_anti")
    weight = F.lit(null_weight).cast(r.df.schema[SCORE].dataType)
    return x.select(*[(F.col(a) if a in r.attrs else F.lit(None).cast(types[a]).alias(a)) for a in output], dioid.times(F.col(SCORE), weight).alias("score"))


def _outer(r: Relation, s: Relation, k: int, null_weight, dioid: Dioid, method: str, sides: str) -> DataFrame:
    output = (*r.attrs, *[a for a in s.attrs if a not in r.attrs])
    parts = [_inner(r, s, k, dioid, method).select(*output, "score")]
    if "l" in sides:
        parts.append(best_rows(_alone(r, s, output, null_weight, dioid), k, dioid, output))
    if "r" in sides:
        parts.append(best_rows(_alone(s, r, output, null_weight, dioid), k, dioid, output))
    return best_rows(reduce(DataFrame.unionByName, parts), k, dioid, output)


def topk_left_outer(r: Relation, s: Relation, k: int, null_weight=0, dioid: Dioid = MAX_PLUS, method: str = "oneshot") -> DataFrame:
    return _outer(r, s, k, null_weight, dioid, method, "l")


def topk_right_outer(r: Relation, s: Relation, k: int, null_weight=0, dioid: Dioid = MAX_PLUS, method: str = "oneshot") -> DataFrame:
    return _outer(r, s, k, null_weight, dioid, method, "r")


def topk_full_outer(r: Relation, s: Relation, k: int, null_weight=0, dioid: Dioid = MAX_PLUS, method: str = "oneshot") -> DataFrame:
    """Inner part once, and the rows without partner of both sides."""
    return _outer(r, s, k, null_weight, dioid, method, "lr")


def theta_topk(r: Relation, s: Relation, condition: Column, k: int, dioid: Dioid = MAX_PLUS) -> DataFrame:
    """An arbitrary condition: no method beats the full join here, so this is it, with a warning."""
    warnings.warn("a theta join is evaluated in full", stacklevel=2)
    shared = [a for a in r.attrs if a in s.attrs]
    right = s.df.withColumnRenamed(SCORE, "_w2")
    output = (*r.attrs, *[a for a in s.attrs if a not in r.attrs])
    x = (r.df.join(right, shared) if shared else r.df.join(right)).filter(condition)
    return best_rows(x.select(*output, dioid.times(F.col(SCORE), F.col("_w2")).alias("score")), k, dioid, output)


def comparison_topk(r: Relation, s: Relation, left: str, right: str, k: int, dioid: Dioid = MAX_PLUS, buckets: int = 64) -> DataFrame:
    """The k best pairs, equal on shared attributes, with r.left > s.right.

    Only different values of the compared attributes are put in one order: the best score of s before a value of r bounds the rows of r
    that have it. Running bests are taken in ``buckets`` ranges between quantiles and summed up over them, so one key without
    shared attributes is spread too. The k rows of r with the best bounds, ties by their attributes, which come first in the
    output, are all that the answer needs; they meet s in a join of k rows with s.
    """
    shared = [a for a in r.attrs if a in s.attrs]
    output = (*r.attrs, *[a for a in s.attrs if a not in r.attrs])
    steps = [i / buckets for i in range(1, buckets)]
    cuts = sorted(set(s.df.agg(F.percentile_approx(F.col(right).cast("double"), steps, 1000)).first()[0] or []))
    place = lambda c: F.size(F.filter(F.array(*map(F.lit, cuts)), lambda q: q < c.cast("double"))) if cuts else F.lit(0)
    kind = s.df.schema[SCORE].dataType
    values = r.df.select(*shared, F.col(left).alias("_v")).distinct().select(*shared, "_v", F.lit(0).alias("_side"), F.lit(None).cast(kind).alias("_s"))
    known = s.df.groupBy(*shared, F.col(right).alias("_v")).agg(dioid.plus(F.col(SCORE)).alias("_s")).select(*shared, "_v", F.lit(1).alias("_side"), "_s")
    both = values.unionByName(known).withColumn("_p", place(F.col("_v")))
    inside = Window.partitionBy(*shared, "_p").orderBy("_v", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    whole = both.groupBy(*shared, "_p").agg(dioid.plus(F.col("_s")).alias("_bp"))
    earlier = (Window.partitionBy(*shared) if shared else Window.partitionBy(F.lit(0))).orderBy("_p").rangeBetween(Window.unboundedPreceding, -1)
    grid = whole.withColumn("_before", dioid.plus(F.col("_bp")).over(earlier)).drop("_bp")  # at most ``buckets`` rows a key
    x = both.withColumn("_here", dioid.plus(F.col("_s")).over(inside)).filter("_side = 0").join(grid, [*shared, "_p"])
    best = F.array_min(F.array_compact(F.array("_here", "_before"))) if dioid.ascending else F.array_max(F.array_compact(F.array("_here", "_before")))
    bounds = x.select(*shared, F.col("_v").alias(left), best.alias("_best")).filter("_best is not null")
    rows = r.df.join(bounds, [*shared, *([] if left in shared else [left])])
    order = [dioid.order(dioid.times(F.col(SCORE), F.col("_best"))), *[F.col(a).asc_nulls_last() for a in r.attrs]]
    kept = rows.orderBy(*order).limit(k).select(*r.attrs, SCORE)
    right_side = s.df.withColumnRenamed(SCORE, "_w2")
    pairs = right_side.join(F.broadcast(kept), shared) if shared else right_side.join(F.broadcast(kept))
    pairs = pairs.filter(F.col(left) > F.col(right))
    return best_rows(pairs.select(*output, dioid.times(F.col(SCORE), F.col("_w2")).alias("score")), k, dioid, output)
