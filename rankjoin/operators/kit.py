"""The relational operators that the methods are made of."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rankjoin.functions.dioid import MAX_PLUS, Dioid
from rankjoin.relation import SCORE, QueryError, Relation


def select_(r: DataFrame, condition: Column) -> DataFrame:
    return r.filter(condition)


def project(r: DataFrame, attrs: Sequence[str]) -> DataFrame:
    return r.select(*attrs)


def group_keys(r: DataFrame, attrs: Sequence[str]) -> DataFrame:
    return r.select(*attrs).distinct()


def order_by_score(r: DataFrame, score: str = SCORE, dioid: Dioid = MAX_PLUS, ties: Sequence[str] = ()) -> DataFrame:
    return r.orderBy(dioid.order(F.col(score)), *[F.col(a).asc_nulls_last() for a in ties])


def first_k(r: DataFrame, k: int) -> DataFrame:
    return r.limit(k)


def join_times(r: Relation, s: Relation, dioid: Dioid = MAX_PLUS, hint: str | None = None) -> Relation:
    """Natural join; scores combine. ``hint``: broadcast, merge or shuffle_hash for the right side."""
    shared = [a for a in r.attrs if a in s.attrs]
    right = s.df.withColumnRenamed(SCORE, "_w2")
    right = right.hint(hint) if hint else right
    attrs = (*r.attrs, *[a for a in s.attrs if a not in r.attrs])
    x = r.df.join(right, shared) if shared else r.df.crossJoin(right)
    return Relation(x.select(*attrs, dioid.times(F.col(SCORE), F.col("_w2")).alias(SCORE)), attrs, f"{r.name}_{s.name}")


def union_(r: DataFrame, s: DataFrame, distinct: bool = True) -> DataFrame:
    x = r.unionByName(s)
    return x.distinct() if distinct else x


def semi(r: DataFrame, s: DataFrame, on: Sequence[str]) -> DataFrame:
    return r.join(s.select(*on), list(on), "left_semi")


def anti(r: DataFrame, s: DataFrame, on: Sequence[str]) -> DataFrame:
    return r.join(s.select(*on), list(on), "left_anti")


def plus_by(r: DataFrame, attrs: Sequence[str], score: str = SCORE, dioid: Dioid = MAX_PLUS) -> DataFrame:
    return r.groupBy(*attrs).agg(dioid.plus(F.col(score)).alias(score))


def row_number_by(r: DataFrame, attrs: Sequence[str], score: str = SCORE, dioid: Dioid = MAX_PLUS, ties: Sequence[str] = ()) -> DataFrame:
    order = [dioid.order(F.col(score)), *[F.col(a).asc_nulls_last() for a in ties]]
    return r.withColumn("pos", F.row_number().over(Window.partitionBy(*attrs).orderBy(*order)))


def threshold_topk(r: DataFrame, k: int, score: str = SCORE, dioid: Dioid = MAX_PLUS, ties: Sequence[str] = (), sketch_k: int = 400) -> DataFrame:
    """The k best rows for k too large for one heap: a sketch of the scores brackets the k-th, a count makes sure that enough rows lie
    above the lower end of the bracket, and only these are ranked. Exact whatever the sketch says. Scores must be whole numbers.
    """
    n = r.count()
    if k <= 0 or n == 0:
        return r.limit(0)
    if k >= n:
        return r
    key = dioid.key(F.col(score)).cast("long")
    sketch = r.agg(F.expr(f"kll_sketch_agg_bigint(cast({'' if dioid.ascending else '-'}`{score}` as bigint), {sketch_k})").alias("s"))
    share, limit = k / n, None
    for slack in (0.01, 0.04, 0.2):
        q = min(1.0, share + slack)
        at = sketch.select(F.expr(f"kll_sketch_get_quantile_bigint(s, cast({q} as double))").alias("q")).first()["q"]
        if r.filter(key <= F.lit(at)).count() >= k:
            limit = at
            break
    x = r if limit is None else r.filter(key <= F.lit(limit))
    return x.orderBy(dioid.order(F.col(score)), *[F.col(a).asc_nulls_last() for a in ties]).limit(k)


def two_level_topk(r: DataFrame, k: int, order: Sequence[Column], fan: int = 64) -> DataFrame:
    """Heaps in tasks, merged in ``fan`` groups before the last merge, so that no task gets k rows from every task."""
    group = F.pmod(F.spark_partition_id(), F.lit(fan))
    w = Window.partitionBy("_g").orderBy(*order)
    x = r.withColumn("_g", group).withColumn("_n", F.row_number().over(w)).filter(F.col("_n") <= k).drop("_g", "_n")
    return x.orderBy(*order).limit(k)


def top_k(r: DataFrame, k: int, score: str = SCORE, dioid: Dioid = MAX_PLUS, ties: Sequence[str] = (), impl: str = "heap") -> DataFrame:
    """The k best rows: 'heap' in tasks with one merge, 'tree' with two merges, 'threshold' for very large k, 'sort' in full."""
    order = [dioid.order(F.col(score)), *[F.col(a).asc_nulls_last() for a in ties]]
    if impl == "heap":
        return r.orderBy(*order).limit(k)
    if impl == "tree":
        return two_level_topk(r, k, order)
    if impl == "threshold":
        return threshold_topk(r, k, score, dioid, ties)
    if impl == "sort":
        return r.orderBy(*order).withColumn("_n", F.monotonically_increasing_id()).orderBy("_n").drop("_n").limit(k)
    raise QueryError(f"unknown top-k: {impl}")
