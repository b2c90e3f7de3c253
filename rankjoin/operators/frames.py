"""Frames: rows on their way through a ranked join, with what is known of their best completion.

A frame has its own attributes, the score ``_w`` of what has been joined so far, the bound ``_b`` (that score combined with the
best completion by relations still to come) and, for attributes of that completion, slots. Bound and slots
give every row a place in one total order: score first, then the output attributes in order. ``_b`` only ranks; ``_w`` is what counts.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankjoin.functions.dioid import Dioid
from rankjoin.relation import SCORE, Relation

BOUND = "_b"
#: up to so many rows an answer or a pruned side is held as a local table on the driver, which joins can read without a job
LOCAL_ROWS = 4096


def slot(attr: str) -> str:
    return f"_slot_{attr}"


@dataclass(frozen=True)
class Frame:
    df: DataFrame
    own: tuple[str, ...]
    slots: tuple[str, ...] = ()

    @classmethod
    def of(cls, r: Relation) -> Frame:
        return cls(r.df.withColumn(BOUND, F.col(SCORE)), r.attrs)

    def value(self, attr: str) -> Column:
        return F.col(attr) if attr in self.own else F.col(slot(attr))

    def rank(self, dioid: Dioid, output: Sequence[str]) -> list[Column]:
        """The order of the frame's rows, best first."""
        scope = [a for a in output if a in self.own or a in self.slots]
        return [dioid.order(F.col(BOUND)), *[self.value(a).asc_nulls_last() for a in scope]]


def best_by(frame: Frame, shared: Sequence[str], dioid: Dioid, output: Sequence[str]) -> DataFrame:
    """The message to a neighbour: for each value of ``shared`` the best bound, as _m, and the slots of the row that has it."""
    scope = [a for a in output if (a in frame.own or a in frame.slots) and a not in shared]
    pick = F.min(F.struct(dioid.key(F.col(BOUND)).alias("k"), *[frame.value(a).alias(slot(a)) for a in scope], F.col(BOUND).alias("b"))).alias("_p")
    x = frame.df.groupBy(*shared).agg(pick)
    if not shared:
        x = x.filter(F.col("_p").isNotNull())
    return x.select(*shared, F.col("_p.b").alias("_m"), *[F.col(f"_p.{slot(a)}").alias(slot(a)) for a in scope])


def joined(left: DataFrame, right: DataFrame, shared: Sequence[str], small: bool = False) -> DataFrame:
    """Equi-join on ``shared``; without shared attributes the product with one of at most a few rows a group."""
    right = F.broadcast(right) if small else right
    return left.join(right, list(shared)) if shared else left.crossJoin(right)


def attach(frame: Frame, message: DataFrame, shared: Sequence[str], dioid: Dioid, small: bool = False) -> Frame:
    """``frame`` with a neighbour's message: rows without a partner go, bounds and slots grow."""
    more = tuple(c.removeprefix("_slot_") for c in message.columns if c.startswith("_slot_"))
    x = joined(frame.df, message, shared, small).withColumn(BOUND, dioid.times(F.col(BOUND), F.col("_m"))).drop("_m")
    return Frame(x, frame.own, (*frame.slots, *more))


def top(frame: Frame, k: int, dioid: Dioid, output: Sequence[str]) -> Frame:
    """The k best rows: a heap in each task and one merge."""
    return Frame(frame.df.orderBy(*frame.rank(dioid, output)).limit(k), frame.own, frame.slots)


def settled(df: DataFrame, k: int, how: str | None = None) -> DataFrame:
    """``df`` (at most k rows) with its lineage cut: a local table if k is small, else files in the shared folder; ``how`` says which
    ('local', 'checkpoint'), or 'none' to leave it to be computed at every reading."""
    if how == "none":
        return df
    if how == "local" or (how is None and k <= LOCAL_ROWS):
        spark = df.sparkSession
        return spark.createDataFrame(df.toArrow(), schema=df.schema)
    return df.checkpoint(eager=True) if _has_checkpoints(df) else df.persist()


def _has_checkpoints(df: DataFrame) -> bool:
    context = df.sparkSession.sparkContext
    where = context.getConf().get("spark.checkpoint.dir")
    if where and context.getCheckpointDir() is None:
        context.setCheckpointDir(where)
    return context.getCheckpointDir() is not None
