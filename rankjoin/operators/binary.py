"""Top-k of the join of two relations: the tiered and the one-shot method, and their steps."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankjoin.functions.dioid import MAX_PLUS, Dioid
from rankjoin.operators.frames import BOUND, Frame, best_by, joined, settled, slot, top
from rankjoin.relation import SCORE, QueryError, Relation

POS = "_pos"


def _shared(r: Frame, s: Frame) -> list[str]:
    return [a for a in r.own if a in s.own]


def prune_partners(r: Frame, s: Frame, k: int, dioid: Dioid, output: Sequence[str], *, small_left: bool = False) -> Frame:
    """The k rows of ``s`` whose best result ranks first; they keep their own bound. ``small_left``: r has at most k rows."""
    shared = _shared(r, s)
    best = best_by(r, shared, dioid, output)
    gone = [c for c in best.columns if c.startswith("_slot_")]
    x = joined(s.df, best, shared, small_left).withColumn("_ub", dioid.times(F.col(BOUND), F.col("_m")))
    scope = [a for a in output if a in s.own or a in s.slots or slot(a) in gone]
    order = [dioid.order(F.col("_ub")), *[(s.value(a) if a in s.own or a in s.slots else F.col(slot(a))).asc_nulls_last() for a in scope]]
    return Frame(x.orderBy(*order).limit(k).drop("_ub", "_m", *gone), s.own, s.slots)


def rank_partners(s: Frame, shared: Sequence[str], dioid: Dioid, output: Sequence[str]) -> Frame:
    """Numbers the partners of each key from 1, best first; ``s`` has at most k rows."""
    window = Window.partitionBy(*shared) if shared else Window.partitionBy(F.lit(0))
    return Frame(s.df.withColumn(POS, F.row_number().over(window.orderBy(*s.rank(dioid, output)))), s.own, s.slots)


def _pair(r: Frame, s: Frame, dioid: Dioid, *, small: bool = True) -> Frame:
    """The join of two frames; scores and bounds combine. ``small``: s has at most k rows and is broadcast."""
    shared = _shared(r, s)
    right = s.df.withColumnsRenamed({SCORE: "_w2", BOUND: "_b2"})
    x = joined(r.df, right, shared, small)
    x = x.withColumns({SCORE: dioid.times(F.col(SCORE), F.col("_w2")), BOUND: dioid.times(F.col(BOUND), F.col("_b2"))}).drop("_w2", "_b2")
    return Frame(x, (*r.own, *[a for a in s.own if a not in r.own]), (*r.slots, *s.slots))


def tiers(k: int, base: int, deepest: int | None = None) -> int:
    """Tiers of the tiered method: 1 + the later ones."""
    n = min(k, deepest) if deepest is not None else k
    count, reach = 1, base
    while reach < n:
        count, reach = count + 1, reach * base
    return count


def tiered(r: Frame, s: Frame, k: int, dioid: Dioid, output: Sequence[str], *, base: int = 32, rounds: str = "fixed", small_left: bool = False, trace: list | None = None, materialize: str | None = None) -> Frame:
    """Tier by tier: first the ``base`` best partners of each key, then ``base`` times deeper for the rows whose deepest partner so far is
    in the answer. ``rounds`` 'fixed' does as many tiers as k asks for, whatever the data; 'adaptive' stops when no row goes on.
    ``trace`` collects for each tier the rows that went on and the rows of its join. ``materialize`` says how the ranked partners are
    held between tiers (see ``settled``).
    """
    if base < 2:
        raise QueryError("the base must be at least 2")
    shared = _shared(r, s)
    pruned = rank_partners(prune_partners(r, s, k, dioid, output, small_left=small_left), shared, dioid, output)
    partners = Frame(settled(pruned.df, k, materialize), s.own, s.slots)
    first = _pair(_held(r), Frame(partners.df.filter(F.col(POS) <= base), s.own, s.slots), dioid)
    deepest = partners.df.agg(F.max(POS)).first()[0] or 0 if rounds == "adaptive" else None
    count = tiers(k, base, deepest)
    answer = top(first, k, dioid, output)
    answer = Frame(settled(answer.df, k) if count > 1 else answer.df, answer.own, answer.slots)  # a later tier reads it twice
    if trace is not None:
        trace.append({"tier": 0, "candidates": None, "joined": first.df.count()})
    for i in range(1, count):
        lo, hi = base**i, base ** (i + 1)
        going = answer.df.filter(F.col(POS) == lo).select(*r.own, *map(slot, r.slots), F.col("_w1").alias(SCORE), F.col("_b1").alias(BOUND))
        if rounds == "adaptive" and going.isEmpty():
            break
        deeper = Frame(partners.df.filter((F.col(POS) > lo) & (F.col(POS) <= hi)), s.own, s.slots)
        more = _pair(_held(Frame(going, r.own, r.slots)), deeper, dioid)
        if trace is not None:
            trace.append({"tier": i, "candidates": going.count(), "joined": more.df.count()})
        both = Frame(answer.df.unionByName(more.df), answer.own, answer.slots)
        best = top(both, k, dioid, output).df
        answer = Frame(settled(best, k) if i + 1 < count else best, answer.own, answer.slots)
    return Frame(answer.df.drop(POS, "_w1", "_b1"), answer.own, answer.slots)


def _held(r: Frame) -> Frame:
    """The frame with its score and bound kept aside as _w1 and _b1, so that its rows can be taken up again after a join."""
    return Frame(r.df.withColumns({"_w1": F.col(SCORE), "_b1": F.col(BOUND)}), r.own, r.slots)


def oneshot(r: Frame, s: Frame, k: int, dioid: Dioid, output: Sequence[str], *, prune_left: bool = True, small_left: bool = False) -> Frame:
    """Keep the k best rows of each side, then join the survivors. Without ``prune_left`` the whole left side meets the k best partners."""
    pruned = rank_partners(prune_partners(r, s, k, dioid, output, small_left=small_left), _shared(r, s), dioid, output)
    partners = Frame(settled(pruned.df, k), s.own, s.slots)
    left = r
    if prune_left:
        best = Frame(partners.df.filter(F.col(POS) == 1).drop(POS), s.own, s.slots)
        kept = top(_pair(_held(r), best, dioid), k, dioid, output)
        columns = [*r.own, *map(slot, r.slots), F.col("_w1").alias(SCORE), F.col("_b1").alias(BOUND)]
        left = Frame(kept.df.select(*columns), r.own, r.slots)
    out = top(_pair(left, Frame(partners.df.filter(F.col(POS) <= k).drop(POS), s.own, s.slots), dioid), k, dioid, output)
    return Frame(out.df, out.own, out.slots)


def _answer(frame: Frame, output: Sequence[str], dioid: Dioid, ordered: bool) -> DataFrame:
    out = frame.df.select(*output, F.col(SCORE).alias("score"))
    return out.orderBy(dioid.order(F.col("score")), *[F.col(a).asc_nulls_last() for a in output]) if ordered else out


def _outputs(r: Relation, s: Relation) -> tuple[str, ...]:
    return (*r.attrs, *[a for a in s.attrs if a not in r.attrs])


def tiered_topk(r: Relation, s: Relation, k: int, dioid: Dioid = MAX_PLUS, *, base: int = 32, rounds: str = "fixed", ordered: bool = False, trace: list | None = None, materialize: str | None = None) -> DataFrame:
    """The k best of ``r`` join ``s`` by the tiered method; columns are the attributes and score."""
    output = _outputs(r, s)
    return _answer(tiered(Frame.of(r), Frame.of(s), k, dioid, output, base=base, rounds=rounds, trace=trace, materialize=materialize), output, dioid, ordered)


def oneshot_topk(r: Relation, s: Relation, k: int, dioid: Dioid = MAX_PLUS, *, prune_left: bool = True, ordered: bool = False) -> DataFrame:
    """The k best of ``r`` join ``s`` by the one-shot method."""
    output = _outputs(r, s)
    return _answer(oneshot(Frame.of(r), Frame.of(s), k, dioid, output, prune_left=prune_left), output, dioid, ordered)


def choose_method(k: int, secure: bool = False) -> str:
    """One-shot for moderate k in the clear; tiered for large k and for secret-shared data."""
    return "tiered" if secure or k > 4096 else "oneshot"


def later_tier_bound(k: int, base: int) -> int:
    """Most rows that a later tier's join can have."""
    return (base - 1) * k


def statements(method: str, k: int, base: int = 32) -> int:
    """Statements of the emitted script for two relations: constant for one-shot, logarithmic in k for tiered."""
    return 5 if method == "oneshot" else 3 + 2 * max(0, math.ceil(math.log(max(k, 1), base)) - 1) + 1
