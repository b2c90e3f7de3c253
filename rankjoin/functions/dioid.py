"""Score algebras: how scores of tuples combine in a join, and which of two scores is better.

A dioid here is selective: the better of two scores is one of them, and combining keeps the order. ``key`` turns a score into
a value that sorts ascending from best to worst, so that one ``min`` over a struct of key and attributes picks
the best tuple under a total order.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Dioid:
    name: str
    times: Callable[[Column, Column], Column]
    ascending: bool = False
    strict: bool = True
    width: int = 1  # numbers in a score; more than one are fields s0, s1, ... of a struct
    sql_times: str = "({0} + {1})"

    def key(self, score: Column) -> Column:
        if self.width > 1:
            parts = [score[f"s{i}"] for i in range(self.width)]
            return F.struct(*[(p if self.ascending else -p).alias(f"s{i}") for i, p in enumerate(parts)])
        return score if self.ascending else -score

    def plus(self, score: Column) -> Column:
        """The aggregate that picks the best score."""
        if self.width > 1:
            return F.min_by(score, self.key(score))
        return F.min(score) if self.ascending else F.max(score)

    def product(self, scores: Sequence[Column]) -> Column:
        out = scores[0]
        for s in scores[1:]:
            out = self.times(out, s)
        return out

    def order(self, score: Column) -> Column:
        return self.key(score).asc()


MAX_PLUS = Dioid("max_plus", lambda a, b: a + b)
MIN_PLUS = Dioid("min_plus", lambda a, b: a + b, ascending=True)
#: scores must not be negative
MAX_TIMES = Dioid("max_times", lambda a, b: a * b, sql_times="({0} * {1})")
#: combining may make different scores equal, so only the list of scores of an answer is determined
MAX_MIN = Dioid("max_min", lambda a, b: F.least(a, b), strict=False, sql_times="least({0}, {1})")
MIN_MAX = Dioid("min_max", lambda a, b: F.greatest(a, b), ascending=True, strict=False, sql_times="greatest({0}, {1})")


def lexicographic(width: int) -> Dioid:
    """Scores of several numbers, added one by one and compared from the first."""
    return Dioid(f"lexicographic_{width}", lambda a, b: F.struct(*[(a[f"s{i}"] + b[f"s{i}"]).alias(f"s{i}") for i in range(width)]), width=width)


def custom(name: str, times: Callable[[Column, Column], Column], ascending: bool = False, strict: bool = True) -> Dioid:
    return Dioid(name, times, ascending, strict)


def check_dioid(spark: SparkSession, dioid: Dioid, samples: Sequence[float]) -> list[str]:
    """What the sample shows against the algebra: order kept by ``times`` (strictly, if claimed), and symmetry."""
    grid = [(float(a), float(b), float(c)) for a in samples for b in samples for c in samples]
    x = spark.createDataFrame(grid, "a double, b double, c double")
    ac, bc = dioid.times(F.col("a"), F.col("c")), dioid.times(F.col("b"), F.col("c"))
    better = dioid.key(F.col("a")) < dioid.key(F.col("b"))
    kept = dioid.key(ac) < dioid.key(bc) if dioid.strict else dioid.key(ac) <= dioid.key(bc)
    out = []
    if not x.filter(better & ~kept).isEmpty():
        out.append("times does not keep the order")
    if not x.filter(dioid.times(F.col("a"), F.col("b")) != dioid.times(F.col("b"), F.col("a"))).isEmpty():
        out.append("times is not symmetric")
    return out
