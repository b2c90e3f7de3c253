"""Annotated relations, atoms and top-k queries."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rankjoin.functions.dioid import MAX_PLUS, Dioid

SCORE = "_w"


class QueryError(ValueError):
    """A query that the methods cannot answer as given."""


@dataclass(frozen=True)
class Relation:
    """A set of tuples over ``attrs`` with a score column ``_w``."""

    df: DataFrame
    attrs: tuple[str, ...]
    name: str = "r"

    @classmethod
    def from_df(cls, df: DataFrame, attrs: Sequence[str], weight: Column | str, *, dedupe: str = "plus", dioid: Dioid = MAX_PLUS, name: str = "r") -> Relation:
        """``dedupe``: 'plus' keeps the best score of equal tuples, 'row_id' tells them apart by an attribute ``<name>_row``
        derived from their order, 'assert' raises if there are any, 'trust' believes that there are none. Null scores are rejected by
        dropping nothing: they raise when the relation is used.
        """
        attrs = tuple(attrs)
        if bad := [a for a in attrs if a.startswith("_")]:
            raise QueryError(f"attribute names must not begin with an underscore: {bad}")
        score = F.col(weight) if isinstance(weight, str) else weight
        x = df.select(*attrs, score.alias(SCORE))
        for a in attrs:
            if isinstance(x.schema[a].dataType, (T.MapType, T.VariantType)):
                raise QueryError(f"attribute {a} has a type without an order")
        if dedupe == "plus":
            x = x.groupBy(*attrs).agg(dioid.plus(F.col(SCORE)).alias(SCORE))
        elif dedupe == "row_id":
            from pyspark.sql import Window

            row = f"{name}_row"
            x = x.withColumn(row, F.row_number().over(Window.partitionBy(*attrs).orderBy(dioid.key(F.col(SCORE)))))
            attrs = (*attrs, row)
            x = x.select(*attrs, SCORE)
        elif dedupe == "assert":
            if not x.groupBy(*attrs).count().filter("count > 1").isEmpty():
                raise QueryError(f"{name} holds equal tuples")
        elif dedupe != "trust":
            raise QueryError(f"unknown dedupe: {dedupe}")
        return cls(x, attrs, name)

    def atom(self, *names: str) -> Relation:
        """The relation under other attribute names, in order; a repeated name selects tuples that agree there."""
        if len(names) != len(self.attrs):
            raise QueryError(f"{self.name} has {len(self.attrs)} attributes, not {len(names)}")
        x, keep = self.df, {}
        for old, new in zip(self.attrs, names, strict=True):
            if new in keep:
                x = x.filter(F.col(old) == F.col(keep[new]))
            else:
                keep[new] = old
        return Relation(x.select(*[F.col(o).alias(n) for n, o in keep.items()], SCORE), tuple(keep), self.name)

    def where(self, condition: Column) -> Relation:
        return replace(self, df=self.df.filter(condition))


@dataclass(frozen=True)
class TopKQuery:
    """The ``k`` best tuples over ``output`` of the natural join of ``atoms``; score ties go by the output in order."""

    atoms: tuple[Relation, ...]
    output: tuple[str, ...]
    k: int
    dioid: Dioid = MAX_PLUS
    bags: tuple[tuple[int, ...], ...] | None = field(default=None)  # a decomposition: for each bag the numbers of its atoms

    @classmethod
    def of(cls, atoms: Sequence[Relation], k: int, output: Sequence[str] | None = None, dioid: Dioid = MAX_PLUS, bags=None) -> TopKQuery:
        every = tuple(dict.fromkeys(a for r in atoms for a in r.attrs))
        output = tuple(output) if output is not None else every
        if not atoms or (missing := [a for a in output if a not in every]):
            raise QueryError(f"no such attribute: {missing}" if atoms else "a query needs atoms")
        if k < 0:
            raise QueryError("k must not be negative")
        return cls(tuple(atoms), output, k, dioid, None if bags is None else tuple(map(tuple, bags)))
