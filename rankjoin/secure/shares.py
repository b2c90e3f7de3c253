"""Replicated secret sharing of whole numbers: three strings whose exclusive-or is the value; server i holds strings i and i+1."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

@dataclass
class Transcript:
    """What an observer of the protocol sees: for each step its operator, padded rows, rounds, bytes and AND gates. An operator that is
    made of others includes their figures."""

    steps: list[tuple[str, int, int, int, int]] = field(default_factory=list)

    def log(self, operator: str, rows: int, rounds: int, words: int, ands: int = 0) -> None:
        self.steps.append((operator, rows, rounds, 8 * words, ands))

    @property
    def rounds(self) -> int:
        return sum(s[2] for s in self.steps)

    @property
    def bytes(self) -> int:
        return sum(s[3] for s in self.steps)


def share_of(name: str, i: int) -> str:
    return f"{name}__s{i}"


def share(df: DataFrame, columns: Sequence[str], seed: int) -> DataFrame:
    """Only share columns remain. The masks come from a keyed hash of seed, row and column."""
    x = df.withColumn("_row", F.monotonically_increasing_id())
    out = []
    for c in columns:
        masks = [F.xxhash64(F.lit(seed), F.lit(c), F.lit(i), F.col("_row")) for i in (0, 1)]
        out += [masks[0].alias(share_of(c, 0)), masks[1].alias(share_of(c, 1)), F.col(c).cast("bigint").bitwiseXOR(masks[0]).bitwiseXOR(masks[1]).alias(share_of(c, 2))]
    return x.select(*out)


def opened(name: str) -> Column:
    return F.col(share_of(name, 0)).bitwiseXOR(F.col(share_of(name, 1))).bitwiseXOR(F.col(share_of(name, 2)))


def reveal(df: DataFrame, columns: Sequence[str]) -> DataFrame:
    return df.select(*[opened(c).alias(c) for c in columns])


def server_view(df: DataFrame, columns: Sequence[str], server: int) -> DataFrame:
    """The share columns that one server holds."""
    return df.select(*[share_of(c, i % 3) for c in columns for i in (server, server + 1)])
