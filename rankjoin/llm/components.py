"""Connected components by contraction: nodes merge with the neighbour that a hash puts first; everything stays in tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankjoin.llm.common import cut, discard


def _between(edges: DataFrame) -> DataFrame:
    """The edges (a, b) between different nodes, each once and in one direction; nulls left out."""
    return edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).filter(F.col("a") != F.col("b")).distinct()


def components(edges: DataFrame) -> DataFrame:
    """node, comp (least node reachable) for every node of ``edges`` (a, b) that has another neighbour; any orderable key, edges with a null left out.

    In a round each node goes to the first of itself and its neighbours, and to where that goes, in the order of a hash of the round;
    an edge then joins what its ends went to, and edges within one are dropped. So an edge is joined with its ends once a round and
    most are gone after the first; rounds grow with the logarithm of the number of nodes, whatever the order of the keys. A node with very
    many edges only gives many rows of one join key, which adaptive execution splits, and a partial minimum.
    """
    left = cut(_between(edges.filter("a is not null and b is not null")), "cc-edges")
    moves, labels = [], None
    while True:

        def place(c: str, k: int = len(moves)):
            return F.struct(F.xxhash64(F.lit(k), c).alias("h"), F.col(c).alias("to"))

        both = left.union(left.select("b", "a")).toDF("node", "other")
        first = both.groupBy("node").agg(F.min(place("other")).alias("m")).select("node", F.least(place("node"), "m")["to"].alias("to"))
        move = cut(first.join(first.select(F.col("node").alias("to"), F.col("to").alias("far")), "to").select("node", F.col("far").alias("to")), "cc-moves")
        moves.append(move)
        labels = move.withColumnRenamed("to", "comp") if labels is None else labels.join(move.toDF("comp", "to"), "comp", "left").select("node", F.coalesce("to", "comp").alias("comp"))
        after = cut(_between(left.join(move.toDF("a", "x"), "a").join(move.toDF("b", "y"), "b").select(F.col("x").alias("a"), F.col("y").alias("b"))), "cc-edges")
        discard(left)
        left = after
        if left.isEmpty():
            break
    least = labels.groupBy("comp").agg(F.min("node").alias("least"))
    out = cut(labels.join(least, "comp").select("node", F.col("least").alias("comp")), "cc-labels")
    for x in (left, *moves):
        discard(x)
    return out


def joined(labels: DataFrame, edges: DataFrame) -> DataFrame:
    """``labels`` (node, comp; as of ``components``, discarded) after further edges: only those between different components are worked on."""
    ends = {k: labels.select(F.col("node").alias(k), F.col("comp").alias(f"c{k}")) for k in "ab"}
    x = edges.select("a", "b").join(ends["a"], "a", "left").join(ends["b"], "b", "left")
    new = components(x.select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b")))
    old = labels.join(new.toDF("comp", "to"), "comp", "left").select("node", F.coalesce("to", "comp").alias("comp"))
    out = cut(old.unionByName(new.join(labels.select("node"), "node", "left_anti")), "cc-labels")
    discard(labels), discard(new)
    return out
