"""Relations and queries of the experiments on the given tables.

Scores are whole cents, so that sums do not depend on the order of addition.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankjoin.functions.dioid import MAX_PLUS, Dioid
from rankjoin.relation import Relation, TopKQuery
from rankjoin.sources import load


def cents(column: str) -> Column:
    return F.round(F.col(column) * 100).cast("bigint")


def _steps(spark: SparkSession, sf: str, event_type: str | None) -> DataFrame:
    e = load(spark, sf, "events").select("event_type", F.to_date("ts").alias("day"), "ts", "event_id", "user_id", cents("value").alias("w"))
    if event_type:
        e = e.filter(F.col("event_type") == event_type)
    w = Window.partitionBy("event_type", "day").orderBy("ts", "event_id")
    return e.select(F.col("user_id").alias("src"), F.lead("user_id").over(w).alias("dst"), "w").filter("dst is not null and w is not null")


def g_succ(spark: SparkSession, sf: str) -> Relation:
    """A user's event to the next user's, within type and day; the best value of an edge."""
    return Relation.from_df(_steps(spark, sf, None), ("src", "dst"), "w", name="g_succ")


def g_buy(spark: SparkSession, sf: str, event_type: str = "purchase") -> Relation:
    return Relation.from_df(_steps(spark, sf, event_type), ("src", "dst"), "w", name=f"g_{event_type}")


def succ_merged(spark: SparkSession, sf: str, m: int, event_type: str | None = None) -> Relation:
    """Vertices merged to m, all edges kept: average degree grows, size does not."""
    g = (g_buy(spark, sf, event_type) if event_type else g_succ(spark, sf)).df
    x = g.select(F.pmod("src", F.lit(m)).alias("src"), F.pmod("dst", F.lit(m)).alias("dst"), "_w")
    return Relation.from_df(x, ("src", "dst"), "_w", dedupe="row_id", name="e")


def g_trade(spark: SparkSession, sf: str) -> Relation:
    """Supplier's nation to customer's nation over sold lines; the best price."""
    line = load(spark, sf, "lineitem").select("l_orderkey", "l_suppkey", cents("l_extendedprice").alias("w"))
    s = load(spark, sf, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("bigint").alias("src"))
    o = load(spark, sf, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    c = load(spark, sf, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").cast("bigint").alias("dst"))
    x = line.join(s, "l_suppkey").join(o, "l_orderkey").join(c, "o_custkey")
    return Relation.from_df(x, ("src", "dst"), "w", name="g_trade")


def g_web(spark: SparkSession, sf: str) -> Relation:
    """A page to the paths that it links to; how often."""
    p = load(spark, sf, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), F.lit(1))).alias("target"))
    return Relation(p.groupBy("page_id", "target").agg(F.count(F.lit(1)).alias("_w")), ("page_id", "target"), "g_web")


def g_word(spark: SparkSession, sf: str) -> Relation:
    """A word to the next; how often."""
    d = load(spark, sf, "documents").select(F.filter(F.split(F.lower("text"), r"\s+"), lambda w: w != "").alias("w"))
    pairs = F.zip_with(F.slice("w", 1, F.size("w") - 1), F.slice("w", 2, F.size("w") - 1), lambda a, b: F.struct(a.alias("src"), b.alias("dst")))
    d = d.filter(F.size("w") > 1).select(F.explode(pairs).alias("p")).select("p.*")
    return Relation(d.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("_w")), ("src", "dst"), "g_word")


def lo(spark: SparkSession, sf: str) -> Relation:
    return Relation.from_df(load(spark, sf, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("part"), cents("l_extendedprice").alias("w")), ("o", "part"), "w", name="lo")


def ls(spark: SparkSession, sf: str) -> Relation:
    return Relation.from_df(load(spark, sf, "lineitem").select(F.col("l_suppkey").alias("s"), F.col("l_partkey").alias("part"), cents("l_extendedprice").alias("w")), ("s", "part"), "w", name="ls")


def line(g: Relation, length: int, k: int, dioid: Dioid = MAX_PLUS, output=None) -> TopKQuery:
    """Paths of ``length`` edges: a, b, c, ..."""
    names = "abcdefgh"
    return TopKQuery.of([_edge(g, names[i], names[i + 1], i) for i in range(length)], k, output or tuple(names[: length + 1]), dioid)


def _edge(g: Relation, a: str, b: str, n: int) -> Relation:
    return g.atom(a, b, *[f"e{n}" for _ in g.attrs[2:]])


def star(g: Relation, arity: int, k: int, dioid: Dioid = MAX_PLUS) -> TopKQuery:
    """Edges out of one vertex."""
    names = "abcdefgh"[:arity]
    return TopKQuery.of([_edge(g, "x", n, i) for i, n in enumerate(names)], k, ("x", *names), dioid)


def tree(g: Relation, k: int, dioid: Dioid = MAX_PLUS) -> TopKQuery:
    edges = ["ab", "bc", "cd", "ce"]
    return TopKQuery.of([_edge(g, *e, i) for i, e in enumerate(edges)], k, tuple("abcde"), dioid)


def triangle(g: Relation, k: int) -> TopKQuery:
    return TopKQuery.of([g.atom("a", "b"), g.atom("b", "c"), g.atom("c", "a")], k, tuple("abc"), bags=((0, 1, 2),))


def square(g: Relation, k: int) -> TopKQuery:
    """Cycles of four edges; ``bags.four_cycle_parts`` gives their decompositions."""
    return TopKQuery.of([g.atom("a", "b"), g.atom("b", "c"), g.atom("c", "d"), g.atom("d", "a")], k, tuple("abcd"), bags=((0, 1), (2, 3)))


def two_triangles(g: Relation, k: int) -> TopKQuery:
    """Two directed triangles joined by an edge: seven relations, three bags."""
    edges = ["AB", "BC", "CA", "CD", "DE", "EF", "FD"]
    return TopKQuery.of([g.atom(*e) for e in edges], k, tuple("ABCDEF"), bags=((0, 1, 2), (3,), (4, 5, 6)))


def trial(spark: SparkSession, sf: str, k: int = 5) -> TopKQuery:
    """Hospitals and laboratories of one place, hospitals and companies: suppliers, customers, and the parts that suppliers sell."""
    s = load(spark, sf, "supplier").select(F.col("s_suppkey").alias("s"), F.col("s_nationkey").cast("bigint").alias("nat"), cents("s_acctbal").alias("w"))
    c = load(spark, sf, "customer").select(F.col("c_custkey").alias("c"), F.col("c_nationkey").cast("bigint").alias("nat"), cents("c_acctbal").alias("w"))
    return TopKQuery.of([Relation.from_df(s, ("s", "nat"), "w", dedupe="trust"), Relation.from_df(c, ("c", "nat"), "w", dedupe="trust"), ls(spark, sf)], k, ("s", "nat", "c", "part"))


def connex(spark: SparkSession, sf: str, k: int) -> TopKQuery:
    """Customers and orders of customer, orders, lineitem: the lines only add their best score."""
    c = load(spark, sf, "customer").select(F.col("c_custkey").alias("c"), cents("c_acctbal").alias("w"))
    o = load(spark, sf, "orders").select(F.col("o_custkey").alias("c"), F.col("o_orderkey").alias("o"), cents("o_totalprice").alias("w"))
    return TopKQuery.of([Relation.from_df(c, ("c",), "w", dedupe="trust"), Relation.from_df(o, ("c", "o"), "w", dedupe="trust"), lo(spark, sf)], k, ("c", "o"))


def nonconnex(spark: SparkSession, sf: str, k: int, bags=((0, 1),)) -> TopKQuery:
    """Customers and suppliers that share an order: not free-connex, so both relations go in one bag."""
    o = load(spark, sf, "orders").select(F.col("o_orderkey").alias("o"), F.col("o_custkey").alias("c"), cents("o_totalprice").alias("w"))
    line_ = load(spark, sf, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_suppkey").alias("s"), cents("l_extendedprice").alias("w"))
    return TopKQuery.of([Relation.from_df(o, ("o", "c"), "w", dedupe="trust"), Relation.from_df(line_, ("o", "s"), "w")], k, ("c", "s"), bags=bags)


def snowflake(spark: SparkSession, sf: str, k: int) -> TopKQuery:
    """Region, nation, customer, orders, lines, part along their keys; balances, totals and prices add up."""
    r = load(spark, sf, "region").select(F.col("r_regionkey").cast("bigint").alias("r"), F.lit(0).cast("bigint").alias("w"))
    n = load(spark, sf, "nation").select(F.col("n_nationkey").cast("bigint").alias("n"), F.col("n_regionkey").cast("bigint").alias("r"), F.lit(0).cast("bigint").alias("w"))
    c = load(spark, sf, "customer").select(F.col("c_custkey").alias("c"), F.col("c_nationkey").cast("bigint").alias("n"), cents("c_acctbal").alias("w"))
    o = load(spark, sf, "orders").select(F.col("o_custkey").alias("c"), F.col("o_orderkey").alias("o"), cents("o_totalprice").alias("w"))
    p = load(spark, sf, "part").select(F.col("p_partkey").alias("part"), cents("p_retailprice").alias("w"))
    atoms = [Relation.from_df(x, a, "w", dedupe="trust") for x, a in ((r, ("r",)), (n, ("n", "r")), (c, ("c", "n")), (o, ("c", "o")))]
    return TopKQuery.of([*atoms, lo(spark, sf), Relation.from_df(p, ("part",), "w", dedupe="trust")], k, ("r", "n", "c", "o", "part"))


def copart(spark: SparkSession, sf: str, k: int) -> TopKQuery:
    """Orders that hold one part."""
    x = lo(spark, sf)
    return TopKQuery.of([x.atom("o1", "part"), x.atom("o2", "part")], k, ("o1", "part", "o2"))


def doc_pairs(spark: SparkSession, sf: str, k: int) -> TopKQuery:
    """Longest good documents against longest documents of their source."""
    d = load(spark, sf, "documents").select("doc_id", "source", F.col("n_chars").cast("bigint").alias("w"))
    good = d.join(load(spark, sf, "labels").filter("quality = 1").select("doc_id"), "doc_id", "left_semi")
    a = Relation.from_df(good.select(F.col("doc_id").alias("a"), "source", "w"), ("a", "source"), "w")
    b = Relation.from_df(d.select(F.col("doc_id").alias("b"), "source", "w"), ("b", "source"), "w")
    return TopKQuery.of([a, b], k, ("a", "source", "b"))


def embed_pairs(spark: SparkSession, sf: str, k: int) -> TopKQuery:
    """Vectors of one label, by the sums of their components in millionths."""
    e = load(spark, sf, "embeddings").select("vec_id", F.col("label").cast("bigint").alias("label"), F.aggregate("embedding", F.lit(0).cast("bigint"), lambda a, x: a + F.round(x.cast("double") * 1_000_000).cast("bigint")).alias("w"))
    a = Relation.from_df(e, ("vec_id", "label"), "w")
    return TopKQuery.of([a.atom("a", "label"), a.atom("b", "label")], k, ("a", "label", "b"))


def conv_pairs(spark: SparkSession, sf: str, k: int) -> TopKQuery:
    """A user's and an assistant's turn of one conversation, by the lengths of their texts."""
    c = load(spark, sf, "conversations").select("conv_id", "turn", "role", F.length("text").cast("bigint").alias("w"))
    u = Relation.from_df(c.filter("role = 'user'").select("conv_id", F.col("turn").alias("u"), "w"), ("conv_id", "u"), "w")
    v = Relation.from_df(c.filter("role = 'assistant'").select("conv_id", F.col("turn").alias("v"), "w"), ("conv_id", "v"), "w")
    return TopKQuery.of([u, v], k, ("conv_id", "u", "v"))


def web_cocitation(spark: SparkSession, sf: str, k: int) -> TopKQuery:
    g = g_web(spark, sf)
    return TopKQuery.of([g.atom("p", "target"), g.atom("q", "target")], k, ("p", "target", "q"))
