"""Queries by name, and independent DuckDB SQL for each that SQL can express: full join, order by, limit."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankjoin import streaming
from rankjoin import workloads as w
from rankjoin.functions import dioid as d
from rankjoin.functions import measures
from rankjoin.operators import baselines, compose, kit
from rankjoin.operators.acyclic import topk_acyclic
from rankjoin.operators.bags import four_cycle_parts, topk_cq, topk_parts
from rankjoin.operators.binary import oneshot_topk, tiered_topk
from rankjoin.plans import sqlfront, sqlgen
from rankjoin.relation import SCORE, Relation, TopKQuery
from rankjoin.secure import topk as secure
from rankjoin.sources import load

K = 100
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

G_STEP = """g_step AS (
  SELECT event_type, user_id AS src, lead(user_id) OVER (PARTITION BY event_type, CAST(ts AS DATE) ORDER BY ts, event_id) AS dst,
    CAST(round(value * 100) AS BIGINT) AS w FROM events)"""
G_BUY = f"WITH {G_STEP}, g AS (SELECT src, dst, max(w) AS w FROM g_step WHERE event_type = 'purchase' AND dst IS NOT NULL GROUP BY 1, 2)"
G_SUCC = f"WITH {G_STEP}, g AS (SELECT src, dst, max(w) AS w FROM g_step WHERE dst IS NOT NULL GROUP BY 1, 2)"
G_TRADE = """WITH g AS (
  SELECT CAST(s_nationkey AS BIGINT) AS src, CAST(c_nationkey AS BIGINT) AS dst, max(CAST(round(l_extendedprice * 100) AS BIGINT)) AS w
  FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2)"""
LO = "lo AS (SELECT l_orderkey AS o, l_partkey AS part, max(CAST(round(l_extendedprice * 100) AS BIGINT)) AS w FROM lineitem GROUP BY 1, 2)"
LS = "ls AS (SELECT l_suppkey AS s, l_partkey AS part, max(CAST(round(l_extendedprice * 100) AS BIGINT)) AS w FROM lineitem GROUP BY 1, 2)"


def _edges(edges: list[str], k: int = K, order: str = "DESC", score: str | None = None, head: str = G_BUY) -> str:
    """Full join of one graph under renamings, best k."""
    where, first = [], {}
    for i, e in enumerate(edges):
        for col, v in zip(("src", "dst"), e, strict=True):
            if v in first:
                where.append(f"{first[v]} = t{i}.{col}")
            else:
                first[v] = f"t{i}.{col}"
    names = sorted(first) if "x" not in first else ["x", *sorted(v for v in first if v != "x")]
    score = score or " + ".join(f"t{i}.w" for i in range(len(edges)))
    return f"""{head}
SELECT {", ".join(f"{first[v]} AS {v}" for v in names)}, {score} AS score FROM {", ".join(f"g t{i}" for i in range(len(edges)))}
WHERE {" AND ".join(where) or "TRUE"} ORDER BY score {order}, {", ".join(names)} LIMIT {k}"""


LINE2, LINE3, LINE4 = ["ab", "bc"], ["ab", "bc", "cd"], ["ab", "bc", "cd", "de"]
SQUARE = ["ab", "bc", "cd", "da"]
STAR, TREE = ["xa", "xb", "xc"], ["ab", "bc", "cd", "ce"]
GHD7 = ["AB", "BC", "CA", "CD", "DE", "EF", "FD"]


def _add(name: str, query: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


TRIAL_SQL = f"""WITH {LS}
SELECT s.s_suppkey AS s, CAST(s_nationkey AS BIGINT) AS nat, c.c_custkey AS c, ls.part AS part,
  CAST(round(s_acctbal * 100) AS BIGINT) + CAST(round(c_acctbal * 100) AS BIGINT) + ls.w AS score
FROM supplier s JOIN customer c ON s_nationkey = c_nationkey JOIN ls ON ls.s = s.s_suppkey ORDER BY score DESC, s, nat, c, part LIMIT 5"""
for _m in ("tiered", "oneshot"):
    _add(f"trial_{_m}", lambda s, f, m=_m: topk_acyclic(w.trial(s, f), m), TRIAL_SQL)
    _add(f"line2_{_m}", lambda s, f, m=_m: topk_acyclic(w.line(w.g_buy(s, f), 2, K), m), _edges(LINE2))
    _add(f"line3_{_m}", lambda s, f, m=_m: topk_acyclic(w.line(w.g_buy(s, f), 3, K), m), _edges(LINE3))
    _add(f"line4_{_m}", lambda s, f, m=_m: topk_acyclic(w.line(w.g_buy(s, f), 4, K), m), _edges(LINE4))
    _add(f"star_{_m}", lambda s, f, m=_m: topk_acyclic(w.star(w.g_buy(s, f), 3, K), m), _edges(STAR))
    _add(f"tree_{_m}", lambda s, f, m=_m: topk_acyclic(w.tree(w.g_buy(s, f), K), m), _edges(TREE))
    # of the graph over all event types, only the shapes whose full join is small have SQL
    _add(f"succ_line2_{_m}", lambda s, f, m=_m: topk_acyclic(w.line(w.g_succ(s, f), 2, K), m), _edges(LINE2, head=G_SUCC))
    _add(f"succ_line3_{_m}", lambda s, f, m=_m: topk_acyclic(w.line(w.g_succ(s, f), 3, K), m))
    _add(f"succ_line4_{_m}", lambda s, f, m=_m: topk_acyclic(w.line(w.g_succ(s, f), 4, K), m))
    _add(f"succ_star_{_m}", lambda s, f, m=_m: topk_acyclic(w.star(w.g_succ(s, f), 3, K), m))
    _add(f"succ_tree_{_m}", lambda s, f, m=_m: topk_acyclic(w.tree(w.g_succ(s, f), K), m))
    _add(f"succ_triangle_{_m}", lambda s, f, m=_m: topk_cq(w.triangle(w.g_succ(s, f), K), m), _edges(["ab", "bc", "ca"], head=G_SUCC))
    _add(f"ghd7_{_m}", lambda s, f, m=_m: topk_cq(w.two_triangles(w.g_trade(s, f), K), m), _edges(GHD7, head=G_TRADE))


def _binary(s: SparkSession, f: str) -> tuple[Relation, Relation]:
    g = w.g_buy(s, f)
    return g.atom("a", "b"), g.atom("b", "c")


_add("binary_tiered", lambda s, f: tiered_topk(*_binary(s, f), K), _edges(LINE2))
_add("binary_tiered_adaptive", lambda s, f: tiered_topk(*_binary(s, f), K, base=4, rounds="adaptive"), _edges(LINE2))
_add("binary_oneshot", lambda s, f: oneshot_topk(*_binary(s, f), K), _edges(LINE2))
_add("line2_oneshot_unpruned", lambda s, f: oneshot_topk(*_binary(s, f), K, prune_left=False), _edges(LINE2))
_add("line3_leafward", lambda s, f: topk_acyclic(w.line(w.g_buy(s, f), 3, K), "tiered", order="leafward"), _edges(LINE3))
_add("line3_base2", lambda s, f: topk_acyclic(w.line(w.g_buy(s, f), 3, K), "tiered", base=2), _edges(LINE3))
_add("line3_base1024", lambda s, f: topk_acyclic(w.line(w.g_buy(s, f), 3, K), "tiered", base=1024), _edges(LINE3))
_add("line2_min_plus", lambda s, f: topk_acyclic(w.line(w.g_buy(s, f), 2, K, d.MIN_PLUS), "tiered"), _edges(LINE2, order="ASC"))


def _line2_lexicographic(s: SparkSession, f: str) -> DataFrame:
    lex = d.lexicographic(2)
    g = w.g_buy(s, f).df.withColumn("_s", F.struct((F.col("_w") % 100).alias("s0"), F.col("_w").alias("s1")))
    r = Relation.from_df(g, ("src", "dst"), "_s", dedupe="trust")
    x = topk_acyclic(TopKQuery.of([r.atom("a", "b"), r.atom("b", "c")], K, ("a", "b", "c"), lex), "tiered")
    return x.select("a", "b", "c", F.col("score.s0").alias("s0"), F.col("score.s1").alias("s1"))


_add("line2_lexicographic", _line2_lexicographic, f"""{G_BUY}
SELECT p.src AS a, p.dst AS b, q.dst AS c, p.w % 100 + q.w % 100 AS s0, p.w + q.w AS s1 FROM g p JOIN g q ON p.dst = q.src ORDER BY s0 DESC, s1 DESC, a, b, c LIMIT {K}""")


def _ranks(df: DataFrame) -> DataFrame:
    from pyspark.sql import Window

    return df.select(F.row_number().over(Window.orderBy(F.col("score").desc())).cast("bigint").alias("rank"), "score")


_add("line2_max_min_scores", lambda s, f: _ranks(topk_acyclic(w.line(w.g_buy(s, f), 2, K, d.MAX_MIN), "tiered")), f"""{G_BUY}
SELECT row_number() OVER (ORDER BY score DESC) AS rank, score FROM (SELECT least(p.w, q.w) AS score FROM g p JOIN g q ON p.dst = q.src ORDER BY score DESC LIMIT {K})""")

_add("baseline_sort_line3", lambda s, f: baselines.baseline_sort(w.line(w.g_buy(s, f), 3, K)), _edges(LINE3))
_add("baseline_select_line3", lambda s, f: baselines.baseline_select(w.line(w.g_buy(s, f), 3, K)), _edges(LINE3))
_add("baseline_pairwise_line3", lambda s, f: baselines.baseline_pairwise(w.line(w.g_buy(s, f), 3, K)), _edges(LINE3))
_add("baseline_semijoin_line3", lambda s, f: baselines.baseline_semijoin(w.line(w.g_buy(s, f), 3, K)), _edges(LINE3))
_add("klongest_line2", lambda s, f: baselines.baseline_klongest(*_binary(s, f), K), _edges(LINE2))
_add("ranked_enum_line2", lambda s, f: baselines.baseline_ranked_enum(w.line(w.g_buy(s, f), 2, K)), _edges(LINE2))
_add("ranked_enum_line3", lambda s, f: baselines.baseline_ranked_enum(w.line(w.g_buy(s, f), 3, K)), _edges(LINE3))
_add("ranked_enum_line4", lambda s, f: baselines.baseline_ranked_enum(w.line(w.g_buy(s, f), 4, K)), _edges(LINE4))
_add("ranked_enum_star", lambda s, f: baselines.baseline_ranked_enum(w.star(w.g_buy(s, f), 3, K)), _edges(STAR))
_add("ranked_enum_tree", lambda s, f: baselines.baseline_ranked_enum(w.tree(w.g_buy(s, f), K)), _edges(TREE))


def _chain(s: SparkSession, f: str) -> TopKQuery:
    zero = F.lit(0).cast("bigint")
    o = load(s, f, "orders").select(F.col("o_orderkey").alias("o"), F.col("o_custkey").alias("c"), w.cents("o_totalprice").alias("w"))
    c = load(s, f, "customer").select(F.col("c_custkey").alias("c"), F.col("c_nationkey").cast("bigint").alias("n"), zero.alias("w"))
    n = load(s, f, "nation").select(F.col("n_nationkey").cast("bigint").alias("n"), F.col("n_regionkey").cast("bigint").alias("r"), zero.alias("w"))
    atoms = [Relation.from_df(x, a, "w", dedupe="trust") for x, a in ((o, ("o", "c")), (c, ("c", "n")), (n, ("n", "r")))]
    return TopKQuery.of(atoms, K, ("o", "c", "n", "r"))


_add("baseline_pushdown_chain", lambda s, f: baselines.baseline_pushdown(_chain(s, f)), f"""
SELECT o_orderkey AS o, c_custkey AS c, CAST(n_nationkey AS BIGINT) AS n, CAST(n_regionkey AS BIGINT) AS r, CAST(round(o_totalprice * 100) AS BIGINT) AS score
FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey ORDER BY score DESC, o, c, n, r LIMIT {K}""")

_add("connex_project", lambda s, f: topk_acyclic(w.connex(s, f, K), "tiered"), f"""WITH {LO}
SELECT c_custkey AS c, o_orderkey AS o, max(CAST(round(c_acctbal * 100) AS BIGINT) + CAST(round(o_totalprice * 100) AS BIGINT) + lo.w) AS score
FROM customer JOIN orders ON c_custkey = o_custkey JOIN lo ON lo.o = o_orderkey GROUP BY 1, 2 ORDER BY score DESC, c, o LIMIT {K}""")
_add("nonconnex_bag", lambda s, f: topk_cq(w.nonconnex(s, f, K), "oneshot"), f"""
SELECT o_custkey AS c, l_suppkey AS s, max(CAST(round(o_totalprice * 100) AS BIGINT) + CAST(round(l_extendedprice * 100) AS BIGINT)) AS score
FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1, 2 ORDER BY score DESC, c, s LIMIT {K}""")
for _e in ("heavy_light", "grid", "pairwise"):
    _add(f"triangle_{_e}", lambda s, f, e=_e: topk_cq(w.triangle(w.g_buy(s, f), K), "oneshot", engine=e), _edges(["ab", "bc", "ca"]))
for _m in ("tiered", "oneshot"):
    _add(f"square_{_m}", lambda s, f, m=_m: topk_parts(four_cycle_parts(w.square(w.g_buy(s, f), K)), m), _edges(SQUARE))
_add("square_grid", lambda s, f: topk_cq(TopKQuery.of(w.square(w.g_buy(s, f), K).atoms, K, tuple("abcd"), bags=((0, 1, 2, 3),)), "oneshot", engine="grid"), _edges(SQUARE))


def _union(s: SparkSession, f: str, every: bool) -> DataFrame:
    return compose.topk_union([w.line(w.g_buy(s, f, t), 2, K) for t in ("click", "purchase")], all=every, method="tiered")


_UNION = f"""WITH {G_STEP}, g AS (SELECT event_type AS t, src, dst, max(w) AS w FROM g_step WHERE event_type IN ('click', 'purchase') AND dst IS NOT NULL GROUP BY 1, 2, 3),
u AS (SELECT p.src AS a, p.dst AS b, q.dst AS c, p.w + q.w AS score FROM g p JOIN g q ON p.t = q.t AND p.dst = q.src)"""
_add("union_topk", lambda s, f: _union(s, f, False), f"{_UNION} SELECT a, b, c, max(score) AS score FROM u GROUP BY 1, 2, 3 ORDER BY score DESC, a, b, c LIMIT {K}")
_add("union_all_topk", lambda s, f: _union(s, f, True), f"{_UNION} SELECT a, b, c, score FROM u ORDER BY score DESC, a, b, c LIMIT {K}")


def _outer(s: SparkSession, f: str, kind: str) -> DataFrame:
    r = Relation.from_df(load(s, f, "orders").select(F.col("o_orderkey").alias("o"), w.cents("o_totalprice").alias("w")), ("o",), "w", dedupe="trust")
    return {"left": compose.topk_left_outer, "right": compose.topk_right_outer, "full": compose.topk_full_outer}[kind](r, w.lo(s, f), 2 * K, null_weight=30_000_000)


for _o in ("left", "right", "full"):
    _add(f"{_o}_outer_topk", lambda s, f, o=_o: _outer(s, f, o), f"""WITH {LO}, r AS (SELECT o_orderkey AS o, CAST(round(o_totalprice * 100) AS BIGINT) AS w FROM orders)
SELECT coalesce(r.o, lo.o) AS o, lo.part AS part, coalesce(r.w, 30000000) + coalesce(lo.w, 30000000) AS score
FROM r {_o.upper()} JOIN lo ON r.o = lo.o ORDER BY score DESC, o NULLS LAST, part NULLS LAST LIMIT {2 * K}""")


def _balances(s: SparkSession, f: str) -> tuple[Relation, Relation]:
    a = load(s, f, "supplier").select(F.col("s_suppkey").alias("s"), F.col("s_nationkey").cast("bigint").alias("n"), w.cents("s_acctbal").alias("sb"), w.cents("s_acctbal").alias("w"))
    b = load(s, f, "customer").select(F.col("c_custkey").alias("c"), F.col("c_nationkey").cast("bigint").alias("n"), w.cents("c_acctbal").alias("cb"), w.cents("c_acctbal").alias("w"))
    return Relation.from_df(a, ("s", "n", "sb"), "w", dedupe="trust"), Relation.from_df(b, ("c", "n", "cb"), "w", dedupe="trust")


_THETA = f"""
SELECT s_suppkey AS s, CAST(s_nationkey AS BIGINT) AS n, CAST(round(s_acctbal * 100) AS BIGINT) AS sb, c_custkey AS c, CAST(round(c_acctbal * 100) AS BIGINT) AS cb,
  CAST(round(s_acctbal * 100) AS BIGINT) + CAST(round(c_acctbal * 100) AS BIGINT) AS score
FROM supplier JOIN customer ON s_nationkey = c_nationkey AND round(s_acctbal * 100) > round(c_acctbal * 100) ORDER BY score DESC, s, n, sb, c, cb LIMIT {K}"""
_add("theta_baseline", lambda s, f: compose.theta_topk(*_balances(s, f), F.col("sb") > F.col("cb"), K), _THETA)
_add("comparison_topk", lambda s, f: compose.comparison_topk(*_balances(s, f), "sb", "cb", K), _THETA)

_add("snowflake_topk", lambda s, f: topk_acyclic(w.snowflake(s, f, K), "tiered"), f"""WITH {LO}
SELECT CAST(r_regionkey AS BIGINT) AS r, CAST(n_nationkey AS BIGINT) AS n, c_custkey AS c, o_orderkey AS o, p_partkey AS part,
  CAST(round(c_acctbal * 100) AS BIGINT) + CAST(round(o_totalprice * 100) AS BIGINT) + lo.w + CAST(round(p_retailprice * 100) AS BIGINT) AS score
FROM region JOIN nation ON r_regionkey = n_regionkey JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey
JOIN lo ON lo.o = o_orderkey JOIN part ON p_partkey = lo.part ORDER BY score DESC, r, n, c, o, part LIMIT {K}""")
_add("copart_topk", lambda s, f: topk_acyclic(w.copart(s, f, K), "oneshot"), f"""WITH {LO}
SELECT a.o AS o1, a.part AS part, b.o AS o2, a.w + b.w AS score FROM lo a JOIN lo b ON a.part = b.part ORDER BY score DESC, o1, part, o2 LIMIT {K}""")
_add("doc_pairs", lambda s, f: topk_acyclic(w.doc_pairs(s, f, K), "tiered"), f"""
SELECT p.doc_id AS a, p.source AS source, q.doc_id AS b, p.n_chars + q.n_chars AS score FROM documents p JOIN documents q ON p.source = q.source
WHERE p.doc_id IN (SELECT doc_id FROM labels WHERE quality = 1) ORDER BY score DESC, a, source, b LIMIT {K}""")
_add("embed_pairs", lambda s, f: topk_acyclic(w.embed_pairs(s, f, K), "tiered"), f"""
WITH e AS (SELECT vec_id, CAST(label AS BIGINT) AS label, CAST(list_sum(list_transform(embedding, lambda x: CAST(round(CAST(x AS DOUBLE) * 1000000) AS BIGINT))) AS BIGINT) AS w FROM embeddings)
SELECT p.vec_id AS a, p.label AS label, q.vec_id AS b, p.w + q.w AS score FROM e p JOIN e q ON p.label = q.label ORDER BY score DESC, a, label, b LIMIT {K}""")
_add("conv_pairs", lambda s, f: topk_acyclic(w.conv_pairs(s, f, K), "tiered"), f"""
SELECT p.conv_id AS conv_id, p.turn AS u, q.turn AS v, length(p.text) + length(q.text) AS score FROM conversations p JOIN conversations q ON p.conv_id = q.conv_id
WHERE p.role = 'user' AND q.role = 'assistant' ORDER BY score DESC, conv_id, u, v LIMIT {K}""")
_add("web_cocitation", lambda s, f: topk_acyclic(w.web_cocitation(s, f, K), "oneshot"), f"""
WITH l AS (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS target FROM pages), g AS (SELECT page_id, target, count(*) AS w FROM l GROUP BY 1, 2)
SELECT a.page_id AS p, a.target AS target, b.page_id AS q, a.w + b.w AS score FROM g a JOIN g b ON a.target = b.target ORDER BY score DESC, p, target, q LIMIT {K}""")


def _lines(s: SparkSession, f: str) -> DataFrame:
    return load(s, f, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("part"), F.col("l_suppkey").alias("s"), w.cents("l_extendedprice").alias("score"))


_L = "WITH l AS (SELECT l_orderkey AS o, l_partkey AS part, l_suppkey AS s, CAST(round(l_extendedprice * 100) AS BIGINT) AS score FROM lineitem), d AS (SELECT o_orderkey AS o, CAST(round(o_totalprice * 100) AS BIGINT) AS t FROM orders)"
_T = ("o", "part", "s")


def _orders(s: SparkSession, f: str) -> DataFrame:
    return load(s, f, "orders").select(F.col("o_orderkey").alias("o"), w.cents("o_totalprice").alias("t"))


_add("op_select", lambda s, f: kit.select_(_lines(s, f), F.col("score") > 9_000_000), f"{_L} SELECT * FROM l WHERE score > 9000000")
_add("op_project", lambda s, f: kit.project(_lines(s, f), ("o", "part")), f"{_L} SELECT o, part FROM l")
_add("op_group_keys", lambda s, f: kit.group_keys(_lines(s, f), ("o",)), f"{_L} SELECT DISTINCT o FROM l")
_add("op_order", lambda s, f: kit.order_by_score(_lines(s, f), "score", ties=_T), f"{_L} SELECT * FROM l ORDER BY score DESC, o, part, s")
_add("op_limit", lambda s, f: kit.first_k(kit.order_by_score(_lines(s, f), "score", ties=_T), K), f"{_L} SELECT * FROM l ORDER BY score DESC, o, part, s LIMIT {K}")


def _op_join(s: SparkSession, f: str) -> DataFrame:
    r = Relation(_orders(s, f).withColumnRenamed("t", SCORE), ("o",), "orders")
    x = Relation(_lines(s, f).withColumnRenamed("score", SCORE), _T, "lines")
    return kit.join_times(r, x).df.withColumnRenamed(SCORE, "score")


_add("op_join", _op_join, f"{_L} SELECT o, part, s, t + score AS score FROM l JOIN d USING (o)")
_add("op_union", lambda s, f: kit.union_(_lines(s, f).select("o"), _orders(s, f).select("o")), f"{_L} SELECT o FROM l UNION SELECT o FROM d")
_add("op_semi", lambda s, f: kit.semi(_orders(s, f), _lines(s, f), ("o",)), f"{_L} SELECT * FROM d WHERE o IN (SELECT o FROM l)")
_add("op_anti", lambda s, f: kit.anti(_orders(s, f), _lines(s, f), ("o",)), f"{_L} SELECT * FROM d WHERE o NOT IN (SELECT o FROM l)")
_add("op_plus_by", lambda s, f: kit.plus_by(_lines(s, f), ("o",), "score"), f"{_L} SELECT o, max(score) AS score FROM l GROUP BY o")
for _i in ("heap", "tree", "threshold"):
    _add(f"op_topk_{_i}", lambda s, f, i=_i: kit.top_k(_lines(s, f), 1000, "score", ties=_T, impl=i), f"{_L} SELECT * FROM l ORDER BY score DESC, o, part, s LIMIT 1000")
_add("op_row_number", lambda s, f: kit.row_number_by(_lines(s, f), ("o",), "score", ties=("part", "s")), f"{_L} SELECT *, CAST(row_number() OVER (PARTITION BY o ORDER BY score DESC, part, s) AS INTEGER) AS pos FROM l")

_add("join_size_line4", lambda s, f: measures.join_size(w.line(w.g_buy(s, f), 4, K)), f"{G_BUY} SELECT count(*) AS n FROM g p JOIN g q ON p.dst = q.src JOIN g r ON q.dst = r.src JOIN g t ON r.dst = t.src")
_add("graph_size", lambda s, f: measures.graph_size(w.g_succ(s, f)), f"""WITH {G_STEP}, g AS (SELECT src, dst, max(w) AS w FROM g_step WHERE dst IS NOT NULL GROUP BY 1, 2)
SELECT (SELECT count(*) FROM g) AS edges, (SELECT count(*) FROM (SELECT src FROM g UNION SELECT dst FROM g)) AS vertices""")


def _tiers_sql(k: int, base: int, count: int) -> str:
    """Rows that go on to each tier, and rows of its join, written out tier by tier."""
    order = "ORDER BY score DESC, a, b, c"
    parts = [f"""{G_BUY}, best AS (SELECT dst AS b, max(w) AS m FROM g GROUP BY 1), who AS (SELECT g.dst AS b, min(g.src) AS a FROM g JOIN best ON g.dst = best.b AND g.w = m GROUP BY 1),
s AS (SELECT g.src AS b, g.dst AS c, g.w AS w FROM g JOIN best ON g.src = best.b JOIN who ON who.b = g.src ORDER BY m + g.w DESC, who.a, g.src, g.dst LIMIT {k}),
p AS (SELECT b, c, w, row_number() OVER (PARTITION BY b ORDER BY w DESC, c) AS pos FROM s),
j0 AS (SELECT g.src AS a, p.b AS b, p.c AS c, pos, g.w AS w1, g.w + p.w AS score FROM g JOIN p ON g.dst = p.b WHERE pos <= {base}), a0 AS (SELECT * FROM j0 {order} LIMIT {k})"""]
    for i in range(1, count):
        parts.append(f"c{i} AS (SELECT * FROM a{i - 1} WHERE pos = {base**i})")
        parts.append(f"j{i} AS (SELECT x.a, p.b, p.c, p.pos, x.w1, x.w1 + p.w AS score FROM c{i} x JOIN p ON x.b = p.b WHERE p.pos > {base**i} AND p.pos <= {base ** (i + 1)})")
        parts.append(f"a{i} AS (SELECT * FROM (SELECT * FROM a{i - 1} UNION ALL SELECT * FROM j{i}) {order} LIMIT {k})")
    rows = [f"SELECT CAST({i} AS INTEGER) AS tier, {f'(SELECT count(*) FROM c{i})' if i else 'CAST(NULL AS BIGINT)'} AS candidates, (SELECT count(*) FROM j{i}) AS joined" for i in range(count)]
    return ",\n".join(parts) + "\n" + " UNION ALL ".join(rows)


_add("tier_sizes_line2", lambda s, f: measures.tier_sizes(*_binary(s, f), 256, 4), _tiers_sql(256, 4, 4))
_add("line3_merged", lambda s, f: topk_acyclic(w.line(w.succ_merged(s, f, 50, "purchase"), 3, K, output=tuple("abcd") + ("e0", "e1", "e2")), "oneshot"), f"""{G_BUY},
e AS (SELECT src % 50 AS src, dst % 50 AS dst, w, CAST(row_number() OVER (PARTITION BY src % 50, dst % 50 ORDER BY w DESC) AS INTEGER) AS r FROM g)
SELECT p.src AS a, p.dst AS b, q.dst AS c, t.dst AS d, p.r AS e0, q.r AS e1, t.r AS e2, p.w + q.w + t.w AS score
FROM e p JOIN e q ON p.dst = q.src JOIN e t ON q.dst = t.src ORDER BY score DESC, a, b, c, d, e0, e1, e2 LIMIT {K}""")


def _sql_front(s: SparkSession, f: str) -> DataFrame:
    w.g_buy(s, f).df.withColumnRenamed(SCORE, "w").createOrReplaceTempView("rankjoin_g")
    text = f"""SELECT p.src AS a, p.dst AS b, q.dst AS c, r.dst AS d, p.w + q.w + r.w AS score FROM rankjoin_g p JOIN rankjoin_g q ON p.dst = q.src
    JOIN rankjoin_g r ON q.dst = r.src ORDER BY score DESC LIMIT {K}"""
    return topk_acyclic(sqlfront.parse_topk_sql(s, text), "oneshot")


def _sql_script(s: SparkSession, f: str, method: str) -> DataFrame:
    q = w.line(w.g_buy(s, f), 3, K)
    return sqlgen.run_script(s, q, sqlgen.to_sql_script(q, method))


_add("sql_front_line3", _sql_front, _edges(LINE3))
_add("sql_script_line3", lambda s, f: _sql_script(s, f, "oneshot"), _edges(LINE3))
_add("sql_script_line3_tiered", lambda s, f: _sql_script(s, f, "tiered"), _edges(LINE3))


_SECURE = {
    "line2": (lambda g: w.line(g, 2, 16), LINE2), "line3": (lambda g: w.line(g, 3, 16), LINE3), "line4": (lambda g: w.line(g, 4, 16), LINE4),
    "star": (lambda g: w.star(g, 3, 16), STAR), "tree": (lambda g: w.tree(g, 16), TREE),
}
for _n, (_shape, _e) in _SECURE.items():
    for _m in ("tiered", "oneshot"):
        _add(f"secure_{_n}_{_m}", lambda s, f, q=_shape, m=_m: secure.secure_query(q(w.g_trade(s, f)), m), _edges(_e, k=16, head=G_TRADE))
_add("secure_sort_line2", lambda s, f: secure.secure_query(w.line(w.g_trade(s, f), 2, 16), "sort"), _edges(LINE2, k=16, head=G_TRADE))
_add("secure_sort_true_size_line2", lambda s, f: secure.secure_query(w.line(w.g_trade(s, f), 2, 16), "sort_true_size"), _edges(LINE2, k=16, head=G_TRADE))


def _secure_connex(s: SparkSession, f: str, hidden: int) -> DataFrame:
    """Pairs a, b of a path whose further ``hidden`` edges only add their best score."""
    return secure.secure_connex(w.line(w.g_trade(s, f), 1 + hidden, 16).atoms, 16)


_add("secure_connex", lambda s, f: _secure_connex(s, f, 1), G_TRADE + " SELECT p.src AS a, p.dst AS b, max(p.w + q.w) AS score FROM g p JOIN g q ON p.dst = q.src GROUP BY 1, 2 ORDER BY score DESC, a, b LIMIT 16")
_add("secure_connex3", lambda s, f: _secure_connex(s, f, 2), G_TRADE + " SELECT p.src AS a, p.dst AS b, max(p.w + q.w + r.w) AS score FROM g p JOIN g q ON p.dst = q.src JOIN g r ON q.dst = r.src GROUP BY 1, 2 ORDER BY score DESC, a, b LIMIT 16")

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def _stream_path(f: str) -> str:
    return f"{f}/events.parque[t]"


_add("stream_topk_batch", lambda s, f: streaming.stream_topk(s, _stream_path(f), EVENTS, ("user_id", "event_id"), w.cents("value"), K), f"""
SELECT user_id, event_id, CAST(round(value * 100) AS BIGINT) AS score FROM events WHERE value IS NOT NULL ORDER BY score DESC, user_id, event_id LIMIT {K}""")
_add("stream_window_topk", lambda s, f: streaming.stream_window_topk(s, _stream_path(f), EVENTS.replace("timestamp_ntz", "timestamp"), "ts", "1 day", ("user_id",), w.cents("value"), 3, "rankjoin_window_topk").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "user_id", "score", F.col("pos").cast("bigint").alias("pos")), """
WITH b AS (SELECT strftime(CAST(ts AS DATE), '%Y-%m-%d') AS day, user_id, max(CAST(round(value * 100) AS BIGINT)) AS score FROM events GROUP BY 1, 2),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY day ORDER BY score DESC, user_id) AS BIGINT) AS pos FROM b) SELECT * FROM r WHERE pos <= 3""")
