"""Cost measures: join sizes without joins, tier sizes, input sizes, times, plan metrics."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import mean

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankjoin.plans import hypergraph
from rankjoin.relation import QueryError, Relation, TopKQuery


def join_size(query: TopKQuery) -> DataFrame:
    """One row, n: the number of full join results, by sums of products along the join tree; nothing is joined in full."""
    tree = hypergraph.join_tree([r.attrs for r in query.atoms])
    if tree is None:
        raise QueryError("counting along a tree needs an acyclic query")
    wide = "decimal(38,0)"
    tables = [r.df.select(*r.attrs, F.lit(1).cast(wide).alias("_n")) for r in query.atoms]
    for i in tree.order[:-1]:
        p = tree.parent[i]
        shared = [a for a in query.atoms[i].attrs if a in query.atoms[p].attrs]
        below = tables[i].groupBy(*shared).agg(F.sum("_n").cast(wide).alias("_m"))
        x = tables[p].join(below, shared) if shared else tables[p].crossJoin(below)
        tables[p] = x.withColumn("_n", (F.col("_n") * F.col("_m")).cast(wide)).drop("_m")
    return tables[tree.root].agg(F.coalesce(F.sum("_n"), F.lit(0)).cast("bigint").alias("n"))


def graph_size(g: Relation) -> DataFrame:
    a, b = g.attrs[:2]
    vertices = g.df.select(F.explode(F.array(a, b)).alias("v")).agg(F.count_distinct("v").alias("vertices"))
    return g.df.agg(F.count(F.lit(1)).alias("edges")).crossJoin(F.broadcast(vertices))


def tier_sizes(r: Relation, s: Relation, k: int, base: int) -> DataFrame:
    """tier, candidates, joined: rows that went on to each tier and rows of its join."""
    from rankjoin.operators.binary import tiered_topk

    trace: list[dict] = []
    tiered_topk(r, s, k, base=base, trace=trace)
    rows = [(t["tier"], t["candidates"], t["joined"]) for t in trace]
    return r.df.sparkSession.createDataFrame(rows, "tier int, candidates bigint, joined bigint")


def measure(run: Callable[[], object], repeats: int = 10, limit_s: float = 8 * 3600) -> dict:
    """Mean seconds of ``repeats`` runs; 'timeout' once one run passes the limit, 'oom' if memory ends it."""
    times = []
    for _ in range(repeats):
        began = time.perf_counter()
        try:
            run()
        except Exception as e:
            if "OutOfMemory" in str(e) or isinstance(e, MemoryError):
                return {"outcome": "oom", "times": times}
            raise
        times.append(time.perf_counter() - began)
        if times[-1] > limit_s:
            return {"outcome": "timeout", "times": times}
    return {"outcome": "ok", "mean_s": mean(times), "times": times}


def breakdown(spark, text: str, method: str = "oneshot") -> dict[str, float]:
    """Seconds to parse a query text, to rewrite it, to read its inputs, to run the rewriting, and to run the text as it is."""
    from rankjoin.plans.sqlfront import parse_topk_sql
    from rankjoin.operators.acyclic import topk_acyclic
    from rankjoin.plans.sqlgen import to_sql_script

    out, began = {}, time.perf_counter()

    def lap(name: str) -> None:
        nonlocal began
        now = time.perf_counter()
        out[name], began = now - began, now

    query = parse_topk_sql(spark, text)
    lap("parse")
    to_sql_script(query, method)
    lap("rewrite")
    for r in query.atoms:
        r.df.write.format("noop").mode("overwrite").save()
    lap("io")
    topk_acyclic(query, method).toArrow()
    lap("execution")
    spark.sql(text).toArrow()
    lap("original")
    return out


def plan_metrics(df: DataFrame) -> dict[str, int]:
    """Exchanges, broadcasts, joins, sorts and Python nodes in the physical plan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {n: text.count(n) for n in ("Exchange hashpartitioning", "BroadcastExchange", "SortMergeJoin", "BroadcastHashJoin", "TakeOrderedAndProject", "Window", "ArrowEvalPython", "MapInArrow")}
