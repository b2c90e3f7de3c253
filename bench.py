"""Headline queries on the tables in $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line.

Without arguments: each ranked join, its full join and the ranked enumeration, once warm and then the mean of ``--runs`` runs (2). ``--experiments``
adds the breakdown and the sweeps over k, base, degree, parallelism and materialisation, and the secure runs; ``--runs 10`` is
the protocol of the experiments. Full joins that would not end (hundreds of millions of rows and more) are left out.
"""

from __future__ import annotations

import argparse
import json
import os
import time
from collections.abc import Callable

from pyspark.sql import SparkSession

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
K = 1024


def session(cpus: str = CPUS) -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("rankjoin-bench").config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def timed(run: Callable, runs: int, warm: bool = True) -> float:
    """Mean seconds of ``runs`` runs after one that is not counted, unless that took more than ten seconds."""
    from rankjoin.functions.measures import measure

    if warm:
        first = measure(lambda: run().toArrow(), 1)["mean_s"]
        if first > 10:
            return round(first, 3)
    return round(measure(lambda: run().toArrow(), runs)["mean_s"], 3)


def main() -> None:
    from rankjoin import workloads as w
    from rankjoin.functions import measures
    from rankjoin.operators.acyclic import topk_acyclic
    from rankjoin.operators.baselines import baseline_ranked_enum, baseline_sort
    from rankjoin.operators.binary import tiered_topk
    from rankjoin.relation import Relation
    from rankjoin.secure.shares import Transcript
    from rankjoin.secure.topk import secure_query

    options = argparse.ArgumentParser()
    options.add_argument("--experiments", action="store_true")
    options.add_argument("--runs", type=int, default=2)
    asked = options.parse_args()
    runs, out, more = asked.runs, {}, {}
    spark = session()

    def loaded(g: Relation) -> Relation:
        x = g.df.persist()
        x.count()
        return Relation(x, g.attrs, g.name)

    shapes = {"line2": lambda g, k=K: w.line(g, 2, k), "line3": lambda g, k=K: w.line(g, 3, k), "line4": lambda g, k=K: w.line(g, 4, k), "star": lambda g, k=K: w.star(g, 3, k), "tree": lambda g, k=K: w.tree(g, k)}
    graphs = {"buy": loaded(w.g_buy(spark, SF)), "succ": loaded(w.g_succ(spark, SF))}
    ends = {"buy": set(shapes), "succ": {"line2"}}  # full joins that end in seconds
    for g, graph in graphs.items():
        for name, shape in shapes.items():
            for method in ("oneshot", "tiered"):
                out[f"{name}_{g}_{method}"] = timed(lambda: topk_acyclic(shape(graph), method), runs)
            if name in ends[g]:
                out[f"{name}_{g}_full_join"] = timed(lambda: baseline_sort(shape(graph)), runs)
                more[f"{name}_{g}_speedup"] = round(out[f"{name}_{g}_full_join"] / out[f"{name}_{g}_oneshot"], 2)
    out["line3_succ_full_join"] = timed(lambda: baseline_sort(shapes["line3"](graphs["succ"])), 1, warm=False)
    more["line3_succ_speedup"] = round(out["line3_succ_full_join"] / out["line3_succ_oneshot"], 2)
    for name in ("line2", "line3", "line4", "star", "tree"):
        out[f"{name}_buy_enumeration"] = timed(lambda: baseline_ranked_enum(shapes[name](graphs["buy"])), 1)
    if asked.experiments:
        buy, succ = graphs["buy"], graphs["succ"]
        succ.df.withColumnRenamed("_w", "w").createOrReplaceTempView("bench_g")
        text = f"SELECT p.src AS a, p.dst AS b, q.dst AS c, p.w + q.w AS score FROM bench_g p JOIN bench_g q ON p.dst = q.src ORDER BY score DESC, a, b, c LIMIT {K}"
        more["breakdown_line2_succ"] = {n: round(v, 3) for n, v in measures.breakdown(spark, text).items()}
        for i in range(0, 13, 2):
            for method in ("oneshot", "tiered"):
                more[f"k_{2**i}_{method}"] = timed(lambda: topk_acyclic(shapes["line3"](succ, 2**i), method), runs)
            more[f"k_{2**i}_full_join"] = timed(lambda: baseline_sort(shapes["line3"](buy, 2**i)), runs)
        for base in (2, 4, 8, 32, 256, 1024):
            more[f"base_{base}"] = timed(lambda: topk_acyclic(shapes["line4"](succ), "tiered", base=base), runs)
        for m in (1500, 500, 150, 50):
            g = loaded(w.succ_merged(spark, SF, m, "purchase"))
            q = w.line(g, 3, K, output=(*"abcd", "e0", "e1", "e2"))
            more[f"merged_{m}_oneshot"] = timed(lambda: topk_acyclic(q, "oneshot"), runs)
            more[f"merged_{m}_join_size"] = measures.join_size(q).first()["n"]
        a, b = succ.atom("a", "b"), succ.atom("b", "c")
        for how in ("local", "none"):
            more[f"materialize_{how}"] = timed(lambda: tiered_topk(a, b, K, base=4, materialize=how), runs)
        trade = loaded(w.g_trade(spark, SF))
        for name, shape in shapes.items():
            for method in ("tiered", "oneshot"):
                log = Transcript()
                began = time.perf_counter()
                secure_query(shape(trade, 16), method, 2, log).toArrow()
                more[f"secure_{name}_{method}"] = {"s": round(time.perf_counter() - began, 3), "rounds": log.rounds, "MB": round(log.bytes / 1e6, 1)}
        spark.stop()
        for p in ("1", "2", "4", "8"):
            spark = session(p)
            g = loaded(w.g_succ(spark, SF))
            small = loaded(w.g_buy(spark, SF))
            more[f"parallel_{p}_oneshot"] = timed(lambda: topk_acyclic(shapes["line4"](g), "oneshot"), runs)
            more[f"parallel_{p}_full_join"] = timed(lambda: baseline_sort(shapes["line4"](small)), runs)
            spark.stop()
    total = sum(v for n, v in out.items() if n.endswith(("oneshot", "tiered")))
    print(json.dumps({"metric": "ranked joins, total", "value": round(total, 3), "unit": "sec", "queries": out, "more": more, "sf": SF.rpartition("sf")[2]}))


if __name__ == "__main__":
    main()
