"""Registered queries over whole tables against brute force: no nation, order or event type is left out."""

import itertools
import random
from datetime import datetime, timedelta

import pytest

from rankjoin.registry import QUERIES

NATIONS = (1, 4, 12, 17, 22, 24)


def best(weights, edges, output, k):
    """The k best matches of a pattern of edges in a graph, by trying all assignments."""
    found = []
    for values in itertools.product(sorted({v for e in weights for v in e}), repeat=len(output)):
        row = dict(zip(output, values, strict=True))
        hit = [weights.get((row[a], row[b])) for a, b in edges]
        if None not in hit:
            found.append((*values, sum(hit)))
    return sorted(found, key=lambda r: (-r[-1], r[:-1]))[:k]


def ordered(df):
    return sorted(map(tuple, df.collect()), key=lambda r: (-r[-1], *[(v is None, v or 0) for v in r[:-1]]))


@pytest.fixture(scope="module")
def sales(spark, tmp_path_factory):
    """Six nations, sales between the high ones dearest; odd orders dearest; lines without order and orders without line."""
    r, path = random.Random(5), str(tmp_path_factory.mktemp("sales"))
    nation_of = dict(enumerate(NATIONS, 1))
    orders = [(o, r.choice(list(nation_of)), "O", 1000.0 + o % 2 * 500 + r.randrange(90), None, "") for o in range(1, 61)]
    lines = [(o, r.randrange(9), r.choice(list(nation_of)), n) for o, *_ in orders[:50] for n in (1, 2)] + [(90, 1, 1, 1), (91, 2, 2, 1)]
    to = {o: nation_of[c] for o, c, *_ in orders}
    lines = [(o, p, s, n, 1.0, 10.0 * (nation_of[s] + to.get(o, 0)) + r.randrange(50)) for o, p, s, n in lines]
    tables = {
        "supplier": ([(k, n) for k, n in nation_of.items()], "s_suppkey bigint, s_nationkey int"),
        "customer": ([(k, n) for k, n in nation_of.items()], "c_custkey bigint, c_nationkey int"),
        "orders": (orders, "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string"),
        "lineitem": (lines, "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double"),
    }
    for name, (rows, schema) in tables.items():
        spark.createDataFrame(rows, schema).write.parquet(f"{path}/{name}.parquet")
    trade, lo = {}, {}
    for o, p, s, _, _, price in lines:
        cents = round(price * 100)
        lo[o, p] = max(cents, lo.get((o, p), 0))
        if o in to:
            edge = nation_of[s], to[o]
            trade[edge] = max(cents, trade.get(edge, 0))
    return path, trade, lo, {o: round(t * 100) for o, _, _, t, _, _ in orders}


def test_trade_of_all_nations(spark, sales):
    path, trade, _, _ = sales
    seven = best(trade, ["AB", "BC", "CA", "CD", "DE", "EF", "FD"], "ABCDEF", 100)
    assert max(v for r in seven for v in r[:-1]) > 10
    for method in ("tiered", "oneshot"):
        assert ordered(QUERIES[f"ghd7_{method}"](spark, path)) == seven
    two = best(trade, ["ab", "bc"], "abc", 16)
    for name in ("secure_line2_tiered", "secure_line2_oneshot", "secure_sort_line2", "secure_sort_true_size_line2"):
        assert ordered(QUERIES[name](spark, path)) == two
    first = {}
    for a, b, _, score in best(trade, ["ab", "bc"], "abc", 10**6):
        first.setdefault((a, b), score)
    assert ordered(QUERIES["secure_connex"](spark, path)) == sorted(((*e, s) for e, s in first.items()), key=lambda r: (-r[-1], r[:-1]))[:16]


@pytest.mark.parametrize("kind", ["right", "full"])
def test_outer_joins_of_all_orders(spark, sales, kind):
    path, _, lo, orders = sales
    null = 30_000_000
    want = [(o, p, orders.get(o, null) + w) for (o, p), w in lo.items()]
    if kind == "full":
        want += [(o, None, w + null) for o, w in orders.items() if o not in {x for x, _ in lo}]
    want = sorted(want, key=lambda r: (-r[-1], *[(v is None, v or 0) for v in r[:-1]]))[:200]
    got = ordered(QUERIES[f"{kind}_outer_topk"](spark, path))
    # the key of a line without order is in the answer as in SQL's coalesce
    assert got == want and any(r[0] % 2 for r in got) and {90, 91} <= {r[0] for r in got}


def test_graph_of_all_event_types(spark, tmp_path):
    r, day = random.Random(8), datetime(2024, 1, 1)
    kinds = ("click", "login", "purchase", "search", "view")
    events = [(i, day + timedelta(minutes=r.randrange(3 * 1440)), r.randrange(6), kind := r.choice(kinds), 1.0 + (kind != "purchase") * 100 + r.randrange(60)) for i in range(50)]
    spark.createDataFrame(events, "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double").write.parquet(f"{tmp_path}/events.parquet")
    graph, bought = {}, set()
    for _, group in itertools.groupby(sorted(events, key=lambda e: (e[3], e[1].date(), e[1], e[0])), key=lambda e: (e[3], e[1].date())):
        for a, b in itertools.pairwise(group):
            edge, cents = (a[2], b[2]), round(a[4] * 100)
            graph[edge] = max(cents, graph.get(edge, 0))
            if a[3] == "purchase":
                bought.add(edge)
    assert set(graph) > bought
    shapes = {"line2": (["ab", "bc"], "abc"), "line3": (["ab", "bc", "cd"], "abcd"), "line4": (["ab", "bc", "cd", "de"], "abcde"), "star": (["xa", "xb", "xc"], "xabc"), "tree": (["ab", "bc", "cd", "ce"], "abcde"), "triangle": (["ab", "bc", "ca"], "abc")}
    for name, (edges, output) in shapes.items():
        want = best(graph, edges, output, 100)
        for method in ("tiered", "oneshot"):
            assert ordered(QUERIES[f"succ_{name}_{method}"](spark, str(tmp_path))) == want, name
