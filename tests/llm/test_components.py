"""Connected components, and how many rows their joins make."""

import random

import pyspark.sql.classic.dataframe as classic
import pytest

from rankjoin.llm import components as cc


def brute(edges):
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in edges:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    return {x: find(x) for x in root}


def frame(spark, edges):
    return spark.createDataFrame(edges, "a long, b long")


def labels(df):
    rows = [(r.node, r.comp) for r in df.collect()]
    assert len(rows) == len({n for n, _ in rows})
    return dict(rows)


def near_group(n, k, seed=7):
    """Each of n nodes with k of its later ones."""
    r = random.Random(seed)
    return [(a, b) for a in range(n) for b in r.sample(range(a + 1, n), min(k, n - a - 1))]


@pytest.mark.parametrize("edges", [[], [(k, k + 1) for k in range(300)], [(k + 1, k) for k in range(0, 300, 2)], [(0, k) for k in range(1, 200)], near_group(60, 3), [(k, (k * 7919) % 401) for k in range(401) if k != (k * 7919) % 401]])
def test_components_are_the_least_nodes_reachable(spark, edges):
    assert labels(cc.components(frame(spark, edges))) == brute(edges)


def test_loops_and_nulls_are_no_edges(spark):
    assert labels(cc.components(frame(spark, [(1, 1), (None, 2), (3, None), (5, 4), (4, 5)]))) == {4: 4, 5: 4}


def test_further_edges_join_components(spark):
    r = random.Random(5)
    edges = [tuple(r.sample(range(300), 2)) for _ in range(240)]
    got = cc.components(frame(spark, edges[:100]))
    for lo, hi in ((100, 170), (170, 170), (170, 240)):
        got = cc.joined(got, frame(spark, edges[lo:hi]))
        assert labels(got) == brute(edges[:hi])


def test_joins_make_few_rows_an_edge(spark, monkeypatch):
    """Rows of all joins, counted join by join as their plans ask for them."""
    made, join = [], classic.DataFrame.join

    def counted(self, *args, **kw):
        out = join(self, *args, **kw)
        made.append(out.count())
        return out

    first, more = near_group(300, 30), near_group(300, 30, 8)
    one, two = frame(spark, first), frame(spark, more)
    monkeypatch.setattr(classic.DataFrame, "join", counted)
    got = cc.joined(cc.components(one), two)
    monkeypatch.undo()
    assert labels(got) == brute(first + more)
    assert sum(made) <= 3 * len(first + more)
