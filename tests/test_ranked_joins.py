"""Ranked joins against brute force: worked example, ties, edge cases, bounds, shapes, scripts, secure runs."""

import itertools
import random

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from rankjoin.functions import dioid as d
from rankjoin.functions import measures
from rankjoin.operators import baselines, compose, kit
from rankjoin.operators.acyclic import topk_acyclic
from rankjoin.operators.bags import bag_join, four_cycle_parts, topk_cq, topk_parts
from rankjoin.operators.binary import choose_method, oneshot_topk, statements, tiered_topk, tiers
from rankjoin.plans import hypergraph, sqlfront, sqlgen
from rankjoin.relation import QueryError, Relation, TopKQuery
from rankjoin.secure import shares
from rankjoin.secure.protocol import VALID, Servers, Table
from rankjoin.secure.topk import ideal_topk, secure_connex, secure_query, secure_topk
from rankjoin.streaming import TopKMaintainer

R1 = [("a1", "b1", 11), ("a3", "b2", 3), ("a4", "b3", 4), ("a5", "b3", 8), ("a6", "b4", 1), ("a7", "b5", 9)]
S1 = [("b2", "c1", 30), ("b2", "c2", 31), ("b2", "c3", 32), ("b2", "c4", 33), ("b3", "c5", 14), ("b3", "c6", 16), ("b4", "c7", 18), ("b1", "c8", 10)]


def rel(spark, rows, attrs, types="string", name="r"):
    kinds = types if isinstance(types, (list, tuple)) else [types] * len(attrs)
    df = spark.createDataFrame(list(rows), ", ".join([*[f"{a} {t}" for a, t in zip(attrs, kinds, strict=True)], "w bigint"]))
    return Relation.from_df(df, attrs, "w", dedupe="trust", name=name)


def brute(rows_by_atom, attrs_by_atom, output, k, ascending=False, times=lambda a, b: a + b):
    best = {}
    for pick in itertools.product(*rows_by_atom):
        row, ok = {}, True
        for t, attrs in zip(pick, attrs_by_atom, strict=True):
            for a, v in zip(attrs, t, strict=False):
                ok = ok and row.setdefault(a, v) == v
        if ok:
            s = pick[0][-1]
            for t in pick[1:]:
                s = times(s, t[-1])
            key = tuple(row[a] for a in output)
            best[key] = s if key not in best else (min if ascending else max)(best[key], s)
    return sorted(((*key, s) for key, s in best.items()), key=lambda r: (r[-1] if ascending else -r[-1], r[:-1]))[:k]


def rows(df):
    return [tuple(r) for r in df.collect()]


def test_worked_example(spark):
    r, s = rel(spark, R1, ("a", "b")), rel(spark, S1, ("b", "c"))
    want = [("a3", "b2", "c4", 36), ("a3", "b2", "c3", 35), ("a3", "b2", "c2", 34), ("a3", "b2", "c1", 33), ("a5", "b3", "c6", 24)]
    trace = []
    assert rows(tiered_topk(r, s, 5, base=2, ordered=True, trace=trace)) == want
    assert trace[0]["joined"] == 4 and trace[1] == {"tier": 1, "candidates": 1, "joined": 2} and trace[2]["joined"] == 0
    assert rows(oneshot_topk(r, s, 5, ordered=True)) == want == rows(oneshot_topk(r, s, 5, prune_left=False, ordered=True))
    assert rows(tiered_topk(r, s, 5, base=2, rounds="adaptive", ordered=True)) == want
    more = rel(spark, [*R1, ("a2", "b2", 2)], ("a", "b"))
    assert [x[-1] for x in rows(tiered_topk(more, s, 5, base=2, ordered=True))] == [36, 35, 35, 34, 34]


def test_ties_follow_the_output(spark):
    r, s = rel(spark, [("a1", "b2", 1), ("a2", "b1", 1)], ("a", "b")), rel(spark, [("b1", "c", 1), ("b2", "c", 1)], ("b", "c"))
    for run in (tiered_topk, oneshot_topk):
        assert rows(run(r, s, 1)) == [("a1", "b2", "c", 2)]


@pytest.mark.parametrize("seed", range(2))
def test_random_ties(spark, seed):
    g = random.Random(seed)
    a = list({(g.randrange(6), g.randrange(4)): None for _ in range(14)})
    b = list({(g.randrange(4), g.randrange(6)): None for _ in range(14)})
    c = list({(g.randrange(6), g.randrange(5)): None for _ in range(14)})
    data = [[(*t, g.randrange(3)) for t in x] for x in (a, b, c)]
    attrs = [("a", "b"), ("b", "c"), ("c", "d")]
    atoms = [rel(spark, x, n, "bigint") for x, n in zip(data, attrs, strict=True)]
    for k in (1, 7):
        want = brute(data, attrs, ("a", "b", "c", "d"), k)
        q = TopKQuery.of(atoms, k)
        assert rows(topk_acyclic(q, "tiered", base=2)) == want == rows(topk_acyclic(q, "oneshot")) == rows(topk_acyclic(q, "tiered", base=3, order="leafward"))
        assert sorted(rows(tiered_topk(*atoms[:2], k, base=2))) == sorted(brute(data[:2], attrs[:2], ("a", "b", "c"), k))


def test_edge_cases(spark):
    r, s = rel(spark, R1, ("a", "b")), rel(spark, S1, ("b", "c"))
    empty = Relation(r.df.limit(0), r.attrs)
    for run in (tiered_topk, oneshot_topk):
        assert rows(run(empty, s, 3)) == [] == rows(run(r, Relation(s.df.limit(0), s.attrs), 3))
        assert len(rows(run(r, s, 100))) == len(brute([R1, S1], [("a", "b"), ("b", "c")], "abc", 100))
        hot = rel(spark, [(i, 0, i) for i in range(30)], ("x", "k"), "bigint"), rel(spark, [(0, i, i * 100) for i in range(30)], ("k", "y"), "bigint")
        assert [x[-1] for x in rows(run(*hot, 30, ordered=True))] == sorted((i + 100 * j for i in range(30) for j in range(30)), reverse=True)[:30]
        cross = rel(spark, [(i, i) for i in range(5)], ("x",), "bigint"), rel(spark, [(i, 10 * i) for i in range(5)], ("y",), "bigint")
        assert [x[-1] for x in rows(run(*cross, 3, ordered=True))] == [44, 43, 42]
        two = rel(spark, [(1, 2, 5, 1), (1, 3, 6, 2)], ("p", "q", "x"), "bigint"), rel(spark, [(1, 2, 7, 10), (1, 3, 8, 1)], ("p", "q", "y"), "bigint")
        assert rows(run(*two, 1)) == [(1, 2, 5, 7, 11)]
    assert rows(topk_acyclic(TopKQuery.of([r, s], 0))) == []
    with pytest.raises(QueryError):
        tiered_topk(r, s, 3, base=1)
    bound = rel(spark, [("a", "b", 1)], ("a", "b")), rel(spark, [("b", "c", 10)], ("b", "c")), rel(spark, [("c", "d", 100), ("c", "e", 50)], ("c", "d"))
    assert [x[-1] for x in rows(topk_acyclic(TopKQuery.of(bound, 5), "tiered"))] == [111, 61]


def test_dioids(spark):
    data, attrs = [[(i % 3, i % 4, (i * 7) % 11 + 1) for i in range(12)], [(i % 4, i % 5, (i * 5) % 13 + 1) for i in range(20)]], [("a", "b"), ("b", "c")]
    atoms = [rel(spark, x, n, "bigint") for x, n in zip(data, attrs, strict=True)]
    for dd, times in ((d.MAX_PLUS, lambda a, b: a + b), (d.MIN_PLUS, lambda a, b: a + b), (d.MAX_TIMES, lambda a, b: a * b)):
        want = brute(data, attrs, "abc", 9, dd.ascending, times)
        assert rows(topk_acyclic(TopKQuery.of(atoms, 9, dioid=dd), "tiered", base=2)) == want
    for dd, times in ((d.MAX_MIN, min), (d.MIN_MAX, max)):
        want = brute(data, attrs, "abc", 9, dd.ascending, times)
        assert [x[-1] for x in rows(topk_acyclic(TopKQuery.of(atoms, 9, dioid=dd), "oneshot"))] == [x[-1] for x in want]
    assert d.check_dioid(spark, d.MAX_PLUS, [0, 1, 2.5]) == [] and d.check_dioid(spark, d.MAX_TIMES, [-1, 1, 2]) != []


def test_shapes():
    line, tree = ["ab", "bc", "cd"], ["ab", "bc", "cd", "ce"]
    triangle, seven = ["ab", "bc", "ca"], ["AB", "BC", "CA", "CD", "DE", "EF", "FD"]
    assert hypergraph.classify(line, "abcd") == hypergraph.classify(tree, "abcde") == "full"
    assert hypergraph.classify(triangle, "abc") == "cyclic" and hypergraph.cycle_of(triangle) == [0, 1, 2]
    assert hypergraph.classify(["ab", "bc"], "ac") == "acyclic" and hypergraph.classify(["c", "co", "op"], "co") == "free-connex"
    assert hypergraph.check_ghd(seven, [(0, 1, 2), (3,), (4, 5, 6)]) == [] and hypergraph.check_ghd(seven, [(0, 1, 2), (3,)]) != []
    assert hypergraph.fractional_width(triangle) == 1.5 and hypergraph.fractional_width(["abc"]) == 1.0 and hypergraph.fractional_width(line) == 2.0
    assert tiers(1024, 32) == 2 and tiers(1024, 2) == 10 and tiers(1, 2) == 1 and choose_method(100) == "oneshot" and choose_method(10, True) == "tiered"
    assert statements("oneshot", 10**6) == statements("oneshot", 10) and statements("tiered", 2**20, 2) - statements("tiered", 2**10, 2) == 20


def test_hidden_attributes(spark):
    c, o, li = [("c1", 5), ("c2", 1)], [("c1", "o1", 1), ("c1", "o2", 2), ("c2", "o3", 9)], [("o1", "p1", 4), ("o1", "p2", 8), ("o3", "p1", 1)]
    atoms = [rel(spark, c, ("c",)), rel(spark, o, ("c", "o")), rel(spark, li, ("o", "p"))]
    want = brute([c, o, li], [("c",), ("c", "o"), ("o", "p")], ("c", "o"), 9)
    assert rows(topk_acyclic(TopKQuery.of(atoms, 9, ("c", "o")), "tiered")) == want
    with pytest.raises(QueryError, match="free-connex"):
        topk_acyclic(TopKQuery.of(atoms[1:], 9, ("c", "p")))
    bagged = TopKQuery.of(atoms[1:], 9, ("c", "p"), bags=((0, 1),))
    assert rows(topk_cq(bagged, "oneshot")) == brute([o, li], [("c", "o"), ("o", "p")], ("c", "p"), 9)
    assert rows(topk_cq(TopKQuery.of(atoms[1:], 9, ("c", "p")), fallback="baseline")) == rows(topk_cq(bagged, "tiered"))


def test_bags_agree(spark):
    g = random.Random(4)
    edges = [(*e, g.randrange(50)) for e in {(g.randrange(12), g.randrange(12)) for _ in range(70)}]
    parts = [rel(spark, edges, n, "bigint") for n in (("a", "b"), ("b", "c"), ("c", "a"))]
    found = [sorted(tuple(r) for r in bag_join(parts, e).df.select("a", "b", "c", "_w").collect()) for e in ("pairwise", "heavy_light", "grid")]
    assert found[0] == found[1] == found[2] and found[0]
    with pytest.raises(QueryError, match="cyclic"):
        topk_acyclic(TopKQuery.of(parts, 3))


def test_baselines_agree(spark):
    g = random.Random(9)
    data = [[(*e, g.randrange(20)) for e in {(g.randrange(8), g.randrange(8)) for _ in range(40)}] for _ in range(3)]
    atoms = [rel(spark, x, n, "bigint") for x, n in zip(data, (("a", "b"), ("b", "c"), ("c", "d")), strict=True)]
    q, want = TopKQuery.of(atoms, 25), brute(data, [("a", "b"), ("b", "c"), ("c", "d")], "abcd", 25)
    for run in (baselines.baseline_sort, baselines.baseline_select, baselines.baseline_pairwise, baselines.baseline_semijoin, baselines.baseline_pushdown, baselines.baseline_ranked_enum):
        assert rows(run(q)) == want, run
    assert rows(baselines.baseline_sort(q, force_full_sort=True)) == want
    assert rows(baselines.baseline_klongest(*atoms[:2], 25)) == brute(data[:2], [("a", "b"), ("b", "c")], "abc", 25)
    e = baselines.RankedEnumeration(q)
    e.preload()
    assert list(itertools.islice(iter(e), 40)) == brute(data, [("a", "b"), ("b", "c"), ("c", "d")], "abcd", 40)
    assert measures.join_size(q).first().n == baselines.full_join(q).count()


def test_unions_and_outer_joins(spark):
    r, s = rel(spark, [("a1", "b1", 5), ("a2", "b9", 50)], ("a", "b")), rel(spark, [("b1", "c1", 1), ("b7", "c7", 3)], ("b", "c"))
    assert rows(compose.topk_left_outer(r, s, 2)) == [("a2", "b9", None, 50), ("a1", "b1", "c1", 6)]
    assert rows(compose.topk_right_outer(r, s, 5)) == [("a1", "b1", "c1", 6), (None, "b7", "c7", 3)]
    assert len(rows(compose.topk_full_outer(r, s, 9, method="tiered"))) == 3
    q1, q2 = TopKQuery.of([rel(spark, [("x", 1), ("y", 5)], ("a",))], 2), TopKQuery.of([rel(spark, [("x", 7)], ("a",))], 2)
    assert rows(compose.topk_union([q1, q2])) == [("x", 7), ("y", 5)] and len(rows(compose.topk_union([q1, q2], 9, all=True))) == 3
    a, b = rel(spark, [(i, 0, i % 7) for i in range(20)], ("p", "k"), "bigint"), rel(spark, [(0, i, i % 5) for i in range(20)], ("k", "q"), "bigint")
    with pytest.warns(UserWarning):
        want = rows(compose.theta_topk(a, b, F.col("p") > F.col("q"), 15))
    assert rows(compose.comparison_topk(a, b, "p", "q", 15)) == want


def test_top_k_forms(spark):
    g = random.Random(1)
    df = spark.createDataFrame([(i, g.randrange(40)) for i in range(500)], "a bigint, score bigint").repartition(7)
    want = sorted(((i, s) for i, s in map(tuple, df.collect())), key=lambda t: (-t[1], t[0]))[:60]
    for impl in ("heap", "tree", "threshold", "sort"):
        assert rows(kit.top_k(df, 60, "score", ties=("a",), impl=impl)) == want


def test_sql_in_and_out(spark):
    g = random.Random(3)
    edges = [(*e, g.randrange(30)) for e in {(g.randrange(9), g.randrange(9)) for _ in range(45)}]
    spark.createDataFrame(edges, "src bigint, dst bigint, w bigint").createOrReplaceTempView("test_edges")
    text = "SELECT p.src AS a, p.dst AS b, q.dst AS c, p.w + q.w AS score FROM test_edges p JOIN test_edges q ON p.dst = q.src WHERE q.w > 4 ORDER BY score DESC, a, b, c LIMIT 12"
    q = sqlfront.parse_topk_sql(spark, text)
    want = rows(spark.sql(text))
    assert rows(topk_acyclic(q, "tiered", base=2)) == want
    con = duckdb.connect()
    for i, r in enumerate(q.atoms):
        con.register(f"r{i}", r.df.toArrow())
    for method in ("oneshot", "tiered"):
        assert rows(sqlgen.run_script(spark, q, sqlgen.to_sql_script(q, method, 2))) == want
        script = sqlgen.to_sql_script(q, method, 2, dialect="duckdb")
        for statement in script[:-1]:
            con.execute(statement)
        assert con.execute(script[-1]).fetchall() == want
    grouped = sqlfront.parse_topk_sql(spark, "SELECT p.src AS a, max(p.w + q.w) AS score FROM test_edges p JOIN test_edges q ON p.dst = q.src GROUP BY p.src ORDER BY score DESC LIMIT 5")
    assert rows(topk_acyclic(grouped)) == brute([edges, edges], [("a", "b"), ("b", "c")], ("a",), 5)
    for bad in ("SELECT src FROM test_edges", "SELECT p.src AS a, p.w * q.w AS score FROM test_edges p JOIN test_edges q ON p.dst = q.src ORDER BY score DESC LIMIT 2", "SELECT p.src AS a, p.w AS score FROM test_edges p LEFT JOIN test_edges q ON p.dst = q.src ORDER BY score DESC LIMIT 2"):
        with pytest.raises(QueryError):
            sqlfront.parse_topk_sql(spark, bad)


def shared_words(servers, values):
    v = np.array(values, dtype=np.int64).view(np.uint64)
    masks = servers.random.integers(0, 1 << 64, (2, len(v)), np.uint64, endpoint=False)
    return np.stack((masks[0], masks[1], v ^ masks[0] ^ masks[1]))


def opened(words):
    return (words[0] ^ words[1] ^ words[2]).view(np.int64).tolist()


def test_shares_and_gates(spark):
    values = [(0, 0), (5, 7), (-3, 9), (2**40, -(2**40)), (123456, 123456)]
    s = shares.share(spark.createDataFrame(values, "x bigint, y bigint"), ("x", "y"), 3)
    assert sorted(rows(shares.reveal(s, ("x", "y")))) == sorted(values)
    assert shares.server_view(s, ("x",), 2).columns == ["x__s2", "x__s0"]
    one = s.select("x__s0").collect()
    assert len({r[0] for r in one}) == len(values)  # what one server holds of equal values differs
    do = Servers(5)
    x, y = (shared_words(do, [v[i] for v in values]) for i in (0, 1))
    assert opened(do.g_and(x, y)) == [a & b for a, b in values] and opened(do.g_or(x, y)) == [a | b for a, b in values]
    assert opened(do.g_add(x, y)) == [a + b for a, b in values] and opened(do.g_not(x)) == [~a for a, _ in values]
    assert opened(do.g_eq(x, y)) == [int(a == b) for a, b in values] and opened(do.g_lt(x, y)) == [int(a < b) for a, b in values]
    assert opened(do.g_mux(shared_words(do, [1, 0, 1, 0, 1]), x, y)) == [v[i % 2] for i, v in enumerate(values)]
    assert do.rounds > 0 and do.ands > 0 and do.opened(x).view(np.int64).tolist() == [a for a, _ in values]


def test_oblivious_operators():
    g, do = random.Random(8), Servers(2)

    def table(**columns):
        n = len(next(iter(columns.values())))
        return Table({c: shared_words(do, v) for c, v in {VALID: [1] * n, **columns}.items()})

    def real(t, *names):
        return [r[:-1] for r in zip(*[opened(t[n]) for n in (*names, VALID)], strict=True) if r[-1] & 1]

    key, w = [g.randrange(5) for _ in range(37)], g.sample(range(1000), 37)
    live = [int(g.random() < 0.8) for _ in range(37)]
    t = table(k=key, w=w, **{VALID: live})
    pairs = [(a, b) for a, b, c in zip(key, w, live, strict=True) if c]
    assert real(do.sort(t, [("k", False), ("w", True)]), "k", "w") == sorted(pairs, key=lambda p: (p[0], -p[1]))
    for k in (1, 3, 8, 50):
        assert real(do.topk(t, k, "w"), "k", "w") == sorted(pairs, key=lambda p: -p[1])[:k] and do.topk(t, k, "w").size == k
    best = {k: max(b for a, b in pairs if a == k) for k, _ in pairs}
    assert sorted(real(do.group(t, t["k"], "w"), "k", "w")) == sorted(best.items()) and do.group(t, t["k"], "w").size == 37
    assert sorted(real(do.row_number(t, t["k"], "w", "n"), "k", "w", "n")) == sorted((k, b, 1 + sum(a == k and c > b for a, c in pairs)) for k, b in pairs)
    pk = table(k=[0, 2, 3, 9], v=[10, 12, 13, 19], **{VALID: [1, 1, 0, 1]})
    got = do.pkfk(t, t["k"], pk, pk["k"], ["v"])
    assert real(got, "k", "w", "v") == [(a, b, 10 + a) for a, b in pairs if a in (0, 2)] and got.size == 37
    assert sorted(real(do.join(t, t["k"], pk, pk["k"], ["v"]), "k", "w", "v")) == sorted((a, b, 10 + a) for a, b in pairs if a in (0, 2))
    assert sorted(real(do.semi(t, t["k"], pk, pk["k"]), "k", "w")) == sorted(p for p in pairs if p[0] in (0, 2))
    assert sorted(real(do.shuffle(t), "k", "w")) == sorted(pairs) == sorted(real(do.open_size(t), "k", "w")) and do.open_size(t).size == len(pairs)
    head = shared_words(do, [1, 0, 0, 1, 0, 1])
    assert opened(do.carried(head, [shared_words(do, [7, 0, 0, 8, 0, 9])])[0]) == [7, 7, 7, 8, 8, 9]
    assert opened(do.carried(head, [shared_words(do, [1] * 6)], add=True)[0]) == [1, 2, 3, 1, 2, 1]


def test_secure_equals_ideal_and_hides_degrees(spark):
    def pair(keys):
        return [rel(spark, [(i, keys[i], i * 3 % 17) for i in range(12)], ("a", "b"), "bigint"), rel(spark, [(keys[i], i, i * 5 % 13) for i in range(12)], ("b", "c"), "bigint")]

    flat, skewed = pair(list(range(12))), pair([0] * 8 + [1, 2, 3, 11])
    seen = {}
    for name, relations in (("flat", flat), ("skewed", skewed)):
        log = shares.Transcript()
        want = sorted(rows(ideal_topk(TopKQuery.of(relations, 4))))
        assert sorted(rows(secure_topk(relations, 4, "tiered", 2, log))) == want
        seen[name] = log.steps
        if name == "skewed":
            for method in ("oneshot", "sort", "sort_true_size"):
                assert sorted(rows(secure_topk(relations, 4, method))) == want, method
            connex = sorted(rows(secure_connex(relations, 4)), key=lambda t: (-t[-1], t[:-1]))
            assert connex == brute([[tuple(x) for x in r.df.collect()] for r in relations], [("a", "b"), ("b", "c")], ("a", "b"), 4)
    assert seen["flat"] == seen["skewed"] and log.rounds > 0 and log.bytes > 0 and {s[0] for s in log.steps} >= {"share", "group", "pkfk_join", "topk", "row_number"}


def test_secure_trees(spark):
    g = random.Random(3)
    edges = [(*e, g.randrange(9)) for e in {(g.randrange(6), g.randrange(6)) for _ in range(16)}]
    for names, out in ((["ab", "bc", "cd", "ce"], "abcde"), (["xa", "xb", "xc"], "xabc"), (["ab", "bc", "cd"], "ab")):
        atoms = [rel(spark, edges, tuple(n), "bigint") for n in names]
        for method in ("tiered", "oneshot"):
            got = sorted(rows(secure_query(TopKQuery.of(atoms, 5, tuple(out)), method)), key=lambda t: (-t[-1], t[:-1]))
            assert got == brute([edges] * len(names), [tuple(n) for n in names], tuple(out), 5), (names, method)
    with pytest.raises(QueryError):
        secure_query(TopKQuery.of([rel(spark, [("s", 1)], ("a",))], 1))


def test_maintained_answer(spark):
    r, s = [(i, i % 3, i) for i in range(12)], [(i % 3, i, 10 * i) for i in range(12)]
    attrs, k = [("a", "b"), ("b", "c")], 6
    m = TopKMaintainer(k)
    for lo in (0, 4, 8):
        old = [rel(spark, r[:lo], attrs[0], "bigint"), rel(spark, s[:lo], attrs[1], "bigint")]
        new = [rel(spark, r[lo : lo + 4], attrs[0], "bigint"), rel(spark, s[lo : lo + 4], attrs[1], "bigint")]
        got = rows(m.add(*old, *new))
        assert got == brute([r[: lo + 4], s[: lo + 4]], attrs, "abc", k)


def test_relations(spark):
    df = spark.createDataFrame([(1, 2, 5), (1, 2, 7), (3, 3, 1)], "x bigint, y bigint, w bigint")
    assert sorted(rows(Relation.from_df(df, ("x", "y"), "w").df)) == [(1, 2, 7), (3, 3, 1)]
    assert Relation.from_df(df, ("x", "y"), "w", dedupe="row_id").df.count() == 3
    assert rows(Relation.from_df(df, ("x", "y"), "w").atom("z", "z").df) == [(3, 1)]
    with pytest.raises(QueryError):
        Relation.from_df(df, ("x", "y"), "w", dedupe="assert")
    with pytest.raises(QueryError):
        Relation.from_df(df.withColumnRenamed("x", "_x"), ("_x",), "w")


def test_streams_of_many_files(spark, tmp_path):
    from rankjoin import streaming

    schema, g = "user bigint, at timestamp, value bigint", random.Random(2)
    events = [(g.randrange(9), 1_700_000_000 + 600 * i, g.randrange(500)) for i in range(60)]
    whole = spark.createDataFrame(events, "user bigint, t bigint, value bigint").select("user", F.timestamp_seconds("t").alias("at"), "value")

    def add(lo, hi):
        whole.filter((F.col("value") >= lo) & (F.col("value") < hi)).repartition(3).write.mode("append").parquet(f"{tmp_path}/in")

    def want(rows_, k=7):
        return sorted(((u, v) for u, _, v in rows_), key=lambda r: (-r[1], r[0]))[:k]

    add(0, 300)
    first = streaming.stream_topk(spark, f"{tmp_path}/in", schema, ("user",), F.col("value"), 7, state=f"{tmp_path}/state")
    assert sorted(rows(first)) == sorted(want([e for e in events if e[2] < 300]))
    add(300, 500)  # the stream goes on from its log and its stored answer
    again = streaming.stream_topk(spark, f"{tmp_path}/in", schema, ("user",), F.col("value"), 7, state=f"{tmp_path}/state")
    assert sorted(rows(again)) == sorted(want(events)) == sorted(rows(streaming.stream_topk(spark, f"{tmp_path}/in", schema, ("user",), F.col("value"), 7)))
    hours = {}
    for u, t, v in events:
        hours[t // 3600, u] = max(v, hours.get((t // 3600, u), 0))
    got = streaming.window_best(whole, "at", "1 hour", ("user",), F.col("value"))
    assert sorted(rows(got.select(F.unix_timestamp("w.start").alias("h"), "user", "score"))) == sorted((h * 3600, u, v) for (h, u), v in hours.items())
    ends, best = {}, []
    for u, t, v in sorted(events, key=lambda e: e[1]):
        if u in ends and t < best[ends[u]][1] + 2900:
            best[ends[u]] = (u, t, max(v, best[ends[u]][2]))
        else:
            ends[u] = len(best)
            best.append((u, t, v))
    got = streaming.session_best(whole, "at", "2900 seconds", ("user",), F.col("value"))
    assert sorted(rows(got.select("user", "score"))) == sorted((u, v) for u, _, v in best)


def test_measures(spark):
    spark.createDataFrame([(i % 5, i % 7, i) for i in range(30)], "src bigint, dst bigint, w bigint").createOrReplaceTempView("measured_edges")
    text = "SELECT p.src AS a, p.dst AS b, q.dst AS c, p.w + q.w AS score FROM measured_edges p JOIN measured_edges q ON p.dst = q.src ORDER BY score DESC, a, b, c LIMIT 3"
    assert set(measures.breakdown(spark, text)) == {"parse", "rewrite", "io", "execution", "original"}
    got = measures.measure(lambda: None, 3)
    assert got["outcome"] == "ok" and len(got["times"]) == 3 and got["mean_s"] >= 0

    def fails():
        raise MemoryError

    assert measures.measure(fails)["outcome"] == "oom" and measures.measure(lambda: None, 2, -1.0)["outcome"] == "timeout"


def test_ranking_by_scores_and_by_slots(spark):
    g = random.Random(11)
    data = [[(*e, g.randrange(60)) for e in {(g.randrange(9), g.randrange(9)) for _ in range(45)}] for _ in range(4)]
    for names, out in ((["ab", "bc", "cd", "de"], "abcde"), (["ab", "bc", "cd", "ce"], "abcde"), (["xa", "xb", "xc"], "xabc"), (["ab", "cd"], "abcd")):
        attrs = [tuple(n) for n in names]
        atoms = [rel(spark, x, n, "bigint") for x, n in zip(data, attrs, strict=False)]
        want = brute(data[: len(names)], attrs, tuple(out), 12)
        q = TopKQuery.of(atoms, 12, tuple(out))
        assert rows(topk_acyclic(q, "oneshot")) == want == rows(topk_acyclic(q, "tiered", base=2)) == rows(topk_acyclic(q, "tiered", base=3, rounds="fixed")), names
    assert rows(topk_acyclic(q, "oneshot", by="slots")) == want
    same = [rel(spark, [(i, j, 5) for i in range(6) for j in range(6)], n, "bigint") for n in (("a", "b"), ("b", "c"))]
    flat = [[(i, j, 5) for i in range(6) for j in range(6)]] * 2
    assert rows(topk_acyclic(TopKQuery.of(same, 4), "oneshot")) == brute(flat, [("a", "b"), ("b", "c")], "abc", 4)  # all tie: slots take over


def test_statements_and_materialisation(spark, monkeypatch):
    from rankjoin.operators import scorefirst

    g, ran = random.Random(5), []
    edges = [(*e, g.randrange(10**6)) for e in {(g.randrange(9), g.randrange(9)) for _ in range(60)}]
    real = scorefirst.Contraction.run
    monkeypatch.setattr(scorefirst.Contraction, "run", lambda self, text, *a, **kw: (ran.append(text), real(self, text, *a, **kw))[1])
    for names, most in ((["ab", "bc"], 2), (["ab", "bc", "cd"], 2), (["xa", "xb", "xc"], 2), (["ab", "bc", "cd", "ce"], 2), (["ab", "bc", "cd", "de"], 3)):
        ran.clear()
        atoms = [rel(spark, edges, tuple(n), "bigint") for n in names]
        topk_acyclic(TopKQuery.of(atoms, 6), "oneshot").collect()
        assert len(ran) == most, names  # one for the root, one for each level
    pair = [rel(spark, edges, n, "bigint") for n in (("a", "b"), ("b", "c"))]
    want = brute([edges, edges], [("a", "b"), ("b", "c")], "abc", 6)
    assert all(rows(tiered_topk(*pair, 6, base=2, ordered=True, materialize=how)) == want for how in ("local", "none"))


def test_four_cycles(spark):
    g = random.Random(6)
    edges = [(*e, g.randrange(40)) for e in {(g.randrange(9), g.randrange(9) if g.random() < 0.6 else 0) for _ in range(50)}]
    attrs = [("a", "b"), ("b", "c"), ("c", "d"), ("d", "a")]
    q = TopKQuery.of([rel(spark, edges, n, "bigint") for n in attrs], 8, tuple("abcd"))
    want = brute([edges] * 4, attrs, tuple("abcd"), 8) if len(edges) < 30 else None
    got = rows(topk_parts(four_cycle_parts(q, threshold=3), "oneshot"))
    full = rows(baselines.baseline_sort(q))
    assert got == full and (want is None or got == want)
    assert rows(topk_cq(TopKQuery.of(q.atoms, 8, tuple("abcd"), bags=((0, 1, 2, 3),)), "oneshot")) == full
    with pytest.raises(QueryError):
        bag_join(q.atoms, "heavy_light")


def test_windows_of_a_stream_keep_their_best_keys_only(spark, tmp_path):
    from datetime import datetime

    from rankjoin import streaming

    events = [(datetime(2024, 1, 1 + i % 3, i % 24), i % 11 if i % 17 else None, (i * 37) % 50) for i in range(400)]
    schema = "at timestamp, user long, value long"
    spark.createDataFrame(events, schema).repartition(5).write.parquet(f"{tmp_path}/in")
    got = streaming.stream_window_topk(spark, f"{tmp_path}/in", schema, "at", "1 day", ("user",), F.col("value"), 3, "windows_of_a_test")
    best = {}
    for at, user, value in events:
        day = best.setdefault(at.day, {})
        day[user] = max(day.get(user, value), value)
    want = [(d, u, s, i + 1) for d, day in best.items() for i, (u, s) in enumerate(sorted(day.items(), key=lambda x: (-x[1], x[0] is None, x[0] or 0))[:3])]
    assert sorted(map(tuple, got.select(F.dayofmonth("start"), "user", "score", "pos").collect()), key=str) == sorted(want, key=str)
    assert not spark.catalog.tableExists("windows_of_a_test")
