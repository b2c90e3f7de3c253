"""What the ranked joins are compared with: full joins, pushed-down sorts, semi-joins, longest paths, ranked enumeration."""

from __future__ import annotations

import heapq
import itertools
from collections.abc import Iterator
from dataclasses import replace
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankjoin.functions.dioid import MAX_PLUS, Dioid
from rankjoin.operators.kit import threshold_topk
from rankjoin.plans import hypergraph
from rankjoin.relation import SCORE, QueryError, Relation, TopKQuery


def full_join(query: TopKQuery) -> DataFrame:
    """Every output tuple with its score: join all atoms, then the best score of tuples that fall together."""
    left, x, scores, attrs = list(enumerate(query.atoms)), None, [], set()
    while left:
        i = next((i for i, (_, r) in enumerate(left) if attrs & set(r.attrs)), 0)
        n, r = left.pop(i)
        df = r.df.withColumnRenamed(SCORE, f"_w{n}")
        shared = [a for a in r.attrs if a in attrs]
        x = df if x is None else x.join(df, shared) if shared else x.crossJoin(df)
        attrs |= set(r.attrs)
        scores.append(F.col(f"_w{n}"))
    x = x.select(*attrs, query.dioid.product(scores).alias("score"))
    if set(query.output) == attrs:
        return x.select(*query.output, "score")
    return x.groupBy(*query.output).agg(query.dioid.plus(F.col("score")).alias("score"))


def _order(query: TopKQuery) -> list:
    return [query.dioid.order(F.col("score")), *[F.col(a).asc_nulls_last() for a in query.output]]


def baseline_sort(query: TopKQuery, force_full_sort: bool = False) -> DataFrame:
    """Full join, sort, limit; Spark makes a heap of the last two unless a full sort is forced."""
    x = full_join(query).orderBy(*_order(query))
    if force_full_sort:
        x = x.withColumn("_n", F.monotonically_increasing_id()).orderBy("_n").drop("_n")
    return x.limit(query.k)


def baseline_select(query: TopKQuery) -> DataFrame:
    """Full join, then selection by the k-th score instead of a sort."""
    return threshold_topk(full_join(query), query.k, "score", query.dioid, query.output)


def baseline_pairwise(query: TopKQuery) -> DataFrame:
    """One relation at a time, every intermediate result written down."""
    parts = list(query.atoms)
    x, attrs = parts[0].df, list(parts[0].attrs)
    for r in parts[1:]:
        shared = [a for a in r.attrs if a in attrs]
        right = r.df.withColumnRenamed(SCORE, "_w2")
        x = x.join(right, shared) if shared else x.crossJoin(right)
        attrs += [a for a in r.attrs if a not in attrs]
        x = x.select(*attrs, query.dioid.times(F.col(SCORE), F.col("_w2")).alias(SCORE)).persist()
        x.count()
    x = x.withColumnRenamed(SCORE, "score")
    if set(query.output) != set(attrs):
        x = x.groupBy(*query.output).agg(query.dioid.plus(F.col("score")).alias("score"))
    return x.select(*query.output, "score").orderBy(*_order(query)).limit(query.k)


def baseline_semijoin(query: TopKQuery) -> DataFrame:
    """Dangling tuples go in two passes of semi-joins over the join tree, then full join, sort, limit."""
    tree = hypergraph.join_tree([r.attrs for r in query.atoms])
    if tree is None:
        raise QueryError("semi-join reduction needs an acyclic query")
    frames = list(query.atoms)

    def reduced(i: int, by: int) -> Relation:
        shared = [a for a in frames[i].attrs if a in frames[by].attrs]
        return replace(frames[i], df=frames[i].df.join(frames[by].df.select(*shared), shared, "left_semi")) if shared else frames[i]

    for i in tree.order[:-1]:
        frames[tree.parent[i]] = reduced(tree.parent[i], i)
    for i in reversed(tree.order[:-1]):
        frames[i] = reduced(i, tree.parent[i])
    return baseline_sort(replace(query, atoms=tuple(frames)))


def baseline_pushdown(query: TopKQuery, anchor: int = 0) -> DataFrame:
    """Sort pushed below joins where legal: if every tuple of atom ``anchor`` meets exactly one of each other relation, and the others'
    scores do not rank (all equal), its k best rows decide. Checked here; otherwise the sort stays on top.
    """
    base = query.atoms[anchor]
    others = [r for i, r in enumerate(query.atoms) if i != anchor]
    legal = all(r.df.select(F.count_distinct(SCORE)).first()[0] <= 1 for r in others)
    reached = list(base.attrs)
    for r in others:
        shared = [a for a in r.attrs if a in reached]
        legal = legal and bool(shared) and r.df.groupBy(*shared).count().filter("count > 1").isEmpty()
        reached += [a for a in r.attrs if a not in reached]
    if not legal or query.output[: len(base.attrs)] != base.attrs:
        return baseline_sort(query)
    kept = base.df
    for r in others:
        shared = [a for a in r.attrs if a in base.attrs]
        kept = kept.join(r.df.select(*shared), shared, "left_semi") if shared else kept
    cut = kept.orderBy(query.dioid.order(F.col(SCORE)), *[F.col(a).asc_nulls_last() for a in base.attrs]).limit(query.k)
    return baseline_sort(replace(query, atoms=tuple(replace(base, df=cut) if i == anchor else r for i, r in enumerate(query.atoms))))


def baseline_klongest(r: Relation, s: Relation, k: int, dioid: Dioid = MAX_PLUS) -> DataFrame:
    """The k longest paths of a two-layer graph: per key the k best of both sides, merged by a frontier heap, then the k best of all keys.

    Keeping k rows of a side in a key loses nothing; a key's frontier gives its k best pairs without making the others.
    """
    shared = [a for a in r.attrs if a in s.attrs]
    output = (*r.attrs, *[a for a in s.attrs if a not in r.attrs])
    types = {f.name: f.dataType.simpleString() for f in [*s.df.schema.fields, *r.df.schema.fields]}

    def best(x: Relation, tag: str) -> DataFrame:
        w = Window.partitionBy(*shared).orderBy(dioid.order(F.col(SCORE)), *[F.col(a).asc_nulls_last() for a in x.attrs])
        return x.df.withColumn("_n", F.row_number().over(w)).filter(F.col("_n") <= k).withColumn("_side", F.lit(tag))

    if dioid.width > 1 or dioid.name not in ("max_plus", "min_plus"):
        raise QueryError("longest paths add up single numbers")
    sign = 1 if dioid.ascending else -1

    def merge(key, left, right):
        a, b = ([dict(zip(t.column_names, row, strict=True)) for row in zip(*[c.to_pylist() for c in t.columns], strict=True)] for t in (left, right))
        a.sort(key=lambda t: t["_n"]), b.sort(key=lambda t: t["_n"])
        out = []
        if a and b:
            heap, seen = [(sign * (a[0][SCORE] + b[0][SCORE]), 0, 0)], {(0, 0)}
            last = None
            while heap and (len(out) < k or heap[0][0] == last):
                last, i, j = heapq.heappop(heap)
                out.append({**b[j], **a[i], "score": a[i][SCORE] + b[j][SCORE]})
                for n in ((i + 1, j), (i, j + 1)):
                    if n[0] < len(a) and n[1] < len(b) and n not in seen:
                        seen.add(n)
                        heapq.heappush(heap, (sign * (a[n[0]][SCORE] + b[n[1]][SCORE]), *n))
        cols = [*output, "score"]
        kinds = {f.name: f.type for t in (right, left) for f in t.schema} | {"score": left.schema.field(SCORE).type}
        return pa.table({c: pa.array([o[c] for o in out], kinds[c]) for c in cols})

    schema = ", ".join([*[f"`{a}` {types[a]}" for a in output], f"score {types[SCORE]}"])
    x = best(r, "l").groupBy(*shared).cogroup(best(s, "r").groupBy(*shared)).applyInArrow(merge, schema)
    return x.orderBy(dioid.order(F.col("score")), *[F.col(a).asc_nulls_last() for a in output]).limit(k)


#: relations of at most so many rows together are fetched at once
PRELOAD_ROWS = 1_000_000


class RankedEnumeration:
    """Results of an acyclic full query one after the other, best first, without a k.

    As nothing may be dropped, each relation is sorted as a whole by key and by its best completion; the rows of a key are fetched
    when the enumeration first needs them. ``next`` is a lazy best-first search on the driver over the sorted relations.
    """

    def __init__(self, query: TopKQuery):
        from rankjoin.operators.acyclic import completion_message
        from rankjoin.operators.frames import BOUND, Frame, attach

        if query.dioid.width > 1 or query.dioid.name not in ("max_plus", "min_plus"):
            raise QueryError("ranked enumeration adds up single numbers")
        self.query, self.sign = query, 1 if query.dioid.ascending else -1
        self.tree = hypergraph.join_tree([r.attrs for r in query.atoms])
        if self.tree is None or set(query.output) != {a for r in query.atoms for a in r.attrs}:
            raise QueryError("ranked enumeration needs an acyclic full query")
        frames = [Frame.of(r) for r in query.atoms]
        memo: dict[int, DataFrame] = {}
        self.order = list(reversed(self.tree.order))
        self.shared = {i: [a for a in query.atoms[i].attrs if self.tree.parent[i] is not None and a in query.atoms[self.tree.parent[i]].attrs] for i in self.order}
        self.sorted: dict[int, DataFrame] = {}
        for i in self.order:
            f = frames[i]
            for c in self.tree.children(i):
                f = attach(f, completion_message(frames, self.tree, c, query.dioid, query.output, memo), self.shared[c], query.dioid)
            best = f.df.select(*f.own, SCORE, F.col(BOUND).alias("_best"))
            self.sorted[i] = best.repartition(*self.shared[i]).sortWithinPartitions(*self.shared[i], query.dioid.order(F.col("_best"))).persist() if self.shared[i] else best.orderBy(query.dioid.order(F.col("_best"))).persist()
        self.lists: dict[tuple, Iterator] = {}

    def _rows(self, i: int, key: tuple) -> list:
        """All rows of a key, best first: (cost, row)."""
        if (i, key) not in self.lists:
            x = self.sorted[i]
            for a, v in zip(self.shared[i], key, strict=True):
                x = x.filter(F.col(a) == F.lit(v))
            rows = [(self.sign * r["_best"], tuple(r[a] for a in self.query.atoms[i].attrs), r[SCORE]) for r in x.collect()]
            self.lists[i, key] = sorted(rows)
        return self.lists[i, key]

    def preload(self) -> None:
        """Fetch every relation at once; for small inputs."""
        for i in self.order:
            groups: dict[tuple, list] = {}
            for r in self.sorted[i].collect():
                groups.setdefault(tuple(r[a] for a in self.shared[i]), []).append((self.sign * r["_best"], tuple(r[a] for a in self.query.atoms[i].attrs), r[SCORE]))
            for key, rows in groups.items():
                self.lists[i, key] = sorted(rows)
            self._known = True

    def __iter__(self) -> Iterator[tuple]:
        """(output values..., score), best first, ties by output."""
        atoms, order = self.query.atoms, self.order
        where = {a: next(d for d, i in enumerate(order) if a in atoms[i].attrs) for a in self.query.output}

        def rows(depth: int, picked: tuple) -> list:
            i = order[depth]
            key = tuple(picked[where[a]][1][atoms[order[where[a]]].attrs.index(a)] for a in self.shared[i])
            return self.lists.get((i, key), []) if getattr(self, "_known", False) else self._rows(i, key)

        tick = itertools.count()
        first = rows(0, ())
        heap = [(first[0][0], next(tick), (), 0)] if first else []
        held: list[tuple] = []
        while heap or held:
            cost = heap[0][0] if heap else None
            if held and (cost is None or held[0][0] < cost):
                yield (*held[0][1], self.sign * held[0][0])
                heapq.heappop(held)
                continue
            cost, _, picked, n = heapq.heappop(heap)
            depth = len(picked)
            options = rows(depth, picked)
            if n + 1 < len(options):
                heapq.heappush(heap, (cost - options[n][0] + options[n + 1][0], next(tick), picked, n + 1))
            now = (*picked, options[n])
            if len(now) == len(order):
                values = tuple(now[where[a]][1][atoms[order[where[a]]].attrs.index(a)] for a in self.query.output)
                heapq.heappush(held, (cost, values))
            else:
                heapq.heappush(heap, (cost, next(tick), now, 0))


def baseline_ranked_enum(query: TopKQuery) -> DataFrame:
    """The first k results of the enumeration as a table of at most k rows."""
    e = RankedEnumeration(query)
    if sum(r.df.count() for r in query.atoms) <= PRELOAD_ROWS:
        e.preload()  # else a key's rows are fetched when the enumeration first needs them
    rows = list(itertools.islice(iter(e), query.k))
    x = reduce(lambda acc, r: acc.join(r.df.drop(SCORE).limit(0), [a for a in r.attrs if a in acc.columns]) if any(a in acc.columns for a in r.attrs) else acc.crossJoin(r.df.drop(SCORE).limit(0)), query.atoms[1:], query.atoms[0].df.limit(0))
    schema = x.select(*query.output, F.col(SCORE).alias("score")).schema
    return query.atoms[0].df.sparkSession.createDataFrame(rows, schema)
