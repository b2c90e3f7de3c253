"""Contraction of a join tree by scores alone, one SQL statement for the root and one for each level below it.

Messages hold the best score of a key and nothing else, so they are hash aggregates. A cut to k therefore keeps the rows that tie with the
k-th one, up to as many again; the output attributes settle ties at the very end, when every row has them. If more rows tie, ``Ties`` is
raised and the caller ranks by scores and output attributes at every step instead (see ``frames``).

Every bound here is the score of some full result, and different rows of a relation belong to different results. So the
k-th bound of any cut is no better than the k-th score of the answer: what a cut drops, the answer does not need. For the same
reason all children of the contracted part can be cut by one and the same answer, so that a level of the tree takes one statement.
The answer so far has at most 2k + 1 rows; nothing else is broadcast by hint or leaves the executors.
"""

from __future__ import annotations

from collections.abc import Sequence
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark.sql import DataFrame

from rankjoin.operators.binary import POS, tiers
from rankjoin.plans import hypergraph
from rankjoin.relation import SCORE, TopKQuery

BOUND = "_b"
#: score algebras that SQL can write; others are ranked by slots
WRITTEN = ("max_plus", "min_plus", "max_times", "max_min", "min_max")


class Ties(Exception):
    """More rows tie with the k-th than a cut by score may keep."""


def _m(node: int) -> str:
    return f"_m{node}"


def _names(columns: Sequence[str]) -> str:
    return ", ".join(f"`{c}`" for c in columns)


def _join(on: Sequence[str], right: str) -> str:
    return f" JOIN {right} USING ({_names(on)})" if on else f" CROSS JOIN {right}"


class Held:
    """Rows of a cut, best first. They stay in the JVM of the driver, at most 2k + 1 of them; only single values are looked at."""

    def __init__(self, df: DataFrame, columns: Sequence[str]):
        self.like, self.columns, self.rows = df, list(columns), df._jdf.collectAsList()
        self.size = self.rows.size()

    def get(self, row: int, column: str):
        return self.rows.get(row).get(self.columns.index(column))

    def first(self, n: int) -> Held:
        if n < self.size:
            self.rows, self.size = self.rows.subList(0, n), n
        return self

    @property
    def df(self) -> DataFrame:
        """The rows as a local table, in one partition."""
        spark = self.like.sparkSession
        return DataFrame(spark._jsparkSession.createDataFrame(self.rows, self.like._jdf.schema()).coalesce(1), spark)


class Contraction:
    """One query on its way; ``own`` are the attributes of the answer so far."""

    def __init__(self, query: TopKQuery, tree: hypergraph.JoinTree):
        self.query, self.tree, self.d, self.k = query, tree, query.dioid, query.k
        self.room = 2 * query.k + 1
        self.own: tuple[str, ...] = query.atoms[tree.root].attrs
        self.spark = query.atoms[0].df.sparkSession
        self.best, self.worst, self.down = ("min", "max", "") if self.d.ascending else ("max", "min", " DESC")
        self.by_output = ", ".join(f"`{a}` ASC NULLS LAST" for a in query.output)

    def run(self, text: str, columns: Sequence[str], **tables: DataFrame) -> Held:
        """One statement over the relations, r0, r1, ..., and the tables given by name."""
        named = {f"r{i}": r.df for i, r in enumerate(self.query.atoms) if f"{{r{i}}}" in text}
        return Held(self.spark.sql(text, **named, **tables), columns)

    def shared(self, node: int) -> list[str]:
        parent = self.query.atoms[self.tree.parent[node]]
        return [a for a in self.query.atoms[node].attrs if a in parent.attrs]

    def times(self, names: Sequence[str]) -> str:
        return reduce(lambda a, b: self.d.sql_times.format(a, b), names)

    def message(self, node: int) -> str:
        """The best score that the subtree of ``node`` adds, for each value that it shares with its parent."""
        on, below = self.shared(node), [_m(c) for c in self.tree.children(node)]
        best = f"{self.best}({self.times([SCORE, *below])}) AS {_m(node)}"
        source = f"FROM {{r{node}}}{self.messages(node)}"
        if on:
            return f"(SELECT {_names(on)}, {best} {source} GROUP BY {_names(on)}) t{node}"
        return f"(SELECT {best} {source} HAVING count(1) > 0) t{node}"

    def messages(self, node: int) -> str:
        return "".join(_join(self.shared(c), self.message(c)) for c in self.tree.children(node))

    def cut(self, by: str, last: bool = False) -> str:
        """The best 2k + 1 by score; for the last, the k best by score and output."""
        return f"ORDER BY {by}{self.down}, {self.by_output} LIMIT {self.k}" if last else f"ORDER BY {by}{self.down} LIMIT {self.room}"

    def tied(self, got: Held, last: bool = False) -> Held:
        """The rows of a cut down to those that tie with the k-th."""
        if last or got.size <= self.k:
            return got
        kth, end = got.get(self.k - 1, BOUND), self.k
        while end < got.size and got.get(end, BOUND) == kth:
            end += 1
        if end == self.room:
            raise Ties
        return got.first(end)

    def limited(self, source: str, by: str, name: str) -> str:
        """A cut, in one partition, with the worst score of a full cut in every row: nothing better has been dropped."""
        return f"(SELECT *, CASE WHEN count(1) OVER (PARTITION BY 0) = {self.room} THEN {self.worst}({by}) OVER (PARTITION BY 0) END AS {name} FROM ({source}))"

    def check(self, answer: Held, limits: Sequence) -> None:
        """The k-th row must be better than all that cuts on the way may have dropped."""
        for limit in limits:
            if limit is not None:
                kth = answer.get(self.k - 1, BOUND) if answer.size >= self.k else None
                if kth is None or not (kth < limit if self.d.ascending else kth > limit):
                    raise Ties

    def root(self) -> Held:
        root = self.tree.root
        below, last = [_m(c) for c in self.tree.children(root)], len(self.query.atoms) == 1
        columns = [*self.own, SCORE, *below, BOUND]
        text = f"SELECT {_names(columns[:-1])}, {self.times([SCORE, *below])} AS {BOUND} FROM {{r{root}}}{self.messages(root)} {self.cut(BOUND, last)}"
        return self.tied(self.run(text, columns), last)

    def partners(self, node: int, level: Sequence[int]) -> str:
        """The best rows of ``node``, each ranked with the best row of the answer at its key; _ub is that score."""
        r, on, below = self.query.atoms[node], self.shared(node), [_m(c) for c in self.tree.children(node)]
        best = f"{self.best}({self.times([SCORE, *[_m(c) for c in level if c != node]])}) AS _t"
        keys = f"(SELECT {_names(on)}, {best} FROM {{answer}} GROUP BY {_names(on)}) t" if on else f"(SELECT {best} FROM {{answer}} HAVING count(1) > 0) t"
        row = f"(SELECT {_names(r.attrs)}, {SCORE} AS _w2 FROM {{r{node}}}) s"
        columns = f"{_names([*r.attrs, '_w2', *below])}, {self.times(['_t', '_w2', *below])} AS _ub"
        return f"SELECT /*+ BROADCAST(t) */ {columns} FROM {row}{_join(on, keys)}{self.messages(node)} {self.cut('_ub')}"

    def pairs(self, left: str, right: str, node: int, messages: Sequence[str], extra: Sequence[str]) -> str:
        """Answer rows with their partners; ``messages`` are still to come, ``extra`` columns are kept."""
        fresh = [a for a in self.query.atoms[node].attrs if a not in self.own]
        score = f"{self.times([SCORE, '_w2'])} AS {SCORE}" if SCORE not in extra else ""
        columns = ", ".join(filter(None, [_names([*self.own, *fresh]), score, _names(messages), f"{self.times([SCORE, '_w2', *messages])} AS {BOUND}", _names(extra)]))
        return f"SELECT /*+ BROADCAST(a) */ {columns} FROM {right} p{_join(self.shared(node), f'{left} a')}"

    def after(self, level: Sequence[int], i: int) -> list[str]:
        """Messages that the answer carries once the first i + 1 nodes of a level are in it."""
        return [*map(_m, level[i + 1 :]), *[_m(c) for n in level[: i + 1] for c in self.tree.children(n)]]

    def taken(self, node: int) -> None:
        self.own = (*self.own, *[a for a in self.query.atoms[node].attrs if a not in self.own])

    def oneshot(self, held: Held, level: Sequence[int], last: bool) -> Held:
        """All children of the answer at once: the best rows of each, joined in turn with at most 2k rows of the answer."""
        limits: list[str] = []
        left = f"(SELECT {_names([*self.own, SCORE, *map(_m, level)])} FROM {{answer}})"
        for i, node in enumerate(level):
            messages, end = self.after(level, i), i + 1 == len(level)
            carried = [*map(_m, level[i + 1 :]), *[_m(c) for n in level[:i] for c in self.tree.children(n)]]
            left = f"(SELECT {_names([*self.own, SCORE, *carried, *limits])} FROM {left})"
            limits.append(f"_lim{len(limits)}")
            partners = self.limited(self.partners(node, level), "_ub", limits[-1])
            pairs = f"{self.pairs(left, partners, node, messages, limits)} {self.cut(BOUND, last and end)}"
            self.taken(node)
            if not end:
                limits.append(f"_lim{len(limits)}")
                left = self.limited(pairs, BOUND, limits[-1])
        out = self.tied(self.run(pairs, [*self.own, SCORE, *messages, BOUND, *limits], answer=held.df), last)
        if out.size:
            self.check(out, [out.get(0, n) for n in limits])
        return out

    def tiered(self, held: Held, level: Sequence[int], base: int, rounds: str) -> Held:
        """Partners are ranked at each key; a row of the answer goes a tier deeper while its deepest partner so far stays in the answer."""
        answer = held.df

        def ranked(node: int) -> Held:
            key = _names(self.shared(node)) or "0"
            deep = f"(SELECT *, row_number() OVER (PARTITION BY {key} ORDER BY _ub{self.down}) AS {POS} FROM {self.limited(self.partners(node, level), '_ub', '_lim')})"
            columns = [*self.query.atoms[node].attrs, "_w2", *map(_m, self.tree.children(node)), "_lim", POS]
            return self.run(f"SELECT {_names(columns)}, max({POS}) OVER (PARTITION BY 0) AS _deep FROM {deep}", [*columns, "_deep"], answer=answer)

        with ThreadPoolExecutor(len(level)) as pool:
            every = list(pool.map(ranked, level))
        for i, (node, partners) in enumerate(zip(level, every, strict=True)):
            messages = self.after(level, i)
            carried = [*map(_m, level[i + 1 :]), *[_m(c) for n in level[:i] for c in self.tree.children(n)]]
            count = tiers(self.k, base, (partners.get(0, "_deep") if partners.size else 0) if rounds == "adaptive" else None)
            rows, found = partners.df, None
            left, source = f"(SELECT {_names([*self.own, SCORE, *carried])}, {SCORE} AS _w1 FROM {{left}})", held.df
            fresh = [a for a in self.query.atoms[node].attrs if a not in self.own]
            columns = [*self.own, *fresh, SCORE, *messages, BOUND, "_w1", POS]
            for t in range(count):
                lo, hi = (0, base) if t == 0 else (base**t, base ** (t + 1))
                text = self.pairs(left, f"(SELECT * FROM {{rows}} WHERE {POS} > {lo} AND {POS} <= {hi})", node, messages, ["_w1", POS])
                tables = {"rows": rows, "left": source}
                if found is not None:
                    text, tables = f"SELECT * FROM ({text}) UNION ALL SELECT {_names(columns)} FROM {{found}}", {**tables, "found": source}
                found = self.tied(self.run(f"{text} {self.cut(BOUND)}", columns, **tables))
                source = found.df
                left = f"(SELECT {_names([*self.own, *carried])}, _w1 AS {SCORE}, _w1 FROM {{left}} WHERE {POS} = {hi})"
                if rounds == "adaptive" and t + 1 < count and source.filter(f"{POS} = {hi}").isEmpty():
                    break
            if partners.size:
                self.check(found, [partners.get(0, "_lim")])
            self.taken(node)
            held = found
        return held


def best_root(edges: Sequence[Sequence[str]]) -> hypergraph.JoinTree:
    """A join tree of least height: each level costs a statement, and messages of deeper nodes are read more often."""

    def height(t: hypergraph.JoinTree) -> tuple[int, int]:
        depth = {t.root: 0}
        for i in reversed(t.order[:-1]):
            depth[i] = depth[t.parent[i]] + 1
        return max(depth.values()), sum(depth.values())

    return min((hypergraph.join_tree(edges, root=i) for i in range(len(edges))), key=height)


def contract(query: TopKQuery, method: str, base: int, rounds: str) -> DataFrame:
    """The answer in order: output attributes and score. Raises ``Ties`` if scores alone cannot cut."""
    run = Contraction(query, best_root([r.attrs for r in query.atoms]))
    held, level = run.root(), run.tree.children(run.tree.root)
    ordered = method != "tiered" or not level
    while level:
        below = [c for n in level for c in run.tree.children(n)]
        held = run.tiered(held, level, base, rounds) if method == "tiered" else run.oneshot(held, level, not below)
        level = below
    text = f"SELECT {_names(query.output)}, {SCORE} AS score FROM {{answer}}"
    if not ordered:
        text += f" ORDER BY score{run.down}, {run.by_output} LIMIT {query.k}"
    return run.spark.sql(text, answer=held.df)
