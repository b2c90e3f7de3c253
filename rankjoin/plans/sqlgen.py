"""SQL out: the ranked join of an acyclic full query as a list of ordinary statements.

The statements read the atoms as relations r0, r1, ... with their attributes and a score column _w, and end with one SELECT. They are
the same steps as the DataFrame form: messages, the root's cut, one contraction for each child.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from rankjoin.operators.binary import tiers
from rankjoin.plans import hypergraph
from rankjoin.relation import QueryError, TopKQuery

CREATE = {"spark": "CREATE OR REPLACE TEMPORARY VIEW {0} AS\n{1}", "duckdb": "CREATE OR REPLACE TEMP TABLE {0} AS\n{1}"}


@dataclass(frozen=True)
class _View:
    name: str
    own: tuple[str, ...]
    slots: tuple[str, ...] = ()

    def value(self, a: str) -> str:
        return a if a in self.own else f"_s_{a}"

    @property
    def columns(self) -> list[str]:
        return [*self.own, *[f"_s_{a}" for a in self.slots]]


class _Script:
    def __init__(self, query: TopKQuery, dialect: str, prefix: str):
        if query.dioid.width > 1:
            raise QueryError("scripts are written for single numbers as scores")
        if dialect not in CREATE:
            raise QueryError(f"unknown dialect: {dialect}")
        self.q, self.create, self.prefix, self.statements = query, CREATE[dialect], prefix, []

    def add(self, body: str, own: Sequence[str], slots: Sequence[str] = ()) -> _View:
        name = f"{self.prefix}{len(self.statements)}"
        self.statements.append(self.create.format(name, body))
        return _View(name, tuple(own), tuple(slots))

    def times(self, a: str, b: str) -> str:
        return self.q.dioid.sql_times.format(a, b)

    def rank(self, v: _View, bound: str = "_b", extra: Sequence[str] = ()) -> str:
        scope = [a for a in self.q.output if a in v.own or a in v.slots or a in extra]
        return ", ".join([f"{bound} {'ASC' if self.q.dioid.ascending else 'DESC'}", *[f"{v.value(a)} ASC NULLS LAST" for a in scope]])

    def best(self, v: _View, shared: Sequence[str]) -> _View:
        """One row a key: bound _m and slots of the best row."""
        scope = [a for a in self.q.output if (a in v.own or a in v.slots) and a not in shared]
        keys = ", ".join(shared) if shared else "1"
        columns = ", ".join([*shared, "_b AS _m", *[f"{v.value(a)} AS _s_{a}" for a in scope]])
        return self.add(f"SELECT {columns} FROM (SELECT *, row_number() OVER (PARTITION BY {keys} ORDER BY {self.rank(v)}) AS _n FROM {v.name}) AS x WHERE _n = 1", shared, scope)

    def meet(self, left: str, right: str, shared: Sequence[str]) -> str:
        return f"{left} JOIN {right} ON " + (" AND ".join(f"l.{a} = r.{a}" for a in shared) or "TRUE")

    def attach(self, v: _View, m: _View, shared: Sequence[str]) -> _View:
        new = [a for a in m.slots if a not in v.slots]
        columns = ", ".join([*[f"l.{c} AS {c}" for c in v.columns], *[f"r._s_{a} AS _s_{a}" for a in new], "l._w AS _w", f"{self.times('l._b', 'r._m')} AS _b"])
        return self.add(f"SELECT {columns} FROM {self.meet(f'{v.name} AS l', f'{m.name} AS r', shared)}", v.own, (*v.slots, *new))

    def top(self, v: _View, bare: bool = False) -> _View:
        cut = f"SELECT * FROM {v.name} ORDER BY {self.rank(v)} LIMIT {self.q.k}"
        if not bare:
            return self.add(cut, v.own, v.slots)
        return self.add(f"SELECT {', '.join([*v.own, '_w', '_w AS _b'])} FROM ({cut}) AS t", v.own)

    def partners(self, left: _View, right: _View, shared: Sequence[str]) -> _View:
        """The k rows of ``right`` with the best results, numbered within their key."""
        m = self.best(left, shared)
        new = [a for a in m.slots if a not in right.slots]
        wide = _View("", right.own, (*right.slots, *new))
        columns = ", ".join([*[f"l.{c} AS {c}" for c in right.columns], *[f"r._s_{a} AS _s_{a}" for a in new], "l._w AS _w", "l._b AS _b", f"{self.times('l._b', 'r._m')} AS _ub"])
        joined = f"SELECT {columns} FROM {self.meet(f'{right.name} AS l', f'{m.name} AS r', shared)}"
        cut = self.add(f"SELECT {', '.join([*right.columns, '_w', '_b'])} FROM ({joined}) AS x ORDER BY {self.rank(wide, '_ub')} LIMIT {self.q.k}", right.own, right.slots)
        keys = ", ".join(shared) if shared else "1"
        return self.add(f"SELECT *, row_number() OVER (PARTITION BY {keys} ORDER BY {self.rank(cut)}) AS _pos FROM {cut.name}", right.own, right.slots)

    def pair(self, left: str, l_: _View, right: str, r: _View, shared: Sequence[str], more: str = "") -> tuple[str, _View]:
        new = [a for a in r.own if a not in l_.own]
        columns = ", ".join([*[f"l.{c} AS {c}" for c in l_.columns], *[f"r.{a} AS {a}" for a in new], *[f"r._s_{a} AS _s_{a}" for a in r.slots], f"{self.times('l._w', 'r._w')} AS _w", f"{self.times('l._b', 'r._b')} AS _b"]) + more
        return f"SELECT {columns} FROM {self.meet(f'{left} AS l', f'{right} AS r', shared)}", _View("", (*l_.own, *new), (*l_.slots, *r.slots))

    def oneshot(self, left: _View, right: _View, shared: Sequence[str]) -> _View:
        p = self.partners(left, right, shared)
        body, shape = self.pair(left.name, left, f"(SELECT * FROM {p.name} WHERE _pos = 1)", p, shared, ", l._w AS _w1, l._b AS _b1")
        cut = f"SELECT * FROM ({body}) AS x ORDER BY {self.rank(shape)} LIMIT {self.q.k}"
        kept = self.add(f"SELECT {', '.join([*left.columns, '_w1 AS _w', '_b1 AS _b'])} FROM ({cut}) AS y", left.own, left.slots)
        body, shape = self.pair(kept.name, kept, p.name, p, shared)
        return self.top(_View(f"({body}) AS x", shape.own, shape.slots), bare=True)

    def tiered(self, left: _View, right: _View, shared: Sequence[str], base: int) -> _View:
        p, keep = self.partners(left, right, shared), ", l._w AS _w1, l._b AS _b1, r._pos AS _pos"
        body, shape = self.pair(left.name, left, f"(SELECT * FROM {p.name} WHERE _pos <= {base})", p, shared, keep)
        now = self.add(f"SELECT * FROM ({body}) AS x ORDER BY {self.rank(shape)} LIMIT {self.q.k}", shape.own, shape.slots)
        for i in range(1, tiers(self.q.k, base)):
            lo, hi = base**i, base ** (i + 1)
            going = f"(SELECT {', '.join([*left.columns, '_w1 AS _w', '_b1 AS _b'])} FROM {now.name} WHERE _pos = {lo})"
            body, _ = self.pair(going, left, f"(SELECT * FROM {p.name} WHERE _pos > {lo} AND _pos <= {hi})", p, shared, keep)
            both = f"SELECT * FROM {now.name} UNION ALL ({body})"
            now = self.add(f"SELECT * FROM ({both}) AS x ORDER BY {self.rank(shape)} LIMIT {self.q.k}", shape.own, shape.slots)
        return self.add(f"SELECT {', '.join([*now.own, '_w', '_w AS _b'])} FROM {now.name}", now.own)


def to_sql_script(query: TopKQuery, method: str = "oneshot", base: int = 32, dialect: str = "spark", prefix: str = "step_") -> list[str]:
    """The statements, in order; the last is the answer."""
    tree = hypergraph.join_tree([r.attrs for r in query.atoms])
    if tree is None or set(query.output) != {a for r in query.atoms for a in r.attrs}:
        raise QueryError("scripts are written for acyclic full queries")
    s = _Script(query, dialect, prefix)
    base_views = [s.add(f"SELECT {', '.join(r.attrs)}, _w, _w AS _b FROM r{i}", r.attrs) for i, r in enumerate(query.atoms)]
    messages: dict[int, _View] = {}

    def common(a: int, b: int) -> list[str]:
        return [x for x in query.atoms[a].attrs if x in query.atoms[b].attrs]

    def message(i: int) -> _View:
        if i not in messages:
            v = base_views[i]
            for c in tree.children(i):
                v = s.attach(v, message(c), common(c, i))
            messages[i] = s.best(v, common(i, tree.parent[i]))
        return messages[i]

    def with_messages(v: _View, nodes: Sequence[tuple[int, int]]) -> _View:
        for c, p in nodes:
            v = s.attach(v, message(c), common(c, p))
        return v

    pending = [(c, tree.root) for c in tree.children(tree.root)]
    answer = s.top(with_messages(base_views[tree.root], pending), bare=True)
    while pending:
        child, parent = pending.pop(0)
        below = [(c, child) for c in tree.children(child)]
        left, right = with_messages(answer, pending), with_messages(base_views[child], below)
        shared = common(child, parent)
        answer = s.tiered(left, right, shared, base) if method == "tiered" else s.oneshot(left, right, shared)
        pending += below
    s.statements.append(f"SELECT {', '.join(query.output)}, _w AS score FROM {answer.name} ORDER BY {s.rank(_View('', answer.own), '_w')} LIMIT {query.k}")
    return s.statements


def run_script(spark: SparkSession, query: TopKQuery, statements: Sequence[str]) -> DataFrame:
    """Register the atoms as r0, r1, ... and run the statements in this session."""
    for i, r in enumerate(query.atoms):
        r.df.createOrReplaceTempView(f"r{i}")
    for text in statements[:-1]:
        spark.sql(text)
    return spark.sql(statements[-1])
