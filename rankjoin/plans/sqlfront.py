"""SQL in: reads ORDER BY ... LIMIT over joins with Spark's own parser and gives a TopKQuery."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from rankjoin.functions.dioid import MAX_PLUS, MIN_PLUS
from rankjoin.relation import QueryError, Relation, TopKQuery


def _kind(node) -> str:
    return node.getClass().getSimpleName()


def _all(seq) -> list:
    return [seq.apply(i) for i in range(seq.size())]


def _conjuncts(e) -> list:
    return [c for x in _all(e.children()) for c in _conjuncts(x)] if _kind(e) == "And" else [e]


def _columns(e) -> list[str]:
    if _kind(e) == "UnresolvedAttribute":
        return [".".join(_all(e.nameParts()))]
    return [c for x in _all(e.children()) for c in _columns(x)]


def _summands(e) -> list:
    return [s for x in _all(e.children())[:2] for s in _summands(x)] if _kind(e) == "Add" else [e]


@dataclass
class _Parts:
    tables: list  # (alias, table)
    conditions: list


def _tables(node, parts: _Parts, alias: str | None = None) -> None:
    kind = _kind(node)
    if kind == "SubqueryAlias":
        _tables(_all(node.children())[0], parts, node.alias())
    elif kind == "UnresolvedRelation":
        name = ".".join(_all(node.multipartIdentifier()))
        parts.tables.append((alias or name.rpartition(".")[2], name))
    elif kind == "Filter":
        parts.conditions += _conjuncts(node.condition())
        _tables(_all(node.children())[0], parts)
    elif kind == "Join":
        if node.joinType().sql().upper() not in ("INNER", "CROSS"):
            raise QueryError(f"only inner joins are read from SQL, not {node.joinType().sql()}")
        if node.condition().isDefined():
            parts.conditions += _conjuncts(node.condition().get())
        for c in _all(node.children()):
            _tables(c, parts)
    else:
        raise QueryError(f"cannot read {kind} below the projection")


def parse_topk_sql(spark: SparkSession, text: str) -> TopKQuery:
    """SELECT columns, a sum AS score FROM tables and inner joins WHERE equalities and conditions on one table ORDER BY score [DESC][, columns] LIMIT k.

    With GROUP BY the columns, the score is max of the sum (or min, ascending). Tables are sets: equal used tuples count once.
    """
    plan = spark._jsparkSession.sessionState().sqlParser().parsePlan(text)
    if _kind(plan) != "GlobalLimit" or _kind(_all(plan.children())[0]) != "LocalLimit":
        raise QueryError("the query needs ORDER BY and LIMIT")
    k, node = int(plan.limitExpr().sql()), _all(_all(plan.children())[0].children())[0]
    if _kind(node) != "Sort":
        raise QueryError("the query needs ORDER BY")
    orders = [(_columns(o)[0], o.direction().sql() == "ASC") for o in _all(node.order())]
    score_name, ascending = orders[0]
    select = _all(node.children())[0]
    grouped = _kind(select) == "Aggregate"
    if not grouped and _kind(select) != "Project":
        raise QueryError(f"cannot read {_kind(select)}")
    shown, score = [], None
    for e in _all(select.aggregateExpressions() if grouped else select.projectList()):
        name = e.name() if _kind(e) == "Alias" else _columns(e)[0].rpartition(".")[2]
        inner = _all(e.children())[0] if _kind(e) == "Alias" else e
        if name == score_name:
            if grouped:
                function = inner.sql().split("(", 1)[0].lower()
                if function != ("min" if ascending else "max"):
                    raise QueryError("a grouped score must be the best of its sums")
                inner = _all(inner.children())[0]
            score = inner
        else:
            shown.append((name, _columns(inner)[0]))
    if score is None:
        raise QueryError("the first order column must be the score, and be selected")
    parts = _Parts([], [])
    _tables(_all(select.children())[0], parts)
    frames = {a: spark.table(t) for a, t in parts.tables}

    def home(column: str) -> tuple[str, str]:
        alias, _, name = column.rpartition(".")
        found = [a for a in frames if (not alias or a == alias) and name.lower() in map(str.lower, frames[a].columns)]
        if len(found) != 1:
            raise QueryError(f"column {column} is {'unknown' if not found else 'ambiguous'}")
        return found[0], name

    parent: dict[tuple[str, str], tuple[str, str]] = {}

    def root(c: tuple[str, str]) -> tuple[str, str]:
        while parent.setdefault(c, c) != c:
            c = parent[c]
        return c

    filters: dict[str, list[str]] = {a: [] for a in frames}
    for c in parts.conditions:
        sides = _all(c.children())
        homes = {home(x)[0] for x in _columns(c)}
        if _kind(c) == "EqualTo" and len(homes) == 2 and all(_kind(s) == "UnresolvedAttribute" for s in sides):
            parent[root(home(_columns(sides[0])[0]))] = root(home(_columns(sides[1])[0]))
        elif len(homes) == 1:
            filters[homes.pop()].append(c.sql())
        else:
            raise QueryError(f"not an equality and not on one table: {c.sql()}")
    weights: dict[str, list[str]] = {a: [] for a in frames}
    for s in _summands(score):
        homes = {home(x)[0] for x in _columns(s)}
        if len(homes) != 1:
            raise QueryError(f"a summand of the score must use one table: {s.sql()}")
        weights[homes.pop()].append(s.sql())
    names = {}
    for name, column in shown:
        names.setdefault(root(home(column)), name)
    used = list(dict.fromkeys([*parent, *[home(c) for _, c in shown]]))
    for n, c in enumerate(used):
        names.setdefault(root(c), f"v{n}")
    atoms = []
    for alias, df in frames.items():
        x = df.alias(alias)
        for f in filters[alias]:
            x = x.filter(F.expr(f))
        attrs = dict.fromkeys(names[root(c)] for c in used if c[0] == alias)
        for c in used:
            if c[0] == alias:
                first = attrs[names[root(c)]]
                attrs[names[root(c)]] = first or c[1]
                if first and first != c[1]:
                    x = x.filter(F.expr(f"{alias}.`{first}` = {alias}.`{c[1]}`"))
        w = F.expr(" + ".join(weights[alias])) if weights[alias] else F.lit(0).cast("bigint")
        x = x.select(*[F.expr(f"{alias}.`{c}`").alias(n) for n, c in attrs.items()], w.alias("score_part"))
        atoms.append(Relation.from_df(x, tuple(attrs), "score_part", dioid=MIN_PLUS if ascending else MAX_PLUS, name=alias))
    by_column = {home(c): n for n, c in shown}
    first = [by_column.get(home(c)) if c not in dict(shown) else c for c, _ in orders[1:]]
    output = list(dict.fromkeys([*[n for n in first if n], *[n for n, _ in shown]]))
    return TopKQuery.of(atoms, k, output, MIN_PLUS if ascending else MAX_PLUS)
