"""Bags of a decomposition: their joins, by three engines, and top-k of general queries over them."""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import replace
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankjoin.functions.dioid import MAX_PLUS, Dioid
from rankjoin.operators.acyclic import topk_acyclic
from rankjoin.plans import hypergraph
from rankjoin.relation import SCORE, QueryError, Relation, TopKQuery


CELL_ROWS = 50_000


def _natural(a: Relation, b: Relation, dioid: Dioid) -> Relation:
    shared = [x for x in a.attrs if x in b.attrs]
    right = b.df.withColumnRenamed(SCORE, "_w2")
    x = a.df.join(right, shared) if shared else a.df.crossJoin(right)
    attrs = (*a.attrs, *[y for y in b.attrs if y not in a.attrs])
    return Relation(x.select(*attrs, dioid.times(F.col(SCORE), F.col("_w2")).alias(SCORE)), attrs, f"{a.name}_{b.name}")


def pairwise(parts: Sequence[Relation], dioid: Dioid = MAX_PLUS) -> Relation:
    """Plain joins, one after the other, connected ones first."""
    left, out = list(parts[1:]), parts[0]
    while left:
        i = next((i for i, p in enumerate(left) if set(p.attrs) & set(out.attrs)), 0)
        out = _natural(out, left.pop(i), dioid)
    return out


def _triangle(parts: Sequence[Relation]) -> tuple[str, str, str] | None:
    pairs = [frozenset(p.attrs) for p in parts]
    names = sorted({a for p in pairs for a in p})
    return tuple(names) if len(parts) == 3 and len(names) == 3 and len(set(pairs)) == 3 and all(len(p) == 2 for p in pairs) else None


def heavy_light(parts: Sequence[Relation], dioid: Dioid = MAX_PLUS, threshold: int | None = None) -> Relation:
    """A triangle of binary relations without an intermediate result beyond N^1.5.

    The first relation's tuples over (x, y) are split by the degree of y in the second. A light y, of at most sqrt(N) partners, is joined
    through y and checked against the third. There are at most sqrt(N) heavy values, so the third and first relations are
    joined with them through x, and the result is checked against the second.
    """
    if _triangle(parts) is None:
        raise QueryError("heavy_light joins triangles of binary relations; use grid, pairwise or auto")
    first = parts[0]
    x, y = first.attrs
    second = next(p for p in parts[1:] if y in p.attrs)
    third = next(p for p in parts[1:] if p is not second)
    if threshold is None:
        threshold = max(1, int(second.df.count() ** 0.5))
    degree = second.df.groupBy(y).count()
    heavy = degree.filter(F.col("count") > threshold).select(y)
    light = replace(first, df=first.df.join(heavy, y, "left_anti"))
    dense = replace(first, df=first.df.join(F.broadcast(heavy), y, "left_semi"))
    low = _natural(_natural(light, second, dioid), third, dioid)
    high = _natural(_natural(dense, third, dioid), second, dioid)
    attrs = low.attrs
    return Relation(low.df.select(*attrs, SCORE).unionByName(high.df.select(*attrs, SCORE)), attrs, "bag")


def grid_side(parts: Sequence[Relation]) -> int:
    """Shares an attribute needs so that a cell gets about ``CELL_ROWS`` rows of the largest relation, at least 2; one count a relation."""
    most = max(p.df.count() ** (1 / len(p.attrs)) / CELL_ROWS ** (1 / len(p.attrs)) for p in parts)
    return max(2, math.ceil(most))


def grid(parts: Sequence[Relation], dioid: Dioid = MAX_PLUS, side: int | None = None) -> Relation:
    """Every attribute is hashed to ``side`` shares; a tuple goes to all cells of the grid that fit it, and each cell joins its own tuples
    attribute by attribute, intersecting the candidates of all relations at each step.

    Scores are combined by the dioid after the cells; a cell holds tuples, no scores. A tuple is copied side^(free attributes) times.
    ``side`` follows from the sizes (``grid_side``) unless given. The rows of one value of an attribute share its cells, so values
    of more than ``CELL_ROWS`` rows make larger cells; of triangles these are better split off by heavy_light.
    """
    side = grid_side(parts) if side is None else side
    attrs = list(dict.fromkeys(a for p in parts for a in p.attrs))
    types = {a: p.df.schema[a].dataType for p in parts for a in p.attrs}
    tagged = []
    for n, p in enumerate(parts):
        cell = F.lit(0).cast("long")
        x = p.df.select(*p.attrs)
        for a in attrs:
            if a in p.attrs:
                share = F.pmod(F.xxhash64(a), F.lit(side))
            else:
                x = x.withColumn(f"_c_{a}", F.explode(F.sequence(F.lit(0), F.lit(side - 1))))
                share = F.col(f"_c_{a}").cast("long")
            cell = cell * side + share
        x = x.withColumn("_cell", cell)
        tagged.append(x.select("_cell", F.lit(n).alias("_n"), *[(F.col(a) if a in p.attrs else F.lit(None).cast(types[a])).alias(a) for a in attrs]))
    every = reduce(DataFrame.unionByName, tagged)
    own = [tuple(p.attrs) for p in parts]

    def local(got):
        which = got.column("_n").to_pylist()
        cols = {a: got.column(a).to_pylist() for a in attrs}
        tries: list[dict] = [{} for _ in own]
        for i, n in enumerate(which):
            node = tries[n]
            for a in [a for a in attrs if a in own[n]]:
                node = node.setdefault(cols[a][i], {})
        out: dict[str, list] = {a: [] for a in attrs}

        def extend(depth: int, nodes: list[dict], row: list) -> None:
            if depth == len(attrs):
                for a, v in zip(attrs, row, strict=True):
                    out[a].append(v)
                return
            holders = [n for n in range(len(own)) if attrs[depth] in own[n]]
            least = min(holders, key=lambda n: len(nodes[n]))
            for v in nodes[least]:
                if all(v in nodes[n] for n in holders):
                    extend(depth + 1, [nodes[n][v] if n in holders else nodes[n] for n in range(len(own))], [*row, v])

        if all(n in which for n in range(len(own))):
            extend(0, tries, [])
        return pa.table({a: pa.array(out[a], got.schema.field(a).type) for a in attrs})

    schema = ", ".join(f"`{a}` {types[a].simpleString()}" for a in attrs)
    x = every.groupBy("_cell").applyInArrow(local, schema)
    for n, p in enumerate(parts):
        x = x.join(p.df.withColumnRenamed(SCORE, f"_w{n}"), list(p.attrs))
    return Relation(x.select(*attrs, dioid.product([F.col(f"_w{n}") for n in range(len(parts))]).alias(SCORE)), tuple(attrs), "bag")


def auto(parts: Sequence[Relation], dioid: Dioid = MAX_PLUS) -> Relation:
    """Plain joins where the bag is acyclic, heavy_light for triangles, the grid for other cycles."""
    if hypergraph.join_tree([p.attrs for p in parts]) is not None:
        return pairwise(parts, dioid)
    return heavy_light(parts, dioid) if _triangle(parts) else grid(parts, dioid)


ENGINES = {"auto": auto, "pairwise": pairwise, "heavy_light": heavy_light, "grid": grid}


def bag_join(parts: Sequence[Relation], engine: str = "auto", dioid: Dioid = MAX_PLUS) -> Relation:
    if engine not in ENGINES:
        raise QueryError(f"unknown bag engine: {engine}")
    return parts[0] if len(parts) == 1 else ENGINES[engine](parts, dioid)


def materialize_bags(query: TopKQuery, engine: str = "auto", keep: bool = True) -> TopKQuery:
    """One relation a bag; an atom in several bags gives its score in the first and only restricts the others."""
    edges = [r.attrs for r in query.atoms]
    if wrong := hypergraph.check_ghd(edges, query.bags):
        raise QueryError("; ".join(wrong))
    seen: set[int] = set()
    out = []
    for bag in query.bags:
        scored = [query.atoms[i] for i in bag if i not in seen]
        limits = [query.atoms[i] for i in bag if i in seen]
        seen |= set(bag)
        if not scored:
            raise QueryError("a bag must bring an atom of its own")
        r = bag_join(scored, engine, query.dioid)
        for other in limits:
            shared = [a for a in other.attrs if a in r.attrs]
            if set(other.attrs) <= set(r.attrs):
                r = replace(r, df=r.df.join(other.df.select(*shared), shared, "left_semi"))
            else:
                extra = other.df.select(*other.attrs)
                r = Relation(r.df.join(extra, shared).select(*r.attrs, *[a for a in other.attrs if a not in r.attrs], SCORE), (*r.attrs, *[a for a in other.attrs if a not in r.attrs]), r.name)
        out.append(replace(r, df=r.df.persist()) if keep and len(bag) > 1 else r)
    return replace(query, atoms=tuple(out), bags=None)


def topk_cq(query: TopKQuery, method: str = "auto", *, engine: str = "auto", fallback: str | None = None, **options) -> DataFrame:
    """Any query: acyclic and free-connex ones directly, others over their bags, or by ``fallback='baseline'``.

    Bags are held while the answer is made and released then; an answer that is still lazy reads them anew.
    """
    if query.bags is not None:
        held = materialize_bags(query, engine)
        try:
            return topk_acyclic(held, method, **options)
        finally:
            for bag, r in zip(query.bags, held.atoms, strict=True):
                if len(bag) > 1:
                    r.df.unpersist()
    kind = hypergraph.classify([r.attrs for r in query.atoms], query.output)
    if kind in ("full", "free-connex"):
        return topk_acyclic(query, method, **options)
    if fallback == "baseline":
        from rankjoin.operators.baselines import baseline_sort

        return baseline_sort(query)
    return topk_acyclic(query, method, **options)


def topk_parts(parts: Sequence[TopKQuery], method: str = "auto", **options) -> DataFrame:
    """One query over several decompositions: each part restricts the atoms, has bags of its own, and together they cover all results."""
    first = parts[0]
    found = reduce(DataFrame.unionByName, [topk_cq(p, method, **options) for p in parts])
    best = found.groupBy(*first.output).agg(first.dioid.plus(F.col("score")).alias("score"))
    return best.orderBy(first.dioid.order(F.col("score")), *[F.col(a).asc_nulls_last() for a in first.output]).limit(first.k)


def four_cycle_parts(query: TopKQuery, threshold: int | None = None) -> list[TopKQuery]:
    """A cycle of four binary relations in order, r(a, b), s(b, c), t(c, d), u(d, a), as three parts whose bags stay within N^1.5.

    Where b is light in s and d light in u, r joins s through b and t joins u through d. A heavy value has more than sqrt(N) partners,
    so there are few: with b heavy, or b light and d heavy, u joins r and s joins t instead, and no bag exceeds N times the heavy values.
    """
    r, s, t, u = query.atoms
    if any(len(x.attrs) != 2 for x in query.atoms) or [x.attrs[1] for x in query.atoms] != [y.attrs[0] for y in (s, t, u, r)] or len({x.attrs[0] for x in query.atoms}) != 4:
        raise QueryError("four_cycle_parts takes r(a, b), s(b, c), t(c, d), u(d, a)")
    b, d = s.attrs[0], u.attrs[0]
    if threshold is None:
        threshold = max(1, int(max(s.df.count(), u.df.count()) ** 0.5))

    def split(of: Relation, value: str):
        heavy = F.broadcast(of.df.groupBy(value).count().filter(F.col("count") > threshold).select(value))  # at most sqrt(N) values
        return lambda x, kind: replace(x, df=x.df.join(heavy, value, "left_semi" if kind == "heavy" else "left_anti"))

    on_b, on_d = split(s, b), split(u, d)
    through, across = ((0, 1), (2, 3)), ((3, 0), (1, 2))

    def part(kind_b: str, kind_d: str | None, bags) -> TopKQuery:
        left = (on_b(r, kind_b), on_b(s, kind_b))
        return replace(query, atoms=(*left, *((t, u) if kind_d is None else (on_d(t, kind_d), on_d(u, kind_d)))), bags=bags)

    return [part("light", "light", through), part("heavy", None, across), part("light", "heavy", across)]
