"""Join trees, free-connex tests and decompositions; driver-side and of constant size in the query."""

from __future__ import annotations

import itertools
from collections.abc import Sequence
from dataclasses import dataclass

Edge = frozenset[str]


@dataclass(frozen=True)
class JoinTree:
    """``parent[i]`` is the parent of node i, None at the root; ``order`` lists nodes leaves first."""

    parent: tuple[int | None, ...]
    order: tuple[int, ...]

    @property
    def root(self) -> int:
        return self.order[-1]

    def children(self, i: int) -> list[int]:
        return [c for c in self.order if self.parent[c] == i]


def join_tree(edges: Sequence[Sequence[str]], root: int | None = None) -> JoinTree | None:
    """Ear removal; None if the query is cyclic. ``root`` is removed last."""
    left = {i: frozenset(e) for i, e in enumerate(edges)}
    parent: list[int | None] = [None] * len(edges)
    order = []
    while len(left) > 1:
        for i in sorted(left, key=lambda i: (i == root, -i)):
            if i == root:
                continue
            shared = {a for a in left[i] if any(a in left[j] for j in left if j != i)}
            hosts = [j for j in left if j != i and shared <= left[j]]
            if hosts:
                parent[i] = max(hosts, key=lambda j: (len(left[i] & left[j]), j == root, -abs(j - i)))
                order.append(i)
                del left[i]
                break
        else:
            return None
    return JoinTree(tuple(parent), (*order, *left))


def reduction(edges: Sequence[Sequence[str]], output: Sequence[str]) -> tuple[list[tuple], list[Edge | None]]:
    """Steps that rid the query of hidden attributes, and the edges that remain (None where absorbed).

    ('drop', i, attrs): project i on attrs by the best score. ('absorb', i, p, shared): aggregate i on shared and combine into p.
    """
    left: list[Edge | None] = [frozenset(e) for e in edges]
    out, steps = set(output), []
    while True:
        live = [i for i, e in enumerate(left) if e is not None]
        uses = {a: [i for i in live if a in left[i]] for i in live for a in left[i]}
        done = True
        for i in live:
            kept = frozenset(a for a in left[i] if a in out or len(uses[a]) > 1)
            if kept != left[i] and (kept or len(live) > 1):
                steps.append(("drop", i, kept))
                left[i], done = kept, False
                break
        if not done:
            continue
        for i in live:
            hosts = [p for p in live if p != i and left[i] <= left[p]]
            hidden = left[i] - out
            if hosts and (hidden or any(left[p] - out for p in hosts)):
                steps.append(("absorb", i, hosts[0], left[i]))
                left[i], done = None, False
                break
        if done:
            return steps, left


def classify(edges: Sequence[Sequence[str]], output: Sequence[str]) -> str:
    """'full' (acyclic), 'free-connex', 'acyclic' (not free-connex) or 'cyclic'."""
    if join_tree(edges) is None:
        return "cyclic"
    if {a for e in edges for a in e} == set(output):
        return "full"
    _, rest = reduction(edges, output)
    kept = [e for e in rest if e is not None]
    return "free-connex" if all(e <= set(output) for e in kept) and join_tree(kept) is not None else "acyclic"


def cycle_of(edges: Sequence[Sequence[str]]) -> list[int]:
    """Numbers of the edges that ear removal cannot take away."""
    left = {i: frozenset(e) for i, e in enumerate(edges)}
    while True:
        for i in list(left):
            shared = {a for a in left[i] if any(a in left[j] for j in left if j != i)}
            if any(j != i and shared <= left[j] for j in left):
                del left[i]
                break
        else:
            return sorted(left)


def bag_edges(edges: Sequence[Sequence[str]], bags: Sequence[Sequence[int]]) -> list[Edge]:
    return [frozenset(a for i in bag for a in edges[i]) for bag in bags]


def check_ghd(edges: Sequence[Sequence[str]], bags: Sequence[Sequence[int]]) -> list[str]:
    """What is wrong with a decomposition: atoms in no bag, or bags that form no join tree."""
    out = []
    covered = {i for bag in bags for i in bag}
    if missing := sorted(set(range(len(edges))) - covered):
        out.append(f"atoms in no bag: {missing}")
    if join_tree(bag_edges(edges, bags)) is None:
        out.append("the bags are cyclic")
    return out


def fractional_width(edges: Sequence[Sequence[str]]) -> float:
    """Least total weight on edges that covers every attribute by at least 1; exact, over the vertices of the polytope.

    Solved as the dual packing problem on small systems: at an optimal vertex as many constraints are tight as there are edges.
    """
    from fractions import Fraction

    edges = [frozenset(e) for e in edges]
    attrs = sorted({a for e in edges for a in e})
    n = len(edges)
    rows = [([Fraction(int(a in e)) for e in edges], Fraction(1)) for a in attrs]
    rows += [([Fraction(int(i == j)) for j in range(n)], Fraction(0)) for i in range(n)]
    best = None
    for pick in itertools.combinations(rows, n):
        m = [[*c, b] for c, b in pick]
        ok = True
        for c in range(n):
            p = next((r for r in range(c, n) if m[r][c]), None)
            if p is None:
                ok = False
                break
            m[c], m[p] = m[p], m[c]
            m[c] = [v / m[c][c] for v in m[c]]
            for r in range(n):
                if r != c and m[r][c]:
                    f = m[r][c]
                    m[r] = [x - f * y for x, y in zip(m[r], m[c], strict=True)]
        if not ok:
            continue
        x = [m[r][n] for r in range(n)]
        if all(v >= 0 for v in x) and all(sum(c * v for c, v in zip(cs, x, strict=True)) >= b for cs, b in rows):
            best = min(best, sum(x)) if best is not None else sum(x)
    return float(best)
