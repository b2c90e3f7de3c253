"""Top-k of acyclic and free-connex queries by contracting the join tree, and of any query with a decomposition."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankjoin.functions.dioid import Dioid
from rankjoin.operators.binary import choose_method, oneshot, tiered
from rankjoin.operators.frames import LOCAL_ROWS, Frame, attach, best_by, settled, top
from rankjoin.operators.scorefirst import WRITTEN, Ties, best_root, contract
from rankjoin.plans import hypergraph
from rankjoin.relation import SCORE, QueryError, Relation, TopKQuery


def absorb_hidden_leaf(parent: Relation, leaf: Relation, dioid: Dioid) -> Relation:
    """``parent`` with the best score of ``leaf`` on their shared attributes combined in; rows without a partner go."""
    shared = [a for a in leaf.attrs if a in parent.attrs]
    best = leaf.df.groupBy(*shared).agg(dioid.plus(F.col(SCORE)).alias("_w2"))
    x = parent.df.join(best, shared) if shared else parent.df.crossJoin(best.filter("_w2 is not null"))
    return replace(parent, df=x.select(*parent.attrs, dioid.times(F.col(SCORE), F.col("_w2")).alias(SCORE)))


def project_plus(r: Relation, attrs: Sequence[str], dioid: Dioid) -> Relation:
    """Projection; tuples that fall together keep the best score."""
    attrs = tuple(a for a in r.attrs if a in attrs)
    x = r.df.groupBy(*attrs).agg(dioid.plus(F.col(SCORE)).alias(SCORE))
    return Relation(x if attrs else x.filter(F.col(SCORE).isNotNull()), attrs, r.name)


def without_hidden(query: TopKQuery) -> TopKQuery:
    """An equal query over output attributes only; raises if the query is not free-connex."""
    steps, _ = hypergraph.reduction([r.attrs for r in query.atoms], query.output)
    live: dict[int, Relation] = dict(enumerate(query.atoms))
    for step in steps:
        if step[0] == "drop":
            live[step[1]] = project_plus(live[step[1]], step[2], query.dioid)
        else:
            live[step[2]] = absorb_hidden_leaf(live[step[2]], live.pop(step[1]), query.dioid)
    if any(a not in query.output for r in live.values() for a in r.attrs):
        raise QueryError("the query is not free-connex: a hidden attribute joins relations that differ in output attributes; give bags that hold them together, or use a baseline")
    return replace(query, atoms=tuple(live.values()))


def completion_message(frames: Sequence[Frame], tree: hypergraph.JoinTree, node: int, dioid: Dioid, output: Sequence[str], memo: dict[int, DataFrame]) -> DataFrame:
    """Best completion by the subtree of ``node`` for each value that it shares with its parent; each is planned once."""
    if node not in memo:
        frame = frames[node]
        for c in tree.children(node):
            frame = attach(frame, completion_message(frames, tree, c, dioid, output, memo), _common(frames[c], frames[node]), dioid)
        memo[node] = best_by(frame, _common(frames[node], frames[tree.parent[node]]), dioid, output)
    return memo[node]


def _common(a: Frame, b: Frame) -> list[str]:
    return [x for x in a.own if x in b.own]


def _method(name: str, k: int, base: int, rounds: str, prune_left: bool):
    name = choose_method(k) if name == "auto" else name
    if name == "tiered":
        return lambda r, s, k, d, o, small: tiered(r, s, k, d, o, base=base, rounds=rounds, small_left=small)
    if name == "oneshot":
        return lambda r, s, k, d, o, small: oneshot(r, s, k, d, o, prune_left=prune_left, small_left=small)
    raise QueryError(f"unknown method: {name}")


def _at_keys(frame: Frame, answer: Frame, shared: Sequence[str]) -> Frame:
    """Rows of ``frame`` at the keys of an answer of at most k rows."""
    if not shared:
        return frame
    keys = answer.df.select(*shared).distinct()
    return Frame(frame.df.join(F.broadcast(keys), list(shared), "left_semi"), frame.own, frame.slots)


def _rootward(query: TopKQuery, tree: hypergraph.JoinTree, run) -> Frame:
    """One pass of messages to the root, the k best root rows, then one contraction with each child, top down."""
    frames = [Frame.of(r) for r in query.atoms]
    d, out, k = query.dioid, query.output, query.k
    memo: dict[int, DataFrame] = {}

    def with_messages(frame: Frame, nodes: Sequence[tuple[int, int]], small: bool = False) -> Frame:
        for c, p in nodes:
            frame = attach(frame, completion_message(frames, tree, c, d, out, memo), _common(frames[c], frames[p]), d, small)
        return frame

    pending = [(c, tree.root) for c in tree.children(tree.root)]
    answer = top(with_messages(frames[tree.root], pending), k, d, out)
    bare = Frame(settled(answer.df.select(*answer.own, SCORE), k), answer.own)
    while pending:
        child, parent = pending.pop(0)
        below = [(c, child) for c in tree.children(child)]
        left = Frame(bare.df.withColumn("_b", F.col(SCORE)), bare.own)
        for c, p in pending:  # only the answer's keys matter from now on: the neighbour is cut to them before it is aggregated
            shared = _common(frames[c], frames[p])
            near = with_messages(_at_keys(frames[c], bare, shared), [(g, c) for g in tree.children(c)])
            left = attach(left, best_by(near, shared, d, out), shared, d)
        shared = _common(frames[child], frames[parent])
        done = run(left, with_messages(_at_keys(frames[child], bare, shared), below), k, d, out, True)
        pending += below
        contracted = done.df.select(*done.own, SCORE)
        bare = Frame(settled(contracted, k) if pending else contracted, done.own)
    return bare


def _leafward(query: TopKQuery, run) -> Frame:
    """The order of the text: a leaf and its parent at a time become one relation of at most k rows."""
    frames = [Frame.of(r) for r in query.atoms]
    d, out, k = query.dioid, query.output, query.k
    if len(frames) == 1:
        return top(frames[0], k, d, out)
    while len(frames) > 1:
        tree = hypergraph.join_tree([f.own for f in frames])
        leaf = tree.order[0]
        parent = tree.parent[leaf]
        rerooted = hypergraph.join_tree([f.own for f in frames], root=parent)
        memo: dict[int, DataFrame] = {}
        host = frames[parent]
        for c in rerooted.children(parent):
            if c != leaf:
                host = attach(host, completion_message(frames, rerooted, c, d, out, memo), _common(frames[c], frames[parent]), d)
        pair = run(host, frames[leaf], k, d, out, False)
        merged = Frame(settled(pair.df.select(*pair.own, SCORE), k).withColumn("_b", F.col(SCORE)), pair.own)
        frames = [f for i, f in enumerate(frames) if i not in (leaf, parent)] + [merged]
    return frames[0]


def topk_acyclic(query: TopKQuery, method: str = "auto", *, base: int = 32, rounds: str = "adaptive", order: str = "rootward", prune_left: bool = True, by: str = "scores") -> DataFrame:
    """The k best output tuples of an acyclic full or free-connex query, best first: columns output and score.

    ``order`` 'rootward' cuts the root first and contracts the others into it; 'leafward' is the order of the
    text, which ranks leaf and parent under all others at every step. ``by`` 'scores' cuts by scores and settles ties at the end,
    unless too many rows tie or k is beyond a local table; 'slots' ranks by scores and output attributes at every step.
    """
    if by not in ("scores", "slots"):
        raise QueryError(f"unknown ranking: {by}")
    edges = [r.attrs for r in query.atoms]
    if hypergraph.join_tree(edges) is None:
        raise QueryError(f"the query is cyclic (atoms {hypergraph.cycle_of(edges)}); give a decomposition")
    query = without_hidden(query)
    run = _method(method, query.k, base, rounds, prune_left)
    if query.k == 0:
        frame = Frame.of(query.atoms[0])
        x = frame.df
        for r in query.atoms[1:]:
            shared = [a for a in r.attrs if a in x.columns]
            x = x.join(r.df.drop(SCORE), shared) if shared else x.crossJoin(r.df.drop(SCORE))
        return x.select(*query.output, F.col(SCORE).alias("score")).limit(0)
    if by == "scores" and query.dioid.name in WRITTEN and order != "leafward" and prune_left and query.k <= LOCAL_ROWS:
        try:
            return contract(query, choose_method(query.k) if method == "auto" else method, base, rounds)
        except Ties:
            pass  # slots settle them at every step
    tree = best_root([r.attrs for r in query.atoms])
    frame = _leafward(query, run) if order == "leafward" else _rootward(query, tree, run)
    answer = frame.df.select(*query.output, F.col(SCORE).alias("score"))
    return answer.orderBy(query.dioid.order(F.col("score")), *[F.col(a).asc_nulls_last() for a in query.output]).limit(query.k)
