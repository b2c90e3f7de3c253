"""Secure top-k of acyclic and free-connex queries: owners share their tables, three servers answer, the client opens the answer.

Owners fold the order of ties into the score: score * 2^t minus the output attributes, each in its own bits, so that different results never tie
and the sums over a join order it by score and then by output. The bits of attributes and scores are public, as are the
sizes of the tables, k and the query. The servers' program runs in one task over share columns (see ``protocol``); it
contracts the join tree as the plain method does, every operator with padded sizes. One job holds all shares: a simulation of the
protocol and its costs, not of confidentiality.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankjoin.operators.binary import tiers
from rankjoin.operators.scorefirst import best_root
from rankjoin.plans import hypergraph
from rankjoin.relation import SCORE, QueryError, Relation, TopKQuery
from rankjoin.secure.protocol import VALID, Servers, Table, plus_rows
from rankjoin.secure.shares import Transcript, share, share_of

TIE_BITS_MOST = 60
METHODS = ("tiered", "oneshot", "sort", "sort_true_size")


def _m(node: int) -> str:
    return f"_m{node}"


class Program:
    """What the servers run: tables of shares in, the table of the answer out."""

    def __init__(self, edges: Sequence[Sequence[str]], output: Sequence[str], k: int, bits: int, method: str, base: int):
        self.edges, self.output, self.k, self.bits, self.method, self.base = [tuple(e) for e in edges], tuple(output), k, bits, method, base

    def __call__(self, servers: Servers, tables: list[Table]) -> Table:
        self.do, self.tables = servers, tables
        if self.method.startswith("sort"):
            return self.sorted_join()
        self.reduce()
        self.tree = best_root(self.edges)
        root = self.tree.root
        x, names = self.with_messages(self.tables[root], root)
        answer = self.do.topk(x.with_(_b=self.do.total(x, [SCORE, *names])), self.k, "_b")
        own, level = list(self.edges[root]), [(c, root) for c in self.tree.children(root)]
        while level:
            (node, _), level = level[0], level[1:]
            below = self.tree.children(node)
            answer = self.contract(answer, own, node, [_m(c) for c, _ in level], [_m(c) for c in below])
            own += [a for a in self.edges[node] if a not in own]
            level += [(c, node) for c in below]
        return answer.only([*self.output, SCORE])

    def key(self, t: Table, names: Sequence[str]):
        return self.do.packed(t, names, self.bits)

    def shared(self, node: int) -> list[str]:
        return [a for a in self.edges[node] if a in self.edges[self.tree.parent[node]]]

    def reduce(self) -> None:
        """Hidden attributes go: tables are projected by the best score, and those inside another are combined into it."""
        live: dict[int, Table] = dict(enumerate(self.tables))
        steps, rest = hypergraph.reduction(self.edges, self.output)
        edges = dict(enumerate(self.edges))
        for step in steps:
            if step[0] == "drop":
                i, kept = step[1], [a for a in edges[step[1]] if a in step[2]]
                live[i] = self.do.group(live[i].only([*kept, SCORE]), self.key(live[i], kept), SCORE)
                edges[i] = tuple(kept)
            else:
                i, p = step[1], step[2]
                best = self.do.group(live[i], self.key(live[i], edges[i]), SCORE)
                live[p] = self.attach(live[p], best, edges[i], "_more")
                live[p] = live[p].with_(**{SCORE: self.do.total(live[p], [SCORE, "_more"])}).without("_more")
                del live[i], edges[i]
        if any(a not in self.output for e in edges.values() for a in e):
            raise QueryError("the query is not free-connex")
        self.tables, self.edges = list(live.values()), list(edges.values())

    def attach(self, t: Table, message: Table, on: Sequence[str], name: str) -> Table:
        """``t`` with the score of the message for its key as a column; rows without one become dummies."""
        pk = Table({name: message[SCORE], VALID: message[VALID]})
        return self.do.pkfk(t, self.key(t, on), pk, self.key(message, on), [name])

    def with_messages(self, t: Table, node: int) -> tuple[Table, list[str]]:
        names = []
        for c in self.tree.children(node):
            x, below = self.with_messages(self.tables[c], c)
            x = x.with_(**{SCORE: self.do.total(x, [SCORE, *below])})
            best = self.do.group(x, self.key(x, self.shared(c)), SCORE)
            t = self.attach(t, best, self.shared(c), _m(c))
            names.append(_m(c))
        return t, names

    def contract(self, answer: Table, own: Sequence[str], node: int, others: Sequence[str], below: Sequence[str]) -> Table:
        """The k best pairs of the answer's rows with rows of ``node``."""
        do, on = self.do, self.shared(node)
        best = answer.only([*on, SCORE, *others]).with_(_t=do.total(answer, [SCORE, *others]))
        best = do.group(best, self.key(best, on), "_t")
        x, _ = self.with_messages(self.tables[node], node)
        x = x.with_(_w2=x[SCORE], _part=do.total(x, [SCORE, *below])).without(SCORE)
        x = do.pkfk(x, self.key(x, on), Table({"_t": best["_t"], VALID: best[VALID]}), self.key(best, on), ["_t"])
        partners = do.topk(x.with_(_ub=do.total(x, ["_part", "_t"])), self.k, "_ub")
        left = answer.only([*own, SCORE, *others])
        fresh = [a for a in self.edges[node] if a not in own]
        take = [*fresh, "_w2", *below]
        if self.method == "oneshot":
            pairs = do.join(left, self.key(left, on), partners, self.key(partners, on), take)
            return self.cut(pairs, [*own, *fresh], others, below)
        ranked = do.row_number(partners, self.key(partners, on), "_part", "_pos")
        held = self.tier(left, on, ranked, take, 0, self.base, own, others)
        held = self.cut(held, [*own, *fresh], others, below, extra=["_w1", "_pos"])
        for i in range(1, tiers(self.k, self.base)):
            lo, hi = self.base**i, self.base ** (i + 1)
            going = do.select(held, do.g_eq(held["_pos"], do.constant(lo, held.size)))
            going = do.topk(going, max(1, self.k // lo), "_b")  # at most so many have a partner at this position
            going = going.only([*own, *others]).with_(**{SCORE: going["_w1"]})
            more = self.tier(going, on, ranked, take, lo, hi, own, others)
            more = more.with_(**{SCORE: do.total(more, [SCORE, "_w2"])}).without("_w2")
            more = more.with_(_b=do.total(more, [SCORE, *others, *below]))
            held = do.topk(plus_rows(held, Table({n: more[n] for n in held.columns})), self.k, "_b")
        return held.only([*own, *fresh, SCORE, *others, *below, "_b"])

    def tier(self, left: Table, on: Sequence[str], ranked: Table, take: Sequence[str], lo: int, hi: int, own: Sequence[str], others: Sequence[str]) -> Table:
        """Each row once for each position from lo + 1 to hi; position and key are a key of the ranked side."""
        do, n = self.do, hi - lo
        copies = left.rows(np.repeat(np.arange(left.size), n))
        copies = copies.with_(_pos=np.concatenate([do.constant(lo + 1 + p, 1) for p in range(n)] * left.size, axis=1), _w1=copies[SCORE])
        place = lambda t: (self.key(t, on) << np.uint64(16)) ^ t["_pos"]
        return do.pkfk(copies, place(copies), Table({c: ranked[c] for c in (*take, VALID)}), place(ranked), take)

    def cut(self, pairs: Table, attrs: Sequence[str], others: Sequence[str], below: Sequence[str], extra: Sequence[str] = ()) -> Table:
        pairs = pairs.with_(**{SCORE: self.do.total(pairs, [SCORE, "_w2"])})
        pairs = pairs.with_(_b=self.do.total(pairs, [SCORE, *others, *below]))
        return self.do.topk(pairs.only([*attrs, SCORE, *others, *below, "_b", *extra]), self.k, "_b")

    def sorted_join(self) -> Table:
        """All pairs, one relation after the other, padded or, if the true size may be seen, not; then the k best."""
        do, out, own = self.do, self.tables[0], list(self.edges[0])
        for t, edge in zip(self.tables[1:], self.edges[1:], strict=True):
            on = [a for a in edge if a in own]
            right = t.with_(_w2=t[SCORE])
            out = do.join(out, self.key(out, on), right, self.key(t, on), [*[a for a in edge if a not in own], "_w2"])
            out = out.with_(**{SCORE: do.total(out, [SCORE, "_w2"])}).without("_w2")
            own += [a for a in edge if a not in own]
            if self.method == "sort_true_size":
                out = do.open_size(out)
        if set(own) != set(self.output):
            out = do.group(out.only([*self.output, SCORE]), self.key(out, self.output), SCORE)
        return do.topk(out, self.k, SCORE).only([*self.output, SCORE])


def public_bits(atoms: Sequence[Relation]) -> tuple[int, int]:
    """Bits of an attribute and of a result's score; what owners agree on beforehand."""
    most = 0
    score = 0
    for r in atoms:
        if any(r.df.schema[a].dataType.typeName() not in ("byte", "short", "integer", "long") for a in r.attrs):
            raise QueryError("shared attributes are whole numbers")
        row = r.df.agg(*[F.max(a) for a in r.attrs], *[F.min(a) for a in r.attrs], F.max(F.abs(SCORE))).first()
        values = [v or 0 for v in row]
        if min(values) < 0:
            raise QueryError("shared attributes must not be negative")
        most, score = max(most, *values[:-1]), score + int(values[-1])
    return max(1, int(most).bit_length()), score.bit_length() + 1


def secure_query(query: TopKQuery, method: str = "tiered", base: int = 2, transcript: Transcript | None = None, seed: int = 17) -> DataFrame:
    """The k best results by the secure protocol: columns output and score. ``transcript`` gets the steps that an observer sees."""
    if method not in METHODS:
        raise QueryError(f"unknown method: {method}")
    spark, atoms, k = query.atoms[0].df.sparkSession, query.atoms, query.k
    bits, score_bits = public_bits(atoms)
    tie = bits * len(query.output)
    if tie + score_bits > TIE_BITS_MOST or bits * max(len(r.attrs) for r in atoms) + 16 > 62:
        raise QueryError("attributes and scores do not fit a word")
    given, parts = set(), []
    every = list(dict.fromkeys(a for r in atoms for a in r.attrs))
    for i, r in enumerate(atoms):
        digits = F.lit(0).cast("bigint")
        for a in r.attrs:
            if a in query.output and a not in given:
                given.add(a)
                digits = digits + F.shiftleft(F.col(a).cast("bigint"), bits * (len(query.output) - 1 - query.output.index(a)))
        x = r.df.select(*[F.col(a).cast("bigint").alias(a) for a in r.attrs], (F.shiftleft(F.col(SCORE).cast("bigint"), tie) - digits).alias(SCORE), F.lit(1).cast("bigint").alias(VALID))
        x = x.select(*[(F.col(a) if a in r.attrs else F.lit(0).cast("bigint").alias(a)) for a in every], SCORE, VALID)
        parts.append(share(x, (*every, SCORE, VALID), seed + i).withColumn("_rel", F.lit(i)))
    program, names = Program([r.attrs for r in atoms], query.output, k, bits, method, base), [*every, SCORE, VALID]
    shares_in, shares_out = [share_of(n, i) for n in names for i in range(3)], [share_of(n, i) for n in (*query.output, SCORE, VALID) for i in range(3)]

    def run(batches):
        got = pa.Table.from_batches(list(batches)) if (batches := list(batches)) else None
        servers = Servers(seed)
        tables = []
        for i, edge in enumerate(program.edges):
            mine = got.filter(pa.compute.equal(got.column("_rel"), i)) if got is not None else None
            n = mine.num_rows if mine is not None else 0
            servers.steps.append(("share", n, 1, 0, 24 * n * (len(edge) + 2)))
            words = {c: mine.column(c).to_numpy().astype(np.int64).view(np.uint64) if n else np.zeros(0, np.uint64) for c in shares_in}
            tables.append(Table({c: np.stack([words[share_of(c, s)] for s in range(3)]) for c in (*edge, SCORE, VALID)}))
        out = program(servers, tables)
        arrays = [pa.array(out[c][i].view(np.int64)) for c in (*query_output, SCORE, VALID) for i in range(3)]
        yield pa.RecordBatch.from_arrays([pa.nulls(out.size, pa.string()), *[pa.nulls(out.size, pa.int64())] * 4, *arrays], names=["_step", "_rows", "_rounds", "_ands", "_bytes", *shares_out])
        log = list(zip(*servers.steps, strict=True))
        m = len(servers.steps)
        yield pa.RecordBatch.from_arrays([pa.array(log[0]), *[pa.array(c, pa.int64()) for c in log[1:]], *[pa.nulls(m, pa.int64())] * len(shares_out)], names=["_step", "_rows", "_rounds", "_ands", "_bytes", *shares_out])

    query_output = query.output
    every_row = parts[0]
    for p in parts[1:]:
        every_row = every_row.unionByName(p)
    schema = "_step string, _rows long, _rounds long, _ands long, _bytes long, " + ", ".join(f"`{c}` long" for c in shares_out)
    found = every_row.repartition(1).mapInArrow(run, schema)
    if transcript is not None:
        held = found.toArrow()  # k rows and the steps
        found = spark.createDataFrame(held, schema=found.schema)
        for name, rows, rounds, ands, size in zip(*[held.column(c).to_pylist() for c in ("_step", "_rows", "_rounds", "_ands", "_bytes")], strict=True):
            if name is not None:
                transcript.log(name, rows, rounds, size // 8, ands)
    opened = {n: F.col(share_of(n, 0)).bitwiseXOR(F.col(share_of(n, 1))).bitwiseXOR(F.col(share_of(n, 2))) for n in (*query.output, SCORE, VALID)}
    answer = found.filter(F.col("_step").isNull()).select(*[v.alias(n) for n, v in opened.items()]).filter(F.col(VALID).bitwiseAND(F.lit(1)) == 1)
    return answer.select(*query.output, F.shiftright(F.col(SCORE) + F.lit((1 << tie) - 1), tie).alias("score"))


def secure_topk(relations: Sequence[Relation], k: int, method: str = "tiered", base: int = 2, transcript: Transcript | None = None) -> DataFrame:
    """The full natural join of the relations."""
    return secure_query(TopKQuery.of(relations, k), method, base, transcript)


def secure_connex(relations: Sequence[Relation], k: int, output: Sequence[str] | None = None, transcript: Transcript | None = None) -> DataFrame:
    """Over the first relation's attributes, or ``output``: hidden sides are aggregated on shares."""
    return secure_query(TopKQuery.of(relations, k, output or relations[0].attrs), "tiered", 2, transcript)


def ideal_topk(query: TopKQuery) -> DataFrame:
    """What a trusted party would answer: open, join, project, order, cut."""
    from rankjoin.operators.baselines import baseline_sort

    return baseline_sort(query)
