"""Exact top-k inner products with a KD-tree per shard.

Components become the integers floor(SCALE * x). Every row gets a number, and shards of about ``SHARD`` vectors (by a hash of that number, so
repeated rows spread) are each made into a KD-tree: median splits on the widest side down to leaves of ``LEAF`` vectors,
every node with its tight bounding box. A query's score cannot exceed, in a box, the sum over components of the larger of q*low
and q*high. Queries come in blocks; a block visits nodes best bound first, and a node only for the queries whose bound there
reaches their k-th score so far. Leaves are scored as one matrix product for all these queries.

Each block first meets one fixed pilot shard; the k-th scores found there travel with the block to all other shards. Trees and
blocks are dealt by shard and by groups of ``GROUP`` blocks: a task holds one tree, and the blocks stream past it. In many
dimensions boxes overlap so much that most leaves are visited (``visited`` measures it); the result is exact either way.
"""

from __future__ import annotations

import heapq
import io
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankjoin.llm.common import cut, table

SCALE = 256
K = 5
SHARD, LEAF, BLOCK, GROUP = 8192, 64, 512, 64
LOW, HIGH = -(1 << 63), (1 << 63) - 1


def usable(vectors: DataFrame) -> DataFrame:
    """vec_id and x (array<double>) of the rows that take part: id and vector not null, all components finite numbers."""
    x = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.transform("embedding", lambda v: v.cast("double")).alias("x"))
    whole = F.forall("x", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < F.lit(float("inf"))))
    return x.filter(F.col("vec_id").isNotNull() & F.col("x").isNotNull()).filter(whole)


def integers(rows: list) -> np.ndarray:
    """floor(SCALE * x) of equally long rows; int64, or Python integers where a product could pass 2**62."""
    x = np.floor(np.array(rows, dtype=np.float64).reshape(len(rows), -1) * SCALE)
    if x.size and np.abs(x).max() >= 2.0**28:
        return np.array([[int(v) for v in r] for r in x.tolist()], dtype=object)
    return x.astype(np.int64)


class Tree:
    """Arrays of a KD-tree: points in leaf order, and for each node its range, children and box."""

    def __init__(self, ids, points, start, end, left, right, low, high):
        self.ids, self.points, self.start, self.end, self.left, self.right, self.low, self.high = ids, points, start, end, left, right, low, high

    @classmethod
    def build(cls, ids: np.ndarray, points: np.ndarray, leaf: int = LEAF) -> Tree:
        order = np.argsort(ids, kind="stable")
        start, end, left, right, low, high = [], [], [], [], [], []

        def node(a: int, b: int) -> int:
            me = len(start)
            own = points[order[a:b]]
            lo, hi = own.min(0), own.max(0)
            start.append(a), end.append(b), left.append(-1), right.append(-1), low.append(lo), high.append(hi)
            if b - a > leaf and (lo != hi).any():
                side = int(np.argmax(hi - lo))
                mid = (b - a) // 2
                values = own[:, side]
                order[a:b] = order[a:b][np.argsort(values, kind="stable")]
                left[me], right[me] = node(a, a + mid), node(a + mid, b)
            return me

        if len(ids):
            node(0, len(ids))
        return cls(ids[order], points[order], np.array(start), np.array(end), np.array(left), np.array(right), np.array(low), np.array(high))

    def dump(self) -> bytes:
        out = io.BytesIO()
        np.savez(out, ids=self.ids, points=self.points, start=self.start, end=self.end, left=self.left, right=self.right, low=self.low, high=self.high)
        return out.getvalue()

    @classmethod
    def load(cls, blob: bytes) -> Tree:
        with np.load(io.BytesIO(blob), allow_pickle=True) as x:
            return cls(*[x[n] for n in ("ids", "points", "start", "end", "left", "right", "low", "high")])

    def search(self, query_ids: np.ndarray, queries: np.ndarray, k: int, floors: list, seen: list | None = None) -> list[list[tuple[int, int]]]:
        """For each query its k best (score, -id), best first, that reach its floor (None: no floor); itself left out.
        ``seen`` collects (query, leaf) visits and all there could be."""
        if not len(self.ids):
            return [[] for _ in query_ids]
        wide = queries.dtype == object or self.points.dtype == object
        kind = object if wide else np.float64 if max(np.abs(queries).max(initial=0), 1) * max(np.abs(self.points).max(initial=0), 1) * max(1, queries.shape[1]) < 2**52 else np.int64
        q, points, low, high = (x.astype(kind) for x in (queries, self.points, self.low, self.high))
        bound = np.maximum(q, 0) @ high.T + np.minimum(q, 0) @ low.T
        if wide:
            return [self._one(int(query_ids[i]), q[i], points, bound[i].tolist(), k, -math.inf if floors[i] is None else floors[i]) for i in range(len(query_ids))]
        least = np.iinfo(np.int64).min if kind is np.int64 else -np.inf
        floor = np.array([least if f is None else f for f in floors], dtype=kind)
        best = np.full((len(q), k), least, dtype=kind)  # unfilled places have an id beyond all others
        whose = np.full((len(q), k), HIGH, dtype=np.int64)
        queue, visits = [(-bound[:, 0].max(), 0)], 0
        while queue:
            _, node = heapq.heappop(queue)
            active = np.flatnonzero(bound[:, node] >= floor)
            if not len(active):
                continue
            if self.left[node] >= 0:
                for child in (int(self.left[node]), int(self.right[node])):
                    heapq.heappush(queue, (-bound[active, child].max(), child))
                continue
            visits += len(active)
            a, b = int(self.start[node]), int(self.end[node])
            ids = self.ids[a:b]
            scores = q[active] @ points[a:b].T
            fits = (scores >= floor[active, None]) & (ids[None, :] != query_ids[active, None])
            rows = np.flatnonzero(fits.any(1))
            if not len(rows):
                continue
            at = active[rows]
            every = np.concatenate([best[at], np.where(fits[rows], scores[rows], least)], axis=1)
            names = np.concatenate([whose[at], np.where(fits[rows], ids[None, :], HIGH)], axis=1)
            order = np.lexsort((names, -every if kind is np.float64 else ~every), axis=-1)[:, :k]
            best[at], whose[at] = np.take_along_axis(every, order, 1), np.take_along_axis(names, order, 1)
            floor[at] = np.maximum(floor[at], best[at, k - 1])
        if seen is not None:
            seen.append((visits, len(q) * int((self.left < 0).sum())))
        return [[(int(s), -v) for s, v in zip(best[i].tolist(), whose[i].tolist(), strict=True) if s != least] for i in range(len(q))]

    def _one(self, own: int, q, points, bound, k: int, floor: float) -> list[tuple[int, int]]:
        best: list[tuple[int, int]] = []  # a heap, worst first
        queue = [(-bound[0], 0)]
        while queue:
            up, node = heapq.heappop(queue)
            if -up < floor:
                break
            if self.left[node] >= 0:
                for child in (int(self.left[node]), int(self.right[node])):
                    if bound[child] >= floor:
                        heapq.heappush(queue, (-bound[child], child))
                continue
            a, b = int(self.start[node]), int(self.end[node])
            scores = points[a:b] @ q
            at = np.flatnonzero(scores >= floor)
            for s, v in zip(scores[at].tolist(), self.ids[a:b][at].tolist(), strict=True):
                if v == own:
                    continue
                entry = (int(s), -v)
                if len(best) < k:
                    heapq.heappush(best, entry)
                elif entry > best[0]:
                    heapq.heapreplace(best, entry)
                if len(best) == k:
                    floor = max(floor, best[0][0])
        return sorted(best, reverse=True)


def _packed(rows: DataFrame, key: str, kind) -> DataFrame:
    """One row a group of ``key`` and vector length: the group as a binary. Groups are bounded by hashing row numbers into enough of them."""

    def pack(keys, got):
        ids, numbers = (np.array(got.column(c).to_pylist(), dtype=np.int64) for c in ("vec_id", "n"))
        blob = kind(ids, numbers, integers(got.column("x").to_pylist()))
        return pa.table({key: pa.array([keys[0].as_py()], pa.int64()), "dim": pa.array([keys[1].as_py()], pa.int32()), "blob": pa.array([blob], pa.binary())})

    return rows.groupBy(key, "dim").applyInArrow(pack, f"{key} long, dim int, blob binary")


def _tree(ids: np.ndarray, numbers: np.ndarray, points: np.ndarray) -> bytes:
    return Tree.build(ids, points).dump()


def _block(ids: np.ndarray, numbers: np.ndarray, points: np.ndarray) -> bytes:
    out = io.BytesIO()
    np.savez(out, ids=ids, numbers=numbers, points=points)
    return out.getvalue()


def _past(score: int) -> bytes:
    """Orders scores that share an end of 64 bits as the scores themselves are ordered; one value for all others."""
    if LOW <= score <= HIGH:
        return b"\x80"
    size = score.bit_length() // 8 + 1
    body = size.to_bytes(4, "big") + abs(score).to_bytes(size, "big")
    return b"\xff" + body if score > 0 else b"\x00" + bytes(255 - c for c in body)


def _meet(trees: DataFrame, pairs: DataFrame, groups: int, k: int) -> DataFrame:
    """n, query_id, vec_id, score, past: each block of ``pairs`` (shard, grp, dim, blob, floors) against the trees of its shard."""
    held = trees.select("shard", "dim", F.explode(F.sequence(F.lit(0), F.lit(groups - 1)).cast("array<long>")).alias("grp"), F.lit(0).alias("kind"), "blob", F.lit(None).cast("array<long>").alias("floors"))
    asked = pairs.select("shard", "dim", "grp", F.lit(1).alias("kind"), "blob", "floors")
    place = ["shard", "dim", "grp"]
    dealt = held.unionByName(asked).repartition(*place).sortWithinPartitions(*place, "kind")

    def search(batches):
        here, tree = None, None
        for b in batches:
            at = {name: b.column(b.schema.get_field_index(name)) for name in b.schema.names}
            out: tuple[list, ...] = ([], [], [], [], [])
            for r in range(b.num_rows):
                where = tuple(at[c][r].as_py() for c in place)
                if at["kind"][r].as_py() == 0:
                    here, tree = where, Tree.load(at["blob"][r].as_py())
                    continue
                if where != here:
                    continue  # no vector of this length in the shard
                with np.load(io.BytesIO(at["blob"][r].as_py()), allow_pickle=True) as x:
                    ids, numbers, points = x["ids"], x["numbers"], x["points"]
                flat = at["floors"][r].as_py() or []
                known = dict(zip(flat[::2], flat[1::2], strict=True))
                found = tree.search(ids, points, k, [None if known.get(i, LOW) == LOW else known[i] for i in numbers.tolist()])
                for own, n, hits in zip(ids.tolist(), numbers.tolist(), found, strict=True):
                    for s, v in hits:
                        for column, value in zip(out, (n, own, -v, max(LOW, min(HIGH, s)), _past(s)), strict=True):
                            column.append(value)
            yield pa.RecordBatch.from_arrays([*[pa.array(c, pa.int64()) for c in out[:4]], pa.array(out[4], pa.binary())], names=["n", "query_id", "vec_id", "score", "past"])

    return dealt.mapInArrow(search, "n long, query_id long, vec_id long, score long, past binary")


def topk(vectors: DataFrame, is_query: Column, k: int = K) -> DataFrame:
    """query_id, rank, vec_id, score: for every row with ``is_query`` the k best others of equal length, ties to the smaller vec_id.

    Rows with a null id or vector or with a component that is null or no finite number take no part; vectors meet
    only vectors of their length; rows that share an id are candidates of their own, but never for a query of that id, and each query row has
    its own k results; scores beyond 64 bits are held at the ends after ranking; empty tables and query sets give an empty result.
    """
    rows = cut(usable(vectors).withColumns({"dim": F.size("x"), "n": F.monotonically_increasing_id()}), "topk-vectors")
    queries = rows.filter(is_query)
    n, m = rows.count(), queries.count()
    shards, blocks = max(1, -(-n // SHARD)), max(1, -(-m // BLOCK))
    groups = -(-blocks // GROUP)
    trees = cut(_packed(rows.withColumn("shard", F.pmod(F.xxhash64("n"), F.lit(shards))), "shard", _tree), "topk-trees")
    block = F.pmod(F.xxhash64("n"), F.lit(blocks))
    asked = cut(_packed(queries.withColumn("block", block), "block", _block), "topk-blocks")
    asked = asked.withColumn("grp", F.pmod("block", F.lit(groups)))
    zero = F.lit(0).cast("long")
    pilot = _meet(trees.filter("shard = 0"), asked.withColumns({"shard": zero, "floors": F.lit(None).cast("array<long>")}), groups, k)
    found = pilot
    if shards > 1:
        found = pilot = cut(pilot, "topk-pilot")
        kth = pilot.groupBy("n").agg(F.min("score").alias("f"), F.count(F.lit(1)).alias("c")).filter(F.col("c") == k)
        asked_at = queries.select("n", block.alias("block"), "dim")
        floors = kth.join(asked_at, "n").groupBy("block", "dim").agg(F.flatten(F.collect_list(F.array("n", "f"))).alias("floors"))  # at most a block each
        rest = asked.join(floors, ["block", "dim"], "left").withColumn("shard", F.explode(F.sequence(F.lit(1), F.lit(shards - 1)).cast("array<long>")))
        found = pilot.unionByName(_meet(trees.filter("shard > 0"), rest, groups, k))
    order = Window.partitionBy("n").orderBy(F.col("score").desc(), F.col("past").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def visited(ids: np.ndarray, points: np.ndarray, is_query: np.ndarray, k: int = K, leaf: int = LEAF) -> float:
    """Share of the (query, leaf) pairs of one tree that the search visits."""
    seen: list[tuple[int, int]] = []
    Tree.build(ids, points, leaf).search(ids[is_query], points[is_query], k, [None] * int(is_query.sum()), seen)
    return seen[0][0] / max(1, seen[0][1])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return topk(vectors, F.col("vec_id") % 50 == 0)


ORACLE = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
n AS (SELECT *, row_number() OVER () AS n FROM v),
s AS (
  SELECT q.n AS n, q.vec_id AS query_id, c.vec_id AS vec_id, CAST(list_sum(list_transform(list_zip(q.e, c.e), lambda z: z[1] * z[2])) AS BIGINT) AS score
  FROM n q JOIN n c ON q.vec_id % 50 = 0 AND c.vec_id <> q.vec_id AND len(q.e) = len(c.e)),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY n ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
