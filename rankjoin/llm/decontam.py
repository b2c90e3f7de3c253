"""Benchmark decontamination with a generalised suffix automaton over the words of all items.

The automaton of a bounded shard of items (at most ``SHARD_WORDS`` words) is built once on the driver and
broadcast. Each task streams its documents' words through it, keeping the state and the length of the longest
suffix read so far that occurs in an item. Where that length reaches the window, the state (or its first
suffix-link ancestor short enough) tells which items hold the last 13 words. Items shorter than a
window count as one window and are found on the suffix-link path.

A stretch can hold a window only if each pair of neighbouring words occurs in an item. The pairs are looked up in
bulk, and the automaton reads the remaining stretches only; nothing else is skipped. More items than one
shard holds make more automata, which the documents pass one after the other without a shuffle.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rankjoin.llm.common import alnum_words, cut, discard, table

WINDOW = 13
SHARD_WORDS = 400_000  # about 750 bytes of automaton each, 300 MB on the driver and in a Python worker
COVERAGE = 20  # contaminated when n_hit * COVERAGE >= n_words


class WordAutomaton:
    """Suffix automaton of many word sequences; words are numbered, states are positions in the lists."""

    def __init__(self, items: Iterable[tuple[int, list[bytes]]], window: int = WINDOW):
        self.window, self.ids = window, {}
        self.step, self.link, self.size = [{}], [-1], [0]
        items = [(k, [self.ids.setdefault(w, len(self.ids)) for w in words]) for k, words in items if words]
        for _, word_ids in items:
            at = 0
            for w in word_ids:
                at = self._extend(at, w)
        self.holders: list = [()] * len(self.size)  # items that hold the state's window-long suffix
        self.ends: list = [()] * len(self.size)  # (length, item) of short items that end here
        for k, word_ids in items:
            at, n = 0, 0
            for w in word_ids:
                at, n = self.step[at][w], n + 1
                if n >= window:
                    while self.size[self.link[at]] >= window:
                        at = self.link[at]
                    n = min(n, self.size[at])
                    self.holders[at] = (self.holders[at] or set()) | {k} if k not in self.holders[at] else self.holders[at]
            if len(word_ids) < window:
                while self.size[self.link[at]] >= len(word_ids):
                    at = self.link[at]
                self.ends[at] = (*self.ends[at], (len(word_ids), k))
        order = sorted(range(1, len(self.size)), key=self.size.__getitem__)
        self.short = [-1] * len(self.size)  # nearest state on the suffix path, itself included, where a short item ends
        for s in order:
            self.short[s] = s if self.ends[s] else self.short[self.link[s]]
        self.shortest = min([min(len(w), window) for _, w in items], default=window)
        v = len(self.ids) + 1
        pairs = {a * v + b for _, w in items for a, b in zip(w, w[1:], strict=False)}
        self.pairs = np.array(sorted(pairs), dtype=np.int64)

    def _extend(self, last: int, w: int) -> int:
        step, link, size = self.step, self.link, self.size
        if w in step[last]:
            q = step[last][w]
            return q if size[q] == size[last] + 1 else self._split(last, w, q)
        new = len(size)
        step.append({}), link.append(0), size.append(size[last] + 1)
        p = last
        while p >= 0 and w not in step[p]:
            step[p][w] = new
            p = link[p]
        if p >= 0:
            q = step[p][w]
            link[new] = q if size[q] == size[p] + 1 else self._split(p, w, q)
        return new

    def _split(self, p: int, w: int, q: int) -> int:
        step, link, size = self.step, self.link, self.size
        copy = len(size)
        step.append(dict(step[q])), link.append(link[q]), size.append(size[p] + 1)
        link[q] = copy
        while p >= 0 and step[p].get(w) == q:
            step[p][w] = copy
            p = link[p]
        return copy

    def numbered(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.ids.get, words, repeat(-1)), dtype=np.int64, count=len(words))

    def stretches(self, ids: np.ndarray) -> list[tuple[int, int]]:
        """[start, end) of the maximal runs, long enough for a window, whose neighbouring pairs all occur in items."""
        need = self.shortest
        if len(ids) < need or not self.ids:
            return []
        ok = ids >= 0
        if need > 1:
            ok = ok[:-1] & ok[1:]
            at = np.flatnonzero(ok)
            key = ids[at] * (len(self.ids) + 1) + ids[at + 1]
            slot = np.searchsorted(self.pairs, key)
            slot[slot == len(self.pairs)] = 0
            ok[at] = self.pairs[slot] == key
        edge = np.flatnonzero(np.diff(np.concatenate(([0], ok.astype(np.int8), [0]))))
        extra = int(need > 1)
        return [(int(a), int(b) + extra) for a, b in zip(edge[::2], edge[1::2], strict=True) if b - a + extra >= need]

    def scan(self, ids: np.ndarray, start: int, end: int, spans: list[list[int]], found: set) -> None:
        """Stream words start..end; append hit spans [from, to) to ``spans`` (merged, ascending), add items to ``found``."""
        step, link, size, window = self.step, self.link, self.size, self.window
        at = n = 0
        for i, w in enumerate(ids[start:end].tolist(), start + 1):
            while at and w not in step[at]:
                at = link[at]
                n = size[at]
            if w in step[at]:
                at, n = step[at][w], n + 1
            hit = 0
            if n >= window:
                while size[link[at]] >= window:
                    at = link[at]
                    n = min(n, size[at])
                n = min(n, size[at])
                found.update(self.holders[at])
                hit = window
            s = self.short[at]
            while s > 0:
                for length, item in self.ends[s]:
                    if length <= n:
                        found.add(item)
                        hit = max(hit, length)
                s = self.short[link[s]] if link[s] > 0 else -1
            if hit:
                a = i - hit
                while spans and spans[-1][0] >= a:
                    spans.pop()
                if spans and spans[-1][1] >= a:
                    spans[-1][1] = i
                else:
                    spans.append([a, i])


def _item_shards(benchmark: DataFrame, shard_words: int) -> Iterator[list[tuple[str, list[bytes]]]]:
    """Items of each shard in turn; one shard at a time is on the driver, its size checked by the sum of text lengths."""
    rows = benchmark.select(F.col("item_id").cast("string").alias("item_id"), "text").filter(F.col("text").isNotNull())
    total = rows.agg(F.sum(F.length("text"))).first()[0] or 0
    n = max(1, -(-total // (2 * shard_words)))
    for k in range(n):
        part = rows if n == 1 else rows.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k)
        yield [(r["item_id"], alnum_words(r["text"].encode())) for r in part.toLocalIterator()]


def _merged(spans: list[list[int]], more: list[list[int]]) -> list[list[int]]:
    out: list[list[int]] = []
    for a, b in sorted([*spans, *more]):
        if out and out[-1][1] >= a:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return out


def spans(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, shard_words: int = SHARD_WORDS) -> DataFrame:
    """``docs`` with n_words, hit_spans (array of [from, to) in words, merged) and items (sorted item ids as strings).

    Null text has no words; null items and items without words match nothing; rows of one item_id are one item; repeated
    documents are rows of their own. Extra columns stay; columns of the three new names are replaced.
    """
    new = [T.StructField("n_words", T.LongType()), T.StructField("hit_spans", T.ArrayType(T.ArrayType(T.IntegerType()))), T.StructField("items", T.ArrayType(T.StringType()))]
    names = [f.name for f in new]
    out = docs.drop(*names)
    spark, first, held = docs.sparkSession, True, None
    for items in _item_shards(benchmark, shard_words):
        if not first:  # one automaton a pass: what the passes so far have found is written before the next one
            held, before = cut(out, "decontam-pass"), held
            if before is not None:
                discard(before)
            out = held
        automaton = spark.sparkContext.broadcast(WordAutomaton(items, window))
        carried = out.drop(*names)

        def run(batches, shared=automaton, first=first, width=len(carried.columns)):
            machine = shared.value
            for batch in batches:
                texts = batch.column(batch.schema.get_field_index("text")).cast(pa.binary()).to_pylist()
                old = None if first else (batch.column(width + 1).to_pylist(), batch.column(width + 2).to_pylist())
                counts, hits, found = [], [], []
                for i, raw in enumerate(texts):
                    words = alnum_words(raw or b"")
                    ids, own, names_found = machine.numbered(words), [], set()
                    for a, b in machine.stretches(ids):
                        machine.scan(ids, a, b, own, names_found)
                    if old is not None:
                        own, names_found = _merged(old[0][i], own), names_found | set(old[1][i])
                    counts.append(len(words)), hits.append(own), found.append(sorted(names_found))
                yield pa.RecordBatch.from_arrays([*batch.columns[:width], pa.array(counts, pa.int64()), pa.array(hits, pa.list_(pa.list_(pa.int32()))), pa.array(found, pa.list_(pa.string()))], names=[*batch.schema.names[:width], *names])

        out = out.mapInArrow(run, T.StructType([*carried.schema.fields, *new]))
        first = False
    return out


#: columns that ``spans`` and ``digest`` add
_DECIDED = ("n_words", "hit_spans", "items", "n_hit", "n_items", "items_sha256", "contaminated")


def digest(marked: DataFrame) -> DataFrame:
    hit = F.aggregate("hit_spans", F.lit(0).cast("long"), lambda s, x: s + (x[1] - x[0]).cast("long"))
    x = marked.withColumn("n_hit", hit)
    bad = (F.col("n_hit") > 0) & (F.col("n_hit") * COVERAGE >= F.col("n_words"))
    return x.withColumns({"n_items": F.size("items").cast("long"), "items_sha256": F.sha2(F.concat_ws(",", "items"), 256), "contaminated": bad})


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Documents that are not contaminated, with their own columns, those with names of the decision's columns included."""
    own = {c: f"_own_{c}" for c in docs.columns if c in _DECIDED}
    found = digest(spans(docs.withColumnsRenamed(own), benchmark)).filter(~F.col("contaminated"))
    return found.select(*[F.col(own.get(c, c)).alias(c) for c in docs.columns])


def remove_spans(text: str | None, hit_spans: list) -> str | None:
    """The text without its hit words: each span goes from its first word's first byte to its last word's last byte."""
    if text is None or not hit_spans:
        return text
    import re

    raw = text.encode()
    at = [m.span() for m in re.finditer(rb"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+", raw)]
    out, last = [], 0
    for a, b in hit_spans:
        out.append(raw[last : at[a][0]])
        last = at[b - 1][1]
    return b"".join([*out, raw[last:]]).decode()


def brute_force(text: str | None, items: list[tuple[object, str | None]], window: int = WINDOW) -> tuple[int, int, list[str]]:
    """n_words, n_hit and sorted items by direct comparison; for tests."""
    words = alnum_words((text or "").encode())
    hit, found = set(), set()
    for key, body in items:
        body_words = alnum_words((body or "").encode())
        n = min(window, len(body_words))
        windows = {tuple(body_words[i : i + n]) for i in range(len(body_words) - n + 1)} if n else set()
        for i in range(len(words) - n + 1) if n else ():
            if tuple(words[i : i + n]) in windows:
                hit.update(range(i, i + n))
                found.add(str(key))
    return len(words), len(hit), sorted(found)


def items_digest(found: list[str]) -> str:
    return hashlib.sha256(",".join(found).encode()).hexdigest()


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    x = digest(spans(docs, table(spark, sf_dir, "benchmark")))
    return x.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


ORACLE = r"""
WITH docs AS (
  SELECT doc_id, row_number() OVER () AS rid, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
items AS (
  SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
iw AS (
  SELECT DISTINCT item, least(13, len(w)) AS n, array_to_string(w[i : i + least(13, len(w)) - 1], ' ') AS win
  FROM items, unnest(generate_series(1, len(w) - least(13, len(w)) + 1)) AS g(i) WHERE len(w) > 0),
ns AS (SELECT DISTINCT n FROM iw),
m AS (
  SELECT rid, i, iw.n, item FROM docs, ns, unnest(generate_series(1, len(w) - ns.n + 1)) AS g(i)
  JOIN iw ON iw.n = ns.n AND iw.win = array_to_string(w[i : i + ns.n - 1], ' ') WHERE len(w) >= ns.n),
h AS (SELECT rid, count(DISTINCT i + k) AS n_hit FROM m, unnest(generate_series(0, m.n - 1)) AS u(k) GROUP BY rid),
f AS (SELECT rid, count(DISTINCT item) AS n_items, string_agg(DISTINCT item, ',' ORDER BY item) AS found FROM m GROUP BY rid)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
  sha256(coalesce(found, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM docs LEFT JOIN h USING (rid) LEFT JOIN f USING (rid)
"""
