"""Removal of long repeats with run-length compressed BWT indexes over content-dealt pieces of the corpus.

Dealing. In every window of ``LENGTH`` bytes the least hash of its ``GRAM``-byte strings is the window's anchor: equal windows have equal
anchors. Neighbouring windows with one anchor form a piece, which goes to the anchor's bucket, so that all places of a
window's content meet in one bucket whatever the size of the corpus. Anchors that occur once are dropped by a count, which is
most of the text. Equal pieces of one anchor count once: all but the first place are repeats as a whole.

Index. In a bucket the different pieces, in order of their first places, are one text. Its suffix array gives the BWT, of which the runs' ends are
kept with their text positions, and is dropped. A run's first suffix has its longest match with its neighbour measured; within
a run the match is the previous position's less one, and the neighbour the previous one's plus one. So one pass over the text streams the matching
statistics, and positions whose match reaches ``LENGTH`` are led from neighbour to neighbour to the first of their equal
windows; of each such group all but the earliest are marked.

An anchor whose different pieces alone would overfill a bucket (``BUCKET_BYTES``) is dealt again by a second anchor under another hash, then a third, and at last by
whole windows, so no bucket grows with a passage that many documents share.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rankjoin.llm.common import cut, discard, table

LENGTH, GRAM = 100, 32
BUCKET_BYTES = 500_000
CHUNK = 1 << 20  # windows handled at once
LEVELS = 3
_A = np.uint64(0x9E3779B97F4A7C15)
_POS = np.uint64((1 << 24) - 1)
_NONE = -(1 << 63)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_TABLES = [_mixed(np.arange(1 + 256 * s, 257 + 256 * s, dtype=np.uint64) * _A) for s in range(LEVELS + 1)]


def pieces(raw: bytes, length: int = LENGTH, gram: int = GRAM, seed: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Anchors, starts and lengths of the pieces of ``raw``; every window of ``length`` bytes lies in exactly one."""
    total = len(raw) - length + 1
    out: list[tuple] = []
    for lo in range(0, max(total, 0), CHUNK):
        h = _TABLES[seed][np.frombuffer(raw, np.uint8, min(CHUNK, total - lo) + length - 1, lo)]
        m = 1
        while m < gram:
            h = h[:-m] * np.uint64(pow(0x2545F4914F6CDD1D, m, 1 << 64)) + h[m:]
            m *= 2
        h = _mixed(h)
        least = (h & ~_POS) | np.arange(len(h), dtype=np.uint64)
        width, m = length - gram + 1, 1
        while m * 2 <= width:
            least = np.minimum(least[:-m], least[m:])
            m *= 2
        if width > m:
            least = np.minimum(least[: m - width], least[width - m :])
        at = (least & _POS).astype(np.int64)
        first = np.flatnonzero(np.concatenate(([True], at[1:] != at[:-1])))
        out.append((h[at[first]], first + lo, np.diff(np.append(first, len(at))) + length - 1))
    if not out:
        return np.empty(0, np.uint64), np.empty(0, np.int64), np.empty(0, np.int64)
    return tuple(np.concatenate(c) for c in zip(*out, strict=True))


def _place(tag: int, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Tag of the text (23 bits), start and length in one number that orders as they do."""
    return (np.int64(tag) << np.int64(38)) | (start.astype(np.int64) << np.int64(7)) | (size.astype(np.int64) - LENGTH)


def _tag(raw: bytes) -> int:
    """The same 23 bits of the text's hash as ``_tag_of`` has."""
    return xxhash.xxh64_intdigest(raw, 42) >> 41


def _start(place: int) -> int:
    return (place >> 7) & ((1 << 31) - 1)


def _size(place: int) -> int:
    return (place & 127) + LENGTH


def suffix_array(symbols: np.ndarray) -> np.ndarray:
    """Order of all suffixes of a sequence of symbols below 511, by prefix doubling from seven symbols."""
    n = len(symbols)
    padded = np.concatenate((symbols.astype(np.int64) + 1, np.zeros(7, np.int64)))
    key = np.zeros(n, dtype=np.int64)
    for j in range(7):
        key = (key << 9) | padded[j : j + n]
    h = 7
    while True:
        order = np.argsort(key, kind="stable")
        rank = np.empty(n, dtype=np.int64)
        rank[order] = np.concatenate(([0], np.cumsum(np.diff(key[order]) != 0)))
        if n == 0 or rank[order[-1]] == n - 1 or h >= n:
            return order
        behind = np.zeros(n, dtype=np.int64)
        behind[: n - h] = rank[h:] + 1
        key = rank * (n + 1) + behind
        h *= 2


class RunIndex:
    """The BWT of a text as runs: the text positions at the first and last place of each run.

    The suffix array is there while the index is built and no longer. What it holds of a position is found from the samples: the suffix before
    that of a position, and the length of their match, follow from the nearest run head at or before the position in the text, as
    within a run both move along with the text.
    """

    def __init__(self, symbols: np.ndarray):
        self.symbols = symbols
        order = suffix_array(symbols)
        before = symbols[order - 1]
        before[order == 0] = -1  # nothing stands before the text
        head = np.flatnonzero(np.concatenate(([True], before[1:] != before[:-1]))) if len(symbols) else np.empty(0, np.int64)
        self.first_sample = order[head]  # text position of the suffix at the head of each run
        self.last_sample = order[np.append(head[1:], len(symbols)) - 1] if len(symbols) else order

    def _heads(self) -> np.ndarray:
        """For each text position the nearest run head at or before it; the text's first position is one."""
        at = np.zeros(len(self.symbols), dtype=np.int64)
        at[self.first_sample] = self.first_sample
        return np.maximum.accumulate(at)

    def neighbours(self) -> np.ndarray:
        """For each text position that of the suffix before its own in order, -1 if there is none."""
        shift = np.zeros(len(self.symbols), dtype=np.int64)
        shift[self.first_sample[1:]] = self.last_sample[:-1] - self.first_sample[1:]
        out = np.arange(len(self.symbols)) + shift[self._heads()]
        out[self.first_sample[:1]] = -1
        return out

    def statistics(self) -> np.ndarray:
        """For each text position the length of the match with the suffix before it in order.

        Measured at run heads against the end of the run before; elsewhere one less than at the previous position.
        """
        n = len(self.symbols)
        at, near = self.first_sample[1:], self.last_sample[:-1]
        match = np.zeros(len(at), dtype=np.int64)
        ended = np.append(self.symbols, np.int16(-1))
        live, lo, step = np.arange(len(at)), 0, 16
        while len(live):
            reach = np.arange(lo, lo + step)
            same = ended[np.minimum(at[live, None] + reach, n)] == ended[np.minimum(near[live, None] + reach, n)]
            whole = same.all(1)
            match[live] = lo + np.where(whole, step, np.argmin(same, axis=1))
            live, lo = live[whole], lo + step
        known = np.zeros(n, dtype=np.int64)
        known[at] = match + at
        known[self.first_sample[:1]] = self.first_sample[:1]
        return known[self._heads()] - np.arange(n)


def repeated_windows(parts: list[bytes], length: int = LENGTH) -> list[list[tuple[int, int]]]:
    """For each part the [from, to) ranges of window starts whose window also starts earlier in the list."""
    sizes = np.array([len(p) for p in parts], dtype=np.int64)
    begin = np.concatenate(([0], np.cumsum(sizes + 1)))
    symbols = np.zeros(int(begin[-1]), dtype=np.int16)
    inside = np.ones(len(symbols), dtype=bool)
    inside[begin[1:] - 1] = False
    symbols[inside] = np.frombuffer(b"".join(parts), np.uint8).astype(np.int16) + 1
    index = RunIndex(symbols)
    linked = np.flatnonzero(index.statistics() >= length)  # equal to the window at their neighbour
    first = np.arange(len(symbols))
    first[linked] = index.neighbours()[linked]
    while len(linked) and (first[linked] != (far := first[first[linked]])).any():
        first[linked] = far  # to the first window of the group in order
    groups, at = np.unique(first[linked], return_index=True)
    least = np.minimum(groups, linked[at])  # of equal windows the one that starts earliest
    hit = np.zeros(len(symbols) + 1, dtype=np.int8)
    hit[linked] = linked != least[np.searchsorted(groups, first[linked])]
    hit[groups] = groups != least
    for b, s in zip(begin[:-1].tolist(), sizes.tolist(), strict=True):
        hit[b + max(0, s - length + 1) : b + s + 1] = 0
    edge = np.flatnonzero(np.diff(np.concatenate(([0], hit))))
    out: list[list[tuple[int, int]]] = [[] for _ in parts]
    of = np.searchsorted(begin, edge[::2], side="right") - 1
    for k, a, b in zip(of.tolist(), edge[::2].tolist(), edge[1::2].tolist(), strict=True):
        out[k].append((a - int(begin[k]), b - int(begin[k])))
    return out


def _key() -> F.Column:
    return F.coalesce(F.col("doc_id").cast("long"), F.lit(_NONE).cast("long")).alias("d")


def _tag_of(text: str) -> F.Column:
    return F.shiftrightunsigned(F.xxhash64(text), 41)


def _anchor_rows(docs: DataFrame) -> DataFrame:
    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 256):
                got = [pieces(t or b"")[0] for t in b.column(0).slice(lo, 256).cast(pa.binary()).to_pylist()]
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(got).view(np.int64))], names=["a"])

    return docs.select("text").mapInArrow(run, "a long")


def _piece_rows(docs: DataFrame) -> DataFrame:
    """a, g (hash of the piece), d, pos of every piece."""

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 256):
                out = [(np.empty(0, np.int64),) * 4]
                for d, raw in zip(b.column(0).slice(lo, 256).to_pylist(), b.column(1).slice(lo, 256).cast(pa.binary()).to_pylist(), strict=True):
                    if raw and len(raw) >= LENGTH:
                        a, start, size = pieces(raw)
                        g = np.fromiter((xxhash.xxh3_64_intdigest(raw[s : s + n]) for s, n in zip(start.tolist(), size.tolist(), strict=True)), dtype=np.uint64, count=len(a))
                        out.append((a.view(np.int64), g.view(np.int64), np.full(len(a), d, dtype=np.int64), _place(_tag(raw), start, size)))
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], names=["a", "g", "d", "pos"])

    return docs.select(_key(), "text").mapInArrow(run, "a long, g long, d long, pos long")


def _cut_out(docs: DataFrame, firsts: DataFrame) -> DataFrame:
    """a, d, pos, body of the pieces in ``firsts`` (a, d, pos)."""
    wanted = firsts.groupBy(F.col("d").alias("_d"), F.shiftright("pos", 38).alias("_t")).agg(F.collect_list(F.struct("pos", "a")).alias("w"))

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 64):
                part = b.slice(lo, 64)
                rows: tuple[list, list, list, list] = ([], [], [], [])
                for d, raw, want in zip(part.column(0).to_pylist(), part.column(1).cast(pa.binary()).to_pylist(), part.column(2).to_pylist(), strict=True):
                    tag = _tag(raw)
                    for w in want:
                        if w["pos"] >> 38 == tag:
                            s = _start(w["pos"])
                            rows[0].append(w["a"]), rows[1].append(d), rows[2].append(w["pos"]), rows[3].append(raw[s : s + _size(w["pos"])])
                yield pa.RecordBatch.from_arrays([*[pa.array(c, pa.int64()) for c in rows[:3]], pa.array(rows[3], pa.binary())], names=["a", "d", "pos", "body"])

    texts = docs.filter(F.col("text").isNotNull()).select(_key(), "text", _tag_of("text").alias("t"))
    return texts.join(wanted, (F.col("d") == F.col("_d")) & (F.col("t") == F.col("_t"))).select("d", "text", "w").mapInArrow(run, "a long, d long, pos long, body binary").distinct()


def _finer(crowded: DataFrame, level: int) -> DataFrame:
    """a, g, d, pos, body: crowded pieces dealt again by a further anchor, or at the last level by whole windows."""

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 256):
                part = b.slice(lo, 256)
                rows: tuple[list, list, list, list, list] = ([], [], [], [], [])
                for a, d, pos, body in zip(*(part.column(k).to_pylist() for k in range(4)), strict=True):
                    tag, base = pos >> 38, _start(pos)
                    if level < LEVELS:
                        found, start, size = pieces(body, seed=level)
                        near = _mixed(found * _A + np.array([a], np.int64).view(np.uint64)).view(np.int64).tolist()
                    else:
                        start = np.arange(len(body) - LENGTH + 1)
                        size = np.full(len(start), LENGTH)
                        near = [a ^ (xxhash.xxh3_64_intdigest(body[s : s + LENGTH], seed=7) - (1 << 63)) for s in start.tolist()]
                    places = _place(tag, start + base, size).tolist()
                    for k, s, n, p in zip(near, start.tolist(), size.tolist(), places, strict=True):
                        own = body[s : s + n]
                        rows[0].append(k), rows[1].append(xxhash.xxh3_64_intdigest(own) - (1 << 63)), rows[2].append(d), rows[3].append(p), rows[4].append(own)
                yield pa.RecordBatch.from_arrays([*[pa.array(c, pa.int64()) for c in rows[:4]], pa.array(rows[4], pa.binary())], names=["a", "g", "d", "pos", "body"])

    return crowded.select("a", "d", "pos", "body").mapInArrow(run, "a long, g long, d long, pos long, body binary")


def _indexed(parts: DataFrame) -> DataFrame:
    """d, pos of the repeated windows (as ranges) in pieces (a, d, pos, body), by an index for each bucket of anchors."""
    total = parts.agg(F.sum(F.length("body"))).first()[0] or 0
    buckets = max(1, -(-int(total) // BUCKET_BYTES))

    def run(key, got):
        order = np.lexsort((got.column("pos").to_numpy(), got.column("d").to_numpy()))
        rows = got.take(pa.array(order))
        ds, poss, bodies = (rows.column(c).to_pylist() for c in ("d", "pos", "body"))
        out_d, out_p = [], []
        for d, pos, ranges in zip(ds, poss, repeated_windows(bodies), strict=True):
            for a, b in ranges:
                out_d.append(d)
                out_p.append(((pos >> 38) << 38) | ((_start(pos) + a) << 7) | (b - a - 1))
        return pa.table({"d": pa.array(out_d, pa.int64()), "pos": pa.array(out_p, pa.int64())})

    return parts.withColumn("_bucket", F.pmod(F.xxhash64("a"), F.lit(buckets))).groupBy("_bucket").applyInArrow(run, "d long, pos long")


def _first_places(rows: DataFrame, *more: str) -> DataFrame:
    return rows.groupBy("a", "g").agg(F.min(F.struct("d", "pos", *more)).alias("f"), F.count(F.lit(1)).alias("n"))


def _later(rows: DataFrame, firsts: DataFrame) -> DataFrame:
    """d, pos of the pieces that are equal to an earlier one."""
    seen = firsts.filter("n > 1").select(F.col("a").alias("_a"), F.col("g").alias("_g"), F.col("f.d").alias("_fd"), F.col("f.pos").alias("_fp"))
    on = (F.col("a") == F.col("_a")) & (F.col("g") == F.col("_g"))
    return rows.join(seen, on).filter((F.col("d") != F.col("_fd")) | (F.col("pos") != F.col("_fp"))).select("d", "pos")


def _shared(firsts: DataFrame) -> DataFrame:
    """Different pieces (a, d, pos, ...) of anchors that have several, with the bytes m of all of the anchor's."""
    own = F.col("f.pos").bitwiseAND(F.lit(127)) + LENGTH
    many = firsts.groupBy(F.col("a").alias("_a")).agg(F.sum(own).alias("m"), F.count(F.lit(1)).alias("_n")).filter("_n > 1").drop("_n")
    return firsts.join(many, F.col("a") == F.col("_a")).select("a", "f.*", "m")


def marks(docs: DataFrame) -> DataFrame:
    """d (doc_id, or the least long for null) and pos: ranges of windows that also start earlier, tagged by text."""
    anchors = _anchor_rows(docs).groupBy("a").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select(F.col("a").alias("_a"))
    anchors = cut(anchors, "repeat-anchors")
    rows = cut(_piece_rows(docs).join(anchors, F.col("a") == F.col("_a")).drop("_a"), "repeat-pieces")
    discard(anchors)
    firsts = cut(_first_places(rows), "repeat-firsts")
    found = [cut(_later(rows, firsts), "repeat-marks")]
    discard(rows)
    shared = cut(_shared(firsts), "repeat-shared")
    discard(firsts)
    parts = cut(_cut_out(docs, shared.select("a", "d", "pos")), "repeat-bodies")
    many = shared.groupBy(F.col("a").alias("_a")).agg(F.max("m").alias("m")).filter(F.col("m") > BUCKET_BYTES).select("_a")
    calm = cut(parts.join(many, F.col("a") == F.col("_a"), "left_anti"), "repeat-calm")
    crowded = cut(parts.join(many, F.col("a") == F.col("_a"), "left_semi"), "repeat-crowded")
    discard(parts)
    found.append(cut(_indexed(calm), "repeat-marks"))
    discard(calm)
    for level in range(1, LEVELS + 1):
        if crowded.isEmpty():
            break
        fine = cut(_finer(crowded, level), "repeat-finer")
        firsts = cut(_first_places(fine, "body"), "repeat-firsts")
        found.append(cut(_later(fine.drop("body"), firsts), "repeat-marks"))
        discard(fine), discard(crowded)
        if level == LEVELS:
            break
        several = _shared(firsts)
        found.append(cut(_indexed(several.filter(F.col("m") <= BUCKET_BYTES).select("a", "d", "pos", "body")), "repeat-marks"))
        crowded = cut(several.filter(F.col("m") > BUCKET_BYTES).select("a", "d", "pos", "body"), "repeat-crowded")
        discard(firsts)
    out = found[0]
    for more in found[1:]:
        out = out.unionByName(more)
    return out


def removed_runs(raw: bytes, places: list[int]) -> list[tuple[int, int]]:
    """Maximal removed byte ranges of a text from its marks; marks of another text with the same id do not count."""
    tag = _tag(raw)
    out: list[list[int]] = []
    for a, b in sorted((_start(p), _start(p) + _size(p)) for p in places if p >> 38 == tag):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def dedup(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and kept (the remaining bytes) of every row of ``docs`` (doc_id, text).

    Null text is empty; texts are read whole; a null id comes before all others; rows with one id are ordered by a hash of their
    text, and rows equal in id and text are one document, all with its result. An empty table gives an empty result.
    """
    places = marks(docs).groupBy(F.col("d").alias("_d"), F.shiftright("pos", 38).alias("_t")).agg(F.collect_list("pos").alias("p"))
    on = (F.col("d") == F.col("_d")) & (F.col("t") == F.col("_t"))  # rows that share an id, or have none, are apart by their text
    texts = docs.select("doc_id", "text", _key(), _tag_of("text").alias("t")).join(places, on, "left").select("doc_id", "text", "p")
    schema = T.StructType([docs.schema["doc_id"], *[T.StructField(n, T.LongType()) for n in ("n_bytes", "n_removed", "n_spans")], T.StructField("kept_sha256", T.StringType()), T.StructField("kept", T.BinaryType())])

    def run(batches):
        for b in batches:
            out: tuple[list, ...] = ([], [], [], [], [])
            for raw, p in zip(b.column(1).cast(pa.binary()).to_pylist(), b.column(2).to_pylist(), strict=True):
                raw = raw or b""
                runs = removed_runs(raw, p) if p else []
                last, kept = 0, []
                for s, e in runs:
                    kept.append(raw[last:s])
                    last = e
                body = b"".join([*kept, raw[last:]])
                for col, v in zip(out, (len(raw), len(raw) - len(body), len(runs), hashlib.sha256(body).hexdigest(), body), strict=True):
                    col.append(v)
            yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(c, pa.int64()) for c in out[:3]], pa.array(out[3], pa.string()), pa.array(out[4], pa.binary())], names=schema.names)

    return texts.mapInArrow(run, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup(table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")
