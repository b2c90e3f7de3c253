"""Jaccard join of word-shingle sets with PartEnum signatures, and the components of its links.

Sets are banded by size: a step grows by 1 / similarity, a band is three steps, neighbouring bands share a step, so any two
sets that can link meet in a band. In a band two linked sets differ in at most h elements (h follows from the
sizes). The domain of shingle hashes is partitioned into more than h parts, and a signature is the hash of a set's
content in a part, so linked sets share one. Where h is small (at most ``ENUMERATE``), the domain falls into h + 2 parts
and the signatures are those of all pairs of parts.

A set emits its first q parts only, q being h for its largest possible partner plus 1 and a slack s. Two linked sets agree
in s + 1 of the parts that both emit, so a set with at most s empty parts among its q can leave the empty ones out: if
all agreeing parts were empty, both sets would have more than s. Sets with more emit them too. Nothing is lost.

Equal sets are one class from the start. A signature's sets are not paired with each other but with two of them that a hash
of the sets draws, the same in every signature that holds them. Of its partners of all signatures a set keeps two, that of most signatures
and one more, so at most two pairs a set are compared. Links give components, and only signatures whose sets lie in several go on: the pairs
of signatures of two sets directly, the sets of larger ones
in blocks of at most about ``BLOCK``, as folded parity sketches, and the pairs left then as whole ones: bit strings whose distance is at most the number of elements in
which two sets differ. Pairs across components that the sketches cannot rule out are compared in full; a task never writes
the others, and never holds more than two blocks. At first each set is compared with the ``NEAREST`` of such partners only, over all its signatures. Signatures where that left any out
go through it again, between the new components, while it finds many links, and at last with all partners.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankjoin.llm.common import cut, discard, space_words, table
from rankjoin.llm.components import components, joined

WORDS, NUM, DEN = 4, 85, 100
ENUMERATE = 3
BLOCK = 1024
SKETCH_BITS = 2048
OWN = 12
FEW = 10
NEAREST = 4
AT_HAND = 50_000
MAX_KNOWN = 400_000
_A, _B, _C = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective mix of 64-bit values."""
    x = (x ^ (x >> np.uint64(30))) * _B
    x = (x ^ (x >> np.uint64(27))) * _C
    return x ^ (x >> np.uint64(31))


class Shingler(dict):
    """Distinct shingle hashes of a text, ascending; fewer than ``words`` words make one shingle, none make none.

    The dictionary numbers the words that it has met; ``parts[k]`` holds, by number, what a word adds at place k of a shingle.
    """

    def __init__(self, words: int = WORDS):
        super().__init__()
        self.n, self.parts = words, np.empty((words, 1 << 12), dtype=np.uint64)
        self.factors = [np.uint64(pow(int(_A), words - 1 - k, 1 << 64)) for k in range(words)]

    def _meet(self, words: list[bytes]) -> None:
        """Number new words and fill in their parts."""
        start = len(self)
        for w in words:
            self.setdefault(w, len(self))
        new = list(itertools.islice(reversed(self), len(self) - start))[::-1]
        while self.parts.shape[1] < len(self):
            self.parts = np.concatenate((self.parts, np.empty_like(self.parts)), axis=1)
        h = np.array(list(map(xxhash.xxh3_64_intdigest, new)), dtype=np.uint64)
        for k in range(self.n):
            self.parts[k, start : len(self)] = mixed(h + np.uint64(k)) * self.factors[k]

    def __call__(self, raw: bytes) -> np.ndarray:
        words = space_words(raw)
        if not words:
            return np.empty(0, np.uint64)
        if len(words) < self.n:
            return np.array([xxhash.xxh3_64_intdigest(b" ".join(words), seed=len(words))], dtype=np.uint64)
        if len(self) > MAX_KNOWN:
            self.clear()
        at = np.fromiter(map(self.get, words, itertools.repeat(-1)), dtype=np.int64, count=len(words))
        if (unmet := np.flatnonzero(at < 0)).size:
            self._meet([words[i] for i in unmet])
            at[unmet] = [self[words[i]] for i in unmet]
        m = len(at) - self.n + 1
        out = self.parts[0][at[:m]]
        for k in range(1, self.n):
            out += self.parts[k][at[k : k + m]]
        out = mixed(out)
        out.sort()
        return out[np.concatenate(([True], out[1:] != out[:-1]))]


class Bands:
    """The size bands of a similarity num / den and the signatures of sets in them."""

    def __init__(self, num: int = NUM, den: int = DEN):
        self.num, self.den, self.starts = num, den, [1]

    def _step(self, i: int) -> int:
        while len(self.starts) <= i:
            self.starts.append(self.starts[-1] * self.den // self.num + 1)
        return self.starts[i]

    def differ(self, total: int) -> int:
        """The most elements in which two linked sets of so many elements together differ."""
        return (self.den - self.num) * total // (self.den + self.num)

    def of(self, size: int) -> list[int]:
        i = 0
        while self._step(i + 1) <= size:
            i += 1
        return [i // 2] if i % 2 or i == 0 else [i // 2 - 1, i // 2]

    def signatures(self, shingles: np.ndarray, level: int = 0) -> np.ndarray:
        x = len(shingles)
        out = []
        for band in self.of(x) if x else ():
            largest = self._step(2 * band + 3) - 1
            h = self.differ(2 * largest)
            seed = np.array([band * 1009 + level + 1], dtype=np.uint64) * _A
            spread, content = mixed(shingles ^ seed), mixed(shingles + mixed(seed))
            if h <= ENUMERATE:
                n = h + 2 if h else 1
                part = (spread % np.uint64(n)).astype(np.int64)
                sums = np.array([content[part == p].sum(dtype=np.uint64) for p in range(n)], dtype=np.uint64)
                sets = list(itertools.combinations(range(n), 2)) if h else [(0,)]
                got = np.array([sums[list(c)].sum(dtype=np.uint64) for c in sets], dtype=np.uint64)
                label = np.arange(len(sets), dtype=np.uint64)
            else:
                slack = 2 + h // 25
                n = h + 1 + slack
                q = self.differ(x + min(largest, x * self.den // self.num)) + 1 + slack
                part = (spread % np.uint64(n)).astype(np.int64)
                inside = part < q
                part, content = part[inside], content[inside]
                # sums of 32-bit halves are exact in doubles, so parts are summed up without sorting
                low = np.bincount(part, (content & np.uint64(0xFFFFFFFF)).astype(np.float64), minlength=q)
                high = np.bincount(part, (content >> np.uint64(32)).astype(np.float64), minlength=q)
                label = np.flatnonzero(np.bincount(part, minlength=q))
                got = low[label].astype(np.uint64) + mixed(high[label].astype(np.uint64))
                if q - len(label) > slack:
                    empty = np.setdiff1d(np.arange(q), label)
                    label, got = np.concatenate((label, empty)), np.concatenate((got, np.zeros(len(empty), np.uint64)))
                label = label.astype(np.uint64)
            out.append(mixed(got + mixed(label * _B + seed)))
        return np.concatenate(out) if out else np.empty(0, np.uint64)


def linked(a: np.ndarray, b: np.ndarray, num: int = NUM, den: int = DEN) -> bool:
    if not len(a) or not len(b) or den * min(len(a), len(b)) < num * max(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return den * both >= num * (len(a) + len(b) - both)


def _texts(batch, name: str = "text") -> list:
    return batch.column(batch.schema.get_field_index(name)).cast(pa.binary()).to_pylist()


def classes(docs: DataFrame, bands: Bands, words: int = WORDS) -> DataFrame:
    """A row a document: doc_id, th (a hash of the text), n_shingles, fp (16 bytes that name the set), ptr (8 of them, which may be shared by
    chance), its sketch, that folded to half its bits, and its signatures. All later steps but the last comparison work on these, without the texts.
    """

    def run(batches):
        shingler = Shingler(words)
        for b in batches:
            for lo in range(0, b.num_rows, 512):
                part = b.slice(lo, 512)
                sets = [shingler(t or b"") for t in _texts(part)]
                names = [xxhash.xxh3_128_digest(s.tobytes()) for s in sets]
                ptr = np.frombuffer(b"".join(names), dtype=">i8")[::2].astype(np.int64)
                sigs = [bands.signatures(s) for s in sets]
                ends = np.cumsum([0, *map(len, sigs)]).astype(np.int32)
                flat = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(sigs).view(np.int64)))
                sketches = [sketch(s) for s in sets]
                columns = [part.column(0), part.column(1), pa.array([len(s) for s in sets], pa.int64()), pa.array(names, pa.binary()), pa.array(ptr), pa.array(sketches, pa.binary()), pa.array([folded(s, len(s) // 2) for s in sketches], pa.binary()), flat]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "th", "n_shingles", "fp", "ptr", "sketch", "fold", "sigs"])

    return docs.select("doc_id", F.xxhash64("text").alias("th"), "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, th long, n_shingles long, fp binary, ptr long, sketch binary, fold binary, sigs array<long>")


def sketch(shingles: np.ndarray) -> bytes:
    """Parities of the numbers of elements in each cell; equal elements cancel out between two sets. SKETCH_BITS cells, and for sets of
    more than half as many elements twice as many cells as elements, so that large sets are told apart as well as small ones."""
    cells = max(SKETCH_BITS, 1 << (2 * len(shingles) - 1).bit_length()) if len(shingles) else SKETCH_BITS
    cell = (mixed(shingles ^ _C) & np.uint64(cells - 1)).astype(np.int64)
    return np.packbits((np.bincount(cell, minlength=cells) & 1).astype(np.uint8)).tobytes()


def folded(bits: bytes, size: int) -> bytes:
    """Halves of a sketch on each other until it has ``size`` bytes: the sketch of as many cells."""
    while len(bits) > size:
        half = len(bits) // 2
        bits = (int.from_bytes(bits[:half], "big") ^ int.from_bytes(bits[half:], "big")).to_bytes(half, "big")
    return bits


def distance(a: bytes, b: bytes) -> int:
    """Least number of elements in which sets with these sketches differ."""
    size = min(len(a), len(b))
    return (int.from_bytes(folded(a, size), "big") ^ int.from_bytes(folded(b, size), "big")).bit_count()


def _close_pairs(members: DataFrame, bands: Bands) -> DataFrame:
    """p, ptr of all pairs of one signature, in different components, whose folded sketches and sizes allow a link; see ``_near_pairs``."""
    return _near_pairs(members, bands, None).select("p", "ptr")


def _nearest_pairs(members: DataFrame, bands: Bands) -> DataFrame:
    """p, ptr, kept, more: of the pairs of ``_near_pairs`` a set keeps, with later ones, its NEAREST over all signatures; ``more`` is the signature
    if a pair of it was left out, there or here, else null."""
    near = _near_pairs(members, bands, NEAREST).withColumn("kept", F.dense_rank().over(Window.partitionBy("p").orderBy("apart", "ptr")) <= NEAREST)
    return near.select("p", "ptr", "kept", F.when(F.col("more") | ~F.col("kept"), F.col("sig")).alias("more"))


def _near_pairs(members: DataFrame, bands: Bands, most: int | None) -> DataFrame:
    """p, ptr, sig, apart, more of the pairs of one signature, in different components, whose folded sketches and sizes allow a link: of those of
    a set p with later ones of its unit the ``most`` least distant; ``apart`` is their sketches' distance, ``more`` whether p has others there.

    ``members``: sig, ptr, comp, n (set size), fold, own (the OWN least of such signatures of the set), _n
    (sets of the signature). A pair is not written under a signature if both lists hold a lesser one: its least common signature, which no
    list can forbid, writes it. A signature of more than BLOCK sets is dealt into blocks by a
    hash, and every pair of its blocks is a unit of work; rows of a unit stand together in a sorted partition.
    """
    blocks = F.ceil(F.col("_n") / BLOCK).cast("int")
    x = members.withColumn("_nb", blocks).withColumn("_i", F.pmod(F.xxhash64("ptr"), F.col("_nb")).cast("int"))
    x = x.withColumn("_j", F.explode(F.sequence(F.lit(0), F.col("_nb") - 1)))
    x = x.withColumn("_unit", F.xxhash64("sig", F.least("_i", "_j"), F.greatest("_i", "_j"))).withColumn("_mixed", F.col("_i") != F.col("_j"))
    x = x.select("_unit", "sig", "ptr", "comp", "n", "fold", "_i", "_mixed", "own")

    def unit(sig: int, rows: list[tuple], out: tuple[list, ...]) -> None:
        if len(rows) < 2:
            return
        rows.sort(key=lambda r: r[0])
        ptr = np.array([r[0] for r in rows], dtype=np.int64)
        comp = np.unique([r[1] for r in rows], return_inverse=True)[1] if len({r[1] for r in rows}) > 1 else None
        if comp is None:
            return
        size = np.array([r[2] for r in rows], dtype=np.int64)
        cells = min(len(r[3]) for r in rows)
        bits = np.frombuffer(b"".join(folded(r[3], cells) for r in rows), dtype=np.uint64).reshape(len(rows), -1)
        block, mixed_ = np.array([r[4] for r in rows]), rows[0][5]
        own = [frozenset(r[6]) for r in rows]
        for k in range(len(rows) - 1):
            later = slice(k + 1, None)
            able = comp[later] != comp[k]
            if mixed_:
                able &= block[later] != block[k]
            at = np.flatnonzero(able) + k + 1
            if len(at):
                apart = np.bitwise_count(bits[at] ^ bits[k]).sum(axis=1, dtype=np.int64)
                fit = (apart <= (bands.den - bands.num) * (size[at] + size[k]) // (bands.den + bands.num)) & (bands.den * np.minimum(size[at], size[k]) >= bands.num * np.maximum(size[at], size[k]))
                order = np.flatnonzero(fit) if most is None else np.flatnonzero(fit)[np.argsort(apart[fit], kind="stable")]
                mine = ((j, d) for j, d in zip(at[order].tolist(), apart[order].tolist(), strict=True) if min(own[k] & own[j], default=sig) >= sig)
                kept = list(itertools.islice(mine, most))
                more = next(mine, None) is not None
                for j, d in kept:
                    for column, value in zip(out, (int(ptr[k]), int(ptr[j]), sig, d, more), strict=True):
                        column.append(value)

    def run(batches):
        now, rows = None, []
        for b in batches:
            out: tuple[list, ...] = ([], [], [], [], [])
            keys = list(zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True))
            for key, row in zip(keys, zip(*(c.to_pylist() for c in b.columns[2:]), strict=True), strict=True):
                if key != now:
                    unit(now and now[1], rows, out)
                    now, rows = key, []
                rows.append(row)
            yield batch(out)
        out = ([], [], [], [], [])
        unit(now and now[1], rows, out)
        yield batch(out)

    def batch(out):
        return pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in out[:4]), pa.array(out[4], pa.bool_())], names=["p", "ptr", "sig", "apart", "more"])

    return x.repartition("_unit").sortWithinPartitions("_unit", "sig").mapInArrow(run, "p long, ptr long, sig long, apart long, more boolean")


def _fit(bands: Bands, n: str, m: str) -> Column:
    """Whether sets of n and m elements can link."""
    return F.least(n, m) * bands.den >= F.greatest(n, m) * bands.num


def _drawn_pairs(members: DataFrame, label: DataFrame, bands: Bands) -> DataFrame:
    """p, ptr of pairs of one signature, in different components and of sizes that can link, at most two a set.

    ``members``: sig, ptr; ``label``: ptr, n, comp. A hash of the sets puts one first and one last in a signature; these are the others'
    partners. A set keeps the partner of most signatures and one that a hash picks.
    """
    x = members.select("sig", "ptr").join(label.select("ptr", "n", "comp"), "ptr")
    at = F.struct(F.xxhash64("ptr").alias("h"), "ptr", "n", "comp")
    ends = x.groupBy("sig").agg(F.array(F.min(at), F.max(at)).alias("ends")).select("sig", F.explode("ends").alias("e"))
    x = x.join(ends.select("sig", F.col("e.ptr").alias("q"), F.col("e.n").alias("m"), F.col("e.comp").alias("other")), "sig").filter((F.col("comp") != F.col("other")) & _fit(bands, "n", "m"))
    x = x.groupBy("ptr", "q").agg(F.count(F.lit(1)).alias("c"), F.xxhash64("ptr", "q").alias("h"))
    x = x.groupBy("ptr").agg(F.array(F.max_by("q", F.struct("c", "h")), F.max_by("q", "h")).alias("qs")).select("ptr", F.explode("qs").alias("q"))
    return x.select(F.least("ptr", "q").alias("p"), F.greatest("ptr", "q").alias("ptr")).distinct()


def _sets_of(docs: DataFrame, wanted: DataFrame, words: int) -> DataFrame:
    """ptr, fp, shingles (bytes) of the classes in ``wanted`` (ptr, fp, rep, rep_th: the id of one document of each and its text's hash)."""

    def run(batches):
        shingler = Shingler(words)
        for b in batches:
            for lo in range(0, b.num_rows, 512):
                part = b.slice(lo, 512)
                sets = [shingler(t or b"").tobytes() for t in _texts(part)]
                right = [k for k, (s, fp) in enumerate(zip(sets, part.column(1).to_pylist(), strict=True)) if xxhash.xxh3_128_digest(s) == fp]
                yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(right, pa.int64())), part.column(1).take(pa.array(right, pa.int64())), pa.array([sets[k] for k in right], pa.binary())], names=["ptr", "fp", "shingles"])

    texts = docs.select("doc_id", "text", F.xxhash64("text").alias("th"))
    mine = texts.join(wanted, F.col("doc_id").eqNullSafe(F.col("rep")) & (F.col("th") == F.col("rep_th"))).select("ptr", "fp", "text")
    return mine.mapInArrow(run, "ptr long, fp binary, shingles binary").dropDuplicates(["ptr", "fp"])


def _possible(pairs: DataFrame, named: DataFrame, bands: Bands) -> DataFrame:
    """The pairs (p, ptr) whose sizes and sketches allow a link."""

    def run(batches):
        for b in batches:
            m, n = (b.column(k).to_numpy() for k in (2, 3))
            apart = np.array([distance(x, y) for x, y in zip(b.column(4).to_pylist(), b.column(5).to_pylist(), strict=True)], dtype=np.int64)
            fit = (apart <= (bands.den - bands.num) * (m + n) // (bands.den + bands.num)) & (bands.den * np.minimum(m, n) >= bands.num * np.maximum(m, n))
            yield pa.RecordBatch.from_arrays([c.filter(pa.array(fit)) for c in b.columns[:2]], names=["p", "ptr"])

    right = named.select("ptr", F.col("n").alias("nb"), F.col("sketch").alias("kb"))
    left = named.select(F.col("ptr").alias("p"), F.col("n").alias("na"), F.col("sketch").alias("ka"))
    return pairs.join(right, "ptr").join(left, "p").select("p", "ptr", "na", "nb", "ka", "kb").mapInArrow(run, "p long, ptr long").distinct()


def _compared(docs: DataFrame, pairs: DataFrame, named: DataFrame, words: int, num: int, den: int) -> DataFrame:
    """a, b (fp) of the pairs (p, ptr) whose sets link; only the texts of these pairs are fetched, and for at most AT_HAND pairs the others are not dealt out."""
    pairs = cut(pairs, "join-pairs")
    wanted = pairs.select(F.col("p").alias("ptr")).union(pairs.select("ptr")).distinct().join(named.select("ptr", "fp", "rep", "rep_th"), "ptr")
    if pairs.count() <= AT_HAND:
        wanted = F.broadcast(wanted)
    sets = cut(_sets_of(docs, wanted, words), "join-sets")
    links = cut(_links(pairs, sets, num, den).distinct(), "join-links")
    discard(sets), discard(pairs)
    return links


def _links(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """a, b (fp) of the pairs (p, ptr) whose sets link."""

    def run(batches):
        for b in batches:
            cols = [b.column(b.schema.get_field_index(n)).to_pylist() for n in ("fa", "fb", "sa", "sb")]
            hit = [(x, y) for x, y, s, t in zip(*cols, strict=True) if x != y and linked(np.frombuffer(s, np.uint64), np.frombuffer(t, np.uint64), num, den)]
            yield pa.RecordBatch.from_arrays([pa.array([h[k] for h in hit], pa.binary()) for k in (0, 1)], names=["a", "b"])

    right = sets.select("ptr", F.col("fp").alias("fb"), F.col("shingles").alias("sb"))
    left = sets.select(F.col("ptr").alias("p"), F.col("fp").alias("fa"), F.col("shingles").alias("sa"))
    return pairs.join(right, "ptr").join(left, "p").select("fa", "fb", "sa", "sb").mapInArrow(run, "a binary, b binary")


def labelled(docs: DataFrame, words: int = WORDS, num: int = NUM, den: int = DEN) -> DataFrame:
    """doc_id, th, n_shingles, comp (a name of the component, null without words), component_id of every row of ``docs`` (needs doc_id, text).

    Null and blank texts have the empty set, link with nothing and keep their own id as component. A null id never is a
    component's name unless all its documents have none. Repeated rows and equal texts are one class. An empty table gives an
    empty result.
    """
    bands = Bands(num, den)
    slim = cut(classes(docs, bands, words), "join-classes")
    named = slim.filter(F.col("n_shingles") > 0).groupBy("fp", "ptr", F.col("n_shingles").alias("n"), "sketch", "fold").agg(F.min("doc_id").alias("rep"), F.coalesce(F.min_by("th", "doc_id"), F.min("th")).alias("rep_th"))
    named = cut(named, "join-named")
    rows = slim.select(F.explode("sigs").alias("sig"), "ptr")
    shared = cut(rows.groupBy("sig").agg(F.min("ptr").alias("_lo"), F.max("ptr").alias("_hi")).filter("_lo != _hi").select("sig"), "join-shared")
    unsettled = cut(rows.join(shared, "sig").distinct(), "join-members")
    discard(shared)
    alone = named.select("ptr", "n", "fold", F.col("fp").alias("comp"))
    links = _compared(docs, _possible(_drawn_pairs(unsettled, alone, bands), named, bands), named, words, num, den)
    comp, before = components(links), links.count()

    def placed(comp: DataFrame, members: DataFrame) -> tuple[DataFrame, DataFrame]:
        """The classes with their components, and those of ``members`` (discarded) whose signatures lie in several."""
        label = named.select("ptr", "n", "fold", "fp").join(comp.withColumnRenamed("node", "fp"), "fp", "left").withColumn("comp", F.coalesce("comp", "fp")).drop("fp")
        state = members.select("sig", "ptr").join(label.select("ptr", "comp"), "ptr")
        state = state.groupBy("sig").agg(F.min("comp").alias("_lo"), F.max("comp").alias("_hi"), F.count(F.lit(1)).alias("_n")).filter("_lo != _hi")
        left = cut(members.select("sig", "ptr").join(state.select("sig", "_n"), "sig"), "join-unsettled")
        discard(members)
        return label, left

    label, unsettled = placed(comp, unsettled)
    two = unsettled.filter("_n = 2").join(label.select("ptr", "n"), "ptr").groupBy("sig").agg(F.min("ptr").alias("p"), F.max("ptr").alias("ptr"), F.min("n").alias("n"), F.max("n").alias("m"))
    two = two.filter(_fit(bands, "n", "m")).select("p", "ptr").distinct()
    whole = False
    while True:
        many = unsettled.filter("_n > 2")
        own = many.groupBy("ptr").agg(F.slice(F.sort_array(F.collect_list("sig")), 1, OWN).alias("own"))
        many = many.join(label.join(own, "ptr"), "ptr")
        near = _close_pairs(many, bands).withColumns({"kept": F.lit(True), "more": F.lit(None).cast("long")}) if whole else _nearest_pairs(many, bands)
        near = cut(near.distinct(), "join-close")
        pairs = near.filter("kept").select("p", "ptr")
        pairs = pairs if two is None else pairs.union(two)
        more, two = _compared(docs, _possible(pairs.distinct(), named, bands), named, words, num, den), None
        left_out, found = near.filter("more is not null").select(F.col("more").alias("sig")).distinct(), more.count()
        if found:
            comp = joined(comp, more)
        if left_out.isEmpty():
            break
        again = cut(unsettled.join(left_out, "sig"), "join-again")
        discard(unsettled), discard(near)
        label, unsettled = placed(comp, again)
        whole = found * FEW <= before or unsettled.isEmpty()
        before += found
    discard(unsettled), discard(near)
    slim = slim.drop("sketch", "fold", "sigs")
    names = named.join(comp.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "rep", F.coalesce("comp", "fp").alias("comp"))
    least = names.groupBy("comp").agg(F.min("rep").alias("component_id"))
    found = names.join(least, "comp").select("fp", "comp", "component_id")
    out = slim.join(found, "fp", "left")
    return out.select("doc_id", "th", "n_shingles", "comp", F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def components_of(docs: DataFrame, words: int = WORDS, num: int = NUM, den: int = DEN) -> DataFrame:
    """doc_id, n_shingles, component_id of every row of ``docs``; see ``labelled``."""
    return labelled(docs, words, num, den).select("doc_id", "n_shingles", "component_id")


def keep_first(docs: DataFrame, words: int = WORDS, num: int = NUM, den: int = DEN) -> DataFrame:
    """One document of each component, that with the least id, and every document without words; columns as in ``docs``.

    Documents meet the decisions by id and a hash of the text. Rows equal in both are one document of which one row stays.
    """
    found = cut(labelled(docs, words, num, den), "join-labelled")
    order = F.struct(F.col("doc_id").isNull(), F.col("doc_id"), F.col("th"))
    first = found.filter("comp is not null").groupBy("comp").agg(F.min(order).alias("f")).select("f.doc_id", "f.th")
    bare = found.filter("comp is null").select("doc_id", "th").distinct()
    keep = first.withColumn("_one", F.lit(True)).unionByName(bare.withColumn("_one", F.lit(False))).withColumnsRenamed({"doc_id": "_k", "th": "_kh"})
    x = docs.withColumn("_th", F.xxhash64("text")).join(keep, F.col("doc_id").eqNullSafe(F.col("_k")) & (F.col("_th") == F.col("_kh")))
    if not found.filter("comp is not null").groupBy("doc_id", "th").count().filter("count > 1").isEmpty():
        x = x.filter("_one").dropDuplicates(["doc_id", "_th"]).unionByName(x.filter(~F.col("_one")))  # combined before the shuffle
    return x.select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return components_of(table(spark, sf_dir, "documents").select("doc_id", "text"))


ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i : i + 3], ' ') AS g FROM w, unnest(generate_series(1, greatest(len(w) - 3, 1))) AS u(i) WHERE len(w) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
c AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS i FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT x, y FROM c JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * i >= 85 * (p.n + q.n - i)),
r AS (SELECT doc_id AS x, doc_id AS y FROM w UNION SELECT r.x, l.y FROM r JOIN l ON l.x = r.y)
SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, m.c AS component_id
FROM w LEFT JOIN n USING (doc_id) JOIN (SELECT x, min(y) AS c FROM r GROUP BY x) m ON m.x = w.doc_id
"""
