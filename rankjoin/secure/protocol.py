"""Oblivious operators, executed on shares: gates, sorting networks, segmented scans, joins.

A word is three strings whose exclusive-or is its value; server i holds strings i and i + 1. Arrays have the shape (3, rows). Free steps (xor, shifts,
moving rows by public positions) are local; an AND costs one round and a word from each server, and everything else is made
of ANDs. Which rows are touched, and how often, follows from sizes alone: sorting is by bitonic networks, so a sort of
n rows takes n log^2 n comparisons, where shuffling first and opening comparisons would take n log n. ``Servers.steps`` holds what an
observer sees: for each operator its rows, rounds, ANDs and bytes, counted as the gates run.
"""

from __future__ import annotations

from collections.abc import Sequence
from contextlib import contextmanager

import numpy as np

Words = np.ndarray  # uint64, (3, ...)
VALID = "_valid"
LOWEST = np.uint64(1 << 63 | 1 << 61)  # a score below all others, as two's complement
FAR = 1 << 62  # a key behind all others


class Table:
    """Shared columns of equal length; rows whose shared ``_valid`` is 0 are dummies."""

    def __init__(self, columns: dict[str, Words]):
        self.columns = columns

    def __getitem__(self, name: str) -> Words:
        return self.columns[name]

    @property
    def size(self) -> int:
        return self.columns[VALID].shape[1]

    def rows(self, index) -> Table:
        return Table({n: c[:, index] for n, c in self.columns.items()})

    def only(self, names: Sequence[str]) -> Table:
        return Table({n: self.columns[n] for n in dict.fromkeys((*names, VALID))})

    def with_(self, **more: Words) -> Table:
        return Table({**self.columns, **more})

    def without(self, *names: str) -> Table:
        return Table({n: c for n, c in self.columns.items() if n not in names})

    def padded(self, size: int) -> Table:
        return Table({n: np.pad(c, ((0, 0), (0, size - c.shape[1]))) for n, c in self.columns.items()})


def plus_rows(a: Table, b: Table) -> Table:
    return Table({n: np.concatenate((a[n], b[n]), axis=1) for n in a.columns})


def _power(n: int) -> int:
    return 1 << max(0, (n - 1).bit_length())


class Servers:
    """The three servers: gates and operators on shares, and what can be seen of them."""

    def __init__(self, seed: int = 1):
        self.random = np.random.default_rng(seed)
        self.rounds = self.words = self.ands = self.depth = 0
        self.steps: list[tuple[str, int, int, int, int]] = []

    @contextmanager
    def step(self, name: str, rows: int):
        """Logs an operator; those that it calls are part of it."""
        before, self.depth = (self.rounds, self.ands, self.words), self.depth + 1
        yield
        self.depth -= 1
        if not self.depth:
            self.steps.append((name, rows, self.rounds - before[0], self.ands - before[1], 8 * (self.words - before[2])))

    # gates

    def constant(self, value: int, n: int) -> Words:
        out = np.zeros((3, n), np.uint64)
        out[0] = np.uint64(value & (1 << 64) - 1)
        return out

    def g_not(self, a: Words) -> Words:
        out = a.copy()
        out[0] = ~out[0]
        return out

    def g_and(self, a: Words, b: Words) -> Words:
        """Each server combines what it holds and sends one masked word to the one before it."""
        mask = self.random.integers(0, 1 << 64, a.shape, np.uint64, endpoint=False)
        after = lambda x: np.roll(x, -1, axis=0)
        self.rounds += 1
        self.ands += a[0].size
        self.words += a.size
        return (a & b) ^ (a & after(b)) ^ (after(a) & b) ^ mask ^ after(mask)

    def g_or(self, a: Words, b: Words) -> Words:
        return a ^ b ^ self.g_and(a, b)

    def wide(self, bit: Words) -> Words:
        """The lowest bit in all places; local."""
        return np.uint64(0) - (bit & np.uint64(1))

    def g_mux(self, bit: Words, a: Words, b: Words) -> Words:
        """a where bit is 1, b where it is 0."""
        return b ^ self.g_and(self.wide(bit), a ^ b)

    def g_add(self, a: Words, b: Words) -> Words:
        """Parallel prefix: carries over 1, 2, 4, ... places."""
        g, p = self.g_and(a, b), a ^ b
        q = p
        for n in (1, 2, 4, 8, 16, 32):
            s = np.uint64(n)
            both = self.g_and(np.stack((q, q), 1), np.stack((g << s, q << s), 1))
            g, q = g ^ both[:, 0], both[:, 1]
        return p ^ (g << np.uint64(1))

    def g_lt(self, a: Words, b: Words) -> Words:
        """1 where a < b, for values whose difference fits 63 bits: the sign of a - b, which is not(not(a) + b)."""
        return self.g_not(self.g_add(self.g_not(a), b)) >> np.uint64(63)

    def g_eq(self, a: Words, b: Words) -> Words:
        e = self.g_not(a ^ b)
        for n in (32, 16, 8, 4, 2, 1):
            e = self.g_and(e, e >> np.uint64(n))
        return e & np.uint64(1)

    def opened(self, a: Words) -> np.ndarray:
        self.rounds += 1
        self.words += a.size
        return a[0] ^ a[1] ^ a[2]

    def before(self, a: Words, b: Words, order: Sequence[bool]) -> Words:
        """1 where the keys a stand before the keys b, both (3, keys, rows); ``order``: which keys descend."""
        down = np.array(order)[None, :, None]
        less = self.g_lt(np.where(down, b, a), np.where(down, a, b))
        if len(order) == 1:
            return less[:, 0]
        same, out = self.g_eq(a[:, :-1], b[:, :-1]), less[:, -1]
        for i in range(len(order) - 2, -1, -1):
            out = less[:, i] ^ self.g_and(same[:, i], out)
        return out

    # rows

    def shuffle(self, t: Table) -> Table:
        """Three permutations, each known to two servers only, with fresh masks after each."""
        with self.step("shuffle", t.size):
            for _ in range(3):
                t = t.rows(self.random.permutation(t.size))
                fresh = {}
                for n, c in t.columns.items():
                    mask = self.random.integers(0, 1 << 64, c.shape, np.uint64, endpoint=False)
                    fresh[n] = c ^ mask ^ np.roll(mask, -1, axis=0)
                    self.words += c.size
                t = Table(fresh)
                self.rounds += 1
        return t

    def _exchange(self, t: Table, keys: Words, order: Sequence[bool], first: np.ndarray, second: np.ndarray) -> tuple[Table, Words]:
        """Puts row ``first`` before row ``second``, pair by pair."""
        names = list(t.columns)
        every = np.concatenate((np.stack([t[n] for n in names], 1), keys), axis=1)
        a, b = every[:, :, first], every[:, :, second]
        swap = self.before(b[:, len(names) :], a[:, len(names) :], order)
        change = self.g_and(np.repeat(self.wide(swap)[:, None], every.shape[1], 1), a ^ b)
        every = every.copy()
        every[:, :, first], every[:, :, second] = a ^ change, b ^ change
        return Table({n: every[:, i] for i, n in enumerate(names)}), every[:, len(names) :]

    def _keys(self, t: Table, by: Sequence[tuple[str, bool]]) -> Words:
        """Sort keys; those of dummies are behind all others."""
        out = [self.g_mux(t[VALID], t[n], self.constant(int(LOWEST) if down else FAR, t.size)) for n, down in by]
        return np.stack(out, 1)

    def sort(self, t: Table, by: Sequence[tuple[str, bool]], block: int | None = None) -> Table:
        """All rows, or each block of rows, by (column, descending); dummies last."""
        n = t.size
        with self.step("sort", n):
            t, _ = self._network(t.padded(_power(n)) if block is None else t, by, block)
        return t.rows(slice(0, n)) if block is None else t

    def _network(self, t: Table, by: Sequence[tuple[str, bool]], block: int | None) -> tuple[Table, Words]:
        size = block or t.size
        keys, order, place = self._keys(t, by), [d for _, d in by], np.arange(t.size)
        k = 2
        while k <= size:
            j = k // 2
            while j:
                low = place[(place & j) == 0]
                up = ((low % size) & k) == 0 if k < size else np.ones(len(low), bool)
                t, keys = self._exchange(t, keys, order, np.where(up, low, low | j), np.where(up, low | j, low))
                j //= 2
            k *= 2
        return t, keys

    def topk(self, t: Table, k: int, by: str) -> Table:
        """The k best rows, best first: blocks of about k rows are sorted, and of two blocks the better half stays."""
        block = _power(max(k, 2))
        with self.step("topk", t.size):
            t = t.padded(block * -(-max(t.size, 1) // block))
            t, _ = self._network(t, [(by, True)], block)
            while t.size > block:
                if t.size // block % 2:
                    t = t.padded(t.size + block)
                at = np.arange(t.size).reshape(-1, 2, block)
                good, other = at[:, 0].reshape(-1), at[:, 1, ::-1].reshape(-1)
                t, _ = self._exchange(t, self._keys(t, [(by, True)]), [True], good, other)
                t = t.rows(good)
                keys, place, j = self._keys(t, [(by, True)]), np.arange(t.size), block // 2
                while j:
                    low = place[(place & j) == 0]
                    t, keys = self._exchange(t, keys, [True], low, low | j)
                    j //= 2
        return t.padded(k).rows(slice(0, k)) if t.size < k else t.rows(slice(0, k))

    def packed(self, t: Table, names: Sequence[str], bits: int) -> Words:
        """Several columns of ``bits`` bits as one; local."""
        out = np.zeros_like(t[VALID])
        for n in names:
            out = (out << np.uint64(bits)) ^ t[n]
        return out

    def heads(self, key: Words) -> Words:
        """1 where the key differs from the row's before."""
        same = self.g_eq(key[:, 1:], key[:, :-1])
        return np.concatenate((self.constant(1, 1), self.g_not(same) & np.uint64(1)), axis=1) if key.shape[1] else key

    def carried(self, head: Words, values: Sequence[Words], add: bool = False) -> list[Words]:
        """Segmented prefix scan by doubling: the values of each segment's first row, or sums over the segment so far."""
        n, shift, v = head.shape[1], 1, np.stack(values, 1)
        while shift < n:
            back = np.concatenate((np.zeros_like(v[:, :, :shift]), v[:, :, :-shift]), axis=2)
            stop = np.concatenate((self.constant(1, shift), head[:, :-shift]), axis=1)
            many = np.repeat(head[:, None], v.shape[1], 1)
            v = self.g_add(v, self.g_mux(many, np.zeros_like(back), back)) if add else self.g_mux(many, v, back)
            head = self.g_or(head, stop)
            shift *= 2
        return [v[:, i] for i in range(v.shape[1])]

    def group(self, t: Table, key: Words, score: str) -> Table:
        """The best row of each key stays; as many rows as before, the others dummies."""
        with self.step("group", t.size):
            t = self.sort(t.with_(_key=key), [("_key", False), (score, True)])
            far = self.g_mux(t[VALID], t["_key"], self.constant(FAR, t.size))
            return t.with_(**{VALID: self.g_and(self.heads(far), t[VALID])}).without("_key")

    def row_number(self, t: Table, key: Words, score: str, name: str) -> Table:
        with self.step("row_number", t.size):
            t = self.sort(t.with_(_key=key), [("_key", False), (score, True)])
            far = self.g_mux(t[VALID], t["_key"], self.constant(FAR, t.size))
            (count,) = self.carried(self.heads(far), [self.constant(1, t.size)], add=True)
            return t.with_(**{name: count}).without("_key")

    def pkfk(self, fk: Table, fk_key: Words, pk: Table, pk_key: Words, take: Sequence[str]) -> Table:
        """Each row of ``fk`` with the columns ``take`` of the one row of ``pk`` that has its key; without one it becomes a dummy.

        Both sides in one table, sorted by key, that of ``pk`` first; its columns are carried down its segment; a sort by side brings the
        rows of ``fk`` back, in their order.
        """
        n, m = fk.size, pk.size
        with self.step("pkfk_join", n + m):
            zero = {c: np.zeros((3, m), np.uint64) for c in fk.columns}
            left = Table({**fk.columns, "_key": fk_key, "_side": self.constant(1, n), "_at": np.concatenate((np.arange(n, dtype=np.uint64)[None], np.zeros((2, n), np.uint64))), "_live": self.constant(0, n), **{f"_t_{c}": np.zeros((3, n), np.uint64) for c in take}})
            right = Table({**zero, VALID: pk[VALID], "_key": pk_key, "_side": self.constant(0, m), "_at": np.zeros((3, m), np.uint64), "_live": pk[VALID], **{f"_t_{c}": pk[c] for c in take}})
            both = plus_rows(right, left)
            own = both[VALID]
            both = both.with_(_own=own, **{VALID: self.constant(1, n + m)}, _key=self.g_mux(own, both["_key"], self.constant(FAR, n + m)))
            both = self.sort(both, [("_key", False), ("_side", False)])
            got = self.carried(self.heads(both["_key"]), [both["_live"], *[both[f"_t_{c}"] for c in take]])
            both = both.with_(_live=got[0], **{f"_t_{c}": v for c, v in zip(take, got[1:], strict=True)})
            both = self.sort(both, [("_side", True), ("_at", False)]).rows(slice(0, n))
            valid = self.g_and(both["_own"], both["_live"]) & np.uint64(1)
            return Table({**{c: both[c] for c in fk.columns}, **{c: both[f"_t_{c}"] for c in take}, VALID: valid})

    def join(self, r: Table, r_key: Words, s: Table, s_key: Words, take: Sequence[str]) -> Table:
        """Nested loop: every pair is a row."""
        with self.step("join", r.size * s.size):
            i, j = (x.reshape(-1) for x in np.meshgrid(np.arange(r.size), np.arange(s.size), indexing="ij"))
            same = self.g_eq(r_key[:, i], s_key[:, j])
            valid = self.g_and(same, self.g_and(r[VALID][:, i], s[VALID][:, j]))
            return Table({**r.rows(i).columns, **{c: s[c][:, j] for c in take}, VALID: valid})

    def semi(self, r: Table, r_key: Words, s: Table, s_key: Words) -> Table:
        """Rows of ``r`` whose key some row of ``s`` has; the others become dummies."""
        some = self.group(Table({"_k": s_key, "_one": self.constant(1, s.size), VALID: s[VALID]}), s_key, "_one")
        return self.pkfk(r, r_key, some, some["_k"], [])

    def select(self, t: Table, bit: Words) -> Table:
        with self.step("select", t.size):
            return t.with_(**{VALID: self.g_and(t[VALID], bit)})

    def total(self, t: Table, names: Sequence[str]) -> Words:
        out = t[names[0]]
        with self.step("add", t.size):
            for n in names[1:]:
                out = self.g_add(out, t[n])
        return out

    def open_size(self, t: Table) -> Table:
        """Shuffles, opens which rows are dummies, and drops them: the true size is seen."""
        t = self.shuffle(t)
        with self.step("open_size", t.size):
            real = np.flatnonzero(self.opened(t[VALID]) & np.uint64(1))
        return t.rows(real)
