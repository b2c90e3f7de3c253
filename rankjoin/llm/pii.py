"""Personal data: fixed patterns, and a skip-chain conditional random field that carries their labels across a document.

The field's variables are a document's tokens with a digit or an at sign, and those without that are the name part of an address
found in it, or a piece of one; all other tokens are fixed as plain. A token has a unary score from its shape. Tokens next to each other share a chain potential; tokens that are equal, or similar (the same
digits, or the name part of the same address or a piece of it), share a skip potential with the previous such token, however far away.
Loopy belief propagation gives each token's probability. So a number or a name that is personal data in one place is also
found where it stands without the form that the patterns ask for.

The weights are fitted by pseudo-likelihood on at most ``SAMPLE`` documents with such tokens; the labels are the patterns' matches and
tokens of eight characters or more that are assigned to a word for credentials (``token = "..."``). The latter are no base spans: the field
finds them by their shape and by what stands before them, and through skip potentials where they stand alone.
The fit leaves out tokens that are variables for their name only: no pattern can label them.
"""

from __future__ import annotations

import hashlib
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rankjoin.llm.common import table

SAMPLE = 6_000
SURE = 0.9  # probability from which a token is a span
ROUNDS, DAMP = 15, 0.3
KINDS = ("email", "ip", "card", "phone")
LINKED = "linked"
#: name parts of addresses that name an office
ROLES = frozenset("abuse admin billing contact editor feedback hello help hilfe info information jobs kontakt mail marketing news newsletter office post postmaster presse press redaktion root sales service shop support team verkauf web webmaster".split())

_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])([0-9]++)\.([0-9]++)\.([0-9]++)\.([0-9]++)")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")
_TOKEN = re.compile(r"(?<!\S)[^\s0-9@]*+[0-9@]\S*+")
_ASSIGNED = re.compile(r"(?i)(?:token|secret|password|passwd|pwd|api[ _-]?key|access[ _-]?key|credential)s?[\"']?\s{0,3}[=:]\s{0,3}$")
_WORD = re.compile(r"\S+")
_PIECES = re.compile(r"[._%+-]+")
_EDGES = " \t\n.,;:!?\"'()[]{}<>"


def _luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = int(c) * (1 + k % 2)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches; every at sign has its own run of name characters before it, so time is linear."""
    out, last = [], 0
    for m in _DOMAIN.finditer(text):
        at = start = m.start()
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        if start < at:
            out.append((start, m.end()))
            last = m.end()
    return out


def _ips(text: str) -> list[tuple[int, int]]:
    return [m.span() for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m.groups())]


def _cards(text: str) -> list[tuple[int, int]]:
    out = []
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 13:
            digits = m[0].replace(" ", "").replace("-", "")
            if 13 <= len(digits) <= 19 and _luhn(digits):
                out.append(m.span())
    return out


def _phones(text: str) -> list[tuple[int, int]]:
    return [m.span() for m in _PHONE.finditer(text) if 9 <= sum(c.isdigit() for c in m[0]) <= 15]


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) in code points, by kind and then by start."""
    out: list[tuple[str, int, int]] = []
    if "@" in text:
        out += [("email", a, b) for a, b in emails(text)]
    if _DIGIT.search(text):
        if "." in text:
            out += [("ip", a, b) for a, b in _ips(text)]
        out += [("card", a, b) for a, b in _cards(text)]
        if "+" in text:
            out += [("phone", a, b) for a, b in _phones(text)]
    return out


UNARY = 20
#: after the unary weights: chain neighbours labelled 1, labelled 0, skip neighbours labelled 1, labelled 0
WEIGHTS = UNARY + 4
_PRIOR = np.concatenate((np.zeros(UNARY), (1.0, 0.5, 3.0, 0.5)))


@lru_cache(maxsize=200_000)
def shape(token: str) -> tuple[float, ...]:
    core = token.strip(_EDGES)
    digits = sum("0" <= c <= "9" for c in core)
    letters = sum(c.isalpha() for c in core)
    n = max(1, len(core))
    dots, dashes = core.count("."), core.count("-")
    return (
        1.0, "@" in core, token.lstrip("(").startswith("+"), "=" in core or ":" in core or "/" in core, letters == 0, digits == n,
        digits / n, letters > 0 and digits > 0, dots == 3 and letters == 0, dots > 0 and letters > 0, 1 <= digits <= 2, 3 <= digits <= 4 and ("(" in token or ")" in token),
        5 <= digits <= 8, 9 <= digits <= 12, digits >= 13, "(" in token or ")" in token, dashes > 0, core.isupper(),
        letters > 0 and digits > 0 and n >= 16 and core.isalnum(),
    )


def assigned(text: str, a: int, b: int) -> bool:
    """Whether the token at a to b is given to a word for credentials."""
    return len(text[a:b].strip(_EDGES)) >= 8 and _ASSIGNED.search(text, max(0, a - 40), a) is not None


def keys(token: str) -> set[str]:
    core = token.strip(_EDGES).lower()
    out = {core} if len(core) >= 3 else set()
    digits = "".join(c for c in core if "0" <= c <= "9")
    if len(digits) >= 4 and len(digits) >= len(core) // 2:
        out.add(f"#{digits}")
    if "@" in core:
        out |= names(core)
    return out


def names(text: str) -> set[str]:
    """Name parts of the addresses in a text and their pieces, in small letters."""
    out = set()
    for a, b in emails(text):
        name = text[a : text.index("@", a, b)].strip(_EDGES).lower()
        out.update((name, *_PIECES.split(name)))
    return {n for n in out if len(n) >= 3}


def bare_names(text: str) -> list[tuple[int, int]]:
    """Tokens that are the name part of an address in the text, or a piece of one, and not an ordinary word.

    A name part of several pieces counts as it is. A single word counts if every such token has a capital and one stands inside a
    sentence: addresses also hold words like "the" or "info", which in small letters or as first words say nothing.
    """
    known, out, single = names(text), [], {}
    if not known:
        return out
    before = "."
    for m in _WORD.finditer(text):
        core = m[0].strip(_EDGES)
        low = core.lower()
        if low in known:
            if _PIECES.search(low):
                out.append(m.span())
            else:
                single.setdefault(low, []).append((m.span(), core[0].isupper(), before not in ".!?:"))
        before = m[0].rstrip("\"')]}")[-1:] or "."
    for low, seen in single.items():
        if low not in ROLES and all(upper for _, upper, _ in seen) and any(inside for _, _, inside in seen):
            out += [span for span, _, _ in seen]
    return out


class Graph:
    """A document's candidate tokens, their spans, shapes and links."""

    def __init__(self, text: str, bare: bool = True):
        found = [(m.start(), m.end()) for m in _TOKEN.finditer(text)]
        if bare and "@" in text:
            found = sorted({*found, *bare_names(text)})
        self.tokens = found
        self.assigned = np.array([assigned(text, a, b) for a, b in found], dtype=float)
        self.x = np.array([(*shape(text[a:b]), given) for (a, b), given in zip(found, self.assigned.tolist(), strict=True)], dtype=float).reshape(-1, UNARY)
        chain, skip, seen = [], set(), {}
        for k, (a, b) in enumerate(found):
            if k and text[found[k - 1][1] : a].isspace() and a - found[k - 1][1] <= 2:
                chain.append((k - 1, k))
            for key in keys(text[a:b]):
                if key in seen and seen[key] != k:
                    skip.add((seen[key], k))
                seen[key] = k
        self.chain = np.array(chain, dtype=np.int64).reshape(-1, 2)
        self.skip = np.array(sorted(skip), dtype=np.int64).reshape(-1, 2)

    def labels(self, spans: list[tuple[str, int, int]]) -> np.ndarray:
        y = np.zeros(len(self.tokens))
        ordered = sorted((a, b) for _, a, b in spans)
        k = 0
        for i, (a, b) in enumerate(self.tokens):
            while k < len(ordered) and ordered[k][1] <= a:
                k += 1
            y[i] = any(s < b and e > a for s, e in ordered[max(0, k - 4) : k + 4])
        return y

    def neighbours(self, y: np.ndarray) -> np.ndarray:
        out = np.zeros((len(y), 4))
        for col, pairs in ((0, self.chain), (2, self.skip)):
            for a, b in ((0, 1), (1, 0)):
                np.add.at(out[:, col], pairs[:, a], y[pairs[:, b]])
                np.add.at(out[:, col + 1], pairs[:, a], y[pairs[:, b]] - 1)
        return out

    def marginals(self, w: np.ndarray) -> np.ndarray:
        """Probabilities of label 1 by loopy belief propagation; messages are log odds."""
        h = self.x @ w[:UNARY]
        pairs = np.concatenate((self.chain, self.skip))
        if not len(pairs):
            return 1 / (1 + np.exp(-np.clip(h, -35, 35)))
        one = np.concatenate((np.full(len(self.chain), w[UNARY]), np.full(len(self.skip), w[UNARY + 2])))
        zero = np.concatenate((np.full(len(self.chain), w[UNARY + 1]), np.full(len(self.skip), w[UNARY + 3])))
        source, target = np.concatenate((pairs[:, 0], pairs[:, 1])), np.concatenate((pairs[:, 1], pairs[:, 0]))
        one, zero, n = np.concatenate((one, one)), np.concatenate((zero, zero)), len(pairs)
        back = np.concatenate((np.arange(n, 2 * n), np.arange(n)))
        m = np.zeros(2 * n)
        for _ in range(ROUNDS):
            belief = h + np.bincount(target, m, minlength=len(h))
            inner = belief[source] - m[back]
            new = np.logaddexp(0, inner + one) - np.logaddexp(zero, inner)
            new = DAMP * m + (1 - DAMP) * new
            if np.abs(new - m).max() < 1e-4:
                m = new
                break
            m = new
        return 1 / (1 + np.exp(-np.clip(h + np.bincount(target, m, minlength=len(h)), -35, 35)))


def fit(texts: list[str], rounds: int = 300, rate: float = 0.5, pull: float = 1e-3) -> np.ndarray:
    """Pseudo-likelihood by gradient steps with momentum, drawn towards attractive potentials; those stay at least 0."""
    xs, ys = [], []
    for t in texts:
        g = Graph(t, bare=False)
        if g.tokens:
            y = np.maximum(g.labels(base_spans(t)), g.assigned)
            xs.append(np.concatenate((g.x, g.neighbours(y)), axis=1)), ys.append(y)
    w = _PRIOR.copy()
    w[0] = -2.0
    if not xs:
        return w
    x, y = np.concatenate(xs), np.concatenate(ys)
    weight = np.where(y > 0, 0.5 / max(1, y.sum()), 0.5 / max(1, (1 - y).sum()))
    speed = np.zeros(WEIGHTS)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -35, 35)))
        g = x.T @ (weight * (p - y)) + pull * (w - _PRIOR)
        speed = 0.9 * speed - rate * g
        w = w + speed
        w[UNARY:] = np.maximum(w[UNARY:], 0)
        w[UNARY + 2] = max(w[UNARY + 2], _PRIOR[UNARY + 2])
    return w


def all_spans(text: str, w: np.ndarray) -> list[tuple[str, int, int]]:
    """Base spans, then the tokens outside them that the field is sure of, without the marks at their ends."""
    base = base_spans(text)
    if "@" not in text and not _DIGIT.search(text):
        return base
    g = Graph(text)
    covered = g.labels(base)
    p = covered if covered.all() else g.marginals(w)
    out = list(base)
    for (a, b), done, q in zip(g.tokens, covered.tolist(), p.tolist(), strict=True):
        if not done and q >= SURE:
            while a < b and text[a] in _EDGES:
                a += 1
            while b > a and text[b - 1] in _EDGES:
                b -= 1
            if b > a:
                out.append((LINKED, a, b))
    return out


def joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def redacted(text: str, spans: list[tuple[str, int, int]]) -> str:
    """Each stretch of overlapping spans becomes the name of its first kind in brackets."""
    out, last = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a >= last:
            out += [text[last:a], f"[{kind.upper()}]"]
        last = max(last, b)
    return "".join([*out, text[last:]])


def train(docs: DataFrame, bound: int = SAMPLE) -> np.ndarray:
    """Weights, fitted in one executor task on at most ``bound`` documents with a digit or an at sign, chosen by a hash of id and text.

    A count gives the share to take, a little more than ``bound``, and the least hashes of those are taken; so the choice does not
    depend on the layout, and no more than about ``bound`` texts leave the scan.
    """
    some = docs.filter(F.col("text").rlike("[0-9@]"))
    share = min(1.0, (bound + 5 * bound**0.5) / max(1, some.count()))
    hashed = F.xxhash64(*[c for c in ("doc_id", "text") if c in docs.columns]).bitwiseAND(F.lit((1 << 31) - 1))
    near = some.select("text", hashed.alias("_h")).filter(F.col("_h") < F.lit(int(share * (1 << 31))))
    rows = near.orderBy("_h", "text").limit(bound).select("text")

    def run(batches):
        texts = sorted(t for b in batches for t in b.column(0).to_pylist())
        yield pa.RecordBatch.from_arrays([pa.array([fit(texts).tolist()], pa.list_(pa.float64()))], names=["w"])

    found = rows.repartition(1).mapInArrow(run, "w array<double>").first()
    return np.array(found["w"]) if found else fit([])


def find(docs: DataFrame, weights: np.ndarray) -> DataFrame:
    """``docs`` (any columns; needs text) with pii_spans: array of (kind, start, end). Null and empty texts have none; texts are read whole."""
    kept = docs.drop("pii_spans")
    span = T.StructType([T.StructField("kind", T.StringType()), T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType())])
    schema = T.StructType([*kept.schema.fields, T.StructField("pii_spans", T.ArrayType(span))])
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))

    def run(batches, at=kept.columns.index("text"), names=tuple(schema.names)):
        for b in batches:
            got = [[{"kind": k, "start": s, "end": e} for k, s, e in all_spans(t, weights)] if t else [] for t in b.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(got, kind)], names=list(names))

    return kept.mapInArrow(run, schema)


def redact(docs: DataFrame) -> DataFrame:
    """``docs`` with every span in text replaced by the name of its kind; n_chars, if there, follows."""
    weights, names = train(docs), docs.columns

    def run(batches, at=names.index("text")):
        for b in batches:
            texts = [t and redacted(t, all_spans(t, weights)) for t in b.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns[:at], pa.array(texts, pa.string()), *b.columns[at + 1 :]], names=list(names))

    out = docs.mapInArrow(run, docs.schema)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in names else out


def _of_kind(kind: str):
    return F.filter("pii_spans", lambda s: s["kind"] == kind)


def digest(found: DataFrame) -> DataFrame:
    def one(s):
        return F.concat_ws(":", s["kind"], s["start"], s["end"])

    base = F.filter("pii_spans", lambda s: s["kind"] != LINKED)
    counts = {f"n_{k}": F.size(_of_kind(k)).cast("long") for k in KINDS}
    return found.withColumns(counts | {"base_sha256": F.sha2(F.array_join(F.transform(base, one), ","), 256), "spans": F.array_join(F.transform("pii_spans", one), ",")})


def base_digest(text: str | None) -> str:
    return hashlib.sha256(joined(base_spans(text or "")).encode()).hexdigest()


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return digest(find(docs, train(docs))).select("doc_id", *[f"n_{k}" for k in KINDS], "base_sha256", "spans")
