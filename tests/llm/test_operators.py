"""The operators against brute force on small tables with nulls, blanks, ties, repeats, long texts and clashing columns."""

import hashlib
import itertools
import math
import random
import re
import time
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from rankjoin.llm import chat_collapse, common, decontam, exact_topk, html_text, jaccard_join, mixing, pii, quality, suffix_dedup, toxicity

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def documents(spark, texts, ids=None):
    rows = [(i if ids is None else ids[i], t, "en", f"s{i % 3}" if i % 4 else None, len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


def prose(seed, n, vocabulary=400):
    r = random.Random(seed)
    return " ".join(f"w{r.randrange(vocabulary)}" for _ in range(n))


ODD = [None, "", "   \n\t ", "one", "Äöü ß€ 😀", "a\x00b\x1fc", "x " * 3000]


# op1


def brute_repeats(rows):
    seen, out = set(), {}
    for d, raw in rows:
        hit = bytearray(len(raw))
        for i in range(len(raw) - 99):
            w = raw[i : i + 100]
            if w in seen:
                hit[i : i + 100] = b"\1" * 100
            seen.add(w)
        kept = bytes(b for b, h in zip(raw, hit, strict=True) if not h)
        out[d] = (len(raw), sum(hit), len(re.findall(b"\1+", bytes(hit))), hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize("bucket", [suffix_dedup.BUCKET_BYTES, 600])
def test_repeats_match_brute_force(spark, monkeypatch, bucket):
    monkeypatch.setattr(suffix_dedup, "BUCKET_BYTES", bucket)
    shared, head = prose(1, 60), prose(2, 300)
    texts = [*ODD, head, head, prose(3, 40) + " " + shared + " " + prose(4, 30), shared, prose(5, 20) + shared, "ab" * 400, head[:700] + "!" + head[700:]]
    texts += [prose(100 + k, 12) + " " + shared + " " + prose(200 + k, 12) for k in range(12)]
    want = brute_repeats([(i, (t or "").encode()) for i, t in enumerate(texts)])
    got = suffix_dedup.dedup(documents(spark, texts)).collect()
    assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got} == want
    assert all(hashlib.sha256(bytes(r.kept)).hexdigest() == r.kept_sha256 for r in got)


def test_repeats_of_odd_ids_and_empty_tables(spark):
    long = prose(9, 200)
    got = suffix_dedup.dedup(documents(spark, [long, long, long, long], ids=[None, 5, 5, 7])).collect()
    assert sorted((r.doc_id is None, r.n_removed > 0) for r in got) == [(False, True)] * 3 + [(True, False)]
    assert suffix_dedup.dedup(documents(spark, ["x"]).limit(0)).collect() == []


def test_run_index_statistics():
    r = random.Random(3)
    for _ in range(200):
        text = np.array([r.randrange(3) for _ in range(r.randrange(1, 40))] + [0], dtype=np.int16)
        order = suffix_dedup.suffix_array(text)
        assert order.tolist() == sorted(range(len(text)), key=lambda i: text[i:].tolist())
        index = suffix_dedup.RunIndex(text)
        match, near, before = index.statistics(), index.neighbours(), dict(zip(order[1:].tolist(), order[:-1].tolist(), strict=True))
        for i in range(len(text)):
            want = 0
            if i in before:
                a, b = text[i:].tolist(), text[before[i] :].tolist()
                want = next((n for n, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), min(len(a), len(b)))
            assert match[i] == want and near[i] == before.get(i, -1)


def test_run_index_keeps_runs_only():
    r, kept = random.Random(1), []
    base = [r.randrange(200) for _ in range(400)]
    for copies in (2, 40):
        text = np.array([*(base * copies), 0], dtype=np.int16)
        index = suffix_dedup.RunIndex(text)
        arrays = {n: x.size for n, x in vars(index).items() if isinstance(x, np.ndarray) and n != "symbols"}
        kept.append(sum(arrays.values()))
        assert index.statistics().max() == 400 * (copies - 1)
    assert kept[1] <= kept[0] + 4 and kept[1] < 2 * 2 * 402  # 40 copies take no more samples than two


# op2, op7


def labelled(spark, bad):
    r = random.Random(8)
    texts, labels = [], []
    for i in range(400):
        words = [f"w{r.randrange(200)}" for _ in range(40)]
        y = i % 3 == 0
        if y:
            words[5:8] = [r.choice(bad) for _ in range(3)]
        texts.append(" ".join(words))
        labels.append((i, int(not y), int(y)))
    return documents(spark, texts + ODD), spark.createDataFrame([*labels, (None, 1, 1), (3, None, None)], "doc_id bigint, quality int, toxic int")


@pytest.mark.parametrize("module, label", [(toxicity, "toxic"), (quality, "quality")])
def test_classifiers_separate_held_out_rows(spark, module, label):
    docs, labels = labelled(spark, ["zonk", "blarg", "###"] if module is quality else ["zonk", "blarg", "quux"])
    got = {r.doc_id: r.score for r in module.score(docs.withColumn("score", F.lit("clash")), module.train(docs, labels)).collect()}
    assert len(got) == 400 + len(ODD) and all(0 <= s <= 1 for s in got.values())
    held = [i for i in range(400) if zlib.crc32(str(i).encode()) % module.MODULUS == module.REMAINDER]
    want = {i: (i % 3 == 0) == (label == "toxic") for i in held}
    assert np.mean([(got[i] >= 0.5) == want[i] for i in held]) > 0.9


def test_classifiers_without_labels(spark):
    docs, labels = labelled(spark, ["zonk"])
    none = labels.limit(0)
    assert {round(r.score, 6) for r in toxicity.score(docs, toxicity.train(docs, none)).collect()} == {0.5}
    model = quality.train(docs, none)
    assert quality.score(docs, model).count() == docs.count() and quality.score(docs.limit(0), model).count() == 0


def test_scores_do_not_see_the_id(spark):
    docs, labels = labelled(spark, ["zonk"])
    model = toxicity.train(docs, labels)
    moved = docs.withColumn("doc_id", F.col("doc_id") + 7).withColumn("lang", F.lit("xx"))
    assert sorted(r.score for r in toxicity.score(docs, model).collect()) == sorted(r.score for r in toxicity.score(moved, model).collect())


def test_ftrl_matches_plain_steps():
    """The vectors of the fit against one coordinate at a time, by the update rule."""
    texts = [f"{prose(k, 12, 9)} {'bad worse' if k % 3 == 0 else 'fine'}".encode() for k in range(40)]
    labels = [int(k % 3 == 0) for k in range(40)]
    keys, weights, bias = toxicity.fit(texts, labels)
    hasher = toxicity.Hasher()
    sets = [set(hasher.features(x).tolist()) for x in texts]
    common = {f for f in set().union(*sets) if sum(f in s for s in sets) >= toxicity.MIN_DOCS}
    z, n = dict.fromkeys([*common, None], 0.0), dict.fromkeys([*common, None], 0.0)

    def weight(f):
        if f is not None and abs(z[f]) <= toxicity.L1:
            return 0.0
        pull = 0.0 if f is None else math.copysign(toxicity.L1, z[f])
        return -(z[f] - pull) / ((toxicity.BETA + math.sqrt(n[f])) / toxicity.ALPHA + (0.0 if f is None else toxicity.L2))

    order, draw = np.arange(40), np.random.default_rng(7)
    for _ in range(toxicity.EPOCHS):
        draw.shuffle(order)
        for k in order:
            now = {f: weight(f) for f in [*(sets[k] & common), None]}
            g = 1 / (1 + math.exp(-sum(now.values()))) - labels[k]
            for f, w in now.items():
                z[f] += g - (math.sqrt(n[f] + g * g) - math.sqrt(n[f])) / toxicity.ALPHA * w
                n[f] += g * g
    want = {f: weight(f) for f in common if weight(f)}
    assert dict(zip(keys.tolist(), weights.tolist(), strict=True)) == pytest.approx(want) and bias == pytest.approx(weight(None))


def test_factorisation_matches_pairwise_sum():
    r = np.random.default_rng(4)
    size = quality.BUCKETS + quality.STATS
    machine = quality.Machine(0.3, r.normal(size=size), r.normal(size=(size, quality.FACTORS)))
    for raw in (b"one two three two, four. five", b"", prose(3, 30).encode()):
        keys, values, stats = quality.features(raw)
        i, x = [*keys.tolist(), *range(quality.BUCKETS, size)], [*values.tolist(), *stats.tolist()]
        want = 0.3 + sum(machine.w[a] * v for a, v in zip(i, x, strict=True))
        want += sum(float(machine.v[i[a]] @ machine.v[i[b]]) * x[a] * x[b] for a in range(len(i)) for b in range(a))
        assert machine.raw_score(keys, values, stats) == pytest.approx(want)


# op3


def test_main_text():
    page = """<html><head><title>t</title><style>p{}</style></head><body><header><a href=/>Site</a></header><nav><ul><li>Menu</li></ul></nav>
    <div class="cookie-notice">We use cookies</div><div id=sideBar>Side</div><article><h1>A &amp; B</h1><p>First paragraph with a
    good   many words in it.<p>Sh<b>or</b>t.<br>Two<div class="ad">Buy now</div><script>var x="</p>"</script></article>
    <section class="comments"><p>A reader says a lot of words here, more than the article does, and goes on.</p></section>
    <aside>More</aside><form><label>Mail</label><input></form><footer>&copy; us</footer></body></html>"""
    assert html_text.main_text(page) == "A & B First paragraph with a good many words in it. Short. Two"
    assert html_text.main_text(None) == html_text.main_text("") == html_text.main_text("<nav>x</nav>") == ""
    assert html_text.main_text("plain text") == "plain text"
    assert html_text.main_text("<p>one</p><p>two</p><p brok") == "one two"
    assert html_text.main_text("<div><div><p>" + "long text here " * 20 + "</p><p>end</p></div></div>").endswith("end")
    assert html_text.main_text("<article>" + "<p>w</p>" * 5000 + "</article>").count("w") == 5000


def page(parts):
    return "<html><body>" + "".join(parts) + "</body></html>"


def test_main_text_without_named_elements():
    """Density alone finds the article: no element and no class says where it is."""
    menu = "<div>" + "".join(f"<div><a href=/{k}>Menu entry {k}</a></div>" for k in range(12)) + "</div>"
    body = [f"<p>{prose(k, 60)}</p>" for k in range(8)]
    body[3:3] = ["<p>In short: no.</p>"]  # sparse by itself, dense by its neighbours
    foot = "<div>" + "".join(f"<span><a href=/f{k}>Link {k}</a></span> " for k in range(20)) + "</div>"
    html = page([menu, "<div>", *body, "</div>", foot])
    want = " ".join(x[3:-4] for x in body)
    assert html_text.main_text(html) == want
    flat = page([menu, *body, foot])
    assert html_text.main_text(flat) == want


def test_main_text_needs_smoothing_and_clusters(monkeypatch):
    """Without the Gaussian or without the threshold the same page comes out otherwise."""
    side = "".join(f"<div><i>a{k}</i> <i>b{k}</i> <i>c</i> <i>d</i></div>" for k in range(12))
    dense, short = [f"<div>{prose(k, 60)}</div>" for k in range(6)], "<div>Nothing more to say here.</div>"
    html = page([side, *dense[:3], short, *dense[3:], side])
    want = " ".join(x[5:-6] for x in [*dense[:3], short, *dense[3:]])
    whole = html_text.main_text(html)
    assert all(x[5:-6] in whole for x in dense) and "a5 b5" not in whole
    with monkeypatch.context() as m:
        m.setattr(html_text, "threshold", lambda values: min(values))
        assert html_text.main_text(html) != whole
    kept = html_text.smoothed([math.log1p(n) for n in [2] * 12 + [300] * 3 + [27] + [300] * 3 + [2] * 12])
    limit = html_text.threshold(kept)
    assert kept[15] >= limit > math.log1p(27) - 1 and all(v < limit for v in kept[:8]) and want


def test_main_text_of_broken_pages():
    for bad in ("<![foo[x]]>text here", "<!", "<![", "<!--", "<!-- x", "<a", "</", "<a b='>", "&#x", "\x00<p>", "<![CDATA[ x ]]> y", "<!doctype", "<p>" * 50):
        assert isinstance(html_text.main_text(bad), str)
    assert html_text.main_text("<![foo[x]]><p>text here</p>") == "text here"
    r = random.Random(5)
    pieces = ["<div class=ad>", "<p>", "</p>", "</div>", "<![if x]>", "<![endif]-->", "<!--", "-->", "<script>", "</script>", "words and more words ", "<a href='", ">", "<", "&amp;", "<article>", "</main>", "<main>", "<br/>"]
    for _ in range(2000):
        assert isinstance(html_text.main_text("".join(r.choice(pieces) for _ in range(r.randrange(25)))), str)
    for deep in ("<div>x ", "<b>x", "<!-- x>", "<article>x ", "<main>x<p>"):
        began = time.perf_counter()
        html_text.main_text(deep * 20_000)
        assert time.perf_counter() - began < 20


def test_extract_keeps_columns(spark):
    pages = spark.createDataFrame([(1, "u", "<p>a</p>", "old", 3), (2, None, None, None, None), (1, "u", "<p>a</p>", "old", 3)], "page_id bigint, url string, html string, text string, n_chars int")
    got = html_text.extract(pages)
    assert got.columns == ["page_id", "url", "text", "n_chars"] and sorted((r.page_id, r.text, r.n_chars) for r in got.collect()) == [(1, "a", 1), (1, "a", 1), (2, "", 0)]
    assert html_text.extract(pages.limit(0)).count() == 0


# op4


def brute_components(texts, ids):
    sets = []
    for t in texts:
        w = common.space_words((t or "").encode())
        sets.append({tuple(w[i : i + 4]) for i in range(max(1, len(w) - 3))} if w else set())
    parent = list(range(len(texts)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, j in itertools.combinations(range(len(texts)), 2):
        if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 85 * len(sets[i] | sets[j]):
            parent[max(find(i), find(j))] = min(find(i), find(j))
    return {ids[i]: (len(sets[i]), min(ids[j] for j in range(len(ids)) if find(j) == find(i))) for i in range(len(ids))}


def varied(seed, base, edits):
    r, words = random.Random(seed), base.split()
    for _ in range(edits):
        words[r.randrange(len(words))] = f"n{r.randrange(10**6)}"
    return " ".join(words)


@pytest.mark.parametrize("block", [jaccard_join.BLOCK, 4])
def test_components_match_brute_force(spark, monkeypatch, block):
    monkeypatch.setattr(jaccard_join, "BLOCK", block)
    texts = list(ODD)
    for n in (5, 9, 15, 30, 80, 250):
        base = prose(n, n, 5000)
        texts += [base, base.upper(), *[varied(k, base, e) for k, e in enumerate([1, 1, 2, 3, 4, max(1, n // 60), n // 40 + 1, n // 30 + 1] * 2)], base + " tail", base + " more at the end"]
    texts += [prose(700 + k, 40) for k in range(30)]
    ids = random.Random(1).sample(range(10_000), len(texts))
    docs = documents(spark, texts, ids)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.components_of(docs).collect()} == brute_components(texts, ids)


@pytest.mark.parametrize("num", [85, 80, 60])
def test_signatures_meet_for_all_links(num):
    r, bands, links = np.random.default_rng(2), jaccard_join.Bands(num, 100), 0
    for _ in range(3000):
        m = int(r.choice([4, 6, 7, 9, 12, 16, 20, 26, 33, 50, 90, 300]))
        u = r.integers(0, 2**63, size=2 * m + 4, dtype=np.uint64)
        cut = int(r.integers(0, m // 6 + 1))
        a, b = np.unique(u[:m]), np.unique(u[cut : m + int(r.integers(0, m // 6 + 1))])
        if jaccard_join.linked(a, b, num, 100):
            links += 1
            assert len(np.intersect1d(bands.signatures(a), bands.signatures(b)))


def test_sketches_never_exceed_the_difference():
    r = np.random.default_rng(6)
    for m in (3, 200, 1500, 9000):
        u = np.unique(r.integers(0, 2**63, size=2 * m, dtype=np.uint64))
        for cut in (0, 1, m // 9, m):
            a, b = u[: m + cut // 2], u[cut : m + cut]
            apart = jaccard_join.distance(jaccard_join.sketch(a), jaccard_join.sketch(b))
            differ = len(np.setxor1d(a, b))
            assert apart <= differ and (cut or not apart) and (cut < m or m < 200 or apart > 0.22 * m)
            assert jaccard_join.folded(jaccard_join.sketch(a), 128) == jaccard_join.folded(jaccard_join.folded(jaccard_join.sketch(a), 256), 128)


def test_pairs_do_not_grow_with_the_square_of_a_group(spark, monkeypatch):
    written, close = [], jaccard_join._close_pairs

    def counted(members, bands):
        with monkeypatch.context() as m:
            m.setattr(type(members), "distinct", lambda rows: rows)
            written.append(close(members, bands).count())
        return close(members, bands)

    monkeypatch.setattr(jaccard_join, "_close_pairs", counted)
    base = prose(8, 160)
    texts = [base, *[varied(k, base, 1 if k % 10 == 0 else 2) for k in range(300)]]
    ids = random.Random(3).sample(range(10_000), len(texts))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.components_of(documents(spark, texts, ids)).collect()}
    assert got == brute_components(texts, ids)
    assert written[0] <= 4 * len(texts)


def test_a_pair_is_written_once(spark, monkeypatch):
    """Two near copies share all but a few of forty signatures, more than a set's list holds; the list of a third meets neither of theirs."""
    r = np.random.default_rng(5)
    sigs, bits = np.sort(r.integers(-(2**62), 2**62, size=40)).tolist(), bytes(128)
    sets = {1: sigs, 2: sigs[3:], 3: sigs[26:]}
    rows = [(s, p, bytes([p]), 150, bits, mine[: jaccard_join.OWN], 3) for p, mine in sets.items() for s in mine]
    members = spark.createDataFrame(rows, "sig long, ptr long, comp binary, n long, fold binary, own array<long>, _n long")
    monkeypatch.setattr(type(members), "distinct", lambda rows: rows)
    got = [tuple(x) for x in jaccard_join._close_pairs(members, jaccard_join.Bands()).collect()]
    assert set(got) == {(1, 2), (1, 3), (2, 3)} and got.count((1, 2)) == 1


def test_keep_first(spark):
    base = prose(4, 60)
    docs = documents(spark, [base, base + " x", None, "", base, prose(5, 60)], ids=[9, 4, 5, 6, 4, None])
    got = jaccard_join.keep_first(docs)
    assert got.columns == docs.columns
    assert sorted((r.doc_id is None, r.doc_id or 0) for r in got.collect()) == [(False, 4), (False, 5), (False, 6), (True, 0)]
    assert jaccard_join.keep_first(docs.limit(0)).count() == 0


# op5


def test_decontamination_matches_brute_force(spark):
    r = random.Random(6)
    words = [f"b{k}" for k in range(9)]
    items = [(k, " ".join(r.choice(words) for _ in range(n))) for k, n in enumerate((1, 3, 12, 13, 14, 30, 30))] + [(7, None), (8, " ,. "), (9, "b1 b1 b1 b1"), (9, "b2-b3")]
    texts = [*ODD, *[" ".join(r.choice(words + ["zz"] * 2) for _ in range(r.randrange(1, 60))) for _ in range(60)]]
    texts += ["Aa. " + items[5][1].upper() + " zz", items[4][1].replace(" ", ", "), items[6][1][:40]]
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    docs = documents(spark, texts).withColumn("items", F.lit("clash"))
    for shard in (decontam.SHARD_WORDS, 20):
        got = decontam.digest(decontam.spans(docs, bench, shard_words=shard)).collect()
        for row in got:
            n, hit, found = decontam.brute_force(texts[row.doc_id], items)
            assert (row.n_words, row.n_hit, row.n_items, row.items_sha256) == (n, hit, len(found), decontam.items_digest(found))
            assert row.contaminated == (hit > 0 and 20 * hit >= n)
    assert decontam.spans(docs, bench.limit(0)).filter(F.size("items") > 0).count() == 0
    own = docs.withColumns({"n_words": F.lit("mine"), "contaminated": F.col("doc_id"), "n_hit": F.lit(None).cast("int")})
    clean = decontam.clean(own, bench)
    assert clean.schema == own.schema and 0 < clean.count() < own.count()
    assert clean.filter("n_words != 'mine' or items != 'clash' or contaminated != doc_id or n_hit is not null").count() == 0
    assert decontam.remove_spans("a B1. c", [[1, 2]]) == "a . c"


# op6


def test_base_spans_match_the_patterns():
    r = random.Random(4)
    for _ in range(20000):
        text = "".join(r.choice("1234567890.-+() @ab%_é") for _ in range(r.randrange(40)))
        want = []
        for kind, pattern in (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")):
            for m in re.finditer(pattern, text):
                digits = re.sub("[^0-9]", "", m[0])
                ok = {"email": True, "ip": all(int(p) <= 255 for p in m[0].split(".")) if kind == "ip" else True, "card": 13 <= len(digits) <= 19 and pii._luhn(digits), "phone": 9 <= len(digits) <= 15}[kind]
                if ok:
                    want.append((kind, *m.span()))
        assert pii.base_spans(text) == want
    assert pii.base_spans("1" * 50_000) == [] and pii.base_spans("a" * 50_000 + "@") == []


def test_field_carries_labels(spark):
    text = "Call +1 (988) 555-2485 now. Or (988) 555-2485 again, 12 apples."
    docs = documents(spark, [text, *ODD] + [f"reach me at +1 (9{k}8) 555-24{k}5 or id{k} of 7 items" for k in range(10, 60)])
    weights = pii.train(docs)
    found = pii.all_spans(text, weights)
    assert [text[a:b] for k, a, b in found if k == "phone"] == ["+1 (988) 555-2485"]
    assert "555-2485" in [text[a:b] for k, a, b in found if k == pii.LINKED]
    assert "12" not in [text[a:b] for k, a, b in found]
    rows = pii.digest(pii.find(docs.withColumn("pii_spans", F.lit(1)), weights)).collect()
    assert len(rows) == docs.count() and all(x.base_sha256 == pii.base_digest(x.text) for x in rows)
    clean = pii.redact(docs)
    assert clean.columns == docs.columns and clean.filter(F.col("text").contains("+1 (988)")).count() == 0
    assert pii.train(docs.limit(0)).shape == (pii.WEIGHTS,) and pii.find(docs.limit(0), weights).count() == 0


def exact_marginals(g, w):
    """By enumeration of all labellings."""
    n, h = len(g.tokens), g.x @ w[: pii.UNARY]
    total, one = 0.0, np.zeros(n)
    for y in itertools.product((0, 1), repeat=n):
        s = sum(a for a, v in zip(h, y, strict=True) if v)
        for pairs, c in ((g.chain, pii.UNARY), (g.skip, pii.UNARY + 2)):
            s += sum(w[c] if y[i] and y[j] else w[c + 1] if not y[i] and not y[j] else 0.0 for i, j in pairs)
        total += math.exp(s)
        one += math.exp(s) * np.array(y)
    return one / total


def test_marginals_match_enumeration():
    r = np.random.default_rng(3)
    texts = ["a1 b2 then c3 d4 e5", "x9981 or 9981x and x9981", "n7 n7 n7 n7", "call 5551234 or 555-1234 or (5551234) at 10 or 11 or 12", "a@b.cd and a1 a@b.cd b2"]
    for text in texts:
        g = pii.Graph(text)
        root, loops = list(range(len(g.tokens))), False
        for i, j in [*g.chain.tolist(), *g.skip.tolist()]:
            loops |= root[i] == root[j]
            root = [root[i] if x == root[j] else x for x in root]
        for _ in range(5):
            w = np.concatenate((r.normal(0, 0.7, pii.UNARY), r.uniform(0, 1.2, 4)))
            assert len(g.tokens) <= 12 and np.abs(g.marginals(w) - exact_marginals(g, w)).max() < (0.1 if loops else 0.005)


def test_skip_potentials_change_labels():
    token = "b44e15e09fd311c3cf3163b66d5a9875b883d8ce"
    docs = [f"word {prose(k, 8)} mail p{k}.q@m{k}.example.org and 10.0.{k}.7 at {k} of 4.0 token = \"{k:02d}{token[2:]}\" end" for k in range(40)]
    docs += [f"{prose(k, 9)} room {1000 + k} and 3.0 of {70000 + k}" for k in range(40)]
    w = pii.fit(docs)
    found = pii.all_spans(f'their token = "{token}" is old', w)
    assert [k for k, _, _ in found] == [pii.LINKED]
    text = 'token = "zq77zq77" then zq77zq77 again zq77zq77, room 12'
    none = w.copy()
    none[pii.UNARY + 2 :] = 0  # without skip potentials the two later mentions are not sure enough
    assert [text[a:b] for _, a, b in pii.all_spans(text, w)] == ["zq77zq77"] * 3
    assert len(pii.all_spans(text, none)) < 2


# op8


def test_exact_topk_matches_brute_force(spark, monkeypatch):
    monkeypatch.setattr(exact_topk, "SHARD", 40)
    monkeypatch.setattr(exact_topk, "LEAF", 8)
    r = random.Random(5)
    rows = [(i, [round(r.uniform(-1, 1), 1) for _ in range(4)], 0) for i in range(150)] + [(i, [0.5, 0.5, 0.5, 0.5], 1) for i in range(150, 200)]
    rows += [(None, [1.0] * 4, 0), (200, None, 0), (201, [1.0, None, 0.0, 0.0], 0), (250, [float("nan")] * 4, 0), (300, [1.0, 2.0], 0), (301, [1.0, 1.0], 0), (350, [], 0), (0, [0.1, 0.2, 0.3, 0.4], 0)]
    got = exact_topk.topk(spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int"), F.col("vec_id") % 50 == 0)
    good = [(i, [int(np.floor(256 * float(np.float32(x)))) for x in v]) for i, v, _ in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    want = []
    for q, v in [(i, v) for i, v in good if i % 50 == 0]:
        pool = [(sum(a * b for a, b in zip(v, w, strict=True)), -j) for j, w in good if j != q and len(w) == len(v)]
        want += [(q, n + 1, -j, s) for n, (s, j) in enumerate(sorted(pool, reverse=True)[:5])]
    assert sorted(tuple(x) for x in got.collect()) == sorted(want)
    empty = spark.createDataFrame([], "vec_id bigint, embedding array<float>, label int")
    assert exact_topk.topk(empty, F.col("vec_id") % 50 == 0).count() == 0


def test_exact_topk_ranks_beyond_64_bits(spark):
    big = [(0, [1e20, 0.0]), (1, [3e20, 0.0]), (2, [2e20, 0.0]), (3, [-2e20, 0.0]), (4, [-3e20, 0.0]), (0, [1.0, 1.0])]
    got = exact_topk.topk(spark.createDataFrame(big, "vec_id bigint, embedding array<double>"), F.col("vec_id") == 0, 4).collect()
    assert [r.vec_id for r in sorted(got, key=lambda r: r.rank)] == [1, 1, 2, 2, 3, 3, 4, 4] and {r.score for r in got} == {exact_topk.LOW, exact_topk.HIGH}
    assert [exact_topk._past(s) for s in sorted([-(2**90), -(2**70), 5, 2**70, 2**90])] == sorted(exact_topk._past(s) for s in [-(2**90), -(2**70), 5, 2**70, 2**90])


def test_tree_search_skips_far_leaves():
    r = np.random.default_rng(1)
    near = np.concatenate([r.integers(0, 20, (200, 2)), r.integers(2000, 2100, (200, 2))])
    ids = np.arange(400)
    assert exact_topk.visited(ids, near, ids % 50 == 0, leaf=8) < 0.5


# op9


def test_chat_collapse(spark, monkeypatch):
    monkeypatch.setattr(chat_collapse, "BLOCK", 2)
    talks = {1: "abc", 2: "ab", 3: "abd", 4: "abc", 5: "a", 6: "b", 7: "abcde", 8: "ba"}
    rows = [(c, t, "user" if t % 2 else "assistant", x) for c, s in talks.items() for t, x in enumerate(s)] + [(9, 0, None, None), (9, 1, "user", None), (10, 0, None, None), (None, 0, "user", "z")]
    turns = spark.createDataFrame([(*r, "extra") for r in rows], "conv_id bigint, turn bigint, role string, text string, n_turns string").select("conv_id", "turn", "role", "text")
    got = {r.conv_id: (r.n_turns, r.n_same) for r in chat_collapse.maximal(turns).collect()}
    assert got == {3: (3, 1), 7: (5, 1), 8: (2, 1), 9: (2, 1), None: (1, 1)}
    text = {r.conv_id: r.rendered for r in chat_collapse.render(turns, chat_collapse.maximal(turns)).collect()}
    assert text[8] == "<|assistant|>\nb\n<|user|>\na\n" and chat_collapse.maximal(turns.limit(0)).count() == 0


# op10


def test_mixing(spark):
    r = random.Random(2)
    texts = [*ODD, *[prose(k, r.randrange(1, 50)) for k in range(600)]]
    docs = documents(spark, texts).withColumn("source", F.when(F.col("doc_id") < 30, "rare").otherwise(F.col("source")))
    rows = mixing.copies(docs).collect()
    assert len(rows) == len(texts) and all(0 <= x.copies <= 3 for x in rows)
    by = {}
    for x in rows:
        by.setdefault(x.source, []).append(x)
    assert sum(v[0].target for v in by.values()) == pytest.approx(sum(x.size for x in rows))
    for v in by.values():
        assert v[0].source_size == sum(x.size for x in v) and v[0].target <= 3 * v[0].source_size + 1e-6
        biggest = max(x.size for x in v)
        assert abs(sum(x.size * x.copies for x in v) - v[0].target) <= 3 * biggest + 0.02 * v[0].target
    assert sorted(map(str, rows)) == sorted(map(str, mixing.copies(docs.repartition(7)).collect()))
    clash = docs.withColumnsRenamed({"lang": "copies", "n_chars": "_size"}).withColumns({"copy_no": F.lit("own"), "target": F.lit(1)})
    mixed = mixing.mix(clash)
    assert mixed.columns == [*[c for c in clash.columns if c != "copy_no"], "copy_no"] and {r.copies for r in mixed.select("copies").distinct().collect()} == {"en"}
    twins = documents(spark, [f"{prose(k, 30)}" for k in range(40)], ids=[k % 2 for k in range(40)])
    assert sorted(map(str, mixing.mix(twins).collect())) == sorted(map(str, mixing.mix(twins.repartition(5)).collect()))
    mixed = mixing.mix(docs)
    assert mixed.columns == [*docs.columns, "copy_no"] and mixed.count() == sum(x.copies for x in rows)
    assert mixing.copies(docs.limit(0)).count() == 0


def test_targets_fill_up_to_the_cap(spark):
    sources = spark.createDataFrame([("a", 1), ("b", 1000), ("c", 10), (None, 5), ("e", 0)], "source string, source_size bigint")
    got = {r.source: r.target for r in mixing.targets(sources).collect()}
    size, weight = {"a": 1, "b": 1000, "c": 10, "e": 0, None: 5}, {"a": 5, "b": 2, "c": 1, "e": 5, None: 2}
    want, total = {}, 1016.0
    while True:
        left = total - sum(want.values())
        share = {s: left * weight[s] / sum(weight[t] for t in size if t not in want) for s in size if s not in want}
        over = [s for s, v in share.items() if v > 3 * size[s]]
        if not over:
            break
        want |= {s: 3.0 * size[s] for s in over}
    assert got == pytest.approx(want | share)


# pipeline


def test_pipeline_runs_stage_by_stage(spark, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    r = random.Random(12)
    base = [" ".join(f"w{r.randrange(300)}" for _ in range(40)) for _ in range(120)]
    bench_text = prose(77, 30, 9000)
    texts = [*base, base[0], base[1] + " tail", bench_text, "### ### junk ### " * 10, "mail me a.b@c.org " + prose(88, 30)]
    docs = documents(spark, texts)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    labels = [(i, 0 if "###" in t else 1, 0) for i, t in enumerate(texts)] + [(1000 + k, 0, 0) for k in range(40)]
    spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, bench_text)], "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert [n for n, _ in pipeline.STAGES] == ["quality", "near_duplicates", "decontamination", "pii", "mixing"]
    now = docs
    for name, stage in pipeline.STAGES[1:]:
        now = stage(spark, now, str(tmp_path))
        if name != "mixing":
            assert now.columns == docs.columns
        if name == "near_duplicates":
            assert {120, 121}.isdisjoint(x.doc_id for x in now.collect())
        if name == "decontamination":
            assert 122 not in {x.doc_id for x in now.collect()}
        if name == "pii":
            assert "[EMAIL]" in now.filter("doc_id = 124").first().text
    assert "copy_no" in now.columns
    assert pipeline.run(spark, str(tmp_path)).columns == [*docs.columns, "copy_no"]
