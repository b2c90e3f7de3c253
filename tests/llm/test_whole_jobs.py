"""What single operators and stages of the pipeline must not leave out."""

import numpy as np
import pytest

from rankjoin.llm import html_text, jaccard_join, pii

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


# pipeline: near duplicates


def test_near_duplicate_stage_takes_five_words_and_four_fifths(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    words = [f"w{k}" for k in range(128)]
    texts = {1: " ".join(words[:104]), 2: " ".join(words), 3: " ".join(f"v{k}" for k in range(104)), 4: " ".join(f"v{k}" for k in range(130))}
    docs = spark.createDataFrame([(k, t, "en", "s", len(t)) for k, t in texts.items()], DOCS)
    # 1 and 2: 100 of 124 five-word shingles, 101 of 125 four-word ones; 3 and 4: 100 of 126
    assert {r.doc_id for r in pipeline.near_duplicate_stage(spark, docs, "").collect()} == {1, 3, 4}
    assert jaccard_join.keep_first(docs).count() == 4


def test_signatures_meet_at_four_fifths():
    r, bands = np.random.default_rng(3), jaccard_join.Bands(80, 100)
    for _ in range(2000):
        m = int(r.choice([4, 5, 7, 9, 12, 16, 20, 26, 33, 50, 90, 300]))
        u = r.integers(0, 2**63, size=2 * m + 4, dtype=np.uint64)
        cut = int(r.integers(0, m // 5 + 1))
        a, b = np.unique(u[:m]), np.unique(u[cut : m + int(r.integers(0, m // 5 + 1))])
        if jaccard_join.linked(a, b, 80, 100):
            assert len(np.intersect1d(bands.signatures(a), bands.signatures(b)))


# op3


def test_all_parts_of_an_article():
    def p(name, n):
        return "<p>" + " ".join(f"{name}{k} word" for k in range(n)) + ".</p>"

    def firsts(body):
        return [b.split()[0] for b in html_text.main_blocks(f"<body><nav><a href=/>Home</a></nav>{body}<footer>us</footer></body>")]

    one, two = f"<article><h2>One</h2>{p('a', 40)}{p('b', 20)}</article>", f"<article><h2>Two</h2>{p('c', 20)}{p('d', 20)}</article>"
    assert firsts(one + two) == firsts(f"<main>{one}<div class=ad>Buy</div>{two}</main>") == ["One", "a0", "b0", "Two", "c0", "d0"]
    assert firsts(f"<main>{one}{p('e', 30)}</main>") == ["One", "a0", "b0", "e0"]
    assert firsts(f"<h1>Title</h1><p>lead</p><div>{p('a', 60)}{p('b', 60)}<p>end</p></div>") == ["Title", "lead", "a0", "b0", "end"]
    links = "<ul><li><a href=1>Other pages</a></li><li><a href=2>More pages</a></li></ul>"
    assert firsts(f"{links}<h1>Title</h1><div>{p('a', 60)}</div>{links}") == ["Title", "a0"]
    assert firsts(one + f"<article class=comment>{p('z', 20)}</article>") == ["One", "a0", "b0"]


# op6


def test_names_of_addresses_are_found_where_they_stand_alone(spark):
    weights = pii.fit([f"reach me at jo{k}.doe@x{k}.org or +1 (9{k}8) 555-24{k}5, room {k} of 7 items" for k in range(10, 60)])

    def linked(text):
        return [text[a:b] for kind, a, b in pii.all_spans(text, weights) if kind == pii.LINKED]

    assert linked("Mail jane.doe@x.org today. If she is away, write to jane.doe (or ask Jane.Doe again).") == ["jane.doe", "Jane.Doe"]
    assert linked("I met Jane today. Ask her: jane.doe@x.org, or Ms Doe. Jane knows.") == ["Jane", "Doe", "Jane"]
    assert linked("The mail of the.group@x.org is for the group. The info is at info@x.org, for more info ask. Write to john.roe") == []
    text = "jane.doe@x.org, that is jane.doe"
    assert pii.redacted(text, pii.all_spans(text, weights)) == "[EMAIL], that is [LINKED]"
    assert pii.bare_names("a" * 100_000 + " b@") == [] and len(pii.bare_names("a.bcd@x.org " + "a.bcd " * 20_000)) == 20_000


def test_training_sample_does_not_depend_on_the_layout(spark):
    texts = [f"reach me at jo{k}@x{k % 7}.org or room {k} of {k % 5} items" for k in range(400)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    weights = [pii.train(x, 67).tolist() for x in (docs.repartition(1), docs.repartition(9, "text"), docs.orderBy("doc_id", ascending=False))]
    assert weights[0] == weights[1] == weights[2]
