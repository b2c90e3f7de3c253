"""How many pairs the Jaccard join compares, and what it deals out for them."""

import random

import pytest

from rankjoin.llm import jaccard_join
from test_operators import brute_components, documents, prose, varied


def near_group(n):
    base = prose(8, 160)
    texts = [base, *[varied(k, base, 2 + k % 3) for k in range(n)]]
    return texts, random.Random(3).sample(range(10_000), len(texts))


def found_in(spark, texts, ids):
    return {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.components_of(documents(spark, texts, ids)).collect()}


def test_pairs_before_sketches_are_bounded_by_the_sets(spark, monkeypatch):
    asked, possible = [], jaccard_join._possible

    def counted(pairs, *rest):
        asked.append(pairs.count())
        return possible(pairs, *rest)

    monkeypatch.setattr(jaccard_join, "_possible", counted)
    texts, ids = near_group(250)
    assert found_in(spark, texts, ids) == brute_components(texts, ids)
    assert asked[0] <= 2 * len(texts)


@pytest.mark.parametrize("few", [0, 10**9])
def test_no_link_is_lost_when_nearest_partners_come_first(spark, monkeypatch, few):
    """With one partner a set and pass the rest is found by further passes, or (``few`` 0) by one with all partners right after the first."""
    monkeypatch.setattr(jaccard_join, "NEAREST", 1)
    monkeypatch.setattr(jaccard_join, "FEW", few)
    texts, ids = near_group(60)
    assert found_in(spark, texts, ids) == brute_components(texts, ids)


def test_few_pairs_do_not_deal_out_all_texts(spark, monkeypatch):
    plans, sets_of = [], jaccard_join._sets_of

    def seen(docs, wanted, words):
        plans.append(wanted._jdf.queryExecution().analyzed().toString())
        return sets_of(docs, wanted, words)

    monkeypatch.setattr(jaccard_join, "_sets_of", seen)
    texts, ids = near_group(10)
    assert found_in(spark, texts, ids) == brute_components(texts, ids)
    assert all("strategy=broadcast" in p for p in plans) and plans
    plans.clear()
    monkeypatch.setattr(jaccard_join, "AT_HAND", -1)
    assert found_in(spark, texts, ids) == brute_components(texts, ids)
    assert not any("strategy=broadcast" in p for p in plans)


def test_near_pairs_are_bounded_by_the_sets_not_their_signatures(spark, monkeypatch):
    """Of its pairs of all signatures a set keeps the nearest; a signature of which any pair is left out is named."""
    monkeypatch.setattr(jaccard_join, "NEAREST", 2)
    ptrs, groups = range(12), {sig: random.Random(sig).sample(range(12), 5) for sig in range(20)}
    fold = {p: bytes([(1 << random.Random(p).randrange(8))] + [0] * 7) for p in ptrs}
    rows = [(sig, p, bytes([p]), 100, fold[p], [], len(g)) for sig, g in groups.items() for p in g]
    members = spark.createDataFrame(rows, "sig long, ptr long, comp binary, n long, fold binary, own array<long>, _n long")
    got = jaccard_join._nearest_pairs(members, jaccard_join.Bands()).collect()
    kept = {(r.p, r.ptr) for r in got if r.kept}
    assert max(sum(p == q for q, _ in kept) for p in ptrs) == 2
    named = {r.more for r in got}
    for sig, g in groups.items():
        pairs = {(p, q) for p in g for q in g if p < q}
        assert sig in named or pairs <= kept
