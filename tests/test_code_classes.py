"""Codes are made once a class of equal texts, and pairs of equal codes are counted: whole results with few bytes shuffled."""

import itertools

import pytest

from offerloom.operators import codes, evaluate, matching

TITLES = ["Acme AB-12 drill 5mm", "Acme AB-12 drill 5mm", "Acme drill for Bolt X9", "AB-12 AB-12 X9", "", None, None]
HITS = [("AB-12", 1, "Acme AB-12"), ("AB-12 X9", 1, "Bolt AB-12 X9"), ("X9", 1, "Bolt X9"), ("X9", 2, "Acme X9"), ("AB-12 AB-12", 1, "Acme AB-12 AB-12")]


def offers(spark):
    makers = ["Acme", "Bolt", None]
    rows = [(10 * i + j, m, t, "sold as AB-12" if i == 1 else None) for i, t in enumerate(TITLES) for j, m in enumerate(makers)]
    return spark.createDataFrame(rows, "offer_id long, manufacturer string, title string, description string")


@pytest.mark.parametrize("skip", [set(), {"ownership"}, {"features"}])
@pytest.mark.parametrize("verify", ["web", "none"])
def test_classes_give_each_offer_its_own_code(spark, skip, verify):
    o, search = offers(spark), codes.ReplayTable(spark.createDataFrame(HITS, "query string, rank int, snippet string"))
    cands = codes.candidate_offers(o, skip)
    each = codes.unverified(cands) if verify == "none" else codes.best_candidate(codes.score_candidates(cands, search))
    want = {r.offer_id: r.product_code for r in o.join(each, "offer_id", "left").collect()}
    got = codes.extract_codes(o, search, verify=verify, skip=skip).collect()
    assert len(got) == o.count() and {r.offer_id: r.product_code for r in got} == want and any(want.values())


def test_equal_texts_are_read_once(spark):
    o = offers(spark)
    texts, stats = codes.classes_of(o)
    assert texts.count() == 15  # five different titles, of three makers, one of them null
    row = lambda d: sorted(map(tuple, d.select("token", "manufacturer", "n_tm", "n_t").collect()))
    assert row(stats) == row(codes.token_ownership(o))


def test_candidates_need_no_shuffle(spark):
    o = spark.createDataFrame([(1, "A", ["X1", "Y2", "X1", "Y2"])], "offer_id long, manufacturer string, tokens array<string>")
    c = codes.candidates(o)
    assert "Exchange" not in c._jdf.queryExecution().executedPlan().toString()
    assert sorted((r.candidate, r.n_tokens, r["first"]) for r in c.collect()) == [("X1", 1, 0), ("X1 Y2", 2, 0), ("X1 Y2 X1", 3, 0), ("Y2", 1, 1), ("Y2 X1", 2, 1), ("Y2 X1 Y2", 3, 1)]


def test_thresholds_keep_the_best(spark):
    scored = spark.createDataFrame([(1, "A1", 1, 0, 0.2), (1, "A1 B2", 2, 0, 0.9), (2, "C3", 1, 0, 0.0), (3, "D4", 1, 0, 0.2)], "offer_id long, candidate string, n_tokens int, first int, score double")
    swept = codes.sweep_threshold(codes.best_candidate(scored, 0.0), [0.0, 0.2, 0.5])
    assert sorted((r.threshold, r.offer_id, r.product_code) for r in swept.collect()) == [(0.0, 1, "A1 B2"), (0.0, 3, "D4"), (0.2, 1, "A1 B2"), (0.2, 3, "D4"), (0.5, 1, "A1 B2")]


def test_pairs_of_equal_codes_are_counted(spark):
    rows = [(i, "A" if i % 5 else "B", None if i == 7 else f"k{i % 3}", "c" if i % 4 else "d", i % 2) for i in range(30)]
    o = spark.createDataFrame(rows, "offer_id long, manufacturer string, key string, category string, cluster_id long")
    pairs = [(a, b) for a, b in itertools.combinations(rows, 2) if a[1] == b[1] and a[2] == b[2] is not None]
    plain = matching.block_pairs(o, ("manufacturer", "key")).select("id_a", "id_b")
    assert plain.count() == len(pairs)
    got = {r.category: (r.n_decided, r.tp) for r in evaluate.key_quality(o, ["manufacturer", "key"], "cluster_id").collect()}
    assert got == {c: (sum(a[3] == c for a, _ in pairs), sum(a[3] == c and a[4] == b[4] for a, b in pairs)) for c in "cd"}
