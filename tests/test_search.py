"""Queries go to the pages: no page is shuffled before its rank among a query's first is known."""

import re

import pytest

from offerloom.operators import codes

PAGES = [(1, "Acme AB-12 drill"), (2, "Acme AB-12"), (3, "drill AB-12 X9"), (4, "X9 AB-12"), (5, "Bolt Co AB-121"), (6, None)]
ASKED = [("AB-12",), ("AB-12 X9",), ("AB-12",), ("AB-121",), ("ZZ-1",)]


def index(spark):
    return codes.LocalIndex(spark.createDataFrame(PAGES, "page_id long, text string")), spark.createDataFrame(ASKED, "query string")


@pytest.mark.parametrize("most", [0, 300_000])
def test_hits(spark, monkeypatch, most):
    monkeypatch.setattr(codes, "COPIED", most)
    corpus, asked = index(spark)
    found = sorted((r.query, r.rank, r.snippet) for r in corpus.search(asked, 3).collect())
    assert found == [("AB-12", 1, "Acme AB-12"), ("AB-12", 2, "X9 AB-12"), ("AB-12", 3, "Acme AB-12 drill"), ("AB-12 X9", 1, "drill AB-12 X9"), ("AB-121", 1, "Bolt Co AB-121")]


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_pages_stay_where_they_are(spark):
    plan = plan_of(index(spark)[0].search(index(spark)[1], 3))
    assert "BroadcastHashJoin" in plan and not re.search(r"hashpartitioning\(page_id", plan)


@pytest.mark.parametrize("most", [0, 300_000])
def test_scores(spark, monkeypatch, most):
    monkeypatch.setattr(codes, "COPIED", most)
    cands = spark.createDataFrame([(1, "Acme", "AB-12", 1, 0), (2, "Bolt Co", "AB-12", 1, 0), (3, None, "AB-12", 1, 0), (4, "Acme", "ZZ-1", 1, 0)], "offer_id long, manufacturer string, candidate string, n_tokens int, first int")
    scored = codes.score_candidates(cands, index(spark)[0], 10)
    assert {r.offer_id: (r.n_hits, round(r.score, 6)) for r in scored.collect()} == {1: (4, 0.5), 2: (4, 0.0), 3: (0, 0.0), 4: (0, 0.0)}
