import math
import re
from collections import Counter
from itertools import combinations

import pytest

from offerloom.plans import workloads  # noqa: F401
from offerloom.plans.registry import QUERIES
from offerloom.sources.derived import derive_offers, derive_web_pages

BASE = "red green blue amber violet silver".split()
DOCS = [(1, " ".join(BASE), "en"), (2, " ".join(BASE[:5]), "en"), (3, "red stone river", "en"), (4, "cloud river mountain", "en"), (5, " ".join(BASE), "de"), (6, "red stone", "de"), (7, None, "en"), (8, "", "fr"), (9, " ".join(BASE), None)]


def words(text):
    return re.findall(r"\w+", text or "")


def test_document_strategy_quality(spark, tmp_path):
    spark.createDataFrame(DOCS, "doc_id long, text string, lang string").write.parquet(str(tmp_path / "documents.parquet"))
    texts = [t for _, t, _ in DOCS if t is not None]
    df = Counter(w for t in texts for w in set(words(t)))

    def vector(text):
        v = {w: n * math.log(len(texts) / df[w]) for w, n in Counter(words(text)).items()}
        norm = math.sqrt(sum(x * x for x in v.values()))
        return {w: x / norm for w, x in v.items()}

    want = {(g, i / 10): [0, 0, 0] for g in ("en", "de", "fr") for i in range(11)}
    for (_, x, g), (_, y, h) in combinations(DOCS, 2):
        if g and g == h:
            a, b, u, v = set(words(x)), set(words(y)), vector(x), vector(y)
            near = bool(a | b) and 10 * len(a & b) >= 8 * len(a | b)
            for i in range(11):
                decided = round(sum(u[w] * v[w] for w in a & b), 9) >= i / 10
                want[g, i / 10] = [n + k for n, k in zip(want[g, i / 10], (decided and near, decided, near), strict=True)]
    rows = QUERIES["document_strategy_quality"](spark, str(tmp_path)).collect()
    assert {(r.lang, r.t): [r.tp, r.n_decided, r.n_reference] for r in rows} == want and len(rows) == 33
    by = {(r.lang, r.t): r for r in rows}
    assert want["en", 0.1][1] > want["en", 0.1][0] > 0 and by["en", 0.0].p == pytest.approx(1 / 10) and by["en", 0.0].r == 1
    assert by["de", 0.0].r is None and by["fr", 0.0].n_decided == 0


def test_every_listing_is_offer_or_page(spark):
    folder = "/root/testdata/sf0.001"
    listed = {p * 100_000 + s for p, s in spark.read.parquet(f"{folder}/lineitem.parquet").select("l_partkey", "l_suppkey").distinct().collect()}
    offers = [r.offer_id for r in derive_offers(spark, folder).collect()]
    pages = [r.page_id for r in derive_web_pages(spark, folder).where("page_id > 0").collect()]
    assert sorted(offers + pages) == sorted(listed)
    assert len(set(Counter(i // 100_000 for i in offers).values())) > 1


def test_categorize_documents_judges_all(spark, tmp_path):
    texts = {1: "fine clear words", 0: "spam junk noise"}
    rows = [(i, texts[i // 2 % 2] if i > -3 else "", i // 2 % 2) for i in range(-4, 12)]
    spark.createDataFrame(rows, "doc_id long, text string, quality int").select("doc_id", "text").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(i, q) for i, _, q in rows], "doc_id long, quality int").write.parquet(str(tmp_path / "labels.parquet"))
    got = {(r.quality, r.predicted): r.n for r in QUERIES["categorize_documents"](spark, str(tmp_path)).collect()}
    assert sum(got.values()) == len(rows) and got["1", "1"] + got["0", "0"] >= len(rows) - 2
