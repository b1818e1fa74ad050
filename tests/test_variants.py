import numpy as np
from pyspark.sql import functions as F

from offerloom.operators import codes, matching, prepare
from offerloom.plans import variants
from offerloom.plans.registry import QUERIES


def test_worked_example_with_ownership(spark):
    titles = [(1, "Hahnel HL-XF51 7.2V 680mAh for Sony NP-FF51", "Hahnel"), (2, "Hahnel charger for cameras", "Hahnel"), (3, "Sony case for cameras", "Sony"), (4, "Brixano strap for cameras", "Brixano"), (5, "Sony camera bag", "Sony")]
    o = spark.createDataFrame(titles, "offer_id long, title string, manufacturer string").withColumn("description", F.lit(None).cast("string"))
    hits = spark.createDataFrame([("HL-XF51", 1, "Hahnel HL-XF51 battery"), ("HL-XF51", 2, "battery by Hahnel, HL-XF51"), ("NP-FF51", 1, "Sony NP-FF51 camcorder battery"), ("NP-FF51", 2, "NP-FF51 InfoLithium")], "query string, rank int, snippet string")
    scored = codes.score_candidates(codes.candidate_offers(o), codes.ReplayTable(hits), top_k=2)
    best = {r.offer_id: r.product_code for r in codes.best_candidate(scored).collect()}
    assert {(r.candidate, r.score, best.get(1) == r.candidate) for r in scored.collect() if r.offer_id == 1} == {("HL-XF51", 1.0, True), ("NP-FF51", 0.0, False), ("HL-XF51 NP-FF51", 0.0, False)}


def test_code_modes(spark):
    rows = [(1, 2, "A-1", "A1", -1.0), (1, 3, "A-1", "B2", 1.0), (1, 4, "A-1", None, 1.0), (1, 5, None, None, -1.0), (1, 6, "X", "x", 0.5), (1, 7, "A1", "A1", -0.5)]
    pairs = spark.createDataFrame(rows, "id_a long, id_b long, product_code_a string, product_code_b string, score double")
    got = {r.id_b: (r.none, r.feature, r.hard, r.fallback) for r in variants.code_decisions(pairs.select("id_a", "id_b", "score"), pairs.drop("score")).collect()}
    assert got == {2: (False, False, False, True), 3: (True, True, False, False), 4: (True, True, False, True), 5: (False, False, False, False), 6: (True, True, True, True), 7: (False, True, False, True)}


def test_quadratic_map_and_tree_learn_what_a_line_cannot(spark):
    draw = np.random.default_rng(1)
    x = draw.random((300, 2))
    y = ((x[:, 0] > 0.5) == (x[:, 1] > 0.5)).astype(int)
    rows = [(i, i + 1, "c", float(a), float(b), int(l)) for i, ((a, b), l) in enumerate(zip(x, y, strict=True))]
    s = spark.createDataFrame(rows, "id_a long, id_b long, category_a string, a double, b double, label int")
    share = lambda d: d.join(s.select("id_a", "label"), "id_a").agg(F.avg((C("is_match") == (C("label") == 1)).cast("double"))).first()[0]
    C = F.col
    wide, names = matching.quadratic(["a", "b"])
    assert names == ["a", "b", "a*a", "a*b", "b*b"]
    line = share(matching.apply_strategy(s, matching.fit_uniform(s, ["a", "b"], "logistic")))
    square = share(matching.apply_strategy(s.withColumns(wide), matching.fit_uniform(s.withColumns(wide), names, "logistic")))
    tree = share(matching.tree_decisions(s, s, ["a", "b"]))
    assert line + 0.05 < square and line + 0.05 < tree


def test_untrusted_categories_are_predicted(spark):
    rows = [(i, "steel rod" if i % 2 else "copper wire", "M", None if i in (8, 9) else ("rod" if i % 2 else "wire")) for i in range(10)]
    o = spark.createDataFrame(rows, "offer_id long, title string, manufacturer_raw string, category string").withColumn("description", F.lit(None).cast("string"))
    done = {r.offer_id: r.category for r in prepare.preprocess(o, spark.createDataFrame([("M",)], "name string"), trusted=("manufacturer",)).collect()}
    assert done == {i: "rod" if i % 2 else "wire" for i in range(10)}


def test_frozen_ownership(spark):
    old = spark.createDataFrame([(i, "AB12 drill", "A") for i in range(3)], "offer_id long, title string, manufacturer string").withColumn("description", F.lit(None).cast("string"))
    new = old.limit(1).withColumn("manufacturer", F.lit("B"))
    assert codes.candidate_offers(new, stats=codes.token_ownership(old)).count() == 0
    assert codes.candidate_offers(new).count() == 1


def test_vectors_equal_measures_of_the_texts(spark):
    """Digests compare as the words and trigrams do; blocks cut into tiles give the same rows."""
    o = spark.createDataFrame([(i, t, None if i == 3 else t[::-1], "m", "c") for i, t in enumerate(["red case 10", "red case 11", "", "blue case", "red red case"])], "offer_id long, title string, description string, manufacturer string, category string")
    got = {(r.id_a, r.id_b): r for r in matching.similarity_vector(o).collect()}
    tiled = {(r.id_a, r.id_b): r for r in matching.similarity_vector(o, max_block=2).collect()}
    assert got == tiled and len(got) == 10
    words = lambda t: set(t.split())
    grams = lambda t: {f"##{t}##"[i : i + 3] for i in range(len(t) + 2)} if t else set()
    titles = {r.offer_id: r.title for r in o.collect()}
    for (a, b), r in got.items():
        x, y = words(titles[a]), words(titles[b])
        assert abs(r.title_jaccard - (len(x & y) / len(x | y) if x | y else 0)) < 1e-12
        x, y = grams(titles[a]), grams(titles[b])
        assert abs(r.title_trigram - (2 * len(x & y) / (len(x) + len(y)) if x or y else 0)) < 1e-12
    plain = {(r.id_a, r.id_b): r.tfidf for r in matching.tfidf_cosine(matching.block_pairs(o).select("id_a", "id_b"), o, "title").collect()}
    assert all(abs(plain[k] - r.title_tfidf) < 1e-12 for k, r in got.items())


def test_scores_use_the_own_model_else_the_one_for_all(spark):
    pairs = spark.createDataFrame([(1, 2, "a", 0.5, None), (1, 3, "b", 0.5, 2.0)], "id_a long, id_b long, category_a string, x double, y double")
    models = spark.createDataFrame([("a", ["x"], [2.0], -0.5), (None, ["y", "x"], [1.0, 4.0], 1.0)], matching.MODEL)
    assert {r.category: r.score for r in matching.apply_strategy(pairs, models).collect()} == {"a": 0.5, "b": 5.0}
    unknown = spark.createDataFrame([(None, ["z"], [1.0], 0.0)], matching.MODEL)
    assert {r.score for r in matching.apply_strategy(pairs, unknown).collect()} == {None}
