import numpy as np
import pytest
from pyspark.sql import functions as F

from offerloom.functions import text as X
from offerloom.operators import codes, evaluate, matching
from offerloom.plans.scalars import jaro_winkler_value


def one(spark, column):
    return spark.range(1).select(column.alias("x")).first()[0]


def test_features_and_tokens(spark):
    title = F.lit("Hahnel HL-XF51 7.2V 680mAh for Sony NP-FF51")
    assert one(spark, X.strip_features(title)) == "Hahnel HL-XF51 for Sony NP-FF51"
    assert one(spark, X.drop_stopwords(X.tokenize(X.strip_features(title)))) == ["Hahnel", "HL-XF51", "Sony", "NP-FF51"]
    assert [(r.kind, r.raw) for r in one(spark, X.features(title))] == [("capacity", "680mAh"), ("voltage", "7.2V")]
    assert one(spark, X.tokenize(F.lit(""))) == []


def test_candidates_and_shapes(spark):
    got = [c.text for c in one(spark, codes.generate_candidates(F.array(*map(F.lit, "abcd")), 3))]
    assert got == ["a", "b", "c", "d", "a b", "b c", "c d", "a b c", "b c d"]
    assert one(spark, X.shape_of(F.lit("HL-XF51a"))) == "AA-AA99a"
    for c, ok in {"HL-XF51": True, "DV-DA00": True, "7.2V": False, "10W": False, "L100 B7": True, "680mAh": False, "for": False, "2024": False}.items():
        assert one(spark, codes.is_mixed(F.lit(c))) is ok, c
    assert one(spark, X.code_key(F.lit("hl-xf 51"))) == "HLXF51"


def test_ownership_boundary(spark):
    rows = [(i, "shared", "A" if i < 4 else "B") for i in range(8)] + [(9, "once", "A")]
    offers = spark.createDataFrame(rows, "offer_id long, title string, manufacturer string").withColumn("description", F.lit(None).cast("string"))
    stats = codes.token_ownership(offers)
    assert {(r.token, r.manufacturer) for r in codes.owned(stats).collect()} == {("shared", "A"), ("shared", "B"), ("once", "A")}
    assert {r.token for r in codes.owned(stats, inclusive=False).collect()} == {"once"}


def test_worked_example(spark):
    o = spark.createDataFrame([(1, "Hahnel HL-XF51 7.2V 680mAh for Sony NP-FF51", "Hahnel")], "offer_id long, title string, manufacturer string").withColumn("description", F.lit(None).cast("string"))
    hits = spark.createDataFrame([("HL-XF51", 1, "Hahnel HL-XF51 battery"), ("HL-XF51", 2, "battery by Hahnel, HL-XF51"), ("NP-FF51", 1, "Sony NP-FF51 camcorder battery"), ("NP-FF51", 2, "NP-FF51 InfoLithium")], "query string, rank int, snippet string")
    got = codes.extract_codes(o, codes.ReplayTable(hits), top_k=2, skip={"ownership"}).select("product_code", "code_score")
    assert [tuple(r) for r in got.collect()] == [("HL-XF51", 1.0)]


@pytest.mark.parametrize("name", ["extract_codes_example", "extract_codes_example_ownership"])
def test_worked_examples_read_tables(spark, name):
    from offerloom.plans import variants  # noqa: F401
    from offerloom.plans.registry import QUERIES

    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        QUERIES[name](spark, "/tmp/no-such-folder").count()


def test_pattern_induction(spark):
    c = spark.createDataFrame([(i, "M", f"HL-XF{50 + i}", 1, 0) for i in range(6)], "offer_id long, manufacturer string, candidate string, n_tokens int, first int")
    p = codes.induce_patterns(codes.shape_frequencies(c))
    assert p.first().regex == r"^[A-Z][A-Z]\-[A-Z][A-Z][0-9][0-9]$"
    assert codes.filter_candidates(c, p).count() == 6


def test_measures(spark):
    m = spark.createDataFrame([(1, 1, "c"), (2, 1, "c"), (3, 1, "c"), (4, 1, "c"), (5, 2, "c")], "offer_id long, cluster_id long, category string")
    r = evaluate.mapping_stats(m).first()
    assert (r.clusters, r.avg_size, r.pairs) == (2, 2.5, 6)
    d = spark.createDataFrame([(1, 2, True), (1, 5, True), (3, 4, False)], "id_a long, id_b long, is_match boolean")
    q = evaluate.match_quality(d, m).first()
    assert (q.tp, q.n_decided, q.n_reference) == (1, 2, 6) and q.p == 0.5
    for p, r, f in ((0.79, 0.56, 0.66), (0.79, 0.64, 0.71), (0.79, 0.48, 0.60), (0.93, 0.86, 0.89)):
        assert abs(2 * p * r / (p + r) - f) < 0.01


def test_svm_separates_and_adapts():
    x = np.array([[i / 10, 1 - i / 10] for i in range(11)])
    y = (x[:, 0] > 0.5).astype(int)
    w, b = matching.train_svm(x, y, c=100.0)
    assert ((x @ w + b > 0) == (y == 1)).all()
    both = np.vstack([x, x]), np.concatenate([y, 1 - y])
    w, b = matching.train_svm(*both)
    assert ((both[0] @ w + b > 0) == (both[1] == 1)).mean() < 0.8  # one model cannot serve opposite categories


def test_tiles_and_components(spark):
    o = spark.createDataFrame([(i, "A" if i % 2 else "B", None if i == 9 else "c") for i in range(40)], "offer_id long, manufacturer string, category string")
    whole = {tuple(r)[:2] for r in matching.block_pairs(o).select("id_a", "id_b").collect()}
    tiled = [tuple(r) for r in matching.block_pairs(o, max_block=3).select("id_a", "id_b").collect()]
    assert set(tiled) == whole and len(tiled) == len(whole)
    edges = spark.createDataFrame([(i, i + 1) for i in range(20) if i != 10], "id_a long, id_b long")
    part = {r.node: r.cluster_id for r in matching.connected_components(edges).collect()}
    assert part == {i: 0 if i <= 10 else 11 for i in range(21)}


def test_jaro_winkler():
    assert jaro_winkler_value("MARTHA", "MARHTA") == pytest.approx(0.9611, abs=1e-4)
    assert jaro_winkler_value("", "x") == 0.0


def test_makers_of_several_words(spark):
    """Makers are found, completed and verified as whole names; names with one key do not multiply offers."""
    from offerloom.operators import prepare

    names = spark.createDataFrame([("Acme",), ("Acme Tools",), ("Acme Inc",), ("acme",), (None,)], "name string")
    rows = [(1, "acme inc.", "x"), (2, "Acne Tools", "y"), (3, None, "Drill by ACME tools X1"), (4, None, "Acme X2"), (5, None, "Tools acmes")]
    offers = spark.createDataFrame(rows, "offer_id long, manufacturer_raw string, title string").withColumn("description", F.lit(None).cast("string"))
    same = spark.createDataFrame([("ACME INC", "Acme"), ("Acme, Inc.", "Acme")], "alias string, name string")
    clean = prepare.clean_manufacturers(offers, names, same)
    assert clean.count() == 5
    done = {r.offer_id: r.manufacturer for r in prepare.fill_manufacturer(clean, names).collect()}
    assert done[1] in ("Acme", "Acme Inc") and (done[2], done[3], done[5]) == ("Acme Tools", "Acme Tools", None) and done[4] in ("Acme", "acme")
    cands = spark.createDataFrame([(1, "Acme Tools", "X1", 1, 0), (2, "Acme", "X1", 1, 0), (3, "Tool", "X1", 1, 0)], "offer_id long, manufacturer string, candidate string, n_tokens int, first int")
    hits = spark.createDataFrame([("X1", 1, "The X1 of Acme-free Acme Tools"), ("X1", 2, "X1 manual")], "query string, rank int, snippet string")
    assert {r.manufacturer: r.score for r in codes.score_candidates(cands, codes.ReplayTable(hits)).collect()} == {"Acme Tools": 0.5, "Acme": 0.5, "Tool": 0.0}


def test_patterns_decide(spark):
    cands = spark.createDataFrame([(1, "A", "AB-12"), (2, "A", "X9"), (3, "B", "AB-12"), (4, "B", "77X"), (5, None, "77X")], "offer_id long, manufacturer string, candidate string")
    patterns = spark.createDataFrame([("A", "^[A-Z]{2}-[0-9]{2}$"), (None, "^[0-9]{2}[A-Z]$")], "manufacturer string, regex string")
    assert sorted(r.offer_id for r in codes.filter_candidates(cands, patterns).collect()) == [1, 4, 5]
    assert sorted(r.offer_id for r in codes.filter_candidates(cands, patterns.where("manufacturer = 'A'")).collect()) == [1]
    assert codes.filter_candidates(cands).count() == 5
