"""Pairs made by class and by tile: whole results by less work."""

import hashlib

import numpy as np


from offerloom.operators import classes, evaluate, matching


def offers(spark, rows):
    return spark.createDataFrame(rows, "offer_id long, manufacturer string, category string, product_code string")


def test_tiles_meet_once_in_strips(spark, monkeypatch):
    monkeypatch.setattr(matching, "STRIP", 2)
    o = offers(spark, [(i, "A", "c" if i % 3 else "d", f"x{i}") for i in range(40)] + [(50, None, "c", "y")])
    for own in (False, True):
        plain, tiled = (sorted(map(tuple, matching.block_pairs(o, max_block=m, carry=["product_code"], own=own).select("id_a", "id_b", "product_code_a", "product_code_b").collect())) for m in (None, 3))
        assert plain == tiled and len(plain) == sum(n * (n - 1) // 2 + own * n for n in (14, 26))
        assert all((x, y) == (f"x{a}", f"x{b}") for a, b, x, y in tiled)
    # A row is copied once a strip, not once a tile: 9 tiles of 3 in 5 strips, and 5 tiles in 3.
    tiled = matching.block_pairs(o, max_block=3)
    assert "explode(sequence" in tiled._jdf.queryExecution().optimizedPlan().toString() and tiled.count() == 14 * 13 // 2 + 26 * 25 // 2


def test_equal_codes_are_met_by_key(spark):
    o = offers(spark, [(1, "A", "c", "x-1"), (2, "A", "c", "X1"), (3, "A", "d", "X1"), (4, "B", "c", "X1"), (5, "A", "c", None), (6, "A", "c", "x 1")])
    got = matching.code_only(o, ("manufacturer", "category"))
    assert sorted(map(tuple, got.collect())) == [(1, 2), (1, 6), (2, 6)]
    assert sorted(map(tuple, matching.code_only(o).collect())) == [(1, 2), (1, 3), (1, 6), (2, 3), (2, 6), (3, 6)]


TITLES = ["red bolt 10", "red bolt 10", "red bolt 11", "blue bolt 11", None, "blue bolt 11", "steel", None]


def titled(spark):
    rows = [(i, t, "A", "c", f"u{i % 3}") for i, t in enumerate(TITLES)] + [(20, "red bolt 10", "B", "c", "u0")]
    return spark.createDataFrame(rows, "offer_id long, title string, manufacturer string, category string, upc string")


def test_text_classes_stand_for_all_pairs_of_offers(spark):
    o = titled(spark)
    plain = {(r.id_a, r.id_b): round(r.tfidf, 9) for r in matching.tfidf_cosine(matching.block_pairs(o).select("id_a", "id_b"), o, "title").collect()}
    pairs = matching.class_pairs(matching.text_classes(o, members=("upc",)), carry=("category", "members"))
    got = {(r.id_a, r.id_b): round(r.sim, 9) for r in matching.member_pairs(pairs).collect()}
    assert got == plain and len(got) == 28
    assert pairs.agg({"n_pairs": "sum"}).first()[0] == 28 and pairs.count() == 13
    cdf = {r.t: r.share for r in evaluate.similarity_cdf(pairs.withColumnRenamed("category_a", "category"), "sim", [0.0, 0.5], weight="n_pairs").collect()}
    assert cdf == {t: sum(s <= t for s in plain.values()) / 28 for t in (0.0, 0.5)}


def test_training_sample_is_drawn_without_a_sort(spark):
    rows = [(a, b, "c", int((a + b) % 3 == 0), 0.5) for a in range(12) for b in range(a + 1, 12)]
    pairs = spark.createDataFrame(rows, "id_a long, id_b long, category string, label int, title_tfidf double")
    mark = lambda r: hashlib.md5(f"{r[0]}:{r[1]}:7".encode()).hexdigest()
    for strategy, n in (("balanced", 8), ("threshold", 8), ("random", 5)):
        sample = matching.select_training(pairs, n=n, strategy=strategy)
        assert "Window" not in sample._jdf.queryExecution().optimizedPlan().toString()
        halves = [[r for r in rows if r[3] == k] for k in (0, 1)] if strategy == "balanced" else [rows]
        want = {r[:2] for h in halves for r in sorted(h, key=mark)[: n // len(halves)]}
        assert {(r.id_a, r.id_b) for r in sample.collect()} == want and sample.columns == pairs.columns


def test_dense_products_count_and_give_all_pairs(spark, monkeypatch):
    """Cells and products of two classes give the same as all pairs, equal and null texts included."""
    for name in ("CELL", "SIDE"):
        monkeypatch.setattr(classes, name, 2)
    o, keys, grid = titled(spark), ("manufacturer", "category"), [0.0, 0.3, 0.9]
    upc = {r.offer_id: r.upc for r in o.collect()}
    plain = {(r.id_a, r.id_b): r.tfidf for r in matching.tfidf_cosine(matching.block_pairs(o).select("id_a", "id_b"), o, "title").collect()}
    rows = matching.text_classes(o, members=("upc",))
    for least in (0.0, 0.3):
        got = classes.pairs_above(rows, keys, least).collect()
        assert {(r.id_a, r.id_b): (round(r.title_tfidf, 9), r.label) for r in got} == {p: (round(s, 9), int(upc[p[0]] == upc[p[1]])) for p, s in plain.items() if s >= least}
        assert len(got) == len({(r.id_a, r.id_b) for r in got})
    steps = {r.step: r.n_pairs for r in classes.pairs_by_step(rows, keys, grid).collect()}
    assert {t: sum(n for s, n in steps.items() if s >= t) for t in grid} == {t: sum(round(s, 9) >= t for s in plain.values()) for t in grid}


def many_titles(spark, n=2500):
    """One block of more classes than a strip once held; every title is listed twice, by sellers that agree in every fifth UPC."""
    rows = [(2 * i + k, f"bolt {'red' if i % 3 else 'blue'} m{i % 50} x{i}", "A", "c", f"u{i % 5}" if i % 7 else None) for i in range(n) for k in (0, 1)]
    return spark.createDataFrame(rows, "offer_id long, title string, manufacturer string, category string, upc string")


def dealt(grouped):
    return grouped.count().agg({"count": "sum"}).first()[0]


def test_classes_are_dealt_once_and_agreeing_pairs_counted_with_all(spark, monkeypatch):
    keys, grid = ("manufacturer", "category"), [0.0, 0.3, 0.9, 1.0]
    rows = matching.text_classes(many_titles(spark), members=("upc",))
    assert dealt(classes.cells(rows, keys)) == 2500
    monkeypatch.setattr(classes, "CELL", 600)
    strips = {r.step: (r.n_pairs, r.n_same) for r in classes.pairs_by_step(rows, keys, grid, agree=True).collect()}
    monkeypatch.undo()
    assert strips == {r.step: (r.n_pairs, r.n_same) for r in classes.pairs_by_step(rows, keys, grid, agree=True).collect()}
    small = many_titles(spark, 60)
    upc = {r.offer_id: r.upc for r in small.collect()}
    plain = {(r.id_a, r.id_b): r.tfidf for r in matching.tfidf_cosine(matching.block_pairs(small).select("id_a", "id_b"), small, "title").collect()}
    same = {p: s for p, s in plain.items() if upc[p[0]] is not None and upc[p[0]] == upc[p[1]]}
    small = matching.text_classes(small, members=("upc",))
    steps = classes.pairs_by_step(small, keys, grid, agree=True).collect()
    for t in grid:
        assert [sum(r[c] for r in steps if r.step >= t) for c in ("n_pairs", "n_same")] == [sum(round(s, 9) >= t for s in of.values()) for of in (plain, same)]
    up = {r.step: r.n_pairs for r in classes.pairs_by_step(small, keys, grid[:3], up=True).collect()}
    assert [sum(n for s, n in up.items() if s <= t) for t in grid[:3]] == [sum(round(s, 9) <= t for s in plain.values()) for t in grid[:3]]
    assert sum(up.values()) == len(plain)


def test_weights_of_large_vocabularies_are_joined(spark, monkeypatch):
    by = lambda rows: {r.offer_id: ({t: round(w, 12) for t, w in (r.weights or {}).items()}, r.n, r["size"]) for r in rows.collect()}
    copied = by(matching.text_classes(titled(spark)))
    monkeypatch.setattr(matching, "SMALL", 0)
    assert by(matching.text_classes(titled(spark))) == copied


def test_steps_are_reached_as_by_rounding():
    grid = [0.0, 0.1, 0.3, 0.7, 1.0]
    near = np.concatenate([np.asarray(grid) + d for d in (-6e-10, -5e-10, -4e-10, 0, 4e-10, 5e-10, 6e-10)] + [np.linspace(0, 1, 9999)])
    near = np.maximum(near, 0)
    for beyond, side in ((False, "right"), (True, "left")):
        count = classes._counter(classes._borders(grid, beyond))
        assert [int(count(np.array([x]), np.ones(1)).argmax()) for x in near] == list(np.searchsorted(grid, np.round(near, 9), side=side))


def test_pairs_of_large_classes_are_written_in_runs(spark):
    assert max(len(of) for of, _ in classes._spread(np.array([3, 0, 5 * classes.MOST]))) == classes.MOST
    got = [(a, b) for of, k in classes._spread(np.array([2, 0, 3])) for a, b in zip(of.tolist(), k.tolist(), strict=True)]
    assert got == [(0, 0), (0, 1), (2, 0), (2, 1), (2, 2)]
    rows = matching.text_classes(many_titles(spark), members=("upc",))
    assert dealt(classes.cells(rows, ("manufacturer", "category"), "ids", "marks")) == 2500
    big = spark.createDataFrame([(i, f"t{i % 2}", "A", "c", "u") for i in range(900)], "offer_id long, title string, manufacturer string, category string, upc string")
    assert classes.pairs_above(matching.text_classes(big, members=("upc",)), ("manufacturer", "category"), 0.0).distinct().count() == 900 * 899 // 2


def test_match_cdf_reads_counts_by_step(spark):
    from offerloom.plans import workloads

    o = many_titles(spark, 200).withColumnRenamed("upc", "bundle_id")
    sims = workloads.title_sims(o, "bundle_id").collect()
    assert len(sims) <= 11 and sum(r.n_pairs for r in sims) == sum(n * (n - 1) // 2 for n in (2 * sum(i % 5 == k and i % 7 > 0 for i in range(200)) for k in range(5)))
