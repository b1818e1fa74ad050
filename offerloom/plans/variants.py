"""Variants of extraction, matching and learning, each judged beside the form it varies."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from offerloom.operators import codes, evaluate, matching, prepare
from offerloom.operators.matching import settle
from offerloom.sources.derived import derive_offers

from .registry import query
from .workloads import BEST, COMPACT, FEATURES, FIXED, G, GRID, JUDGED, KEY, LOW, N2, NB_SQL, OFFERS, PRF, SCORED, SHAPE, both_codes, coded_of, compact, compared, dictionary, index_of, offers_of, quality_of, recorded, reference, rounded, sources_of, synonyms, two_hits

C, L = F.col, F.lit


# Patterns that the candidates' own shapes induce decide which candidates are verified.
PATTERNED = f"{SCORED}, shaped AS (SELECT *, {SHAPE.format('candidate')} AS shape FROM scored), often AS (SELECT manufacturer, shape FROM shaped GROUP BY 1, 2 QUALIFY count(*) >= 5 AND count(*) >= 0.1 * sum(count(*)) OVER (PARTITION BY manufacturer)), fits AS (SELECT * FROM shaped SEMI JOIN often USING (manufacturer, shape))"
TOP = "row_number() OVER (PARTITION BY offer_id ORDER BY score DESC, n_tokens DESC, first, candidate) = 1"


@query(f"{PATTERNED}, b AS (SELECT offer_id, candidate AS product_code, score AS code_score FROM fits WHERE score >= 0.1 QUALIFY {TOP}) SELECT offer_id, product_code, round(code_score, 6) AS code_score FROM offers LEFT JOIN b USING (offer_id)")
def extract_codes_patterns(spark, sf_dir):
    """Only candidates of a shape frequent with their maker are verified."""
    o = offers_of(spark, sf_dir)
    cands = settle(codes.candidate_offers(o), "candidates")
    fits = settle(codes.filter_candidates(cands, codes.induce_patterns(codes.shape_frequencies(cands))), "fits")
    found = codes.best_candidate(codes.score_candidates(fits, index_of(spark, sf_dir)))
    return rounded(o.select("offer_id").join(found, "offer_id", "left"), "code_score")


@query(f"{PATTERNED} SELECT 'generic' AS patterns, count(DISTINCT candidate) AS n_queries, count(*) AS n_candidates, count(DISTINCT offer_id) AS n_offers FROM scored UNION ALL SELECT 'induced', count(DISTINCT candidate), count(*), count(DISTINCT offer_id) FROM fits")
def pattern_cost(spark, sf_dir):
    """What verification asks with the generic pattern alone and with the makers' own."""
    cands = settle(codes.candidate_offers(offers_of(spark, sf_dir)), "candidates")
    fits = codes.filter_candidates(cands, codes.induce_patterns(codes.shape_frequencies(cands)))
    return codes.verification_cost(cands).select(L("generic").alias("patterns"), "*").unionAll(codes.verification_cost(fits).select(L("induced").alias("patterns"), "*"))


# Quality with verification off and at each threshold, over all offers and over a judged sample of two per cent.
STEPS = [0.05, *GRID[1:]]
SAMPLE_BOUND = "052"  # of three hexadecimal digits: 82 of 4096


def in_sample(offer_id: Column) -> Column:
    return F.substring(F.md5(F.concat(offer_id.cast("string"), L(":judged"))), 1, 3) < SAMPLE_BOUND


SWEEP = (
    f"{SCORED}, steps AS (SELECT unnest({STEPS}) AS threshold), first AS (SELECT offer_id, candidate FROM scored QUALIFY row_number() OVER (PARTITION BY offer_id ORDER BY n_tokens DESC, first, candidate) = 1), "
    "claimed AS (SELECT cast(NULL AS double) AS threshold, offer_id, candidate FROM first UNION ALL SELECT threshold, offer_id, candidate FROM steps JOIN scored ON score >= threshold AND score > 0 QUALIFY row_number() OVER (PARTITION BY threshold, offer_id ORDER BY score DESC, n_tokens DESC, first, candidate) = 1), "
    f"judged AS (SELECT *, substr(md5(offer_id || ':judged'), 1, 3) < '{SAMPLE_BOUND}' AS drawn FROM offers), scopes AS (SELECT 'all' AS scope, * FROM judged UNION ALL SELECT 'sample', * FROM judged WHERE drawn), "
    f"got AS (SELECT scope, threshold, count(*) AS n_extracted, count(*) FILTER ({KEY.format('candidate')} = {KEY.format('true_code')}) AS n_correct FROM claimed JOIN scopes USING (offer_id) GROUP BY 1, 2), known AS (SELECT scope, count(true_code) AS n_true FROM scopes GROUP BY 1)"
)


@query(f"{SWEEP} SELECT scope, threshold, n_extracted, n_true, n_correct, round(p, 6) AS p, round(r, 6) AS r, round(f, 6) AS f FROM (SELECT *, {PRF} FROM got JOIN known USING (scope))")
def verification_on_off(spark, sf_dir):
    """Quality of codes without verification (null threshold) and at each threshold."""
    o, index = sources_of(spark, sf_dir, "true_code")
    coded = both_codes(o, index, 0.0).withColumn("drawn", in_sample(C("offer_id")))
    right = lambda c: F.count_if(codes.code_key(C(c)) == codes.code_key(C("true_code")))
    counts = settle(coded.groupBy("drawn", "code_score").agg(F.count("first_code").alias("n_first"), right("first_code").alias("first_right"), F.count("product_code").alias("n"), right("product_code").alias("n_right"), F.count("true_code").alias("n_true")), "counts")
    scopes = counts.withColumn("scope", F.explode(F.when(C("drawn"), F.array(L("all"), L("sample"))).otherwise(F.array(L("all")))))
    off = scopes.where("n_first > 0").select("scope", L(None).cast("double").alias("threshold"), C("n_first").alias("n"), C("first_right").alias("n_right"))
    claimed = off.unionAll(codes.sweep_threshold(scopes, STEPS).select(*off.columns))
    got = claimed.groupBy("scope", "threshold").agg(F.sum("n").alias("n_extracted"), F.sum("n_right").alias("n_correct"))
    known = scopes.groupBy("scope").agg(F.sum("n_true").alias("n_true"))
    return rounded(codes.with_prf(got.join(known, "scope"), "n_correct", "n_extracted", "n_true"), "p", "r", "f").select("scope", "threshold", "n_extracted", "n_true", "n_correct", "p", "r", "f")


@query(f"{two_hits(BEST)} SELECT s.offer_id, candidate, round(score, 6) AS score, coalesce(candidate = product_code, false) AS is_code FROM scored AS s JOIN coded AS c ON s.offer_id = c.offer_id WHERE accessory")
def extract_codes_example_ownership(spark, sf_dir):
    """The same titles, tokens of other makers left out: candidates with the share of two recorded hits that confirm them, and which is the code."""
    o = offers_of(spark, sf_dir)
    cands = settle(codes.candidate_offers(o.where("accessory"), stats=codes.token_ownership(o)), "candidates")
    scored = settle(codes.score_candidates(cands, recorded(spark, sf_dir, cands), top_k=2), "scored")
    best = codes.best_candidate(scored).select("offer_id", C("product_code").alias("candidate"), L(True).alias("is_code"))
    return rounded(scored.join(best, ["offer_id", "candidate"], "left").select("offer_id", "candidate", "score", F.coalesce("is_code", L(False)).alias("is_code")), "score")


# The code matcher as a feature, as a demand and as the first word.
MODES = ("none", "feature", "hard", "fallback")
MODE_SQL = (
    f"{BEST}, pair AS (SELECT a.category, a.upc = b.upc AS ok, a.title AS ta, b.title AS tb, {KEY.format('a.product_code')} = {KEY.format('b.product_code')} AS code FROM coded AS a JOIN coded AS b USING (manufacturer, category) WHERE a.offer_id < b.offer_id), "
    f"sets AS (SELECT category, ok, code, {G.format('ta')} AS x, {G.format('tb')} AS y, list_distinct({LOW.format('ta')}) AS u, list_distinct({LOW.format('tb')}) AS v FROM pair), "
    "base AS (SELECT category, ok, code, round(2 * len(list_intersect(x, y)) / (len(x) + len(y)) + len(list_intersect(u, v)) / (len(u) + len(v) - len(list_intersect(u, v))) - 1.4, 9) AS s FROM sets), "
    "said AS (SELECT 'none' AS mode, category, ok FROM base WHERE s > 0 UNION ALL SELECT 'feature', category, ok FROM base WHERE s + coalesce(code, false)::int > 0 UNION ALL SELECT 'hard', category, ok FROM base WHERE s > 0 AND code UNION ALL SELECT 'fallback', category, ok FROM base WHERE coalesce(code, s > 0)), "
    f"t AS (SELECT category, {N2} AS n_reference FROM (SELECT category, upc, count(*) AS n FROM offers GROUP BY 1, 2) GROUP BY 1), k AS (SELECT mode, category, count(*) AS n_decided, count(*) FILTER (ok) AS tp FROM said GROUP BY 1, 2), "
    f"q AS (SELECT mode, category, n_reference, coalesce(n_decided, 0) AS n_decided, coalesce(tp, 0) AS tp FROM t CROSS JOIN (SELECT unnest({list(MODES)}) AS mode) LEFT JOIN k USING (mode, category))"
)


@query(f"{MODE_SQL} SELECT *, round(tp / nullif(n_decided, 0), 6) AS p, round(tp / nullif(n_reference, 0), 6) AS r, round(CASE WHEN n_decided > 0 AND n_reference > 0 THEN 2 * tp / (n_decided + n_reference) END, 6) AS f FROM q")
def code_matcher_modes(spark, sf_dir):
    """One fixed strategy on titles with the code matcher in each of its modes."""
    o = settle(compact(coded_of(spark, sf_dir, *COMPACT)), "offers")
    pairs = settle(matching.similarity_vector(o, code=True, carry=("category", "product_code"), measures=tuple(FIXED)), "pairs")
    base = settle(code_decisions(matching.apply_strategy(pairs, matching.fixed_model(spark, FIXED, -1.4)), pairs), "base")
    out = None
    for mode in MODES:
        q = evaluate.match_quality(base.withColumn("is_match", C(mode)), reference(o, "upc")).select(L(mode).alias("mode"), "category", "n_reference", "n_decided", "tp", "p", "r", "f")
        out = q if out is None else out.unionAll(q)
    return rounded(out, "p", "r", "f")


def code_decisions(decisions: DataFrame, pairs: DataFrame) -> DataFrame:
    """(id_a, id_b, one decision a mode) from scores without codes: ``feature`` adds 1 for equal codes, ``hard`` demands them, ``fallback`` asks the score only where a code is unknown."""
    both = pairs.select("id_a", "id_b", "product_code_a", "product_code_b").join(decisions.select("id_a", "id_b", F.round("score", 9).alias("score")), ["id_a", "id_b"])
    x, y, s = C("product_code_a"), C("product_code_b"), C("score")
    said = {"none": s > 0, "feature": s + matching.code_match(x, y) > 0, "hard": (s > 0) & (matching.code_match(x, y, "hard") > 0), "fallback": matching.code_match(x, y, "fallback", score=s) > 0}
    return both.select("id_a", "id_b", *(v.alias(k) for k, v in said.items()))


@query(None)
def strategy_uplift(spark, sf_dir):
    """What learning by category and what the code matcher add to F, by category, UPC reference."""
    o, pairs, sample = compared(spark, sf_dir)
    q = settle(quality_of(o, pairs, sample, "upc"), "quality")
    of = lambda s: q.where(C("strategy") == s)
    steps = {"by_category": ("uniform", "per_category"), "code": ("per_category", "per_category_code"), "both": ("uniform", "per_category_code")}
    out = None
    for step, (a, b) in steps.items():
        u = evaluate.uplift(of(a), of(b)).select(L(step).alias("step"), "*")
        out = u if out is None else out.unionAll(u)
    return rounded(out.join(o.select("category", "accessory").distinct(), "category"), "f_a", "f_b", "gain")


@query(None)
def strategy_micro_average(spark, sf_dir):
    """P, R, F of the strategies over all pairs of main and accessory categories, UPC reference."""
    o, pairs, sample = compared(spark, sf_dir)
    q = quality_of(o, pairs, sample, "upc").join(o.select("category", "accessory").distinct(), "category")
    return rounded(evaluate.micro_average(q, ["strategy", "accessory"]), "p", "r", "f")


@query(None)
def learner_quality(spark, sf_dir):
    """F of each learner's one model for all, and of a decision tree and a quadratic map of the measures, without codes, UPC reference."""
    o, pairs, sample = compared(spark, sf_dir, False)
    rest = pairs.join(sample.select("id_a", "id_b"), ["id_a", "id_b"], "left_anti")
    wide, names = matching.quadratic(FEATURES)
    said = {k: matching.apply_strategy(rest, settle(matching.fit_uniform(sample, FEATURES, k), "model")) for k in matching.LEARNERS}
    said["svm_quadratic"] = matching.apply_strategy(rest.withColumns(wide), settle(matching.fit_uniform(sample.withColumns(wide), names), "model"))
    said["tree"] = matching.tree_decisions(sample, rest, FEATURES)
    used = sample.where("label = 1").groupBy("category").agg(F.count(L(1)).alias("used"))
    out = None
    for name, d in said.items():
        q = evaluate.match_quality(d, reference(o, "upc")).join(used, "category", "left")
        q = q.select(L(name).alias("learner"), "category", "tp", "n_decided", (C("n_reference") - F.coalesce("used", L(0))).alias("n_reference"))
        out = q if out is None else out.unionAll(q)
    return rounded(evaluate.micro_average(out, ["learner"]), "p", "r", "f")


# Categories hidden on a fifth of the offers and predicted from the others.
def partly_hidden(spark, sf_dir) -> DataFrame:
    o = derive_offers(spark, sf_dir)
    return o.withColumns({"true_category": C("category"), "category": F.when(C("v") % 5 != 0, C("category"))})


HIDDEN_SQL = (
    NB_SQL.replace("FROM offers UNION", "FROM known UNION").replace("3 FROM offers)", "3 FROM known)").replace(f"{OFFERS}, ", f"{OFFERS}, known AS (SELECT * FROM offers WHERE v % 5 <> 0), ", 1)
    + f""", ask AS (SELECT offer_id, token, cast(sum(wt) AS bigint) AS w FROM (SELECT offer_id, unnest({LOW.format("coalesce(title, '')")}) AS token, 2 AS wt FROM offers WHERE v % 5 = 0 UNION ALL SELECT offer_id, unnest({LOW.format("coalesce(description, '')")}), 1 FROM offers WHERE v % 5 = 0 UNION ALL SELECT offer_id, unnest({LOW.format("coalesce(manufacturer, '')")}), 3 FROM offers WHERE v % 5 = 0) WHERE token IN (SELECT token FROM tc) GROUP BY 1, 2),
 pr AS (SELECT category AS c, ln(count(*) / (SELECT count(*) FROM known)) AS prior FROM known GROUP BY 1), p AS (SELECT offer_id, c.category AS guess, sum(w * ln((coalesce(w_tc, 0) + 1.0) / (w_c + v))) AS s FROM ask CROSS JOIN wc AS c CROSS JOIN v LEFT JOIN tc ON tc.token = ask.token AND tc.category = c.category GROUP BY 1, 2), b AS (SELECT offer_id, guess FROM p JOIN pr ON c = guess QUALIFY row_number() OVER (PARTITION BY offer_id ORDER BY round(s + prior, 6) DESC, guess) = 1), done AS (SELECT o.offer_id, o.manufacturer, o.bundle_id, o.category AS true_category, CASE WHEN o.v % 5 = 0 THEN b.guess ELSE o.category END AS category FROM offers AS o LEFT JOIN b USING (offer_id))"""
)
BLOCKS = f"(SELECT cast(sum(n * (n - 1) / 2) AS bigint) FROM (SELECT count(*) AS n FROM done GROUP BY manufacturer, {{0}}))"
MET = f"(SELECT cast(sum(n * (n - 1) / 2) AS bigint) FROM (SELECT count(*) AS n FROM done GROUP BY bundle_id, manufacturer, {{0}}))"


@query(f"{HIDDEN_SQL} SELECT " + ", ".join(f"{BLOCKS.format(c)} AS n_pairs_{n}, {MET.format(c)} AS met_pairs_{n}" for c, n in (("true_category", "true"), ("category", "predicted"))) + ", (SELECT count(*) FILTER (category = true_category) FROM done) AS n_right")
def predicted_category_blocks(spark, sf_dir):
    """Pairs that blocking makes and true pairs it keeps, with true categories and with a fifth of them predicted."""
    raw = partly_hidden(spark, sf_dir).withColumn("manufacturer_raw", C("true_maker"))
    o = settle(prepare.preprocess(raw, dictionary(spark), trusted=("manufacturer",)).select("offer_id", "manufacturer", "bundle_id", "category", "true_category"), "offers")
    stats = lambda key, n: matching.block_stats(o, ("manufacturer", key), "bundle_id").select(C("n_pairs").alias(f"n_pairs_{n}"), C("met_pairs").alias(f"met_pairs_{n}"))
    right = o.agg(F.count_if(C("category") == C("true_category")).alias("n_right"))
    return stats("true_category", "true").crossJoin(stats("category", "predicted")).crossJoin(right)


@query(None)
def workflow_untrusted_category(spark, sf_dir):
    """The whole workflow where a fifth of the categories are predicted and used as block keys; quality by true category against the manual-like reference."""
    raw = settle(prepare.preprocess(partly_hidden(spark, sf_dir), dictionary(spark), synonyms(spark), trusted=()), "prepared")
    o = settle(codes.extract_codes(raw, index_of(spark, sf_dir)).where("manufacturer IS NOT NULL"), "offers")
    c = compact(o)
    pairs = settle(matching.similarity_vector(c, code=True), "pairs")
    sample = settle(matching.select_training(matching.label_pairs(pairs.withColumn("category", C("category_a")), reference(c, "upc"))), "sample")
    f = [*FEATURES, "code"]
    d = matching.apply_strategy(pairs, settle(matching.fit_by_category(sample, f, fallback=matching.fit_uniform(sample, f)), "model"))
    return rounded(evaluate.match_quality(d, reference(o.drop("category").withColumnRenamed("true_category", "category"), "bundle_id")), "p", "r", "f")
