"""The experiments and methods as queries over offers derived from the given tables, with their SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offerloom.functions import text as X
from offerloom.operators import classes, codes, evaluate, jaccard, matching, prepare
from offerloom.operators.matching import settle
from offerloom.sources.derived import MAKERS, derive_offers, derive_web_pages, listings, offers_sql, pages_sql, plain

from .registry import query

C, L = F.col, F.lit
OFFERS = f"WITH raw AS ({plain(offers_sql())}), offers AS (SELECT *, true_maker AS manufacturer FROM raw)"
WORDS = r"[A-Za-z0-9À-ɏ]+(?:[-/.][A-Za-z0-9À-ɏ]+)*"
STOPS = "(" + ", ".join(f"'{w}'" for w in X.STOP_WORDS) + ")"
GRID = [i / 10 for i in range(11)]
FEATURES = list(matching.MEASURES)


def stripped_sql(column: str) -> str:
    s = f"coalesce({column}, '')"
    for r in X.DEFAULT_RULES:
        s = f"regexp_replace({s}, '{r.regex}', ' ', 'g')"
    return f"trim(regexp_replace({s}, '\\s+', ' ', 'g'))"


def tokens_sql(expr: str) -> str:
    return f"list_filter(regexp_extract_all({expr}, '{WORDS}'), lambda x: lower(x) NOT IN {STOPS})"


#: tok: every offer's kept title tokens; own: ownership over title and description.
TOKENS = f"{OFFERS}, tok AS (SELECT offer_id, manufacturer, {tokens_sql(stripped_sql('title'))} AS w, {tokens_sql(stripped_sql('description'))} AS d FROM offers)"
OWN = f"{TOKENS}, held AS (SELECT DISTINCT offer_id, manufacturer, unnest(w || d) AS token FROM tok), own AS (SELECT token, manufacturer, n_tm, cast(sum(n_tm) OVER (PARTITION BY token) AS bigint) AS n_t FROM (SELECT token, manufacturer, count(*) AS n_tm FROM held GROUP BY 1, 2))"
KEPT = f"{OWN}, pos AS (SELECT offer_id, manufacturer, unnest(w) AS token, unnest(range(len(w))) AS p FROM tok), kept AS (SELECT offer_id, manufacturer, list(token ORDER BY p) AS k FROM pos JOIN own USING (token, manufacturer) WHERE 2 * n_tm >= n_t GROUP BY 1, 2)"
RUNS = " UNION ALL ".join(f"SELECT offer_id, manufacturer, {k} AS n_tokens, i AS first, array_to_string(k[i + 1 : i + {k}], ' ') AS candidate FROM (SELECT *, unnest(range(len(k) - {k - 1})) AS i FROM kept WHERE len(k) >= {k})" for k in (1, 2, 3))
CANDS = f"{KEPT}, cand AS (SELECT offer_id, manufacturer, n_tokens, candidate, cast(min(first) AS int) AS first FROM ({RUNS}) GROUP BY ALL)"
MIXED = f"{CANDS}, mixed AS (SELECT * FROM cand WHERE regexp_matches(candidate, '^[A-Z0-9][A-Z0-9 ./-]*$') AND regexp_matches(candidate, '[A-Z]') AND regexp_matches(candidate, '[0-9]') AND NOT regexp_matches(candidate, '{codes.BARE_FEATURE}'))"
SHAPE = "regexp_replace(regexp_replace(regexp_replace({}, '[a-z]', 'a', 'g'), '[A-Z]', 'A', 'g'), '[0-9]', '9', 'g')"
PHRASE = f"' ' || array_to_string(regexp_extract_all(upper({{}}), '{WORDS}'), ' ') || ' '"
HITS = (
    f"{MIXED}, pages_ AS ({plain(pages_sql())}), page AS (SELECT page_id, text, {PHRASE.format('text')} AS ph, len(list_distinct(regexp_extract_all(upper(text), '{WORDS}'))) AS m FROM pages_), "
    f"asked AS (SELECT DISTINCT candidate AS query, {PHRASE.format('candidate')} AS ph, regexp_extract(upper(candidate), '{WORDS}') AS head FROM mixed), word AS (SELECT DISTINCT page_id, unnest(regexp_extract_all(upper(text), '{WORDS}')) AS head FROM pages_), "
    "hit AS (SELECT query, text AS snippet, row_number() OVER (PARTITION BY query ORDER BY m, page_id) AS rank FROM asked JOIN word USING (head) JOIN page USING (page_id) WHERE contains(page.ph, asked.ph) QUALIFY rank <= 10)"
)
SCORED = f"{HITS}, per AS (SELECT candidate, manufacturer, count(*) AS n_hits, avg(list_contains(regexp_extract_all(upper(snippet), '{WORDS}'), upper(manufacturer))::double) AS score FROM (SELECT DISTINCT candidate, manufacturer FROM mixed) JOIN hit ON candidate = query GROUP BY 1, 2), scored AS (SELECT mixed.*, coalesce(n_hits, 0) AS n_hits, coalesce(score, 0.0) AS score FROM mixed LEFT JOIN per USING (candidate, manufacturer))"
BEST = f"{SCORED}, best AS (SELECT offer_id, candidate AS product_code, score AS code_score FROM scored WHERE score >= 0.1 QUALIFY row_number() OVER (PARTITION BY offer_id ORDER BY score DESC, n_tokens DESC, first, candidate) = 1), coded AS (SELECT offers.*, product_code, code_score FROM offers LEFT JOIN best USING (offer_id))"
KEY = "upper(regexp_replace({}, '[^A-Za-z0-9]', '', 'g'))"
PRF = "n_correct / nullif(n_extracted, 0) AS p, n_correct / nullif(n_true, 0) AS r, CASE WHEN n_extracted + n_true > 0 AND n_extracted > 0 AND n_true > 0 THEN 2 * n_correct / (n_extracted + n_true) END AS f"
COUNTS = f"count(product_code) AS n_extracted, count(true_code) AS n_true, count(*) FILTER ({KEY.format('product_code')} = {KEY.format('true_code')}) AS n_correct"
PAIRS = f"{OFFERS}, pair AS (SELECT a.offer_id AS id_a, b.offer_id AS id_b, a.category, a.title AS ta, b.title AS tb, a.upc AS ua, b.upc AS ub, a.true_code AS ca, b.true_code AS cb, a.bundle_id AS ba, b.bundle_id AS bb FROM offers AS a JOIN offers AS b USING (manufacturer, category) WHERE a.offer_id < b.offer_id)"
LOW = f"regexp_extract_all(lower({{}}), '{WORDS}')"
TFIDF = (
    f"{OFFERS}, tf AS (SELECT offer_id, token, count(*) AS tf FROM (SELECT offer_id, unnest({LOW.format('title')}) AS token FROM offers) GROUP BY 1, 2), df AS (SELECT token, count(*) AS df FROM tf GROUP BY 1), "
    "w0 AS (SELECT offer_id, token, tf * ln((SELECT count(*) FROM offers WHERE title IS NOT NULL) / df) AS raw FROM tf JOIN df USING (token)), w AS (SELECT offer_id, token, coalesce(raw / nullif(sqrt(sum(raw * raw) OVER (PARTITION BY offer_id)), 0), 0) AS w FROM w0)"
)
COSINE = f"{TFIDF}, near AS (SELECT a.offer_id AS id_a, b.offer_id AS id_b, sum(a.w * b.w) AS sim FROM w AS a JOIN offers AS oa ON oa.offer_id = a.offer_id JOIN offers AS ob ON ob.manufacturer = oa.manufacturer AND ob.category = oa.category AND ob.offer_id > oa.offer_id JOIN w AS b ON b.offer_id = ob.offer_id AND b.token = a.token GROUP BY 1, 2), pair AS (SELECT a.offer_id AS id_a, b.offer_id AS id_b, a.category, a.accessory, a.upc = b.upc AS same_upc, a.bundle_id = b.bundle_id AS same_bundle, coalesce(sim, 0) AS sim FROM offers AS a JOIN offers AS b USING (manufacturer, category) LEFT JOIN near ON id_a = a.offer_id AND id_b = b.offer_id WHERE a.offer_id < b.offer_id)"
N2 = "cast(sum(n * (n - 1) / 2) AS bigint)"


def offers_of(spark, sf_dir, *columns) -> DataFrame:
    """Offers with hand-corrected makers, as the evaluations use them; written once a query, with their ids and the columns asked for or with all."""
    o = derive_offers(spark, sf_dir).withColumn("manufacturer", C("true_maker"))
    return settle(o.select("offer_id", *columns) if columns else o, "offers")


def index_of(spark, sf_dir) -> codes.LocalIndex:
    return codes.LocalIndex(settle(derive_web_pages(spark, sf_dir), "web-pages"))


def sources_of(spark, sf_dir, *columns):
    """(offers with makers, texts and the columns asked for, search corpus), both written once a query from the same listings."""
    turns = settle(listings(spark, sf_dir), "listings")
    o = derive_offers(spark, sf_dir, turns).withColumn("manufacturer", C("true_maker")).select("offer_id", "manufacturer", "title", "description", *columns)
    return settle(o, "offers"), codes.LocalIndex(settle(derive_web_pages(spark, sf_dir, turns), "web-pages"))


def scored_of(o: DataFrame, index, skip=()) -> DataFrame:
    """Scored candidates of the classes of equal titles."""
    texts, stats = codes.classes_of(o, skip=skip)
    return codes.score_candidates(settle(codes.candidate_offers(texts, skip, stats=stats), "candidates"), index)


def coded_of(spark, sf_dir, *columns, threshold: float = 0.1):
    """Offers' ids and the columns asked for with their codes."""
    o, index = sources_of(spark, sf_dir, *(c for c in columns if c not in ("manufacturer", "title", "description")))
    found = codes.of_offers(o, codes.best_candidate(scored_of(o, index), threshold))
    return settle(found.select("offer_id", *columns, "product_code", "code_score"), "coded")


def both_codes(o: DataFrame, index, threshold: float = 0.1) -> DataFrame:
    """Offers with the code that no search verified (first_code) and the verified one."""
    scored = settle(scored_of(o, index), "scored")
    first = codes.unverified(scored).withColumnRenamed("product_code", "first_code")
    return codes.of_offers(o, first.join(codes.best_candidate(scored, threshold), "offer_id", "left"))


def reference(offers: DataFrame, cluster: str) -> DataFrame:
    return offers.select("offer_id", C(cluster).alias("cluster_id"), "category")


def dictionary(spark) -> DataFrame:
    return spark.createDataFrame([(m,) for m in MAKERS], "name string")


def synonyms(spark) -> DataFrame:
    return spark.createDataFrame([(m + " Incorporated", m) for m in MAKERS], "alias string, name string")


COMPACT = ("title", "description", "manufacturer", "category", "accessory", "upc", "bundle_id")


def compact(offers: DataFrame) -> DataFrame:
    return offers.select("offer_id", *COMPACT, *(["product_code"] if "product_code" in offers.columns else []))


def compared(spark, sf_dir, code: bool = True, cluster: str = "upc"):
    """(offers, pairs with measures and labels, training sample): the shared part of all strategies."""
    o = settle(compact(coded_of(spark, sf_dir, *COMPACT) if code else offers_of(spark, sf_dir)), "offers")
    pairs = settle(matching.similarity_vector(o, code=code), "pairs")
    labeled = matching.label_pairs(pairs.withColumn("category", C("category_a")), reference(o, cluster))
    return o, pairs, settle(matching.select_training(labeled), "sample")


def strategies(pairs: DataFrame, sample: DataFrame) -> dict[str, DataFrame]:
    """Models of the compared strategies: one for all or one a category, with and without codes."""
    uni, uni_code = matching.fit_uniform(sample, FEATURES), matching.fit_uniform(sample, [*FEATURES, "code"])
    return {"uniform": uni, "uniform_code": uni_code, "per_category": matching.fit_by_category(sample, FEATURES, fallback=uni), "per_category_code": matching.fit_by_category(sample, [*FEATURES, "code"], fallback=uni_code)}


def quality_of(o: DataFrame, pairs: DataFrame, sample: DataFrame, cluster: str, holdout: bool = True) -> DataFrame:
    """(strategy, category, counts, p, r, f) of every strategy; pairs trained on are left out of the decisions and the count of reference pairs."""
    rest = pairs.join(sample.select("id_a", "id_b"), ["id_a", "id_b"], "left_anti") if holdout else pairs
    used = sample.where("label = 1").groupBy("category").agg(F.count(L(1)).alias("used"))
    out = None
    for name, model in strategies(pairs, sample).items():
        q = evaluate.match_quality(matching.apply_strategy(rest, settle(model, "model")), reference(o, cluster)).join(used, "category", "left")
        n = C("n_reference") - (F.coalesce("used", L(0)) if holdout else 0)
        q = codes.with_prf(q.select("category", "n_decided", "tp", n.alias("n_reference")), "tp", "n_decided", "n_reference").select(L(name).alias("strategy"), "*")
        out = q if out is None else out.unionAll(q)
    return out


rounded = lambda df, *cs: df.withColumns({c: F.round(c, 6) for c in cs})


@query(f"{OFFERS} SELECT * EXCLUDE (manufacturer) FROM offers")
def offers(spark, sf_dir):
    return derive_offers(spark, sf_dir)


@query(plain(pages_sql()))
def web_pages(spark, sf_dir):
    return derive_web_pages(spark, sf_dir)


@query(f"{TOKENS} SELECT offer_id, unnest(range(len(w)))::int AS pos, unnest(w) AS token FROM tok")
def tokens(spark, sf_dir):
    return codes.offer_tokens(offers_of(spark, sf_dir)).select("offer_id", F.posexplode("tokens").alias("pos", "token"))


@query(f"{OFFERS} SELECT offer_id, {stripped_sql('title')} AS clean FROM offers")
def strip_features(spark, sf_dir):
    return offers_of(spark, sf_dir).select("offer_id", X.strip_features(F.coalesce("title", L(""))).alias("clean"))


@query("SELECT " + ", ".join(f"cast(sum(len(regexp_extract_all(text, '{r.regex}'))) AS bigint) AS n_{r.kind}" for r in X.DOC_RULES) + " FROM documents")
def document_feature_counts(spark, sf_dir):
    d = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return d.agg(*(F.sum(F.size(F.regexp_extract_all("text", L(r.regex), L(0)))).alias(f"n_{r.kind}") for r in X.DOC_RULES))


@query(f"{OWN} SELECT token, manufacturer, n_tm, n_t FROM own")
def token_ownership(spark, sf_dir):
    return codes.token_ownership(offers_of(spark, sf_dir)).drop("ratio")


@query(f"{OWN} SELECT token, string_agg(manufacturer, ',' ORDER BY manufacturer) AS owners FROM own WHERE 2 * n_tm >= n_t GROUP BY 1")
def owned_tokens(spark, sf_dir):
    return codes.owner_map(codes.token_ownership(offers_of(spark, sf_dir))).select("token", F.array_join("owners", ",").alias("owners"))


@query(f"{TOKENS}, c AS (SELECT category, count(*) AS n FROM offers GROUP BY 1), e AS (SELECT DISTINCT offer_id, category, unnest(w) AS token FROM tok JOIN offers USING (offer_id)), d AS (SELECT category, token, count(*) AS df FROM e GROUP BY 1, 2) SELECT token, count(*) AS n FROM e JOIN d USING (category, token) JOIN c USING (category) WHERE df <= 0.2 * n GROUP BY 1")
def category_owned_tokens(spark, sf_dir):
    o = codes.drop_category_frequent(codes.offer_tokens(offers_of(spark, sf_dir)))
    return o.select(F.explode(F.array_distinct("tokens")).alias("token")).groupBy("token").agg(F.count(L(1)).alias("n"))


@query(f"{CANDS} SELECT offer_id, candidate, n_tokens, first FROM cand")
def code_candidates(spark, sf_dir):
    return codes.candidate_offers(offers_of(spark, sf_dir), skip={"patterns"}).select("offer_id", "candidate", "n_tokens", "first")


@query(f"{MIXED} SELECT offer_id, candidate, n_tokens, first FROM mixed")
def candidates_after_patterns(spark, sf_dir):
    return codes.candidate_offers(offers_of(spark, sf_dir)).select("offer_id", "candidate", "n_tokens", "first")


@query(f"{MIXED} SELECT manufacturer, {SHAPE.format('candidate')} AS shape, count(*) AS n, round(count(*) / sum(count(*)) OVER (PARTITION BY manufacturer), 6) AS share FROM mixed GROUP BY 1, 2")
def shape_frequencies(spark, sf_dir):
    return rounded(codes.shape_frequencies(codes.candidate_offers(offers_of(spark, sf_dir))), "share")


@query(f"{MIXED}, s AS (SELECT manufacturer, {SHAPE.format('candidate')} AS shape, count(*) AS n, count(*) / sum(count(*)) OVER (PARTITION BY manufacturer) AS share FROM mixed GROUP BY 1, 2) SELECT manufacturer, '^' || replace(replace(replace(shape, '-', '\\-'), 'A', '[A-Z]'), '9', '[0-9]') || '$' AS regex FROM s WHERE n >= 5 AND share >= 0.1")
def induced_patterns(spark, sf_dir):
    return codes.induce_patterns(codes.shape_frequencies(codes.candidate_offers(offers_of(spark, sf_dir))))


@query(f"{HITS} SELECT query, cast(rank AS int) AS rank, snippet FROM hit")
def search_hits(spark, sf_dir):
    c = codes.candidate_offers(offers_of(spark, sf_dir))
    return index_of(spark, sf_dir).search(c.select(C("candidate").alias("query")))


@query(f"{SCORED} SELECT offer_id, candidate, n_hits, round(score, 6) AS score FROM scored")
def verified_codes(spark, sf_dir):
    o, index = sources_of(spark, sf_dir)
    return rounded(codes.of_offers(o, scored_of(o, index).drop("manufacturer"), how="inner").select("offer_id", "candidate", "n_hits", "score"), "score")


@query(f"{BEST} SELECT offer_id, product_code, round(code_score, 6) AS code_score FROM coded")
def extract_codes(spark, sf_dir):
    return rounded(codes.extract_codes(*sources_of(spark, sf_dir)).select("offer_id", "product_code", "code_score"), "code_score")


@query(f"{MIXED}, b AS (SELECT offer_id, candidate FROM mixed QUALIFY row_number() OVER (PARTITION BY offer_id ORDER BY n_tokens DESC, first, candidate) = 1) SELECT offer_id, candidate AS product_code FROM offers LEFT JOIN b USING (offer_id)")
def extract_codes_unverified(spark, sf_dir):
    return codes.extract_codes(offers_of(spark, sf_dir), verify="none").select("offer_id", "product_code")


def _ablation(skip):
    def run(spark, sf_dir):
        o, index = sources_of(spark, sf_dir, "true_code")
        scored = settle(scored_of(o, index, {skip}), "scored")
        found = codes.of_offers(o, codes.best_candidate(scored))
        n = codes.verification_cost(scored)
        return rounded(codes.code_quality(found), "p", "r", "f").crossJoin(n.select("n_queries"))

    return run


query(None, "extract_codes_no_features")(_ablation("features"))
query(None, "extract_codes_no_ownership")(_ablation("ownership"))
query(None, "extract_codes_no_patterns")(_ablation("patterns"))


@query(f"{MIXED} SELECT count(DISTINCT candidate) AS n_queries, count(*) AS n_candidates, count(DISTINCT offer_id) AS n_offers FROM mixed")
def verification_cost(spark, sf_dir):
    return codes.verification_cost(codes.candidate_offers(offers_of(spark, sf_dir)))


@query(f"{BEST}, q AS (SELECT accessory, category, {COUNTS} FROM coded GROUP BY GROUPING SETS ((), (accessory), (accessory, category))) SELECT accessory, category, n_extracted, n_true, n_correct, round(p, 6) AS p, round(r, 6) AS r, round(f, 6) AS f FROM (SELECT *, {PRF} FROM q)")
def code_quality(spark, sf_dir):
    o = coded_of(spark, sf_dir, "accessory", "category", "true_code")
    null = lambda c, t: L(None).cast(t).alias(c)
    every = codes.code_quality(o).select(null("accessory", "boolean"), null("category", "string"), "*")
    main = codes.code_quality(o, ["accessory"]).select("accessory", null("category", "string"), *every.columns[2:])
    each = codes.code_quality(o, ["accessory", "category"])
    return rounded(every.unionAll(main).unionAll(each), "p", "r", "f")


@query(f"{SCORED}, t AS (SELECT i / 10 AS threshold FROM range(11) AS r(i)), b AS (SELECT threshold, offer_id, candidate AS product_code FROM t JOIN scored ON score >= threshold AND score > 0 QUALIFY row_number() OVER (PARTITION BY threshold, offer_id ORDER BY score DESC, n_tokens DESC, first, candidate) = 1), q AS (SELECT threshold, count(*) AS n_extracted, count(*) FILTER ({KEY.format('product_code')} = {KEY.format('true_code')}) AS n_correct FROM b JOIN offers USING (offer_id) GROUP BY 1) SELECT threshold, n_extracted, n_correct FROM q")
def verification_sweep(spark, sf_dir):
    coded = coded_of(spark, sf_dir, "true_code", threshold=0.0).where("product_code IS NOT NULL")
    right = X.code_key(C("product_code")) == X.code_key(C("true_code"))
    counts = coded.groupBy("code_score").agg(F.count(L(1)).alias("n"), F.count_if(right).alias("n_right"))
    return codes.sweep_threshold(counts, GRID).groupBy("threshold").agg(F.sum("n").alias("n_extracted"), F.sum("n_right").alias("n_correct"))


@query(f"{BEST}, q AS (SELECT accessory, subcategory, count(*) AS n, count(product_code) AS n_code FROM coded GROUP BY 1, 2) SELECT *, round(n_code / n, 6) AS coverage, cast(row_number() OVER (PARTITION BY accessory ORDER BY n DESC, subcategory) AS int) AS rank FROM q QUALIFY rank <= 5")
def code_coverage_by_category(spark, sf_dir):
    from pyspark.sql.window import Window

    c = rounded(codes.coverage(coded_of(spark, sf_dir, "accessory", "subcategory"), ["accessory", "subcategory"]), "coverage")
    return c.withColumn("rank", F.row_number().over(Window.partitionBy("accessory").orderBy(C("n").desc(), "subcategory"))).where("rank <= 5")


@query(f"{OFFERS} SELECT accessory, category, count(*) AS n FROM offers GROUP BY 1, 2")
def top_categories(spark, sf_dir):
    return offers_of(spark, sf_dir).groupBy("accessory", "category").agg(F.count(L(1)).alias("n"))


#: The same with the first two hits, and with every token kept.
def two_hits(sql: str) -> str:
    return sql.replace("QUALIFY rank <= 10", "QUALIFY rank <= 2")


def unowned(sql: str) -> str:
    return sql.replace(" JOIN own USING (token, manufacturer) WHERE 2 * n_tm >= n_t", "")


def recorded(spark, sf_dir, cands: DataFrame) -> codes.ReplayTable:
    """The first two hits of every candidate, recorded as a table."""
    return codes.ReplayTable(settle(index_of(spark, sf_dir).search(cands.select(C("candidate").alias("query")), 2), "recorded"))


@query(f"{two_hits(unowned(BEST))} SELECT offer_id, product_code, round(code_score, 6) AS code_score FROM coded WHERE accessory")
def extract_codes_example(spark, sf_dir):
    """Titles with an accessory's own code and that of what it is for, and recorded results; every token is kept."""
    o = offers_of(spark, sf_dir).where("accessory")
    cands = codes.candidate_offers(o, skip={"ownership"})
    found = codes.extract_codes(o, recorded(spark, sf_dir, cands), top_k=2, skip={"ownership"})
    return rounded(found.select("offer_id", "product_code", "code_score"), "code_score")


@query(f"{BEST} SELECT v, count(*) AS n, count(product_code) AS n_code, count(*) FILTER ({KEY.format('product_code')} = {KEY.format('true_code')}) AS n_right FROM coded WHERE v IN (12, 13, 14) GROUP BY 1")
def hazard_offers(spark, sf_dir):
    o = coded_of(spark, sf_dir, "v", "true_code").where("v IN (12, 13, 14)")
    return o.groupBy("v").agg(F.count(L(1)).alias("n"), F.count("product_code").alias("n_code"), F.count_if(X.code_key(C("product_code")) == X.code_key(C("true_code"))).alias("n_right"))


GRAMS = "list_distinct([substr(lower('##' || {0} || '##'), i, 3) for i in range(1, length({0}) + 3)])"
NAME_KEY = r"trim(regexp_replace(regexp_replace(upper({0}), '[^A-Z0-9 ]', '', 'g'), '\b(?:" + "|".join(prepare.SUFFIXES) + r")\b', '', 'g'))"
CLEAN = (
    f"{OFFERS}, maker AS (SELECT name, {NAME_KEY.format('name')} AS k FROM (SELECT unnest({list(MAKERS)}) AS name)), spelled AS (SELECT DISTINCT manufacturer_raw, {NAME_KEY.format('manufacturer_raw')} AS k FROM offers WHERE manufacturer_raw IS NOT NULL), "
    f"near AS (SELECT manufacturer_raw, name, 2 * len(list_intersect(g, h)) / (len(g) + len(h)) AS sim FROM (SELECT manufacturer_raw, name, {GRAMS.format('s.k')} AS g, {GRAMS.format('m.k')} AS h FROM spelled AS s CROSS JOIN maker AS m)), "
    "best AS (SELECT manufacturer_raw, name AS alike FROM near WHERE sim >= 0.6 QUALIFY row_number() OVER (PARTITION BY manufacturer_raw ORDER BY sim DESC, name) = 1), "
    "clean AS (SELECT s.manufacturer_raw, coalesce(m.name, alike, s.manufacturer_raw) AS cleaned, CASE WHEN m.name IS NOT NULL THEN 'exact' WHEN alike IS NOT NULL THEN 'similar' ELSE 'own' END AS method FROM spelled AS s LEFT JOIN maker AS m ON m.k = s.k LEFT JOIN best AS b ON b.manufacturer_raw = s.manufacturer_raw)"
)


@query(f"{CLEAN} SELECT v, method, count(*) AS n, count(*) FILTER (cleaned = true_maker) AS n_right FROM offers LEFT JOIN clean USING (manufacturer_raw) GROUP BY 1, 2")
def clean_manufacturers(spark, sf_dir):
    o = prepare.clean_manufacturers(derive_offers(spark, sf_dir), dictionary(spark), synonyms(spark))
    return o.groupBy("v", "method").agg(F.count(L(1)).alias("n"), F.count_if(C("manufacturer") == C("true_maker")).alias("n_right"))


@query(f"{OFFERS}, m AS (SELECT DISTINCT true_maker AS m FROM offers UNION SELECT unnest({list(MAKERS)})), t AS (SELECT v, true_maker, coalesce(list_filter({LOW.format('title')}, lambda x: x IN {tuple(x.lower() for x in MAKERS)})[1], list_filter({LOW.format('description')}, lambda x: x IN {tuple(x.lower() for x in MAKERS)})[1]) AS got FROM offers WHERE v IN (0, 11)) SELECT v, count(*) AS n, count(*) FILTER (got = lower(true_maker)) AS n_right FROM t GROUP BY 1")
def fill_manufacturer(spark, sf_dir):
    o = derive_offers(spark, sf_dir).where("v IN (0, 11)").withColumn("manufacturer", C("manufacturer_raw"))
    done = prepare.fill_manufacturer(o, dictionary(spark))
    return done.groupBy("v").agg(F.count(L(1)).alias("n"), F.count_if(C("manufacturer") == C("true_maker")).alias("n_right"))


NB = prepare.NaiveBayesCategorizer(label="true_category")
NB_SQL = f"""{OFFERS}, atok AS (SELECT offer_id, category, token, cast(sum(wt) AS bigint) AS w FROM (
 SELECT offer_id, category, unnest({LOW.format("coalesce(title, '')")}) AS token, 2 AS wt FROM offers UNION ALL SELECT offer_id, category, unnest({LOW.format("coalesce(description, '')")}), 1 FROM offers UNION ALL SELECT offer_id, category, unnest({LOW.format("coalesce(manufacturer, '')")}), 3 FROM offers)
 WHERE token NOT IN {STOPS} GROUP BY 1, 2, 3), tc AS (SELECT category, token, cast(sum(w) AS bigint) AS w_tc FROM atok GROUP BY 1, 2), v AS (SELECT count(DISTINCT token) AS v FROM tc), wc AS (SELECT category, sum(w_tc) AS w_c FROM tc GROUP BY 1)"""


def hidden(spark, sf_dir):
    return offers_of(spark, sf_dir).withColumn("true_category", C("category")).drop("category")


@query(f"{NB_SQL} SELECT category, token, w_tc, round(ln((w_tc + 1.0) / (w_c + v)), 6) AS log_p FROM tc JOIN wc USING (category) CROSS JOIN v")
def naive_bayes_model(spark, sf_dir):
    return rounded(NB.model(hidden(spark, sf_dir)).select("category", "token", "w_tc", "log_p"), "log_p")


@query(f"{NB_SQL}, pr AS (SELECT category AS c, ln(count(*) / (SELECT count(*) FROM offers)) AS prior FROM offers GROUP BY 1), p AS (SELECT offer_id, atok.category, c.category AS guess, sum(w * ln((coalesce(w_tc, 0) + 1.0) / (w_c + v))) AS s FROM atok CROSS JOIN wc AS c CROSS JOIN v LEFT JOIN tc ON tc.token = atok.token AND tc.category = c.category GROUP BY 1, 2, 3), b AS (SELECT offer_id, category, guess FROM p JOIN pr ON c = guess QUALIFY row_number() OVER (PARTITION BY offer_id ORDER BY round(s + prior, 6) DESC, guess) = 1) SELECT category AS true_category, guess AS predicted, count(*) AS n FROM b GROUP BY 1, 2")
def categorize_offers(spark, sf_dir):
    o = hidden(spark, sf_dir)
    return evaluate.confusion(o.join(NB.transform(o, settle(NB.model(o), "model")), "offer_id"), "true_category", "predicted")


@query(None)
def categorize_documents(spark, sf_dir):
    """Documents of the two quality labels: each half is judged by what was learned from the other, so that every labelled one is judged."""
    nb = prepare.NaiveBayesCategorizer(weights={"text": 1}, label="quality", id="doc_id")
    d = spark.read.parquet(f"{sf_dir}/documents.parquet").join(spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", C("quality").cast("string").alias("quality")), "doc_id")
    halves = [d.where(F.pmod("doc_id", L(2)) == k) for k in (0, 1)]
    guess = nb.transform(halves[1], settle(nb.model(halves[0]), "model")).unionAll(nb.transform(halves[0], settle(nb.model(halves[1]), "model")))
    return evaluate.confusion(guess.join(d, "doc_id"), "quality", "predicted")


@query(None)
def mllib_categories(spark, sf_dir):
    return evaluate.label_accuracy(prepare.mllib_nb(offers_of(spark, sf_dir).select("offer_id", "title", "category")), "category", "predicted")


LOWER_MAKERS = tuple(x.lower() for x in MAKERS)


@query(f"{CLEAN}, named AS (SELECT category, true_maker, coalesce(lower(cleaned), list_filter({LOW.format('title')}, lambda x: x IN {LOWER_MAKERS})[1], list_filter({LOW.format('description')}, lambda x: x IN {LOWER_MAKERS})[1]) AS got FROM offers LEFT JOIN clean USING (manufacturer_raw)) SELECT category, count(*) AS n, count(*) FILTER (got = lower(true_maker)) AS n_right, avg((got = lower(true_maker))::double) AS accuracy FROM named GROUP BY 1")
def prepared_offers(spark, sf_dir):
    """Cleaned and completed makers against the true ones."""
    o = prepare.preprocess(derive_offers(spark, sf_dir), dictionary(spark), synonyms(spark))
    return evaluate.label_accuracy(o, "true_maker", "manufacturer", ["category"])


@query(None)
def spelling_clusters(spark, sf_dir):
    return prepare.cluster_spellings(derive_offers(spark, sf_dir).select(C("manufacturer_raw").alias("name")).where("name IS NOT NULL"))


@query(f"{PAIRS} SELECT id_a, id_b FROM pair")
def block_pairs(spark, sf_dir):
    return matching.block_pairs(offers_of(spark, sf_dir)).select("id_a", "id_b")


@query(f"{PAIRS} SELECT id_a, id_b FROM pair")
def block_pairs_tiled(spark, sf_dir):
    return matching.block_pairs(offers_of(spark, sf_dir), max_block=16).select("id_a", "id_b")


def _stats_sql(keys: str) -> str:
    return f"{OFFERS}, b AS (SELECT {keys}, count(*) AS n FROM offers GROUP BY ALL), g AS (SELECT bundle_id, count(*) AS n FROM offers GROUP BY 1), m AS (SELECT bundle_id, {keys}, count(*) AS n FROM offers GROUP BY ALL), x AS (SELECT count(*) AS n_blocks, {N2} AS n_pairs, max(n) AS max_block FROM b), y AS (SELECT {N2} AS true_pairs FROM g), z AS (SELECT {N2} AS met_pairs FROM m), o AS (SELECT count(*) AS n_offers FROM offers) SELECT n_blocks, n_pairs, max_block, n_offers, round(1 - n_pairs / (n_offers * (n_offers - 1) / 2), 6) AS reduction, true_pairs, met_pairs, round(met_pairs / true_pairs, 6) AS completeness FROM x, y, z, o"


@query(_stats_sql("manufacturer, category"))
def block_stats(spark, sf_dir):
    return rounded(matching.block_stats(offers_of(spark, sf_dir), reference="bundle_id"), "reduction", "completeness")


@query(_stats_sql("category"))
def block_stats_category_only(spark, sf_dir):
    return rounded(matching.block_stats(offers_of(spark, sf_dir), ("category",), reference="bundle_id"), "reduction", "completeness")


@query(f"{TFIDF} SELECT offer_id, token, round(w, 6) AS w FROM w")
def tfidf_weights(spark, sf_dir):
    return rounded(matching.tfidf_weights(offers_of(spark, sf_dir), "title"), "w")


@query(f"{COSINE} SELECT id_a, id_b, round(sim, 6) AS tfidf FROM pair")
def tfidf_cosine_pairs(spark, sf_dir):
    o = offers_of(spark, sf_dir)
    return rounded(matching.tfidf_cosine(matching.block_pairs(o).select("id_a", "id_b"), o, "title"), "tfidf")


def _pairwise(make, measure):
    def run(spark, sf_dir):
        o = offers_of(spark, sf_dir).withColumn("x", make(C("title")))
        return matching.block_pairs(o, carry=["x"]).select("id_a", "id_b", F.round(measure(C("x_a"), C("x_b")), 6).alias("sim"))

    return run


G = "list_distinct([substr(lower('##' || {0} || '##'), i, 3) for i in range(1, length({0}) + 3)])"
BOTH = f"{PAIRS}, g AS (SELECT id_a, id_b, {{0}} AS x, {{1}} AS y FROM pair), c AS (SELECT id_a, id_b, len(x) AS n, len(y) AS m, len(list_intersect(x, y)) AS k FROM g) SELECT id_a, id_b, {{2}} AS sim FROM c"
query(BOTH.format(G.format("ta"), G.format("tb"), "round(2 * k / (n + m), 6)"), "trigram_pairs")(_pairwise(lambda c: X.char_ngrams(c, 3), X.trigram_dice))
query(BOTH.format(G.format("ta"), G.format("tb"), "round(k / (n + m - k), 6)"), "trigram_jaccard_pairs")(_pairwise(lambda c: X.char_ngrams(c, 3), X.trigram_jaccard))
query(BOTH.format(f"list_distinct({LOW.format('ta')})", f"list_distinct({LOW.format('tb')})", "round(k / (n + m - k), 6)"), "jaccard_pairs")(_pairwise(lambda c: F.array_distinct(X.tokenize(c, lower=True)), X.token_jaccard))
query(None, "monge_elkan_pairs")(_pairwise(lambda c: F.array_distinct(X.tokenize(c, lower=True)), X.monge_elkan))
query(BOTH.format(f"list_distinct({LOW.format('ta')})", f"list_distinct({LOW.format('tb')})", "round(k / least(n, m), 6)"), "overlap_pairs")(_pairwise(lambda c: F.array_distinct(X.tokenize(c, lower=True)), X.overlap))


@query(f"{PAIRS} SELECT id_a, id_b FROM pair WHERE {KEY.format('ca')} = {KEY.format('cb')}")
def code_match_pairs(spark, sf_dir):
    o = offers_of(spark, sf_dir).withColumn("product_code", C("true_code"))
    return matching.code_only(o, ("manufacturer", "category"))


@query(f"{OFFERS} SELECT a.offer_id AS id_a, b.offer_id AS id_b FROM offers AS a JOIN offers AS b USING (upc) WHERE a.offer_id < b.offer_id")
def upc_match_pairs(spark, sf_dir):
    return matching.upc_strategy(offers_of(spark, sf_dir))


@query(None)
def similarity_vectors(spark, sf_dir):
    return rounded(matching.similarity_vector(compact(offers_of(spark, sf_dir))), *FEATURES)


TRAIN = f"{COSINE}, pool AS (SELECT *, same_upc::int AS label, row_number() OVER (PARTITION BY category, same_upc ORDER BY md5(id_a || ':' || id_b || ':7'), id_a, id_b) AS r FROM pair WHERE sim >= 0.3), s AS (SELECT category, count(*) FILTER (label = 1) AS a, count(*) FILTER (label = 0) AS b FROM pool GROUP BY 1), q AS (SELECT category, least(least(a, 500), least(b, 500)) AS q FROM s), sample AS (SELECT id_a, id_b, category, label FROM pool JOIN q USING (category) WHERE r <= q)"


def sample_of(spark, sf_dir, **how):
    """Titles are compared once a pair of text classes; only pairs that may be drawn are given back to their offers."""
    o = offers_of(spark, sf_dir, "title", "manufacturer", "category", "upc")
    least = 0.0 if how.get("strategy") == "random" else how.get("min_sim", 0.3)
    pairs = classes.pairs_above(matching.text_classes(o, members=("upc",)), ("manufacturer", "category"), least)
    return matching.select_training(pairs, **how).select("id_a", "id_b", "category", "label")


@query(f"{TRAIN} SELECT * FROM sample")
def training_sample(spark, sf_dir):
    return sample_of(spark, sf_dir)


@query(f"{TRAIN} SELECT category, label, count(*) AS n FROM sample GROUP BY 1, 2")
def training_sample_stats(spark, sf_dir):
    return sample_of(spark, sf_dir).groupBy("category", "label").agg(F.count(L(1)).alias("n"))


@query(f"{COSINE}, pool AS (SELECT category, same_upc::int AS label, row_number() OVER (PARTITION BY category ORDER BY md5(id_a || ':' || id_b || ':7'), id_a, id_b) AS r FROM pair) SELECT category, label, count(*) AS n FROM pool WHERE r <= 1000 GROUP BY 1, 2")
def training_sample_random(spark, sf_dir):
    return sample_of(spark, sf_dir, strategy="random").groupBy("category", "label").agg(F.count(L(1)).alias("n"))


@query(f"{COSINE}, pool AS (SELECT category, same_upc::int AS label, row_number() OVER (PARTITION BY category ORDER BY md5(id_a || ':' || id_b || ':7'), id_a, id_b) AS r FROM pair WHERE sim >= 0.3) SELECT category, label, count(*) AS n FROM pool WHERE r <= 1000 GROUP BY 1, 2")
def training_sample_threshold(spark, sf_dir):
    return sample_of(spark, sf_dir, strategy="threshold").groupBy("category", "label").agg(F.count(L(1)).alias("n"))


FIXED = {"title_trigram": 1.0, "title_jaccard": 1.0}
FIX_SQL = f"{PAIRS}, d AS (SELECT id_a, id_b, category, ua = ub AS same, 2 * len(list_intersect(x, y)) / (len(x) + len(y)) + len(list_intersect(u, v)) / (len(u) + len(v) - len(list_intersect(u, v))) - 1.4 AS score FROM (SELECT *, {G.format('ta')} AS x, {G.format('tb')} AS y, list_distinct({LOW.format('ta')}) AS u, list_distinct({LOW.format('tb')}) AS v FROM pair))"


def fixed_decisions(spark, sf_dir):
    o = compact(offers_of(spark, sf_dir))
    return o, matching.apply_strategy(matching.similarity_vector(o, measures=tuple(FIXED)), matching.fixed_model(spark, FIXED, -1.4))


@query(f"{FIX_SQL} SELECT id_a, id_b, category, round(score, 6) AS score FROM d WHERE round(score, 9) > 0")
def fixed_strategy_decisions(spark, sf_dir):
    d = fixed_decisions(spark, sf_dir)[1]
    return rounded(d.where(F.round("score", 9) > 0).drop("is_match"), "score")


@query(f"{FIX_SQL}, g AS (SELECT category, upc, count(*) AS n FROM offers GROUP BY 1, 2), t AS (SELECT category, {N2} AS n_reference FROM g GROUP BY 1), k AS (SELECT category, count(*) AS n_decided, count(*) FILTER (same) AS tp FROM d WHERE round(score, 9) > 0 GROUP BY 1) SELECT category, n_reference, coalesce(n_decided, 0) AS n_decided, coalesce(tp, 0) AS tp, round(tp / n_decided, 6) AS p, round(tp / n_reference, 6) AS r, round(2 * tp / (n_decided + n_reference), 6) AS f FROM t LEFT JOIN k USING (category)")
def fixed_strategy_quality(spark, sf_dir):
    o, d = fixed_decisions(spark, sf_dir)
    q = evaluate.match_quality(d.withColumn("is_match", F.round("score", 9) > 0), reference(o, "upc"))
    return rounded(q.select("category", "n_reference", "n_decided", "tp", "p", "r", "f"), "p", "r", "f")


def _strategy(kind: str, code: bool):
    def run(spark, sf_dir):
        o, pairs, sample = compared(spark, sf_dir, code)
        features = [*FEATURES, "code"] if code else FEATURES
        uni = matching.fit_uniform(sample, features)
        model = uni if kind == "uniform" else matching.fit_by_category(sample, features, fallback=uni)
        return matching.apply_strategy(pairs, settle(model, "model")).where("is_match").select("id_a", "id_b", "category", "score")

    return run


query(None, "uniform_strategy")(_strategy("uniform", False))
query(None, "uniform_code_strategy")(_strategy("uniform", True))
query(None, "category_strategy")(_strategy("category", False))
query(None, "category_code_strategy")(_strategy("category", True))


@query(None)
def learners(spark, sf_dir):
    """Uniform models of the learners on one sample."""
    _, _, sample = compared(spark, sf_dir, False)
    parts = [matching.fit_uniform(sample, FEATURES, k).select(L(k).alias("learner"), F.array_join("features", ",").alias("features"), F.array_join(F.transform("weights", lambda w: F.round(w, 3).cast("string")), ",").alias("weights"), "intercept") for k in matching.LEARNERS]
    return parts[0].unionAll(parts[1]).unionAll(parts[2])


@query(None)
def strategy_comparison_upc(spark, sf_dir):
    """Mean F of the strategies over main and accessory categories, UPC reference."""
    o, pairs, sample = compared(spark, sf_dir)
    q = quality_of(o, pairs, sample, "upc").join(o.select("category", "accessory").distinct(), "category")
    return rounded(evaluate.macro_average(q, ["strategy", "accessory"]), "avg_f")


@query(None)
def strategy_comparison_manual(spark, sf_dir):
    """P, R, F of the strategies, trained on UPC and on the manual-like reference and judged by either."""
    o, pairs, sample = compared(spark, sf_dir)
    labeled = matching.label_pairs(pairs.withColumn("category", C("category_a")), reference(o, "bundle_id"))
    manual = settle(matching.select_training(labeled), "sample")
    a = quality_of(o, pairs, sample, "upc").select(L("upc").alias("reference"), "*")
    b = quality_of(o, pairs, manual, "bundle_id").select(L("manual").alias("reference"), "*")
    return rounded(a.unionAll(b), "p", "r", "f")


@query(None)
def match_clusters(spark, sf_dir):
    """Clusters of the offers that the proposed strategy links."""
    o, pairs, sample = compared(spark, sf_dir)
    f = [*FEATURES, "code"]
    d = matching.apply_strategy(pairs, settle(matching.fit_by_category(sample, f, fallback=matching.fit_uniform(sample, f)), "model"))
    part = matching.connected_components(d.where("is_match"))
    return o.select("offer_id").join(part, C("offer_id") == C("node"), "left").select("offer_id", F.coalesce("cluster_id", "offer_id").alias("cluster_id"))


@query(None)
def workflow_end_to_end(spark, sf_dir):
    """Preparation, codes, blocking, training, application and clusters on raw offers; quality by category against the manual-like reference."""
    raw = prepare.preprocess(derive_offers(spark, sf_dir), dictionary(spark), synonyms(spark))
    o = settle(compact(codes.extract_codes(raw, index_of(spark, sf_dir)).where("manufacturer IS NOT NULL")), "offers")
    pairs = settle(matching.similarity_vector(o, code=True), "pairs")
    sample = settle(matching.select_training(matching.label_pairs(pairs.withColumn("category", C("category_a")), reference(o, "upc"))), "sample")
    f = [*FEATURES, "code"]
    d = matching.apply_strategy(pairs, settle(matching.fit_by_category(sample, f, fallback=matching.fit_uniform(sample, f)), "model"))
    return rounded(evaluate.match_quality(d, reference(o, "bundle_id")), "p", "r", "f")


@query(f"{OFFERS} SELECT accessory, cast(floor(length(title) / 10) * 10 AS bigint) AS bin, count(*) AS n, round(count(*) / sum(count(*)) OVER (PARTITION BY accessory), 6) AS share FROM offers GROUP BY 1, 2")
def title_length_histogram(spark, sf_dir):
    return rounded(evaluate.length_histogram(offers_of(spark, sf_dir), "title", 10, ["accessory"]), "share")


@query("SELECT cast(floor(length(t) / 10) * 10 AS bigint) AS bin, count(*) AS n, round(count(*) / sum(count(*)) OVER (), 6) AS share FROM (SELECT split_part(text, chr(10), 1) AS t FROM documents) GROUP BY 1")
def document_length_histogram(spark, sf_dir):
    d = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.split_part("text", L("\n"), L(1)).alias("t"))
    return rounded(evaluate.length_histogram(d, "t"), "share")


@query("SELECT cast(floor(length(t) / 10) * 10 AS bigint) AS bin, count(*) AS n, round(count(*) / sum(count(*)) OVER (), 6) AS share FROM (SELECT regexp_extract(html, '<title>([^<]*)</title>', 1) AS t FROM pages) GROUP BY 1")
def page_title_length_histogram(spark, sf_dir):
    d = spark.read.parquet(f"{sf_dir}/pages.parquet").select(F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("t"))
    return rounded(evaluate.length_histogram(d, "t"), "share")


CDF = "SELECT {by}, t, round(avg((round(sim, 9) <= t)::double), 6) AS share FROM {src} CROSS JOIN (SELECT i / 10 AS t FROM range(11) AS r(i)) GROUP BY 1, 2"


def title_sims(o, *more):
    """(category, sim, n_pairs): title TF/IDF of the pairs of blocks that agree in ``more`` too, as the smallest step of the grid that it does not exceed."""
    keys = ("manufacturer", "category", *more)
    return classes.pairs_by_step(matching.text_classes(o, keys=keys), keys, GRID, up=True).withColumnRenamed("step", "sim")


@query(f"{COSINE} " + CDF.format(by="category", src="(SELECT category, sim FROM pair WHERE same_bundle)"))
def tfidf_match_cdf(spark, sf_dir):
    p = title_sims(offers_of(spark, sf_dir, "title", "manufacturer", "category", "bundle_id"), "bundle_id")
    return rounded(evaluate.similarity_cdf(p, "sim", GRID, weight="n_pairs"), "share")


DOCS = f"WITH d AS (SELECT doc_id, lang, regexp_extract_all(lower(text), '{WORDS}') AS w FROM documents WHERE text IS NOT NULL), s AS (SELECT doc_id, lang, list_distinct(w) AS s FROM d), k AS (SELECT doc_id, lang, len(s) AS n, unnest(s) AS t FROM s), c AS (SELECT a.doc_id AS id_a, b.doc_id AS id_b, a.lang, a.n AS n, b.n AS m, count(*) AS common FROM k AS a JOIN k AS b ON a.t = b.t AND a.lang = b.lang AND a.doc_id < b.doc_id GROUP BY ALL), near AS (SELECT id_a, id_b, lang, common FROM c WHERE 10 * common >= 8 * (n + m - common))"


def near_documents(spark, sf_dir):
    """Pairs of one language with token Jaccard of 0.8 or more, met through their rarest tokens."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(C("doc_id").alias("id"), C("lang").alias("block"), "text")
    return jaccard.similar_sets(docs, lambda text: X.tokenize(text, lower=True)).select("id_a", "id_b", C("block").alias("lang"), "common")


@query(f"{DOCS} SELECT id_a, id_b, lang, common FROM near")
def document_pairs_jaccard(spark, sf_dir):
    return near_documents(spark, sf_dir)


@query(None)
def document_match_cdf(spark, sf_dir):
    """The easy task: TF/IDF of near copies."""
    d = spark.read.parquet(f"{sf_dir}/documents.parquet").withColumnRenamed("doc_id", "offer_id")
    p = matching.tfidf_cosine(near_documents(spark, sf_dir), d, "text")
    return rounded(evaluate.similarity_cdf(p.withColumn("sim", F.round("tfidf", 9)), "sim", GRID, ("lang",)), "share")


@query("SELECT a.doc_id AS id_a, b.doc_id AS id_b FROM documents AS a JOIN documents AS b ON md5(a.text) = md5(b.text) AND a.text = b.text AND a.doc_id < b.doc_id")
def document_exact_copies(spark, sf_dir):
    d = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", F.sha2("text", 256).alias("h"))
    return d.select(C("doc_id").alias("id_a"), "h").join(d.select(C("doc_id").alias("id_b"), "h"), "h").where("id_a < id_b").select("id_a", "id_b")


@query(f"{DOCS.replace('WITH d', 'WITH RECURSIVE d', 1)}, e AS (SELECT id_a AS x, id_b AS y FROM near UNION SELECT id_b, id_a FROM near), walk AS (SELECT x AS node, x AS seen FROM e UNION SELECT node, y FROM walk JOIN e ON seen = x) SELECT node, min(seen) AS cluster_id FROM walk GROUP BY 1")
def document_clusters(spark, sf_dir):
    return matching.connected_components(near_documents(spark, sf_dir))


THRESH = "SELECT category, t, count(*) FILTER (round(sim, 9) >= t) AS n_decided, count(*) FILTER (round(sim, 9) >= t AND {same}) AS tp FROM pair CROSS JOIN (SELECT i / 10 AS t FROM range(11) AS r(i)) GROUP BY 1, 2"


@query(f"{COSINE} {THRESH.format(same='same_upc')}")
def tfidf_threshold_baseline(spark, sf_dir):
    """The one-threshold baseline on titles at each threshold, in one pass."""
    o = offers_of(spark, sf_dir, "title", "manufacturer", "category", "upc")
    pairs = classes.pairs_by_step(matching.text_classes(o, members=("upc",)), ("manufacturer", "category"), GRID, agree=True)
    grid = pairs.withColumn("t", F.explode(F.array(*map(L, GRID)))).groupBy("category", "t")
    at_least = lambda c: F.sum(F.when(C("step") >= C("t"), C(c)).otherwise(0))
    return grid.agg(at_least("n_pairs").alias("n_decided"), at_least("n_same").alias("tp"))


@query(None)
def document_strategy_quality(spark, sf_dir):
    """The same baseline where strings are clean: all pairs of documents of one language at each threshold, near copies being true.

    Pairs that share no weighted token have cosine 0 and are decided at threshold 0 only, so those are counted from block sizes.
    """
    d = spark.read.parquet(f"{sf_dir}/documents.parquet").withColumnRenamed("doc_id", "offer_id")
    langs = d.where("lang IS NOT NULL").select("offer_id", "lang")
    w = settle(matching.tfidf_weights(d, "text").where("w > 0").join(langs, "offer_id"), "weights")
    x, y = (w.select("lang", "token", C("offer_id").alias(f"id_{s}"), C("w").alias(f"w_{s}")) for s in "ab")
    sims = x.join(y, ["lang", "token"]).where("id_a < id_b").groupBy("lang", "id_a", "id_b").agg(F.round(F.sum(C("w_a") * C("w_b")), 9).alias("sim"))
    near = settle(near_documents(spark, sf_dir).select("id_a", "id_b", "lang"), "near")
    scored = sims.where(C("sim") >= GRID[1]).join(near.withColumn("same", L(True)), ["id_a", "id_b", "lang"], "left")
    parts = [F.struct(L(t).alias("t"), F.count_if(C("sim") >= t).alias("n_decided"), F.count_if((C("sim") >= t) & C("same")).alias("tp")) for t in GRID[1:]]
    true = near.groupBy("lang").agg(F.count(L(1)).alias("n_reference"))
    whole = langs.groupBy("lang").agg(evaluate.n_pairs(F.count(L(1))).alias("n_pairs")).join(true, "lang", "left").na.fill(0, ["n_reference"])
    grid = whole.select("*", F.explode(F.array(*map(L, GRID))).alias("t"))
    counted = scored.groupBy("lang").agg(F.array(*parts).alias("x")).select("lang", F.inline("x"))
    both = grid.join(counted, ["lang", "t"], "left").na.fill(0, ["n_decided", "tp"])
    first = C("t") == 0
    full = both.withColumns({"n_decided": F.when(first, C("n_pairs")).otherwise(C("n_decided")), "tp": F.when(first, C("n_reference")).otherwise(C("tp"))})
    return rounded(codes.with_prf(full, "tp", "n_decided", "n_reference").select("lang", "t", "tp", "n_decided", "n_reference", "p", "r", "f"), "p", "r", "f")


@query(f"{OFFERS}, b AS (SELECT a.category, a.bundle_id = b.bundle_id AS ok FROM offers AS a JOIN offers AS b ON a.upc = b.upc AND a.offer_id < b.offer_id) SELECT category, count(*) AS n_decided, count(*) FILTER (ok) AS tp FROM b GROUP BY 1")
def upc_baseline(spark, sf_dir):
    """UPC equality judged by the manual-like mapping."""
    o = offers_of(spark, sf_dir)
    q = evaluate.match_quality(matching.upc_strategy(o).withColumn("is_match", L(True)), reference(o, "bundle_id"))
    return q.select("category", "n_decided", "tp")


JUDGED = f"t AS (SELECT category, {N2} AS n_reference FROM (SELECT category, {{0}}, count(*) AS n FROM offers GROUP BY 1, 2) GROUP BY 1), k AS (SELECT category, count(*) AS n_decided, count(*) FILTER (ok) AS tp FROM d GROUP BY 1), judged AS (SELECT category, n_reference, coalesce(n_decided, 0) AS n_decided, coalesce(tp, 0) AS tp, tp / n_decided AS p, coalesce(tp, 0) / n_reference AS r, 2 * tp / (n_decided + n_reference) AS f FROM t LEFT JOIN k USING (category))"


@query(f"{BEST}, d AS (SELECT a.category, a.bundle_id = b.bundle_id AS ok FROM coded AS a JOIN coded AS b ON a.manufacturer = b.manufacturer AND {KEY.format('a.product_code')} = {KEY.format('b.product_code')} AND a.offer_id < b.offer_id), {JUDGED.format('bundle_id')} SELECT category, n_reference, n_decided, tp, round(p, 6) AS p, round(r, 6) AS r, round(f, 6) AS f FROM judged")
def code_only_baseline(spark, sf_dir):
    """All pairs of a maker's offers with equal codes, counted by the sizes of their groups."""
    o = coded_of(spark, sf_dir, "manufacturer", "category", "bundle_id").withColumn("key", X.code_key(C("product_code")))
    q = evaluate.key_quality(o, ["manufacturer", "key"], "bundle_id")
    return rounded(q.select("category", "n_reference", "n_decided", "tp", "p", "r", "f"), "p", "r", "f")


@query(f"{OFFERS} SELECT bundle_id, count(DISTINCT upc) AS n_values, string_agg(DISTINCT upc, ',' ORDER BY upc) AS found FROM offers GROUP BY 1 HAVING count(DISTINCT upc) > 1")
def upcs_per_product(spark, sf_dir):
    return evaluate.values_per(offers_of(spark, sf_dir), "bundle_id", "upc")


@query(f"{OFFERS} SELECT upc, count(DISTINCT bundle_id) AS n_values, string_agg(DISTINCT bundle_id::varchar, ',' ORDER BY bundle_id::varchar) AS found FROM offers GROUP BY 1 HAVING count(DISTINCT bundle_id) > 1")
def products_per_upc(spark, sf_dir):
    return evaluate.values_per(offers_of(spark, sf_dir), "upc", "bundle_id")


@query(f"{OFFERS}, x AS (SELECT a.category FROM offers AS a JOIN offers AS b ON a.upc = b.upc AND a.category = b.category AND a.offer_id < b.offer_id WHERE a.true_code <> b.true_code) SELECT c.category, count(x.category) AS n_conflicts FROM (SELECT DISTINCT category FROM offers) AS c LEFT JOIN x USING (category) GROUP BY 1")
def upc_code_conflicts(spark, sf_dir):
    return evaluate.mapping_conflicts(offers_of(spark, sf_dir), "upc", "true_code", ["category"])


def _mapping_sql(c):
    return f"SELECT '{c}' AS mapping, category, count(*) AS clusters, round(avg(n), 6) AS avg_size, {N2} AS pairs FROM (SELECT category, {c}, count(*) AS n FROM offers GROUP BY 1, 2) GROUP BY 2"


@query(f"{OFFERS} {_mapping_sql('upc')} UNION ALL {_mapping_sql('bundle_id')}")
def mapping_stats(spark, sf_dir):
    o = offers_of(spark, sf_dir)
    parts = [rounded(evaluate.mapping_stats(reference(o, c)), "avg_size").select(L(c).alias("mapping"), "*") for c in ("upc", "bundle_id")]
    return parts[0].unionAll(parts[1])


@query(f"{OFFERS}, c AS (SELECT category, upc, bundle_id, count(*) AS n FROM offers GROUP BY ALL), s AS (SELECT category, {N2} AS shared FROM c GROUP BY 1), a AS (SELECT category, {N2} AS in_a FROM (SELECT category, upc, sum(n) AS n FROM c GROUP BY 1, 2) GROUP BY 1), b AS (SELECT category, {N2} AS in_b FROM (SELECT category, bundle_id, sum(n) AS n FROM c GROUP BY 1, 2) GROUP BY 1) SELECT category, shared, in_a - shared AS only_a, in_b - shared AS only_b FROM s JOIN a USING (category) JOIN b USING (category)")
def mapping_overlap(spark, sf_dir):
    return evaluate.compare_mappings(offers_of(spark, sf_dir), "upc", "bundle_id", ["category"])


@query(f"{FIX_SQL.replace(', d AS (SELECT', ', every AS (SELECT', 1)}, d AS (SELECT category, same AS ok FROM every WHERE round(score, 9) > 0), {JUDGED.format('upc')} SELECT accessory, round(avg(coalesce(f, 0)), 6) AS avg_f, count(*) AS n_categories FROM judged JOIN (SELECT DISTINCT category, accessory FROM offers) USING (category) GROUP BY 1")
def macro_average(spark, sf_dir):
    o, d = fixed_decisions(spark, sf_dir)
    q = evaluate.match_quality(d.withColumn("is_match", F.round("score", 9) > 0), reference(o, "upc")).join(o.select("category", "accessory").distinct(), "category")
    return rounded(evaluate.macro_average(q, ["accessory"]), "avg_f")


@query(f"{BEST}, first AS (SELECT offer_id, candidate FROM mixed QUALIFY row_number() OVER (PARTITION BY offer_id ORDER BY n_tokens DESC, first, candidate) = 1), both_ AS (SELECT category, true_code, product_code, candidate FROM coded LEFT JOIN first USING (offer_id)), x AS (SELECT category, 2 * count(*) FILTER ({KEY.format('candidate')} = {KEY.format('true_code')}) / (count(candidate) + count(true_code)) AS f_a, 2 * count(*) FILTER ({KEY.format('product_code')} = {KEY.format('true_code')}) / (count(product_code) + count(true_code)) AS f_b FROM both_ GROUP BY 1) SELECT category, round(f_a, 6) AS f_a, round(f_b, 6) AS f_b, round(f_b - f_a, 6) AS gain FROM x")
def verification_uplift(spark, sf_dir):
    """F of codes with and without web verification, by category."""
    o = settle(both_codes(*sources_of(spark, sf_dir, "category", "true_code")).select("category", "true_code", "first_code", "product_code"), "coded")
    plain_codes = codes.code_quality(o.withColumn("product_code", C("first_code")), ["category"])
    return rounded(evaluate.uplift(plain_codes, codes.code_quality(o, ["category"])), "f_a", "f_b", "gain")


@query(f"{FIX_SQL.replace(', d AS (SELECT', ', every AS (SELECT', 1)}, d AS (SELECT category, same AS ok FROM every WHERE round(score, 9) > 0), {JUDGED.format('upc')}, z AS (SELECT accessory, cast(sum(tp) AS bigint) AS tp, cast(sum(n_decided) AS bigint) AS n_decided, cast(sum(n_reference) AS bigint) AS n_reference FROM judged JOIN (SELECT DISTINCT category, accessory FROM offers) USING (category) GROUP BY 1) SELECT accessory, tp, n_decided, n_reference, round(tp / n_decided, 6) AS p, round(tp / n_reference, 6) AS r, round(2 * tp / (n_decided + n_reference), 6) AS f FROM z")
def micro_average(spark, sf_dir):
    o, d = fixed_decisions(spark, sf_dir)
    q = evaluate.match_quality(d.withColumn("is_match", F.round("score", 9) > 0), reference(o, "upc")).join(o.select("category", "accessory").distinct(), "category")
    return rounded(evaluate.micro_average(q, ["accessory"]), "p", "r", "f")


@query(f"{OFFERS} SELECT offer_id, title, round(len(list_intersect(x, y)) / (len(x) + len(y) - len(list_intersect(x, y))), 6) AS sim FROM (SELECT o.offer_id, o.title, list_distinct({LOW.format('o.title')}) AS x, list_distinct({LOW.format('p.title')}) AS y FROM offers AS o JOIN (SELECT * FROM offers ORDER BY offer_id LIMIT 1) AS p ON o.manufacturer = p.manufacturer AND o.category = p.category AND o.offer_id <> p.offer_id) ORDER BY len(list_intersect(x, y)) / (len(x) + len(y) - len(list_intersect(x, y))) DESC, offer_id LIMIT 10")
def similar_to_first(spark, sf_dir):
    """Top-k report: the offers most similar to the one with the smallest id."""
    o = offers_of(spark, sf_dir)
    return rounded(matching.top_similar(o, o.agg(F.min("offer_id")).first()[0]), "sim")
