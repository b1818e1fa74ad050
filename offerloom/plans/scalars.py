"""Scalar functions, user-defined functions and table functions, one query a family."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, IntegerType, StringType, StructField, StructType

from offerloom.functions import text as X
from offerloom.sources.derived import derive_offers, offers_sql, plain

from .registry import over, query

C, L = F.col, F.lit
OFFERS = f"WITH offers AS ({plain(offers_sql())}) "
GRAMS = "list_distinct([substr(s, i, 3) for i in range(1, length(s) - 1)])"


def offers(t) -> DataFrame:
    return derive_offers(t._spark, t._dir)


def jaro_winkler_value(a: str | None, b: str | None) -> float:
    """Jaro similarity with the usual bonus for up to four equal first characters."""
    if not a or not b:
        return 0.0
    reach = max(max(len(a), len(b)) // 2 - 1, 0)
    free, mine = [True] * len(b), []
    for i, c in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if free[j] and b[j] == c:
                free[j] = False
                mine.append(c)
                break
    theirs = [c for c, f in zip(b, free, strict=True) if not f]
    m = len(mine)
    if not m:
        return 0.0
    swaps = sum(x != y for x, y in zip(mine, theirs, strict=True)) / 2
    jaro = (m / len(a) + m / len(b) + (m - swaps) / m) / 3
    prefix = 0
    for x, y in zip(a[:4], b[:4], strict=False):
        if x != y:
            break
        prefix += 1
    return jaro + 0.1 * prefix * (1 - jaro)


@pandas_udf(DoubleType())
def jaro_winkler(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([jaro_winkler_value(x, y) for x, y in zip(a, b, strict=True)])


@pandas_udf(DoubleType())
def f_measure(tp: pd.Series, fp: pd.Series, fn: pd.Series) -> float:
    bottom = 2 * tp.sum() + fp.sum() + fn.sum()
    return float(2 * tp.sum() / bottom) if bottom else 0.0


@udtf(returnType=StructType([StructField("gram", StringType())]))
class CharNgrams:
    """Rows of the character n-grams of a text."""

    def eval(self, text: str, n: int):
        for i in range(len(text or "") - n + 1):
            yield (text[i : i + n],)


@udtf(returnType=StructType([StructField("candidate", StringType()), StructField("n_tokens", IntegerType())]))
class CodeCandidates:
    """Rows of the runs of one to three words of a title."""

    def eval(self, title: str):
        words = (title or "").split()
        for k in (1, 2, 3):
            for i in range(len(words) - k + 1):
                yield " ".join(words[i : i + k]), k


def register_functions(spark: SparkSession) -> list[str]:
    """Makes the functions callable from SQL; expression bodies become SQL functions, the others user-defined ones."""
    bodies = {
        "code_key(c STRING) RETURNS STRING": "upper(regexp_replace(c, '[^A-Za-z0-9]', ''))",
        "shape_of(c STRING) RETURNS STRING": "regexp_replace(regexp_replace(regexp_replace(c, '[a-z]', 'a'), '[A-Z]', 'A'), '[0-9]', '9')",
        "gtin14(u STRING) RETURNS STRING": "lpad(u, 14, '0')",
        "token_jaccard(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS DOUBLE": "coalesce(size(array_intersect(a, b)) / nullif(size(array_union(a, b)), 0), 0D)",
        "edit_sim(a STRING, b STRING) RETURNS DOUBLE": "coalesce(1 - levenshtein(a, b) / nullif(greatest(length(a), length(b)), 0), 0D)",
    }
    for head, body in bodies.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udf.register("jaro_winkler", jaro_winkler)
    spark.udtf.register("char_ngrams", CharNgrams)
    spark.udtf.register("code_candidates", CodeCandidates)
    return [*(h.split("(")[0] for h in bodies), "jaro_winkler", "char_ngrams", "code_candidates"]


@query("SELECT p_partkey, upper(regexp_replace(p_brand, '[^A-Za-z0-9]', '', 'g')) AS k, regexp_replace(regexp_replace(regexp_replace(p_brand, '[a-z]', 'a', 'g'), '[A-Z]', 'A', 'g'), '[0-9]', '9', 'g') AS s FROM part")
def op_fn_registered(spark, sf_dir):
    register_functions(spark)
    return spark.sql("SELECT p_partkey, code_key(p_brand) AS k, shape_of(p_brand) AS s FROM {part}", part=spark.read.parquet(f"{sf_dir}/part.parquet"))


@query("SELECT p_partkey, substr(p_name, i, 3) AS gram FROM (SELECT p_partkey, p_name, unnest(range(1, length(p_name) - 1)) AS i FROM part)")
def op_udf_table(spark, sf_dir):
    register_functions(spark)
    return spark.sql("SELECT p_partkey, gram FROM {part} AS p, LATERAL char_ngrams(p.p_name, 3)", part=spark.read.parquet(f"{sf_dir}/part.parquet"))


over(
    op_fn_string=(lambda t: t.part.select("p_partkey", F.lower("p_name").alias("lo"), F.initcap("p_name").alias("ic"), F.trim(F.concat(L("  "), "p_name")).alias("tr"), F.translate("p_name", "aei", "xyz").alias("tl"), F.substring("p_name", 2, 4).alias("sub"), F.instr("p_name", "r").alias("at"), F.lpad("p_brand", 12, "*").alias("pad"), F.concat_ws("-", "p_brand", "p_type").alias("ws"), F.replace("p_name", L("ring"), L("loop")).alias("rep"), F.split_part("p_name", L(" "), L(2)).alias("noun"), F.reverse("p_type").alias("rev"), F.length("p_name").alias("len")),
                  "SELECT p_partkey, lower(p_name) AS lo, upper(substr(split_part(p_name, ' ', 1), 1, 1)) || substr(split_part(p_name, ' ', 1), 2) || ' ' || upper(substr(split_part(p_name, ' ', 2), 1, 1)) || substr(split_part(p_name, ' ', 2), 2) AS ic, trim('  ' || p_name) AS tr, translate(p_name, 'aei', 'xyz') AS tl, substr(p_name, 2, 4) AS sub, cast(instr(p_name, 'r') AS int) AS at, lpad(p_brand, 12, '*') AS pad, concat_ws('-', p_brand, p_type) AS ws, replace(p_name, 'ring', 'loop') AS rep, split_part(p_name, ' ', 2) AS noun, reverse(p_type) AS rev, cast(length(p_name) AS int) AS len FROM part"),
    op_fn_regex=(lambda t: t.documents.select("doc_id", F.regexp_extract("text", r"([0-9]+)\.([0-9]+)", 2).alias("m"), F.regexp_count("text", L("[0-9]+")).cast("long").alias("n"), F.length(F.regexp_replace("text", "[^a-z]", "")).cast("long").alias("k"), C("text").rlike("[A-Z]{3}").alias("caps")),
                 r"SELECT doc_id, regexp_extract(text, '([0-9]+)\.([0-9]+)', 2) AS m, len(regexp_extract_all(text, '[0-9]+')) AS n, length(regexp_replace(text, '[^a-z]', '', 'g')) AS k, regexp_matches(text, '[A-Z]{3}') AS caps FROM documents"),
    op_fn_edit=(lambda t: t.part.select("p_partkey", F.levenshtein("p_name", "p_type").cast("long").alias("d"), F.round(X.edit_sim(C("p_name"), C("p_brand")), 6).alias("s")),
                "SELECT p_partkey, levenshtein(p_name, p_type) AS d, round(1 - levenshtein(p_name, p_brand) / greatest(length(p_name), length(p_brand)), 6) AS s FROM part"),
    op_fn_phonetic=(lambda t: t.part.select("p_partkey", F.soundex("p_name").alias("s")), None),
    op_fn_code=(lambda t: offers(t).select("offer_id", X.shape_of(C("title")).alias("shape"), X.code_key(C("true_code")).alias("key"), F.size(X.char_ngrams(C("title"), 3, pad=False)).cast("long").alias("grams"), X.fold_accents(C("title")).alias("folded")),
                OFFERS + f"SELECT offer_id, regexp_replace(regexp_replace(regexp_replace(title, '[a-z]', 'a', 'g'), '[A-Z]', 'A', 'g'), '[0-9]', '9', 'g') AS shape, upper(regexp_replace(true_code, '[^A-Za-z0-9]', '', 'g')) AS key, len({GRAMS.replace('s,', 'lower(title),').replace('length(s)', 'length(title)')}) AS grams, title AS folded FROM offers"),
    op_fn_upc=(lambda t: offers(t).select("offer_id", X.upc_check_digit(C("upc")).cast("long").alias("digit"), X.upc_is_valid(C("upc")).alias("valid"), X.gtin14(C("upc")).alias("gtin")),
               OFFERS + "SELECT offer_id, cast(substr(upc, 12, 1) AS bigint) AS digit, true AS valid, lpad(upc, 14, '0') AS gtin FROM offers"),
    op_fn_math=(lambda t: t.lineitem.select("l_orderkey", "l_linenumber", F.round(F.ln("l_quantity"), 6).alias("a"), F.round(F.log10("l_extendedprice"), 6).alias("b"), F.round(F.sqrt("l_quantity"), 6).alias("c"), F.round(F.pow("l_discount", L(2)), 6).alias("d"), F.floor(C("l_extendedprice") / 7).alias("e"), F.pmod(C("l_orderkey"), L(7)).alias("f"), F.greatest("l_tax", "l_discount").alias("g"), F.try_divide(C("l_quantity"), C("l_tax") * 0).alias("h")),
                "SELECT l_orderkey, l_linenumber, round(ln(l_quantity), 6) AS a, round(log10(l_extendedprice), 6) AS b, round(sqrt(l_quantity), 6) AS c, round(pow(l_discount, 2), 6) AS d, cast(floor(l_extendedprice / 7) AS bigint) AS e, l_orderkey % 7 AS f, greatest(l_tax, l_discount) AS g, cast(NULL AS double) AS h FROM lineitem"),
    op_fn_date=(lambda t: t.orders.select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.date_format("o_orderdate", "yyyy-MM").alias("ym"), F.datediff(F.to_date("o_orderdate"), L("1990-01-01").cast("date")).alias("days"), F.date_format(F.date_add(F.to_date("o_orderdate"), 30), "yyyy-MM-dd").alias("due"), F.date_format(F.date_trunc("quarter", "o_orderdate"), "yyyy-MM-dd").alias("q")),
                "SELECT o_orderkey, cast(year(o_orderdate) AS int) AS y, cast(month(o_orderdate) AS int) AS m, strftime(o_orderdate, '%Y-%m') AS ym, cast(date_diff('day', DATE '1990-01-01', cast(o_orderdate AS date)) AS int) AS days, strftime(cast(o_orderdate AS date) + 30, '%Y-%m-%d') AS due, strftime(date_trunc('quarter', o_orderdate), '%Y-%m-%d') AS q FROM orders"),
    op_fn_array=(lambda t: t.embeddings.select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("pos"), F.size(F.array_distinct(F.transform("embedding", lambda x: F.floor(x * 10)))).cast("long").alias("kinds"), F.size(F.flatten(F.array(F.slice("embedding", 1, 3), F.slice("embedding", 10, 2)))).cast("long").alias("five")),
                 "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS pos, len(list_distinct(list_transform(embedding, lambda x: floor(cast(x AS double) * 10)))) AS kinds, 5 AS five FROM embeddings"),
    op_fn_map=(lambda t: t.part.select("p_partkey", F.map_from_arrays(F.array(L("a"), L("b")), F.array("p_size", F.length("p_name"))).alias("m")).select("p_partkey", F.element_at("m", L("b")).cast("long").alias("b"), F.size(F.map_filter("m", lambda k, v: v > 10)).cast("long").alias("big"), F.array_max(F.map_values(F.transform_values("m", lambda k, v: v * 2))).cast("long").alias("top")),
               "SELECT p_partkey, length(p_name) AS b, (p_size > 10)::int + (length(p_name) > 10)::int AS big, greatest(p_size, length(p_name)) * 2 AS top FROM part"),
    op_fn_json=(lambda t: t.events.select("event_id", F.get_json_object("props", "$.k").alias("k"), F.from_json("props", "k int").k.cast("long").alias("ki"), F.to_json(F.struct("user_id")).alias("j")),
                "SELECT event_id, props->>'$.k' AS k, cast(props->>'$.k' AS bigint) AS ki, '{\"user_id\":' || user_id || '}' AS j FROM events"),
    op_fn_struct=(lambda t: t.part.select("p_partkey", F.struct(C("p_size").alias("s"), C("p_type").alias("t")).alias("x")).select("p_partkey", C("x").withField("u", C("x.s") + 1).dropFields("t").alias("y")).select("p_partkey", "y.s", "y.u"), "SELECT p_partkey, p_size AS s, p_size + 1 AS u FROM part"),
    op_fn_vector=(lambda t: t.embeddings.select("vec_id", F.round(X.dot(C("embedding"), C("embedding")), 4).alias("dot"), F.round(X.cosine(C("embedding"), F.reverse("embedding")), 4).alias("cos")),
                  "SELECT vec_id, round(list_dot_product(e, e), 4) AS dot, round(list_cosine_similarity(e, list_reverse(e)), 4) AS cos FROM (SELECT vec_id, embedding::double[] AS e FROM embeddings)"),
    op_fn_html=(lambda t: t.pages.select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.length(F.regexp_replace("html", "<[^>]*>", "")).cast("long").alias("n")),
                "SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS n FROM pages"),
    op_fn_url=(lambda t: t.pages.select("page_id", F.try_parse_url("url", L("HOST")).alias("host"), F.try_parse_url("url", L("PATH")).alias("path")),
               r"SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]*([^?#]*)', 1) AS path FROM pages"),
    op_fn_hash=(lambda t: t.documents.select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s")), "SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM documents"),
    op_fn_hash_64=(lambda t: t.documents.select("doc_id", F.xxhash64("text").alias("x"), F.crc32(C("text").cast("binary")).alias("c")), None),
    op_udf_scalar=(lambda t: t.part.select("p_partkey", F.round(jaro_winkler("p_name", "p_type"), 6).alias("s")), "SELECT p_partkey, round(jaro_winkler_similarity(p_name, p_type), 6) AS s FROM part"),
    op_udf_agg=(lambda t: t.orders.groupBy("o_orderpriority").agg(F.round(f_measure((C("o_orderstatus") == "F").cast("int"), (C("o_orderstatus") == "O").cast("int"), (C("o_orderstatus") == "P").cast("int")), 6).alias("f")),
                "SELECT o_orderpriority, round(2 * count(*) FILTER (o_orderstatus = 'F') / (count(*) + count(*) FILTER (o_orderstatus = 'F')), 6) AS f FROM orders GROUP BY 1"),
    op_top_vectors=(lambda t: t.embeddings.select("vec_id", F.round(X.cosine(C("embedding"), F.array(*(L(1.0) for _ in range(64)))), 6).alias("s")).orderBy(C("s").desc(), "vec_id").limit(10),
                    "SELECT vec_id, round(list_cosine_similarity(embedding::double[], [1.0::double for i in range(64)]), 6) AS s FROM embeddings ORDER BY s DESC, vec_id LIMIT 10"),
)
