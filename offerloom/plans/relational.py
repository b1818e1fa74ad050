"""The relational operators around the methods, one query each, with their SQL twins."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from offerloom.operators.jaccard import similar_sets

from .registry import over

C, L = F.col, F.lit


def count():
    return F.count(L(1)).alias("n")



def asof(t):
    """Latest earlier error value of the same user for each purchase, by one window over the union."""
    left = t.events.where("event_type = 'purchase'").select("user_id", "ts", "event_id", L(1).alias("side"), L(None).cast("double").alias("v"))
    right = t.events.where("event_type = 'error'").select("user_id", "ts", "event_id", L(0).alias("side"), C("value").alias("v"))
    w = W.partitionBy("user_id").orderBy("ts", "side", "event_id").rowsBetween(W.unboundedPreceding, 0)
    return left.unionAll(right).withColumn("last_v", F.last("v", ignorenulls=True).over(w)).where("side = 1").select("event_id", "user_id", "last_v")


def ranged(t):
    """Parts whose price lies within 1 of another's: bucket key and neighbours, then the exact condition."""
    a = t.part.select(C("p_partkey").alias("a"), C("p_retailprice").alias("pa"), C("p_type").alias("ty")).withColumn("bucket", F.floor(C("pa")))
    b = t.part.select(C("p_partkey").alias("b"), C("p_retailprice").alias("pb"), C("p_type").alias("ty"), F.explode(F.array(*(F.floor(C("p_retailprice")) + d for d in (-1, 0, 1)))).alias("bucket"))
    return a.join(b, ["bucket", "ty"]).where("abs(pa - pb) <= 1 AND a < b").groupBy("a").agg(count())


def similar_documents(t):
    """Exact token-Jaccard join at 0.8 by prefix filter: rarest tokens first, verified on whole sets."""
    docs = t.documents.select(C("doc_id").alias("id"), L("").alias("block"), "text")
    return similar_sets(docs, lambda text: F.split(F.lower(text), " ")).select(C("id_a").alias("a"), C("id_b").alias("b"), "common")


def lateral(t):
    return t._spark.sql(
        "SELECT n_nationkey, x.s_suppkey, x.s_acctbal FROM {nation} AS n, LATERAL (SELECT s_suppkey, s_acctbal FROM {supplier} AS s WHERE s.s_nationkey = n.n_nationkey ORDER BY s_acctbal DESC, s_suppkey LIMIT 2) AS x",
        nation=t.nation, supplier=t.supplier,
    )


cents = lambda c: F.sum(F.round(C(c) * 100).cast("long")).alias("cents")
CENTS = "cast(sum(cast(round({} * 100) as bigint)) as bigint) AS cents"
o_by_customer = lambda: W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
O_BY_CUSTOMER = "(PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"
by_type = lambda: W.partitionBy("p_type").orderBy(C("p_retailprice").desc(), "p_partkey")
BY_TYPE = "(PARTITION BY p_type ORDER BY p_retailprice DESC, p_partkey)"
ranks = lambda: W.partitionBy("p_type").orderBy("p_size")
RANKS = "(PARTITION BY p_type ORDER BY p_size)"

over(
    op_project=(lambda t: t.part.select("p_partkey", F.upper("p_brand").alias("brand"), (C("p_size") * 2).alias("twice"), C("p_size").cast("string").alias("size_text"), F.col("p_brand").try_cast("int").alias("no_number")),
                "SELECT p_partkey, upper(p_brand) AS brand, p_size * 2 AS twice, cast(p_size AS varchar) AS size_text, try_cast(p_brand AS int) AS no_number FROM part"),
    op_filter=(lambda t: t.lineitem.where("l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND NOT l_discount > 0.05").groupBy("l_returnflag").agg(count()),
               "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND NOT l_discount > 0.05 GROUP BY 1"),
    op_filter_text=(lambda t: t.part.where(C("p_name").like("%ring") | C("p_name").ilike("RED %") | C("p_name").rlike("^cold g")).select("p_partkey", "p_name"),
                    "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%ring' OR p_name ILIKE 'RED %' OR regexp_matches(p_name, '^cold g')"),
    op_nulls=(lambda t: t.documents.select("doc_id", F.nullif("lang", L("en")).alias("other"), F.coalesce(F.nullif("lang", L("en")), L("none")).alias("filled"), F.nullif("lang", L("en")).eqNullSafe(L(None)).alias("is_en")),
              "SELECT doc_id, nullif(lang, 'en') AS other, coalesce(nullif(lang, 'en'), 'none') AS filled, nullif(lang, 'en') IS NULL AS is_en FROM documents"),
    op_case=(lambda t: t.part.groupBy(F.when(C("p_size") < 10, "small").when(C("p_size") < 30, "middle").otherwise("large").alias("class")).agg(count()),
             "SELECT CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'middle' ELSE 'large' END AS class, count(*) AS n FROM part GROUP BY 1"),
    op_array_predicates=(lambda t: t.part.select("p_partkey", F.split("p_name", " ").alias("w")).select("p_partkey", F.exists("w", lambda x: F.length(x) > 5).alias("some"), F.forall("w", lambda x: F.length(x) > 3).alias("every"), F.array_contains("w", "ring").alias("ring")),
                         "SELECT p_partkey, len(list_filter(w, lambda x: length(x) > 5)) > 0 AS some, len(list_filter(w, lambda x: length(x) <= 3)) = 0 AS every, list_contains(w, 'ring') AS ring FROM (SELECT p_partkey, string_split(p_name, ' ') AS w FROM part)"),
    op_distinct=(lambda t: t.lineitem.select("l_partkey", "l_suppkey").distinct(), "SELECT DISTINCT l_partkey, l_suppkey FROM lineitem"),
    op_hash_sample=(lambda t: t.orders.where(F.substring(F.md5(C("o_orderkey").cast("string")), 1, 2) < "05").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE substr(md5(cast(o_orderkey AS varchar)), 1, 2) < '05'"),
    op_explode=(lambda t: t.part.select(F.explode(F.split("p_name", " ")).alias("word")).groupBy("word").agg(count()), "SELECT word, count(*) AS n FROM (SELECT unnest(string_split(p_name, ' ')) AS word FROM part) GROUP BY 1"),
    op_posexplode=(lambda t: t.part.select("p_partkey", F.posexplode(F.split("p_name", " ")).alias("pos", "word")), "SELECT p_partkey, cast(unnest(range(len(w))) AS int) AS pos, unnest(w) AS word FROM (SELECT p_partkey, string_split(p_name, ' ') AS w FROM part)"),
    op_join_sort_merge=(lambda t: t.lineitem.hint("merge").join(t.orders.hint("merge"), C("l_orderkey") == C("o_orderkey")).groupBy("o_orderstatus").agg(count()), "SELECT o_orderstatus, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"),
    op_join_shuffle_hash=(lambda t: t.lineitem.join(t.part.hint("shuffle_hash"), C("l_partkey") == C("p_partkey")).groupBy("p_type").agg(count()), "SELECT p_type, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1"),
    op_join_broadcast=(lambda t: t.supplier.join(F.broadcast(t.nation), C("s_nationkey") == C("n_nationkey")).groupBy("n_name").agg(count()), "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY 1"),
    op_join_theta=(lambda t: t.part.join(F.broadcast(t.region.select((C("r_regionkey") * 10).alias("g"))), C("p_size") <= C("g")).groupBy("g").agg(count()), "SELECT g, count(*) AS n FROM part JOIN (SELECT r_regionkey * 10 AS g FROM region) AS r ON p_size <= g GROUP BY 1"),
    op_join_cross=(lambda t: t.nation.crossJoin(F.broadcast(t.region)).select("n_nationkey", "r_regionkey"), "SELECT n_nationkey, r_regionkey FROM nation CROSS JOIN region"),
    op_join_range=(ranged, "SELECT a.p_partkey AS a, count(*) AS n FROM part AS a JOIN part AS b ON a.p_type = b.p_type AND a.p_partkey < b.p_partkey AND abs(a.p_retailprice - b.p_retailprice) <= 1 GROUP BY 1"),
    op_join_asof=(asof, "SELECT event_id, user_id, last_v FROM (SELECT *, last_value(v IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, side, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_v FROM (SELECT user_id, ts, event_id, 1 AS side, cast(NULL AS double) AS v FROM events WHERE event_type = 'purchase' UNION ALL SELECT user_id, ts, event_id, 0, value FROM events WHERE event_type = 'error')) WHERE side = 1"),
    op_join_interval=(lambda t: t.events.where("event_type = 'view'").select("user_id", C("ts").alias("a")).join(t.events.where("event_type = 'purchase'").select("user_id", C("ts").alias("b")), "user_id").where("b >= a AND b <= a + INTERVAL 1 HOUR").groupBy("user_id").agg(count()),
                      "SELECT user_id, count(*) AS n FROM (SELECT user_id, ts AS a FROM events WHERE event_type = 'view') JOIN (SELECT user_id, ts AS b FROM events WHERE event_type = 'purchase') USING (user_id) WHERE b >= a AND b <= a + INTERVAL 1 HOUR GROUP BY 1"),
    op_join_semi=(lambda t: t.customer.join(t.orders, C("c_custkey") == C("o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)"),
    op_join_anti=(lambda t: t.customer.join(t.orders.where("o_orderstatus = 'F'"), C("c_custkey") == C("o_custkey"), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')"),
    op_join_left=(lambda t: t.customer.join(t.orders.where("o_totalprice > 200000"), C("c_custkey") == C("o_custkey"), "left").groupBy("c_mktsegment").agg(count(), F.count("o_orderkey").alias("m")), "SELECT c_mktsegment, count(*) AS n, count(o_orderkey) AS m FROM customer LEFT JOIN (SELECT * FROM orders WHERE o_totalprice > 200000) ON c_custkey = o_custkey GROUP BY 1"),
    op_join_right=(lambda t: t.orders.where("o_totalprice > 200000").join(t.customer, C("c_custkey") == C("o_custkey"), "right").groupBy("c_mktsegment").agg(count(), F.count("o_orderkey").alias("m")), "SELECT c_mktsegment, count(*) AS n, count(o_orderkey) AS m FROM (SELECT * FROM orders WHERE o_totalprice > 200000) RIGHT JOIN customer ON c_custkey = o_custkey GROUP BY 1"),
    op_join_full=(lambda t: t.labels.select("doc_id", "quality").join(t.documents.where("lang = 'en'").select("doc_id", "lang"), "doc_id", "full"), "SELECT doc_id, quality, lang FROM (SELECT doc_id, quality FROM labels) FULL JOIN (SELECT doc_id, lang FROM documents WHERE lang = 'en') USING (doc_id)"),
    op_join_self=(lambda t: t.part.select(C("p_partkey").alias("a"), "p_name", "p_brand").join(t.part.select(C("p_partkey").alias("b"), "p_name", "p_brand"), ["p_name", "p_brand"]).where("a < b").select("a", "b"), "SELECT x.p_partkey AS a, y.p_partkey AS b FROM part AS x JOIN part AS y USING (p_name, p_brand) WHERE x.p_partkey < y.p_partkey"),
    op_join_star=(lambda t: t.lineitem.join(t.part, C("l_partkey") == C("p_partkey")).join(t.supplier, C("l_suppkey") == C("s_suppkey")).join(t.nation, C("s_nationkey") == C("n_nationkey")).join(t.region, C("n_regionkey") == C("r_regionkey")).groupBy("r_name", "p_type").agg(count(), cents("l_extendedprice")),
                  f"SELECT r_name, p_type, count(*) AS n, {CENTS.format('l_extendedprice')} FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2"),
    op_join_jaccard=(similar_documents, "WITH d AS (SELECT doc_id, list_distinct(string_split(lower(text), ' ')) AS s FROM documents WHERE text IS NOT NULL), k AS (SELECT doc_id, len(s) AS n, unnest(s) AS w FROM d), c AS (SELECT a.doc_id AS a, b.doc_id AS b, a.n AS na, b.n AS nb, count(*) AS common FROM k AS a JOIN k AS b ON a.w = b.w AND a.doc_id < b.doc_id GROUP BY ALL) SELECT a, b, common FROM c WHERE 10 * common >= 8 * (na + nb - common)"),
    op_join_nullsafe=(lambda t: t.documents.select("doc_id", F.nullif("lang", L("en")).alias("x")).join(F.broadcast(t.documents.select(F.nullif("lang", L("en")).alias("y")).distinct()), C("x").eqNullSafe(C("y"))).groupBy("y").agg(count()), "SELECT nullif(lang, 'en') AS y, count(*) AS n FROM documents GROUP BY 1"),
    op_join_lateral=(lateral, "SELECT n_nationkey, s_suppkey, s_acctbal FROM (SELECT s_nationkey AS n_nationkey, s_suppkey, s_acctbal, row_number() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey) AS r FROM supplier) WHERE r <= 2"),
    op_agg_hash=(lambda t: t.lineitem.groupBy("l_returnflag", "l_linestatus").agg(count(), cents("l_extendedprice"), F.round(F.avg("l_quantity"), 4).alias("avg_q"), F.min("l_discount").alias("lo"), F.max("l_discount").alias("hi")),
                 f"SELECT l_returnflag, l_linestatus, count(*) AS n, {CENTS.format('l_extendedprice')}, round(avg(l_quantity), 4) AS avg_q, min(l_discount) AS lo, max(l_discount) AS hi FROM lineitem GROUP BY 1, 2"),
    op_agg_sort=(lambda t: t.part.groupBy("p_type").agg(F.max("p_name").alias("last_name"), F.min("p_brand").alias("first_brand")), "SELECT p_type, max(p_name) AS last_name, min(p_brand) AS first_brand FROM part GROUP BY 1"),
    op_agg_distinct=(lambda t: t.part.groupBy("p_type").agg(F.count_distinct("p_brand").alias("brands"), F.count_distinct("p_size").alias("sizes")), "SELECT p_type, count(DISTINCT p_brand) AS brands, count(DISTINCT p_size) AS sizes FROM part GROUP BY 1"),
    op_agg_approx_distinct=(lambda t: t.lineitem.agg(F.approx_count_distinct("l_partkey", 0.02).alias("n_parts")), None),
    op_agg_filter=(lambda t: t.orders.groupBy("o_orderpriority").agg(F.count_if(C("o_orderstatus") == "F").alias("n_f"), F.count_if(C("o_totalprice") > 100000).alias("n_big")), "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS n_f, count(*) FILTER (o_totalprice > 100000) AS n_big FROM orders GROUP BY 1"),
    op_agg_argmax=(lambda t: t.part.groupBy("p_brand").agg(F.max_by("p_partkey", F.struct("p_retailprice", "p_partkey")).alias("best")), "SELECT p_brand, p_partkey AS best FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey DESC) = 1"),
    op_agg_percentile=(lambda t: t.part.groupBy("p_type").agg(F.median("p_size").alias("med"), F.round(F.percentile("p_retailprice", 0.9), 4).alias("p90")), "SELECT p_type, median(p_size) AS med, round(quantile_cont(p_retailprice, 0.9), 4) AS p90 FROM part GROUP BY 1"),
    op_agg_grouping_sets=(lambda t: t._spark.sql("SELECT p_type, p_brand, count(*) AS n FROM {part} GROUP BY GROUPING SETS ((), (p_type), (p_brand))", part=t.part), "SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY GROUPING SETS ((), (p_type), (p_brand))"),
    op_agg_rollup=(lambda t: t.part.rollup("p_type", "p_brand").agg(count()), "SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY ROLLUP (p_type, p_brand)"),
    op_agg_cube=(lambda t: t.orders.cube("o_orderstatus", "o_orderpriority").agg(count()), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)"),
    op_agg_pivot=(lambda t: t.orders.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(L(1))).na.fill(0), "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY 1"),
    op_agg_unpivot=(lambda t: t.lineitem.groupBy("l_returnflag").agg(F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi")).unpivot("l_returnflag", ["lo", "hi"], "what", "v"), "SELECT l_returnflag, 'lo' AS what, min(l_quantity) AS v FROM lineitem GROUP BY 1 UNION ALL SELECT l_returnflag, 'hi', max(l_quantity) FROM lineitem GROUP BY 1"),
    op_agg_collect=(lambda t: t.part.groupBy("p_type").agg(F.concat_ws(",", F.sort_array(F.collect_set("p_brand"))).alias("brands")), "SELECT p_type, string_agg(DISTINCT p_brand, ',' ORDER BY p_brand) AS brands FROM part GROUP BY 1"),
    op_agg_having=(lambda t: t.orders.groupBy("o_custkey").agg(count()).where("n > 15"), "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 15"),
    op_agg_histogram=(lambda t: t.orders.groupBy(F.floor(C("o_totalprice") / 10000).alias("bin")).agg(count()), "SELECT cast(floor(o_totalprice / 10000) AS bigint) AS bin, count(*) AS n FROM orders GROUP BY 1"),
    op_agg_stats=(lambda t: t.lineitem.groupBy("l_returnflag").agg(F.round(F.stddev("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r")), "SELECT l_returnflag, round(stddev(l_quantity), 6) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS r FROM lineitem GROUP BY 1"),
    op_window_row_number=(lambda t: t.part.select("p_type", "p_partkey", F.row_number().over(by_type()).alias("r")).where("r <= 3"), f"SELECT * FROM (SELECT p_type, p_partkey, row_number() OVER {BY_TYPE} AS r FROM part) WHERE r <= 3"),
    op_window_rank=(lambda t: t.part.select("p_partkey", F.rank().over(ranks()).alias("r")), f"SELECT p_partkey, rank() OVER {RANKS} AS r FROM part"),
    op_window_dense_rank=(lambda t: t.part.select("p_partkey", F.dense_rank().over(ranks()).alias("r")), f"SELECT p_partkey, dense_rank() OVER {RANKS} AS r FROM part"),
    op_window_percent_rank=(lambda t: t.part.select("p_partkey", F.round(F.percent_rank().over(ranks()), 6).alias("r")), f"SELECT p_partkey, round(percent_rank() OVER {RANKS}, 6) AS r FROM part"),
    op_window_cume_dist=(lambda t: t.part.select("p_partkey", F.round(F.cume_dist().over(ranks()), 6).alias("r")), f"SELECT p_partkey, round(cume_dist() OVER {RANKS}, 6) AS r FROM part"),
    op_window_ntile=(lambda t: t.part.select("p_partkey", F.ntile(4).over(by_type()).alias("q")), f"SELECT p_partkey, ntile(4) OVER {BY_TYPE} AS q FROM part"),
    op_window_lag_lead=(lambda t: t.orders.select("o_orderkey", F.lag("o_orderkey").over(o_by_customer()).alias("before"), F.lead("o_orderkey").over(o_by_customer()).alias("after")), f"SELECT o_orderkey, lag(o_orderkey) OVER {O_BY_CUSTOMER} AS before, lead(o_orderkey) OVER {O_BY_CUSTOMER} AS after FROM orders"),
    op_window_first_last=(lambda t: t.orders.select("o_orderkey", F.first("o_orderkey").over(o_by_customer()).alias("a"), F.last("o_orderkey").over(o_by_customer().rowsBetween(0, W.unboundedFollowing)).alias("z")), f"SELECT o_orderkey, first_value(o_orderkey) OVER {O_BY_CUSTOMER} AS a, last_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS z FROM orders"),
    op_window_nth=(lambda t: t.orders.select("o_orderkey", F.nth_value("o_orderkey", 2).over(o_by_customer().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("second")), "SELECT o_orderkey, nth_value(o_orderkey, 2) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM orders"),
    op_window_running=(lambda t: t.orders.select("o_orderkey", F.sum(F.round(C("o_totalprice") * 100).cast("long")).over(o_by_customer().rowsBetween(W.unboundedPreceding, 0)).alias("cents")), "SELECT o_orderkey, cast(sum(cast(round(o_totalprice * 100) AS bigint)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS bigint) AS cents FROM orders"),
    op_window_moving=(lambda t: t.orders.select("o_orderkey", F.max("o_totalprice").over(o_by_customer().rowsBetween(-2, 2)).alias("top")), "SELECT o_orderkey, max(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS top FROM orders"),
    op_window_range=(lambda t: t.events.select("event_id", F.count(L(1)).over(W.partitionBy("user_id").orderBy(F.unix_seconds(F.col("ts").cast("timestamp"))).rangeBetween(-3600, 0)).alias("n")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY cast(floor(epoch(ts)) AS bigint) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events"),
    op_window_share=(lambda t: t.part.groupBy("p_type", "p_brand").agg(count()).withColumn("share", F.round(C("n") / F.sum("n").over(W.partitionBy("p_type")), 6)), "SELECT p_type, p_brand, count(*) AS n, round(count(*) / sum(count(*)) OVER (PARTITION BY p_type), 6) AS share FROM part GROUP BY 1, 2"),
    op_sort=(lambda t: t.part.orderBy("p_type", C("p_partkey").desc()).select("p_type", "p_partkey"), "SELECT p_type, p_partkey FROM part ORDER BY p_type, p_partkey DESC"),
    op_sort_nulls=(lambda t: t.documents.select("doc_id", F.nullif("lang", L("en")).alias("x")).orderBy(C("x").asc_nulls_last(), "doc_id"), "SELECT doc_id, nullif(lang, 'en') AS x FROM documents ORDER BY x NULLS LAST, doc_id"),
    op_topk=(lambda t: t.orders.orderBy(C("o_totalprice").desc(), "o_orderkey").limit(10).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10"),
    op_topk_per_group=(lambda t: t.orders.withColumn("r", F.row_number().over(W.partitionBy("o_orderpriority").orderBy(C("o_totalprice").desc(), "o_orderkey"))).where("r <= 5").select("o_orderpriority", "o_orderkey", "r"), "SELECT o_orderpriority, o_orderkey, r FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 5"),
    op_offset=(lambda t: t.part.orderBy("p_partkey").offset(100).limit(50).select("p_partkey"), "SELECT p_partkey FROM part ORDER BY p_partkey LIMIT 50 OFFSET 100"),
    op_sort_within=(lambda t: t.part.repartition(4, "p_type").sortWithinPartitions("p_type", "p_partkey").select("p_type", "p_partkey"), None),
    op_set_union_all=(lambda t: t.labels.select("doc_id").unionAll(t.documents.select("doc_id")), "SELECT doc_id FROM labels UNION ALL SELECT doc_id FROM documents"),
    op_set_union=(lambda t: t.labels.select("doc_id").union(t.documents.select("doc_id")).distinct(), "SELECT doc_id FROM labels UNION SELECT doc_id FROM documents"),
    op_set_union_by_name=(lambda t: t.labels.select("doc_id", "quality").unionByName(t.documents.select("lang", "doc_id"), allowMissingColumns=True), "SELECT doc_id, quality, cast(NULL AS varchar) AS lang FROM labels UNION ALL SELECT doc_id, NULL, lang FROM documents"),
    op_set_intersect=(lambda t: t.labels.where("quality = 1").select("doc_id").intersect(t.documents.where("lang = 'en'").select("doc_id")), "SELECT doc_id FROM labels WHERE quality = 1 INTERSECT SELECT doc_id FROM documents WHERE lang = 'en'"),
    op_set_intersect_all=(lambda t: t.lineitem.select("l_suppkey").intersectAll(t.lineitem.where("l_returnflag = 'A'").select("l_suppkey")), "SELECT l_suppkey FROM lineitem INTERSECT ALL SELECT l_suppkey FROM lineitem WHERE l_returnflag = 'A'"),
    op_set_except=(lambda t: t.documents.select("doc_id").subtract(t.labels.select("doc_id")), "SELECT doc_id FROM documents EXCEPT SELECT doc_id FROM labels"),
    op_set_except_all=(lambda t: t.lineitem.select("l_suppkey").exceptAll(t.lineitem.where("l_returnflag = 'A'").select("l_suppkey")), "SELECT l_suppkey FROM lineitem EXCEPT ALL SELECT l_suppkey FROM lineitem WHERE l_returnflag = 'A'"),
)
