"""Offers, search corpus and worked examples derived from the star schema by integer and string rules.

Every listing, a part sold by a supplier, is an offer or a page of the search corpus: of each part's listings in
their fixed order, four are offers, the next four pages, and so on.
The rules are SQL that any engine reads alike, so that the same corpus can be had outside Spark.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

# Invented makers, none closer to another than four edits.
MAKERS = (
    "Velkor", "Tansumi", "Brixano", "Quandel", "Orbixa", "Fennwick", "Zulteq", "Marovia", "Plexidon", "Halvero", "Yuntari", "Craydex", "Dromeda",
    "Novaqil", "Wexbury", "Jorvanti", "Sibelux", "Kestrano", "Umbrial", "Gravotec", "Lindoria", "Pozzimar", "Ethwell", "Rusknaap", "Chavoret",
)
ACCESSORIES = ("bolt", "gear", "ring", "rod")


def _int(e: str) -> str:
    return f"cast({e} as bigint)"


def _div(a: str, b: int) -> str:
    return _int(f"floor(({a}) / {b})")


def _text(e: str) -> str:
    return f"cast({e} as string)"


def _letter(e: str) -> str:
    return f"substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ', cast(({e}) % 26 as int) + 1, 1)"


def _makers() -> str:
    return "(VALUES " + ", ".join(f"({i + 1}, '{m}')" for i, m in enumerate(MAKERS)) + ")"


def _code(n: str, b: str) -> str:
    """A maker's code number b; the maker decides its shape."""
    two = f"lpad({_text(f'{_div(b, 676)} % 100')}, 2, '0')"
    return (
        f"case {n} % 3 when 0 then {_letter(n)} || {_letter(f'7 * {n}')} || '-' || {_letter(b)} || {_letter(_div(b, 26))} || {two} "
        f"when 1 then {_letter(n)} || {_letter(f'5 * {n}')} || ' ' || {_letter(b)} || {_text(f'100 + {b}')} "
        f"else {_letter(n)} || 'MX' || {_text(f'1000 + {b}')} || {_letter(b)} end"
    )


TURNS = """SELECT l_partkey, l_suppkey, row_number() OVER (PARTITION BY l_partkey ORDER BY (l_suppkey * 7919 + l_partkey * 31) % 1009, l_suppkey) AS turn
  FROM (SELECT DISTINCT l_partkey, l_suppkey FROM {lineitem}) AS d"""


def _parts(part: str) -> str:
    """Small tables that listings are joined with: makers, bundles with every code named for them, and main bundles by position.

    A bundle is a cell of brand, type, noun and tens of size, so their number is bounded whatever the table's size.
    """
    listed = " || ', ' || ".join(f"({_code('dn', f'(db + {k})')})" for k in range(1, 6))
    return f"""
makers AS (SELECT {_int("n")} AS n, maker FROM {_makers()} AS named(n, maker)),
cells AS (
  SELECT p_partkey, {_int("substr(p_brand, 7)")} AS n, split_part(p_name, ' ', 1) AS adjective, split_part(p_name, ' ', 2) AS noun,
    p_type, p_size, p_retailprice, {_div("p_size", 10)} AS tens FROM {part}),
grid AS (SELECT n, p_type, noun, tens, min(p_partkey) AS bundle, {_int("n % 25 + 1")} AS dn, min(p_partkey) + 40000 AS db FROM cells GROUP BY n, p_type, noun, tens),
bundles AS (
  SELECT g.*, x.maker, {_code("g.n", "bundle")} AS code0, y.maker AS dmaker, {_code("dn", "db")} AS dcode, {listed} AS dlist
  FROM grid AS g JOIN makers AS x ON x.n = g.n JOIN makers AS y ON y.n = dn),
mains AS (
  SELECT maker AS tmaker, code0 AS tcode, row_number() OVER (ORDER BY bundle) - 1 AS position, count(*) OVER () AS total
  FROM bundles WHERE noun NOT IN {ACCESSORIES}),
parts AS (
  SELECT p_partkey, b.n, adjective, b.noun, b.p_type, p_size, p_retailprice, bundle, maker, code0, dmaker, dcode, dlist, b.noun IN {ACCESSORIES} AS accessory
  FROM cells AS c JOIN bundles AS b ON c.n = b.n AND c.p_type = b.p_type AND c.noun = b.noun AND c.tens = b.tens),
listings AS (
  {TURNS})"""


def _check_digit(body: str) -> str:
    """The usual check digit of eleven digits."""
    at = [f"cast(substr({body}, {i}, 1) as bigint)" for i in range(1, 12)]
    odd, even = " + ".join(at[0::2]), " + ".join(at[1::2])
    return _text(f"(10 - (3 * ({odd}) + {even}) % 10) % 10")


def offers_sql() -> str:
    """SQL over {part}, {lineitem}, {supplier}, {nation}: the offers, from every other four of a part's listings."""
    main_feature = f"{_text('p_size')} || 'mm ' || {_text('10 * p_size')} || 'g'"
    side_feature = f"{_text('p_size % 9 + 3')} || '.2V ' || {_text('20 * p_size')} || 'mAh'"
    return f"""
WITH {_parts("{part}")},
chosen AS (
  SELECT p.*, l_suppkey, (l_partkey * 31 + l_suppkey * 17) % 20 AS v, (l_partkey * 7 + l_suppkey) % (SELECT max(total) FROM mains) AS target, n_name AS market, n_regionkey AS region
  FROM listings JOIN parts AS p ON p_partkey = l_partkey JOIN {{supplier}} AS s ON s_suppkey = l_suppkey JOIN {{nation}} AS w ON n_nationkey = s_nationkey
  WHERE (turn - 1) % 8 < 4),
coded AS (
  SELECT c.*, CASE v WHEN 4 THEN replace(replace(code0, '-', ''), ' ', '') WHEN 12 THEN substr(code0, 1, length(code0) - 1) || 'Q' ELSE code0 END AS code,
    CASE WHEN v % 2 = 0 THEN tmaker || ' ' || tcode WHEN v = 7 THEN dmaker || ' ' || dcode || ', ' || dlist ELSE dmaker || ' ' || dcode END AS fits,
    lpad({_text("10 * (CASE WHEN p_partkey % 23 = 0 AND p_partkey > 0 THEN p_partkey - 1 ELSE p_partkey END) + (CASE WHEN p_partkey % 5 = 0 THEN region ELSE 0 END)")}, 11, '0') AS body
  FROM chosen AS c JOIN mains ON position = target)
SELECT p_partkey * 100000 + l_suppkey AS offer_id, l_suppkey AS merchant_id,
  CASE WHEN v <> 11 THEN maker || ' ' ELSE '' END
    || CASE WHEN v IN (1, 5) OR (accessory AND v IN (13, 14)) THEN '' ELSE code || ' ' END
    || CASE v WHEN 6 THEN noun || ' ' || adjective WHEN 8 THEN noun ELSE adjective || ' ' || noun END || ' '
    || CASE WHEN accessory THEN {side_feature} || ' for ' || fits ELSE {main_feature} END AS title,
  CASE WHEN v = 9 THEN NULL ELSE maker || ' ' || lower(p_type) || ' ' || adjective || ' ' || noun || CASE WHEN v = 5 THEN ' ' || code ELSE '' END || ' shipped from ' || market END AS description,
  CASE WHEN v IN (0, 11) THEN NULL WHEN v = 2 THEN substr(maker, 1, 2) || substr(maker, 4) WHEN v = 3 THEN upper(maker) || ' Inc.' ELSE maker END AS manufacturer_raw,
  noun AS category, p_type || ' ' || noun AS subcategory, accessory,
  CASE WHEN v = 10 THEN NULL ELSE floor(p_retailprice * (190 + v) / 2.0 + 0.5) / 100 END AS price,
  body || {_check_digit("body")} AS upc,
  p_partkey AS product_id, bundle AS bundle_id,
  CASE WHEN v = 1 OR (accessory AND v IN (13, 14)) THEN NULL ELSE code END AS true_code, maker AS true_maker, v
FROM coded"""


def pages_sql() -> str:
    """SQL over the same tables: the search corpus, from listings that are no offers, and pages of discontinued codes."""
    return f"""
WITH {_parts("{part}")},
spare AS (
  SELECT p.*, l_suppkey, (l_partkey * 13 + l_suppkey * 7) % 10 AS w, (l_partkey * 7 + l_suppkey) % (SELECT max(total) FROM mains) AS target, n_name AS market
  FROM listings JOIN parts AS p ON p_partkey = l_partkey JOIN {{supplier}} AS s ON s_suppkey = l_suppkey JOIN {{nation}} AS c ON n_nationkey = s_nationkey
  WHERE (turn - 1) % 8 >= 4),
gone AS (SELECT DISTINCT db, dmaker, dcode FROM bundles WHERE noun IN {ACCESSORIES})
SELECT p_partkey * 100000 + l_suppkey AS page_id,
  CASE WHEN w = 0 THEN '' ELSE maker || ' ' END || CASE WHEN w = 1 THEN '' ELSE code0 || ' ' END || adjective || ' ' || noun || ' ' || market
    || CASE WHEN accessory THEN ' for ' || tmaker || ' ' || tcode ELSE '' END AS text
FROM spare JOIN mains ON position = target
UNION ALL
SELECT -(db * 4 + k) AS page_id, dmaker || ' ' || dcode || CASE k WHEN 1 THEN ' manual' ELSE ' spare parts' END AS text
FROM gone CROSS JOIN (SELECT 1 AS k UNION ALL SELECT 2 AS k) AS twice"""


def tables(spark: SparkSession, sf_dir: str, *names: str) -> dict[str, DataFrame]:
    return {n: spark.read.parquet(f"{sf_dir}/{n}.parquet") for n in names}


def listings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(l_partkey, l_suppkey, turn): the listings of each part in their order. Lines are dealt by part, once for both the listings and their order."""
    lines = tables(spark, sf_dir, "lineitem")["lineitem"].select("l_partkey", "l_suppkey").repartition("l_partkey")
    return spark.sql(TURNS, lineitem=lines)


def _derived(spark: SparkSession, sf_dir: str, sql: str, turns: DataFrame | None) -> DataFrame:
    turns = listings(spark, sf_dir) if turns is None else turns
    return spark.sql(sql.replace(TURNS, "SELECT * FROM {turns}"), turns=turns, **tables(spark, sf_dir, "part", "supplier", "nation"))


def derive_offers(spark: SparkSession, sf_dir: str, turns: DataFrame | None = None) -> DataFrame:
    """The offers; ``turns`` are listings written before."""
    return _derived(spark, sf_dir, offers_sql(), turns)


def derive_web_pages(spark: SparkSession, sf_dir: str, turns: DataFrame | None = None) -> DataFrame:
    return _derived(spark, sf_dir, pages_sql(), turns)


def plain(sql: str) -> str:
    """The SQL over tables of the same names."""
    return sql.replace("{part}", "part").replace("{lineitem}", "lineitem").replace("{supplier}", "supplier").replace("{nation}", "nation")
