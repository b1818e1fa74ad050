"""Product-code extraction: features out, tokens that their maker owns, candidates, patterns, verification."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from offerloom.functions.text import DEFAULT_RULES, code_key, drop_stopwords, shape_of, strip_features, tokenize

from .matching import settle

#: A whole candidate in the code alphabet with a letter and a digit.
CODE_ALPHABET = r"^[A-Z0-9][A-Z0-9 ./-]*$"
BARE_FEATURE = "^(?:" + "|".join(r.regex for r in DEFAULT_RULES) + ")$"


def offer_tokens(offers: DataFrame, fields=("title",), strip: bool = True, rules=DEFAULT_RULES, for_target: bool = False) -> DataFrame:
    """Offers with ``tokens``, the kept tokens of their fields in order."""
    parts = []
    for f in fields:
        text = F.coalesce(F.col(f), F.lit(""))
        if for_target:
            text = F.regexp_replace(text, r"(?i)\b(?:for|compatible with)\b.*$", "")
        parts.append(drop_stopwords(tokenize(strip_features(text, rules) if strip else text)))
    return offers.withColumn("tokens", F.concat(*parts))


def token_ownership(offers: DataFrame, fields=("title", "description"), manufacturer: str = "manufacturer", strip: bool = True, weight: str | None = None) -> DataFrame:
    """(token, manufacturer, n_tm, n_t, ratio), counted in offers; one shuffle by (token, maker) after map-side counts, one by token.

    With ``weight``, each row stands for so many offers.
    """
    n = (F.col(weight) if weight else F.lit(1)).alias("n")
    each = offer_tokens(offers.where(F.col(manufacturer).isNotNull()), fields, strip).select(F.col(manufacturer).alias("manufacturer"), n, F.explode(F.array_distinct("tokens")).alias("token"))
    own = each.groupBy("token", "manufacturer").agg(F.sum("n").alias("n_tm"))
    return own.withColumn("n_t", F.sum("n_tm").over(Window.partitionBy("token"))).withColumn("ratio", F.col("n_tm") / F.col("n_t"))


def owned(stats: DataFrame, ratio: float = 0.5, inclusive: bool = True) -> DataFrame:
    """(token, manufacturer) pairs above the ratio."""
    mark = F.col("n_tm") * 1000 - F.col("n_t") * round(ratio * 1000)
    return stats.where(mark >= 0 if inclusive else mark > 0).select("token", "manufacturer")


def owner_map(stats: DataFrame, ratio: float = 0.5) -> DataFrame:
    """(token, owners)."""
    return owned(stats, ratio).groupBy("token").agg(F.sort_array(F.collect_set("manufacturer")).alias("owners"))


def keep_owned_tokens(offers: DataFrame, stats: DataFrame, ratio: float = 0.5, inclusive: bool = True, null_manufacturer: str = "skip", manufacturer: str = "manufacturer") -> DataFrame:
    """``tokens`` without those that the offer's maker does not own.

    Each offer needs its own few rows only: tokens meet the pairs by an equi-join and are put together again by offer.
    """
    if null_manufacturer not in ("skip", "drop"):
        raise ValueError("null_manufacturer: skip or drop")
    again = owned_tokens(offers, stats, ratio, inclusive, manufacturer).select("offer_id", F.col("tokens").alias("_kept"))
    out = offers.join(again, "offer_id", "left")
    tokens = F.when(F.col(manufacturer).isNull(), F.col("tokens")).otherwise(F.coalesce(F.col("_kept"), F.array().cast("array<string>")))
    out = out.withColumn("tokens", tokens).drop("_kept")
    return out if null_manufacturer == "skip" else out.where(F.col(manufacturer).isNotNull())


def owned_tokens(offers: DataFrame, stats: DataFrame, ratio: float = 0.5, inclusive: bool = True, manufacturer: str = "manufacturer") -> DataFrame:
    """(offer_id, manufacturer, tokens) of the offers that keep a token; nothing else of an offer is shuffled."""
    each = offers.where(F.col(manufacturer).isNotNull()).select("offer_id", F.col(manufacturer).alias("manufacturer"), F.posexplode("tokens").alias("pos", "token"))
    kept = each.join(copied(owned(stats, ratio, inclusive), "owned"), ["token", "manufacturer"], "left_semi")
    return kept.groupBy("offer_id", "manufacturer").agg(F.sort_array(F.collect_list(F.struct("pos", "token"))).alias("k")).select("offer_id", "manufacturer", F.col("k.token").alias("tokens"))


def drop_category_frequent(offers: DataFrame, max_share: float = 0.2) -> DataFrame:
    """``tokens`` without those that more than ``max_share`` of a category's offers hold."""
    n = offers.groupBy("category").agg(F.count(F.lit(1)).alias("n"))
    each = offers.select("offer_id", "category", F.posexplode("tokens").alias("pos", "token"))
    df = each.select("offer_id", "category", "token").distinct().groupBy("category", "token").agg(F.count(F.lit(1)).alias("df"))
    often = df.join(n, "category").where(F.col("df") > F.lit(max_share) * F.col("n")).select("category", "token")
    kept = each.join(often, ["category", "token"], "left_anti").groupBy("offer_id").agg(F.sort_array(F.collect_list(F.struct("pos", "token"))).alias("_kept"))
    return offers.join(kept, "offer_id", "left").withColumn("tokens", F.coalesce(F.col("_kept.token"), F.array().cast("array<string>"))).drop("_kept")


def generate_candidates(tokens: Column, max_tokens: int = 3) -> Column:
    """Array of (text, n_tokens, first): runs of 1..max_tokens kept tokens, each text once at its first place."""
    n = F.size(tokens)
    none = F.array().cast("array<struct<text:string,n_tokens:int,first:int>>")

    def runs_of(k: int) -> Column:
        texts = F.transform(F.sequence(F.lit(0), n - k), lambda i: F.array_join(F.slice(tokens, i + 1, k), " "))
        once = lambda t: F.transform(F.array_distinct(t), lambda x: F.struct(x.alias("text"), F.lit(k).alias("n_tokens"), (F.array_position(t, x) - 1).cast("int").alias("first")))
        return F.when(n >= k, F.flatten(F.transform(F.array(texts), once))).otherwise(none)  # the runs are made once, as a lambda's argument

    return F.concat(*(runs_of(k) for k in range(1, max_tokens + 1)))


def candidates(offers: DataFrame, max_tokens: int = 3, manufacturer: str = "manufacturer") -> DataFrame:
    """(offer_id, manufacturer, candidate, n_tokens, first)."""
    each = offers.select("offer_id", F.col(manufacturer).alias("manufacturer"), F.explode(generate_candidates(F.col("tokens"), max_tokens)).alias("c"))
    return each.select("offer_id", "manufacturer", F.col("c.text").alias("candidate"), F.col("c.n_tokens").alias("n_tokens"), F.col("c.first").alias("first"))


def is_mixed(candidate: Column) -> Column:
    """In the code alphabet with a letter and a digit, and no bare feature value such as a voltage."""
    return candidate.rlike(CODE_ALPHABET) & candidate.rlike("[A-Z]") & candidate.rlike("[0-9]") & ~candidate.rlike(BARE_FEATURE)


def filter_candidates(cands: DataFrame, patterns: DataFrame | None = None) -> DataFrame:
    """Candidates of the code alphabet; with ``patterns`` (manufacturer or null, regex), those that match one for their maker."""
    mixed = cands.where(is_mixed(F.col("candidate")))
    if patterns is None:
        return mixed
    # A maker's patterns meet its candidates by an equi-join; the few for all makers are tried on each.
    own = patterns.where("manufacturer IS NOT NULL").select(F.col("manufacturer").alias("_m"), "regex")
    every = patterns.where("manufacturer IS NULL").agg(F.collect_set("regex").alias("_all"))
    marked = mixed.crossJoin(F.broadcast(every)).withColumn("_hit", F.exists("_all", lambda r: F.call_function("rlike", F.col("candidate"), r)))
    fits = (F.col("_m") == marked["manufacturer"]) & F.expr("candidate rlike regex")
    return marked.where("_hit").drop("_all", "_hit").unionByName(marked.where("NOT _hit").join(own, fits, "left_semi").drop("_all", "_hit"))


def shape_frequencies(cands: DataFrame) -> DataFrame:
    """(manufacturer, shape, n, share) of mixed candidates."""
    n = cands.where(is_mixed(F.col("candidate"))).groupBy("manufacturer", shape_of(F.col("candidate")).alias("shape")).agg(F.count(F.lit(1)).alias("n"))
    return n.withColumn("share", F.col("n") / F.sum("n").over(Window.partitionBy("manufacturer")))


def induce_patterns(shapes: DataFrame, min_share: float = 0.1, min_count: int = 5) -> DataFrame:
    """(manufacturer, regex) of frequent shapes."""
    regex = F.regexp_replace(F.regexp_replace("shape", r"([^Aa9 ])", r"\\$1"), "A", "[A-Z]")
    regex = F.regexp_replace(F.regexp_replace(regex, r"a", "[a-z]"), "9", "[0-9]")
    regex = F.replace(regex, F.lit("[[a-z]-z]"), F.lit("[a-z]"))
    return shapes.where((F.col("share") >= min_share) & (F.col("n") >= min_count)).select("manufacturer", F.concat(F.lit("^"), regex, F.lit("$")).alias("regex"))


# Search back-ends: ``search(queries, top_k)`` maps (query) to (query, rank, snippet).


#: Queries, or what is known of them, are copied to every executor up to this many rows; more are joined by shuffles.
COPIED = 300_000


def copied(df: DataFrame, name: str) -> DataFrame:
    """The table, written once, and marked to be copied if it is small."""
    out = settle(df, name)
    return F.broadcast(out) if out.count() <= COPIED else out


def words_of(text: Column) -> Column:
    return tokenize(F.upper(text))


def phrase(text: Column) -> Column:
    """Its words with a blank around each, so that one phrase holds another only at word borders."""
    return F.concat(F.lit(" "), F.array_join(words_of(text), " "), F.lit(" "))


@dataclass
class LocalIndex:
    """A corpus (page_id, text): queries meet pages through the query's rarest token, then are looked up as whole phrases."""

    corpus: DataFrame

    def search(self, queries: DataFrame, top_k: int = 10) -> DataFrame:
        # Words and phrases are made once a page, before pages meet queries.
        pages = self.corpus.select("page_id", "text", words_of(F.col("text")).alias("w")).select("page_id", "text", F.array_distinct("w").alias("own"), F.concat(F.lit(" "), F.array_join("w", " "), F.lit(" ")).alias("words"))
        pages = pages.withColumn("n", F.size("own"))
        post = pages.select("page_id", F.explode("own").alias("token"))
        df = post.groupBy("token").agg(F.count(F.lit(1)).alias("df"))
        asked = settle(queries.select("query").distinct(), "asked")
        each = asked.select("query", F.explode(F.array_distinct(words_of(F.col("query")))).alias("token"))
        rarest = each.join(df, "token").groupBy("query").agg(F.min(F.struct("df", "token")).alias("r")).select("query", phrase(F.col("query")).alias("sought"), F.col("r.token").alias("token"))
        if asked.count() <= COPIED:
            # The queries go to the pages, so that no posting list and no page is shuffled; each task sends its first top_k a query.
            at = pages.select("page_id", "text", "words", "n", F.explode("own").alias("token")).join(F.broadcast(rarest), "token")
        else:
            at = rarest.join(post, "token").join(pages.select("page_id", "text", "words", "n"), "page_id")
        order = Window.partitionBy("query").orderBy("n", "page_id")
        return at.where(F.contains(F.col("words"), F.col("sought"))).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= top_k).select("query", "rank", F.col("text").alias("snippet"))


@dataclass
class ReplayTable:
    """Recorded results (query, rank, snippet)."""

    results: DataFrame

    def search(self, queries: DataFrame, top_k: int = 10) -> DataFrame:
        return self.results.join(queries.select("query").distinct(), "query", "left_semi").where(F.col("rank") <= top_k)


@dataclass
class CallableSearch:
    """A function from a query to its snippets, called once a distinct query on the executors."""

    fetch: Callable[[str], list[str]]

    def search(self, queries: DataFrame, top_k: int = 10) -> DataFrame:
        fetch = self.fetch

        def run(frames):
            import pandas as pd

            for frame in frames:
                rows = [(q, i + 1, s) for q in frame["query"] for i, s in enumerate(fetch(q)[:top_k])]
                yield pd.DataFrame(rows, columns=["query", "rank", "snippet"])

        return queries.select("query").distinct().mapInPandas(run, "query string, rank int, snippet string")


def score_candidates(cands: DataFrame, search, top_k: int = 10) -> DataFrame:
    """Candidates with n_hits and score, the share of hits that name the offer's maker; each distinct query is asked once."""
    hits = settle(search.search(cands.select(F.col("candidate").alias("query")), top_k), "hits")
    names = cands.select("candidate", "manufacturer").where("manufacturer IS NOT NULL").distinct()
    asked = hits.groupBy(F.col("query").alias("candidate")).agg(F.count(F.lit(1)).alias("n_hits"))
    # Pairs that no hit confirms score 0 and need no row.
    per = names.join(hits, F.col("candidate") == F.col("query")).groupBy("candidate", "manufacturer").agg(
        F.avg(F.contains(phrase(F.col("snippet")), phrase(F.col("manufacturer"))).cast("double")).alias("score")
    )
    out = cands.join(copied(asked, "asked"), "candidate", "left").join(copied(per.where("score > 0"), "confirmed"), ["candidate", "manufacturer"], "left")
    n_hits = F.when(F.col("manufacturer").isNotNull(), F.col("n_hits"))
    return out.select(*cands.columns, F.coalesce(n_hits, F.lit(0)).cast("long").alias("n_hits"), F.coalesce("score", F.lit(0.0)).alias("score"))


def best_candidate(scored: DataFrame, threshold: float = 0.1) -> DataFrame:
    """(offer_id, product_code, code_score): the best accepted candidate; ties: more tokens, earlier, smaller text."""
    ok = scored.where((F.col("score") >= threshold) & (F.col("score") > 0))
    order = Window.partitionBy("offer_id").orderBy(F.col("score").desc(), F.col("n_tokens").desc(), "first", "candidate")
    top = ok.withColumn("_r", F.row_number().over(order)).where("_r = 1")
    return top.select("offer_id", F.col("candidate").alias("product_code"), F.col("score").alias("code_score"))


def unverified(cands: DataFrame) -> DataFrame:
    """(offer_id, product_code): the longest, then first candidate."""
    order = Window.partitionBy("offer_id").orderBy(F.col("n_tokens").desc(), "first", "candidate")
    return cands.withColumn("_r", F.row_number().over(order)).where("_r = 1").select("offer_id", F.col("candidate").alias("product_code"))


def candidate_offers(offers: DataFrame, skip=(), ratio: float = 0.5, max_tokens: int = 3, patterns: DataFrame | None = None, fields=("title",), for_target: bool = False, stats: DataFrame | None = None) -> DataFrame:
    """Candidates of all offers after the steps not in ``skip`` (features, ownership, patterns); ``stats`` are ownership counts made before."""
    strip = "features" not in skip
    prepared = offer_tokens(offers, fields, strip, for_target=for_target)
    if "ownership" not in skip:
        # Offers that keep no token have no candidates, so that offers need not be joined again with what they keep.
        kept = owned_tokens(prepared, token_ownership(offers, strip=strip) if stats is None else stats, ratio)
        prepared = kept.unionAll(prepared.where("manufacturer IS NULL").select(*kept.columns))
    cands = candidates(prepared, max_tokens)
    return cands if "patterns" in skip else filter_candidates(cands, patterns)


# A maker's offers with equal texts have the same candidates and the same code, so that these are made once a class.


def class_id(fields=("title",), manufacturer: str = "manufacturer") -> Column:
    """A 64-bit digest, which is trusted, of the maker and the texts that decide an offer's code."""
    return F.xxhash64(*(x for c in (manufacturer, *fields) for x in (F.col(c).isNull(), F.col(c))))


def text_classes(offers: DataFrame, fields=("title",), manufacturer: str = "manufacturer") -> DataFrame:
    """(offer_id, manufacturer, fields): one row for all offers of a maker with equal texts, under the digest of both."""
    return settle(offers.select(manufacturer, *fields).distinct().select(class_id(fields, manufacturer).alias("offer_id"), manufacturer, *fields), "classes")


def classes_of(offers: DataFrame, fields=("title",), skip=(), stats: DataFrame | None = None) -> tuple[DataFrame, DataFrame | None]:
    """(text classes, ownership counts unless skipped or given), both from the distinct texts of makers, so that texts are read for features and tokens once."""
    if stats is not None or "ownership" in skip:
        return text_classes(offers, fields), stats
    every = dict.fromkeys((*fields, "title", "description"))
    texts = settle(offers.groupBy("manufacturer", *every).agg(F.count(F.lit(1)).alias("n")), "texts")
    return text_classes(texts, fields), settle(token_ownership(texts, strip="features" not in skip, weight="n").drop("ratio"), "ownership")


def of_offers(offers: DataFrame, found: DataFrame, fields=("title",), how: str = "left", manufacturer: str = "manufacturer") -> DataFrame:
    """Offers with what was found for their classes; only the digest and the columns asked for later are shuffled."""
    return offers.withColumn("_class", class_id(fields, manufacturer)).join(found.withColumnRenamed("offer_id", "_class"), "_class", how).drop("_class")


def extract_codes(offers: DataFrame, search=None, *, threshold: float = 0.1, ratio: float = 0.5, max_tokens: int = 3, top_k: int = 10, fields=("title",), patterns: DataFrame | None = None, verify: str = "web", skip=(), for_target: bool = False, stats: DataFrame | None = None) -> DataFrame:
    """Offers (offer_id, manufacturer, title, description, ...) with product_code and, if verified, code_score."""
    texts, stats = classes_of(offers, fields, skip, stats)
    cands = candidate_offers(texts, skip, ratio, max_tokens, patterns, fields, for_target, stats)
    found = unverified(cands) if verify == "none" else best_candidate(score_candidates(settle(cands, "candidates"), search, top_k), threshold)
    return of_offers(offers, found, fields)


def sweep_threshold(best: DataFrame, grid) -> DataFrame:
    """Rows of the best candidates (code_score and whatever else) for every threshold of a small grid that they reach.

    Candidates are ordered by score first, so the best of all is the best of those that reach a threshold, or none does.
    """
    return best.withColumn("threshold", F.explode(F.array(*(F.lit(float(g)) for g in grid)))).where((F.col("code_score") >= F.col("threshold")) & (F.col("code_score") > 0))


def verification_cost(cands: DataFrame) -> DataFrame:
    """Distinct queries, candidates and candidates an offer."""
    return cands.agg(F.count_distinct("candidate").alias("n_queries"), F.count(F.lit(1)).alias("n_candidates"), F.count_distinct("offer_id").alias("n_offers"))


def coverage(offers: DataFrame, by) -> DataFrame:
    return offers.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), F.count("product_code").alias("n_code"), (F.count("product_code") / F.count(F.lit(1))).alias("coverage"))


def code_quality(offers: DataFrame, by=()) -> DataFrame:
    """Precision, recall and F of product_code against true_code, by key equality."""
    right = code_key(F.col("product_code")) == code_key(F.col("true_code"))
    n = offers.groupBy(*by).agg(F.count("product_code").alias("n_extracted"), F.count("true_code").alias("n_true"), F.count_if(right).alias("n_correct"))
    return with_prf(n, "n_correct", "n_extracted", "n_true")


def with_prf(df: DataFrame, correct: str, claimed: str, true: str) -> DataFrame:
    p, r = F.col(correct) / F.nullif(F.col(claimed), F.lit(0)), F.col(correct) / F.nullif(F.col(true), F.lit(0))
    df = df.withColumns({"p": p, "r": r})
    return df.withColumn("f", F.when((F.col("p") + F.col("r")) > 0, 2 * F.col("p") * F.col("r") / (F.col("p") + F.col("r"))).when(F.col("p").isNotNull() & F.col("r").isNotNull(), 0.0))
