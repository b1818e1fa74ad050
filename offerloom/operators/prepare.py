"""Manufacturer cleaning and completion, categorization, and the whole preparation of offers."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from offerloom.functions.text import STOP_WORDS, char_ngrams, tokenize, trigram_dice

SUFFIXES = ("INC", "LTD", "GMBH", "CO", "CORP", "LLC")


def name_key(name: Column) -> Column:
    """A maker's name in capitals, without punctuation and company suffixes."""
    key = F.regexp_replace(F.upper(name), r"[^A-Z0-9 ]", "")
    return F.trim(F.regexp_replace(key, r"\b(?:" + "|".join(SUFFIXES) + r")\b", ""))


def clean_manufacturers(offers: DataFrame, dictionary: DataFrame, synonyms: DataFrame | None = None, min_sim: float = 0.6, column: str = "manufacturer_raw") -> DataFrame:
    """Offers with ``manufacturer`` and ``method`` (exact, synonym, similar, own).

    ``dictionary`` has ``name``; ``synonyms`` has ``alias`` and ``name``. Only distinct spellings are compared, and only
    those that neither names nor synonyms explain meet the dictionary by similarity.
    """
    names = offers.where(F.col(column).isNotNull()).select(F.col(column).alias("spelling")).distinct().withColumn("key", name_key(F.col("spelling")))
    # One name a key: names and aliases that differ in case or suffix only must not multiply offers.
    known = dictionary.where("name IS NOT NULL").groupBy(name_key(F.col("name")).alias("key")).agg(F.min("name").alias("name"))
    exact = names.join(known.withColumnRenamed("name", "exact"), "key", "left")
    if synonyms is None:
        synonyms = dictionary.sparkSession.createDataFrame([], "alias string, name string")
    alias = synonyms.where("alias IS NOT NULL").groupBy(name_key(F.col("alias")).alias("key")).agg(F.min("name").alias("synonym"))
    both = exact.join(alias, "key", "left")
    grams = lambda c: char_ngrams(c, 3)
    left = both.where("exact IS NULL AND synonym IS NULL").select("spelling", grams(F.col("key")).alias("g"))
    names_by_gram = known.select("name", grams(F.col("key")).alias("h")).withColumn("gram", F.explode("h"))
    met = left.withColumn("gram", F.explode("g")).join(names_by_gram, "gram").drop("gram").dropDuplicates(["spelling", "name"])
    sim = met.withColumn("sim", trigram_dice(F.col("g"), F.col("h"))).where(F.col("sim") >= min_sim)
    order = Window.partitionBy("spelling").orderBy(F.col("sim").desc(), "name")
    near = sim.withColumn("_r", F.row_number().over(order)).where("_r = 1").select("spelling", F.col("name").alias("similar"))
    done = both.join(near, "spelling", "left").select(
        F.col("spelling").alias(column), F.coalesce("exact", "synonym", "similar", "spelling").alias("manufacturer"),
        F.when(F.col("exact").isNotNull(), "exact").when(F.col("synonym").isNotNull(), "synonym").when(F.col("similar").isNotNull(), "similar").otherwise("own").alias("method"),
    )
    return offers.join(done, column, "left")


def cluster_spellings(names: DataFrame, min_sim: float = 0.6) -> DataFrame:
    """(name, cluster): components of spellings whose trigrams are similar enough; they meet by a shared trigram."""
    from .matching import connected_components

    n = names.select("name").distinct().withColumns({"g": char_ngrams(F.col("name"), 3), "id": F.xxhash64("name")})
    post = n.select("id", F.explode("g").alias("t"))
    met = post.alias("a").join(post.alias("b"), "t").where("a.id < b.id").select(F.col("a.id").alias("id_a"), F.col("b.id").alias("id_b")).distinct()
    pairs = met.join(n.select(F.col("id").alias("id_a"), F.col("g").alias("x")), "id_a").join(n.select(F.col("id").alias("id_b"), F.col("g").alias("y")), "id_b").where(trigram_dice(F.col("x"), F.col("y")) >= min_sim)
    part = connected_components(pairs.select("id_a", "id_b"))
    return n.join(part, n.id == part.node, "left").select("name", F.coalesce("cluster_id", "id").alias("cluster"))


def fill_manufacturer(offers: DataFrame, dictionary: DataFrame, fields=("title", "description"), column: str = "manufacturer") -> DataFrame:
    """``manufacturer`` completed where null: the first dictionary name among the runs of tokens of the fields, field by field; the longer of two that begin together."""
    tokens_of = lambda c: tokenize(F.upper(c))
    key = dictionary.groupBy(F.array_join(tokens_of("name"), " ").alias("run")).agg(F.min("name").alias("_name"), F.max(F.size(tokens_of("name"))).alias("_n")).where("_n > 0")
    longest = key.agg(F.max("_n")).first()[0] or 0
    missing = offers.where(F.col(column).isNull())
    each = None
    for order, f in enumerate(fields):
        at = missing.select("offer_id", tokens_of(f).alias("t"))
        for n in range(1, longest + 1):
            starts = F.when(F.size("t") >= n, F.sequence(F.lit(0), F.size("t") - n)).otherwise(F.array().cast("array<int>"))
            one = at.select("offer_id", F.lit(order).alias("o"), F.lit(-n).alias("shorter"), "t", F.explode(starts).alias("pos")).select("offer_id", "o", "pos", "shorter", F.array_join(F.slice("t", F.col("pos") + 1, n), " ").alias("run"))
            each = one if each is None else each.unionAll(one)
    if each is None:
        return offers
    found = each.join(key, "run").groupBy("offer_id").agg(F.min(F.struct("o", "pos", "shorter", "_name")).alias("m")).select("offer_id", F.col("m._name").alias("_found"))
    return offers.join(found, "offer_id", "left").withColumn(column, F.coalesce(column, "_found")).drop("_found")


@dataclass
class NaiveBayesCategorizer:
    """Multinomial Naive Bayes over tokens weighted by the attribute they stand in."""

    weights: dict = field(default_factory=lambda: {"title": 2, "description": 1, "manufacturer": 3})
    alpha: float = 1.0
    label: str = "category"
    id: str = "offer_id"

    def tokens(self, df: DataFrame) -> DataFrame:
        """(id, token, w): summed attribute weights."""
        weighted = lambda a, w: F.transform(tokenize(F.col(a), lower=True), lambda t: F.struct(t.alias("token"), F.lit(w).alias("w")))
        parts = F.concat(*(weighted(a, w) for a, w in self.weights.items()))
        each = df.select(self.id, F.explode(parts).alias("x")).select(self.id, F.col("x.token").alias("token"), F.col("x.w").alias("w"))
        return each.where(~F.col("token").isin(*STOP_WORDS)).groupBy(self.id, "token").agg(F.sum("w").alias("w"))

    def model(self, labeled: DataFrame) -> DataFrame:
        """(category, token, w_tc, log_p, log_unseen, log_prior)."""
        known = labeled.where(F.col(self.label).isNotNull())
        prior = known.groupBy(F.col(self.label).alias("category")).agg(F.count(F.lit(1)).alias("n_c")).withColumn("log_prior", F.ln(F.col("n_c") / F.sum("n_c").over(Window.partitionBy(F.lit(1)))))
        each = self.tokens(known).join(known.select(self.id, F.col(self.label).alias("category")), self.id)
        own = each.groupBy("category", "token").agg(F.sum("w").alias("w_tc"))
        vocabulary = own.agg(F.count_distinct("token").alias("v"))
        total = own.groupBy("category").agg(F.sum("w_tc").alias("w_c")).crossJoin(F.broadcast(vocabulary))
        bottom = F.col("w_c") + self.alpha * F.col("v")
        return own.join(total, "category").join(prior.drop("n_c"), "category").select("category", "token", "w_tc", F.ln((F.col("w_tc") + self.alpha) / bottom).alias("log_p"), F.ln(self.alpha / bottom).alias("log_unseen"), "log_prior")

    def scores(self, df: DataFrame, model: DataFrame) -> DataFrame:
        """(id, category, score): log prior and weighted log probabilities; a token unseen in a category but seen elsewhere is smoothed.

        Tokens meet only the categories they were seen in; the rest is added from each offer's token weight.
        """
        heads = model.select("category", "log_unseen", "log_prior").distinct()
        seen = model.select("token").distinct()
        mine = self.tokens(df).join(seen, "token", "left_semi")
        weight = mine.groupBy(self.id).agg(F.sum("w").alias("w_all"))
        hit = mine.join(model.select("token", "category", "log_p", "log_unseen"), "token").groupBy(self.id, "category").agg(F.sum(F.col("w") * (F.col("log_p") - F.col("log_unseen"))).alias("gain"))
        grid = df.select(self.id).join(weight, self.id, "left").crossJoin(F.broadcast(heads))
        return grid.join(hit, [self.id, "category"], "left").select(self.id, "category", (F.col("log_prior") + F.coalesce("w_all", F.lit(0)) * F.col("log_unseen") + F.coalesce("gain", F.lit(0.0))).alias("score"))

    def transform(self, df: DataFrame, model: DataFrame) -> DataFrame:
        """(id, predicted, posterior); ties go to the smallest category."""
        s = self.scores(df, model)
        w = Window.partitionBy(self.id)
        top = s.withColumn("best", F.max("score").over(w)).withColumn("posterior", 1 / F.sum(F.exp(F.col("score") - F.col("best"))).over(w))
        r = top.withColumn("_r", F.row_number().over(w.orderBy(F.col("score").desc(), "category"))).where("_r = 1")
        return r.select(self.id, F.col("category").alias("predicted"), "posterior")


def mllib_nb(df: DataFrame, label: str = "category", text: str = "title") -> DataFrame:
    """The library's multinomial Naive Bayes on token counts, as a cross-check: df with ``predicted``."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import NaiveBayes
    from pyspark.ml.feature import CountVectorizer, IndexToString, StringIndexer

    ready = df.withColumn("_t", tokenize(F.coalesce(F.col(text), F.lit("")), lower=True))
    index = StringIndexer(inputCol=label, outputCol="_y").fit(ready)
    steps = Pipeline(stages=[index, CountVectorizer(inputCol="_t", outputCol="_x"), NaiveBayes(featuresCol="_x", labelCol="_y", predictionCol="_p"), IndexToString(inputCol="_p", outputCol="predicted", labels=index.labels)])
    return steps.fit(ready).transform(ready).drop("_t", "_x", "_y", "_p", "rawPrediction", "probability")


def preprocess(offers: DataFrame, dictionary: DataFrame, synonyms: DataFrame | None = None, trusted=("category",)) -> DataFrame:
    """Cleans and completes makers and predicts categories, but for attributes that are trusted as they stand."""
    from .matching import settle

    out = offers
    if "manufacturer" in trusted:
        out = out.withColumn("manufacturer", F.col("manufacturer_raw"))
    else:
        out = fill_manufacturer(clean_manufacturers(out, dictionary, synonyms), dictionary)
    if "category" not in trusted:
        # The categorizer reads the offers several times, so makers are not worked out anew for each.
        out, nb = settle(out, "makers"), NaiveBayesCategorizer()
        guess = nb.transform(out.where("category IS NULL"), settle(nb.model(out), "model"))
        out = out.join(guess.select("offer_id", "predicted"), "offer_id", "left").withColumn("category", F.coalesce("category", "predicted")).drop("predicted")
    return out
