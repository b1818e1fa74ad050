"""Blocking, similarity vectors, training selection, linear strategies, application and clusters."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.internal import InternalFunction
from pyspark.sql.window import Window

from offerloom.functions.text import char_ngrams, code_match, token_jaccard, tokenize, trigram_dice

MEASURES = ("title_tfidf", "title_trigram", "title_jaccard", "description_tfidf", "description_trigram", "description_jaccard")
MODEL = "category string, features array<string>, weights array<double>, intercept double"
PAIR_GUARD = 50_000_000
STRIP = 64
SMALL = 1_000_000


def block_key(keys) -> Column:
    """One string a block; null if any part is null, so that such offers pair with nothing."""
    return F.concat_ws("|", *keys) if len(keys) < 1 else F.when(sum((F.col(k).isNull().cast("int") for k in keys), F.lit(0)) == 0, F.concat_ws("|", *keys))


def block_pairs(offers: DataFrame, keys=("manufacturer", "category"), max_block: int | None = None, carry=(), own: bool = False) -> DataFrame:
    """(id_a, id_b, block and carried columns of both): pairs inside blocks, id_a < id_b, or with ``own`` each row beside itself too.

    ``max_block`` cuts larger blocks into tiles of about that size, one row each; every two tiles of a block meet once. A block's
    tiles are dealt to strips of ``STRIP`` tiles, each of which meets the whole block in a task of its own.
    Both sides are dealt to ``spark.sql.shuffle.partitions`` tasks: the work is in the pairs, so few bytes must not mean few tasks.
    """
    if not keys:
        rows = offers.count()
        if rows * (rows - 1) // 2 > PAIR_GUARD:
            raise ValueError("unblocked pairs are for small inputs")
        base = offers.withColumn("block", F.lit(""))
    else:
        base = offers.withColumn("block", block_key(keys)).where(F.col("block").isNotNull())
    named = {"id": F.col("offer_id"), **{c: F.col(c) for c in carry}}
    ordered = "id_a <= id_b" if own else "id_a < id_b"
    n = int(offers.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if not max_block:
        a, b = (base.select("block", *(v.alias(f"{k}_{s}") for k, v in named.items())) for s in "ab")
        return a.repartition(n, "block").join(b.repartition(n, "block").hint("merge"), "block").where(ordered)
    sizes = base.groupBy("block").agg(F.ceil(F.count(F.lit(1)) / max_block).cast("int").alias("tiles"))
    tiles = base.select("block", F.struct(*(v.alias(k) for k, v in named.items())).alias("row")).join(sizes, "block")
    tiles = tiles.groupBy("block", "tiles", F.pmod(F.xxhash64("row.id"), F.col("tiles")).cast("int").alias("tile")).agg(F.collect_list("row").alias("rows"))
    strips = F.ceil(F.col("tiles") / STRIP).cast("int")
    x = tiles.select("block", F.pmod("tile", strips).alias("strip"), F.col("tile").alias("t_x"), F.col("rows").alias("rows_x"))
    y = tiles.select("block", F.explode(F.sequence(F.lit(0), strips - 1)).alias("strip"), F.col("tile").alias("t_y"), F.col("rows").alias("rows_y"))
    met = x.repartition(n, "block", "strip").join(y.repartition(n, "block", "strip").hint("merge"), ["block", "strip"]).where("t_x <= t_y")
    flat = met.select("block", "t_x", "t_y", "rows_y", F.explode("rows_x").alias("x")).select("block", "t_x", "t_y", "x", F.explode("rows_y").alias("y"))
    flat = flat.where((F.col("t_x") < F.col("t_y")) | (F.col("x.id") <= F.col("y.id") if own else F.col("x.id") < F.col("y.id")))
    turned = F.col("x.id") > F.col("y.id")
    side = {"a": ("y", "x"), "b": ("x", "y")}
    return flat.select("block", *(F.when(turned, F.col(f"{q}.{k}")).otherwise(F.col(f"{r}.{k}")).alias(f"{k}_{s}") for s, (q, r) in side.items() for k in named))


def block_stats(offers: DataFrame, keys=("manufacturer", "category"), reference: str | None = None) -> DataFrame:
    """Blocks, pairs, largest block, reduction ratio and, with a cluster column, pair completeness; pairs are counted, not made."""
    pairs = lambda n: (F.col(n) * (F.col(n) - 1) / 2).cast("long")
    keyed = offers.withColumn("block", block_key(keys))
    blocks = keyed.where(F.col("block").isNotNull()).groupBy("block").agg(F.count(F.lit(1)).alias("n"))
    out = blocks.agg(F.count(F.lit(1)).alias("n_blocks"), F.sum(pairs("n")).alias("n_pairs"), F.max("n").alias("max_block"))
    total = keyed.agg(F.count(F.lit(1)).alias("n_offers"))
    out = out.crossJoin(total).withColumn("reduction", 1 - F.col("n_pairs") / F.nullif(pairs("n_offers"), F.lit(0)))
    if reference:
        true = keyed.groupBy(reference).agg(F.count(F.lit(1)).alias("n")).agg(F.sum(pairs("n")).alias("true_pairs"))
        met = keyed.where(F.col("block").isNotNull()).groupBy(reference, "block").agg(F.count(F.lit(1)).alias("n")).agg(F.sum(pairs("n")).alias("met_pairs"))
        out = out.crossJoin(true).crossJoin(met).withColumn("completeness", F.col("met_pairs") / F.nullif(F.col("true_pairs"), F.lit(0)))
    return out


def tfidf_weights(df: DataFrame, column: str, id: str = "offer_id") -> DataFrame:
    """(id, token, w): tf * ln(D / df), of length one for each text; D counts the texts that are not null."""
    texts = df.where(F.col(column).isNotNull())
    tf = texts.select(id, F.explode(tokenize(F.col(column), lower=True)).alias("token")).groupBy(id, "token").agg(F.count(F.lit(1)).alias("tf"))
    d = texts.agg(F.count(F.lit(1)).alias("d"))
    dfs = tf.groupBy("token").agg(F.count(F.lit(1)).alias("df"))
    raw = tf.join(dfs, "token").crossJoin(F.broadcast(d)).withColumn("raw", F.col("tf") * F.ln(F.col("d") / F.col("df")))
    norm = F.sqrt(F.sum(F.col("raw") * F.col("raw")).over(Window.partitionBy(id)))
    return raw.select(id, "token", F.when(norm > 0, F.col("raw") / norm).otherwise(0.0).alias("w"))


def tfidf_maps(df: DataFrame, column: str, id: str = "offer_id", digest: bool = False) -> DataFrame:
    """(id, weights): one map from token, or its 64-bit digest, to weight for each text."""
    token = F.xxhash64("token").alias("token") if digest else F.col("token")
    return tfidf_weights(df, column, id).groupBy(id).agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct(token, "w")))).alias("weights"))


def map_cosine(a: Column, b: Column) -> Column:
    """Sum over shared keys; a null side counts as empty."""
    common = F.array_intersect(F.map_keys(a), F.map_keys(b))
    return F.coalesce(F.aggregate(common, F.lit(0.0), lambda s, k: s + F.element_at(a, k) * F.element_at(b, k)), F.lit(0.0))


def tfidf_cosine(pairs: DataFrame, df: DataFrame, column: str) -> DataFrame:
    """pairs with ``tfidf``."""
    m = tfidf_maps(df, column)
    x, y = m.select(F.col("offer_id").alias("id_a"), F.col("weights").alias("_x")), m.select(F.col("offer_id").alias("id_b"), F.col("weights").alias("_y"))
    return pairs.join(x, "id_a", "left").join(y, "id_b", "left").withColumn("tfidf", map_cosine(F.col("_x"), F.col("_y"))).drop("_x", "_y")


def text_classes(offers: DataFrame, column: str = "title", keys=("manufacturer", "category"), members=()) -> DataFrame:
    """(keys, offer_id, n, size, weights, members): the offers of a block with equal texts as one row, named by the smallest id; ``size`` is how many rows its block has.

    Weights are those of ``tfidf_maps``, made once a row; ``members`` holds the id and the columns asked for of every offer.
    Offers are dealt once, to their rows; tables of blocks and of tokens are copied to the rows up to ``SMALL`` and joined beyond.
    """
    from offerloom.operators.classes import weighed

    held = [F.collect_list(F.struct("offer_id", *members)).alias("members")] if members else []
    classes = settle(offers.groupBy(*keys, column).agg(F.min("offer_id").alias("offer_id"), F.count(F.lit(1)).alias("n"), *held), "classes")
    tokens, known = tokenize(F.col(column), lower=True), classes.where(F.col(column).isNotNull())
    df = known.select("n", F.explode(F.array_distinct(tokens)).alias("token")).groupBy("token").agg(F.sum("n").alias("df"))
    d = known.agg(F.sum("n").alias("d"))
    idf = settle(df.crossJoin(F.broadcast(d)).select(F.xxhash64("token").alias("token"), F.ln(F.col("d") / F.col("df")).alias("idf")), "idf")
    sizes = settle(classes.groupBy(*keys).agg(F.count(F.lit(1)).cast("int").alias("size")), "sizes")
    sized = classes.join(F.broadcast(sizes) if sizes.count() <= SMALL else sizes, list(keys), "left")
    digests = F.sort_array(F.transform(tokens, lambda t: F.xxhash64(t)))
    if idf.count() <= SMALL:
        return weighed(sized.withColumn("tokens", digests).drop(column), idf)
    tf = known.select("offer_id", F.explode(digests).alias("token")).groupBy("offer_id", "token").agg(F.count(F.lit(1)).alias("tf"))
    each = tf.join(idf, "token").groupBy("offer_id").agg(F.sort_array(F.collect_list(F.struct("token", (F.col("tf") * F.col("idf")).alias("w")))).alias("e"))
    norm = F.sqrt(F.aggregate("e", F.lit(0.0), lambda s, x: s + x.w * x.w))
    maps = each.withColumn("norm", norm).select("offer_id", F.map_from_entries(F.transform("e", lambda x: F.struct(x.token, F.when(F.col("norm") > 0, x.w / F.col("norm")).otherwise(0.0)))).alias("weights"))
    return sized.join(maps, "offer_id", "left").drop(column)


def class_pairs(classes: DataFrame, keys=("manufacturer", "category"), carry=("category",), max_block: int = 256) -> DataFrame:
    """(carried_a, carried_b, id_a, id_b, sim, n_pairs): pairs of text classes, each class beside itself too, and how many pairs of offers each stands for."""
    pairs = block_pairs(classes, keys, max_block, [*carry, "n", "weights"], own=True)
    n = F.when(F.col("id_a") < F.col("id_b"), F.col("n_a") * F.col("n_b")).otherwise((F.col("n_a") * (F.col("n_a") - 1) / 2).cast("long"))
    return pairs.select(*(f"{c}_{s}" for c in carry for s in "ab"), "id_a", "id_b", map_cosine(F.col("weights_a"), F.col("weights_b")).alias("sim"), n.alias("n_pairs")).where("n_pairs > 0")


def member_pairs(pairs: DataFrame) -> DataFrame:
    """The pairs of offers that pairs of classes with carried ``members`` stand for: (id_a, id_b, members' columns _a and _b, the other columns)."""
    rest = [c for c in pairs.columns if c not in ("id_a", "id_b", "members_a", "members_b", "n_pairs")]
    flat = pairs.withColumn("_own", F.col("id_a") == F.col("id_b")).select(*rest, "_own", "members_b", F.explode("members_a").alias("x")).select(*rest, "_own", "x", F.explode("members_b").alias("y"))
    flat = flat.where("NOT _own OR x.offer_id < y.offer_id")
    turned = F.col("x.offer_id") > F.col("y.offer_id")
    pick = lambda f, p, q: F.when(turned, F.col(f"{p}.{f}")).otherwise(F.col(f"{q}.{f}"))
    fields = pairs.schema["members_a"].dataType.elementType.fieldNames()
    return flat.select(*(pick(f, p, q).alias(("id" if f == "offer_id" else f) + s) for f in fields for p, q, s in (("y", "x", "_a"), ("x", "y", "_b"))), *rest)


def prepared_vectors(offers: DataFrame, measures=MEASURES) -> DataFrame:
    """Offers with what the measures compare, made once an offer: token sets, trigram sets and weight maps, each token or trigram by its 64-bit digest."""
    out = offers
    digests = lambda words: F.transform(words, lambda w: F.xxhash64(w))
    for f in ("title", "description"):
        text = F.coalesce(F.col(f), F.lit(""))
        if f"{f}_jaccard" in measures:
            out = out.withColumn(f"{f}_tokens", digests(F.array_distinct(tokenize(text, lower=True))))
        if f"{f}_trigram" in measures:
            out = out.withColumn(f"{f}_grams", digests(char_ngrams(text, 3)))
        if f"{f}_tfidf" in measures:
            out = out.join(tfidf_maps(offers, f, digest=True).withColumnRenamed("weights", f"{f}_weights"), "offer_id", "left")
    return out


def similarity_vector(offers: DataFrame, keys=("manufacturer", "category"), code: bool = False, carry=("category",), null: float = 0.0, max_block: int | None = None, measures=MEASURES) -> DataFrame:
    """(id_a, id_b, carried_a, carried_b, measures): all pairs of blocks with their measures, in the stage of the block join."""
    base = prepared_vectors(offers, measures)
    parts = [c for c in base.columns if c not in offers.columns]
    pairs = block_pairs(base, keys, max_block, list(dict.fromkeys([*carry, *parts, *(["product_code"] if code else [])])))
    compare = {"tfidf": ("weights", map_cosine), "trigram": ("grams", trigram_dice), "jaccard": ("tokens", token_jaccard)}
    sims = {}
    for m in measures:
        f, kind = m.split("_")
        part, measure = compare[kind]
        sims[m] = F.coalesce(measure(F.col(f"{f}_{part}_a"), F.col(f"{f}_{part}_b")), F.lit(null))
    if code:
        sims["code"] = code_match(F.col("product_code_a"), F.col("product_code_b"))
    return pairs.select("id_a", "id_b", "block", *(F.col(f"{c}_{s}") for c in carry for s in "ab"), *(v.alias(k) for k, v in sims.items()))


def label_pairs(pairs: DataFrame, reference: DataFrame) -> DataFrame:
    """pairs with ``label``: 1 where both offers are in one cluster of (offer_id, cluster_id)."""
    a, b = reference.select(F.col("offer_id").alias("id_a"), F.col("cluster_id").alias("_ca")), reference.select(F.col("offer_id").alias("id_b"), F.col("cluster_id").alias("_cb"))
    return pairs.join(a, "id_a").join(b, "id_b").withColumn("label", (F.col("_ca") == F.col("_cb")).cast("int")).drop("_ca", "_cb")


def quotas(counts: DataFrame, n: int = 1000, ratio: float = 0.5, by: str = "category", fill: bool = False) -> DataFrame:
    """(by, q1, q0): how many matches and non-matches to take; the scarce class caps the other so that the ratio holds."""
    c = counts.groupBy(by).agg(F.sum(F.when(F.col("label") == 1, F.col("count")).otherwise(0)).alias("a"), F.sum(F.when(F.col("label") == 0, F.col("count")).otherwise(0)).alias("b"))
    want1, want0 = F.lit(round(n * ratio)), F.lit(n - round(n * ratio))
    q1, q0 = F.least("a", want1), F.least("b", want0)
    if not fill and 0 < ratio < 1:
        q1, q0 = F.least(q1, F.round(q0 * ratio / (1 - ratio)).cast("long")), F.least(q0, F.round(q1 * (1 - ratio) / ratio).cast("long"))
    return c.select(by, q1.cast("long").alias("q1"), q0.cast("long").alias("q0"))


def select_training(labeled: DataFrame, n: int = 1000, min_sim: float = 0.3, ratio: float = 0.5, by: str = "category", seed: int = 7, measure: str = "title_tfidf", strategy: str = "balanced") -> DataFrame:
    """A sample of labeled pairs for each category, in the order of a hash.

    ``balanced``: pairs of at least ``min_sim``, matches and non-matches by ``ratio``; ``threshold``: the same without the ratio; ``random``: any pairs.
    """
    order = F.md5(F.concat_ws(":", F.col("id_a").cast("string"), F.col("id_b").cast("string"), F.lit(str(seed))))
    pool = labeled if strategy == "random" else labeled.where(F.col(measure) >= min_sim)
    groups = [by, "label"] if strategy == "balanced" else [by]
    # The first n of each group are kept while its rows are read, in one pass and without a sort of the pool.
    row = F.struct(order.alias("_order"), "id_a", "id_b", *(c for c in pool.columns if c not in ("id_a", "id_b")))
    first = pool.groupBy(*groups).agg(F.count(F.lit(1)).alias("count"), InternalFunction.collect_top_k(row, n, True).alias("_first"))
    if strategy == "balanced":
        first = settle(first, "first")
        most = F.when(F.col("label") == 1, F.col("q1")).otherwise(F.col("q0")).cast("int")
        first = first.join(F.broadcast(quotas(first, n, ratio, by)), by).withColumn("_first", F.slice("_first", F.lit(1), most))
    return first.select(F.explode("_first").alias("_row")).select(*(F.col(f"_row.{c}") for c in labeled.columns))


def train_svm(x: np.ndarray, y: np.ndarray, c: float = 1.0, epochs: int = 200, seed: int = 7) -> tuple[np.ndarray, float]:
    """Linear hinge-loss SVM with L2 penalty by dual coordinate ascent; the bias is an extra constant feature."""
    z = np.hstack([x, np.ones((len(x), 1))])
    s = np.where(y > 0, 1.0, -1.0)
    w, alpha = np.zeros(z.shape[1]), np.zeros(len(z))
    norms = (z * z).sum(axis=1)
    draw = np.random.default_rng(seed)
    for _ in range(epochs):
        moved = 0.0
        for i in draw.permutation(len(z)):
            g = s[i] * (z[i] @ w) - 1
            new = min(max(alpha[i] - g / norms[i], 0.0), c)
            if new != alpha[i]:
                w += (new - alpha[i]) * s[i] * z[i]
                moved = max(moved, abs(new - alpha[i]))
                alpha[i] = new
        if moved < 1e-4:
            break
    return w[:-1], float(w[-1])


def train_logistic(x: np.ndarray, y: np.ndarray, c: float = 1.0, epochs: int = 50, seed: int = 7) -> tuple[np.ndarray, float]:
    z = np.hstack([x, np.ones((len(x), 1))])
    w = np.zeros(z.shape[1])
    for _ in range(epochs):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z + np.eye(len(w)) / c, z.T @ (p - y) + w / c)
        w -= step
        if np.abs(step).max() < 1e-6:
            break
    return w[:-1], float(w[-1])


def train_threshold(x: np.ndarray, y: np.ndarray, **_) -> tuple[np.ndarray, float]:
    """The one feature and cut with the best F on the sample."""
    best = (-1.0, 0, 0.0)
    for j in range(x.shape[1]):
        for t in np.unique(x[:, j]):
            hit = x[:, j] >= t
            f = 2 * (hit & (y == 1)).sum() / max(hit.sum() + (y == 1).sum(), 1)
            best = max(best, (float(f), -j, float(t)))
    w = np.zeros(x.shape[1])
    w[-best[1]] = 1.0
    return w, -best[2] + 1e-12


LEARNERS = {"svm": train_svm, "logistic": train_logistic, "threshold": train_threshold}


def _fit(features: list[str], learner: str, by: str | None):
    train = LEARNERS[learner]

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        y = frame["label"].to_numpy()
        if len(set(y)) < 2:
            return pd.DataFrame([], columns=["category", "features", "weights", "intercept"])
        frame = frame.sort_values(["id_a", "id_b"])
        w, b = train(frame[features].to_numpy(dtype=float), frame["label"].to_numpy())
        return pd.DataFrame([(frame[by].iloc[0] if by else None, features, w.tolist(), b)], columns=["category", "features", "weights", "intercept"])

    return run


def fit_uniform(sample: DataFrame, features, learner: str = "svm") -> DataFrame:
    """One model row, with a null category, for all categories; ``sample`` is bounded by its selection."""
    return sample.withColumn("_one", F.lit(1)).groupBy("_one").applyInPandas(_fit(list(features), learner, None), MODEL)


def fit_by_category(sample: DataFrame, features, learner: str = "svm", by: str = "category", fallback: DataFrame | None = None) -> DataFrame:
    """A model row for each category, all at once; with ``fallback``, its row is kept for the others."""
    own = sample.groupBy(by).applyInPandas(_fit(list(features), learner, by), MODEL)
    return own if fallback is None else own.unionAll(fallback)


def fixed_model(spark, weights: dict[str, float], intercept: float) -> DataFrame:
    return spark.createDataFrame([(None, list(weights), list(weights.values()), float(intercept))], MODEL)


def apply_strategy(pairs: DataFrame, models: DataFrame, category: str = "category_a") -> DataFrame:
    """(id_a, id_b, category, score, is_match): the category's own model, else the one with a null category.

    Models are one row a category, far below any broadcast bound; each is laid out as one weight a measure, null where it has none,
    so that scoring is plain arithmetic. A model that names a measure which the pairs lack scores null.
    """
    names = [c for c, t in pairs.dtypes if t == "double"]
    weight = F.map_from_arrays("features", "weights")
    known = F.size(F.array_except("features", F.array(*map(F.lit, names)))) == 0
    laid = F.struct(*(F.try_element_at(weight, F.lit(n)).alias(f"w{i}") for i, n in enumerate(names)), F.when(known, F.col("intercept")).alias("b"))
    own = models.where("category IS NOT NULL").select(F.col("category").alias("_c"), laid.alias("_own"))
    every = models.where("category IS NULL").agg(F.first(laid).alias("_every"))
    joined = pairs.join(F.broadcast(own), pairs[category] == F.col("_c"), "left").crossJoin(F.broadcast(every))
    out = joined.withColumn("_m", F.coalesce("_own", "_every")).where("_m IS NOT NULL")
    part = lambda i, n: F.when(F.col(f"_m.w{i}").isNotNull(), F.col(f"_m.w{i}") * F.col(f"`{n}`")).otherwise(0.0)
    score = sum((part(i, n) for i, n in enumerate(names)), F.lit(0.0)) + F.col("_m.b")
    return out.select("id_a", "id_b", F.col(category).alias("category"), score.alias("score")).withColumn("is_match", F.col("score") > 0)


def quadratic(features) -> tuple[dict[str, Column], list[str]]:
    """(new columns, all names): products of every two measures, so that a linear model over them is one of degree two."""
    new = {f"{a}*{b}": F.col(a) * F.col(b) for i, a in enumerate(features) for b in list(features)[i:]}
    return new, [*features, *new]


def tree_decisions(sample: DataFrame, pairs: DataFrame, features, depth: int = 5, category: str = "category_a") -> DataFrame:
    """(id_a, id_b, category, score, is_match) by one decision tree learned from the sample, whose size its selection bounds."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.functions import vector_to_array

    joined = VectorAssembler(inputCols=list(features), outputCol="_x")
    model = DecisionTreeClassifier(featuresCol="_x", labelCol="label", maxDepth=depth, seed=7).fit(joined.transform(sample))
    p = vector_to_array("probability")[1]
    return model.transform(joined.transform(pairs)).select("id_a", "id_b", F.col(category).alias("category"), (p - 0.5).alias("score")).withColumn("is_match", F.col("score") > 0)


def upc_strategy(offers: DataFrame) -> DataFrame:
    """Pairs of offers with equal UPC."""
    return block_pairs(offers, ("upc",)).select("id_a", "id_b")


def code_only(offers: DataFrame, keys=("manufacturer",)) -> DataFrame:
    """Pairs of one maker's offers, or of one block's, with equal codes; the code is a part of the block key, so that no other pair is made."""
    from offerloom.functions.text import code_key

    return block_pairs(offers.withColumn("_key", code_key(F.col("product_code"))), (*keys, "_key")).select("id_a", "id_b")


def top_similar(offers: DataFrame, offer_id: int, k: int = 10, keys=("manufacturer", "category")) -> DataFrame:
    """The k offers of the probe's block most similar to it by title tokens."""
    base = offers.select("offer_id", "title", block_key(keys).alias("block"), F.array_distinct(tokenize(F.coalesce("title", F.lit("")), lower=True)).alias("t"))
    probe = base.where(F.col("offer_id") == offer_id).select("block", F.col("t").alias("p"), F.col("offer_id").alias("probe"))
    return base.join(F.broadcast(probe), "block").where("offer_id <> probe").select("offer_id", "title", token_jaccard(F.col("t"), F.col("p")).alias("sim")).orderBy(F.col("sim").desc(), "offer_id").limit(k)


def stage_folder(spark) -> str:
    """The cluster's checkpoint folder; a temporary one where none is set and the master is local."""
    import tempfile

    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        folder = tempfile.mkdtemp(prefix="stage-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def settle(df: DataFrame, name: str = "stage") -> DataFrame:
    """Writes a stage to the cluster's checkpoint folder and reads it again."""
    path = f"{stage_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def connected_components(pairs: DataFrame) -> DataFrame:
    """(node, cluster_id): smallest label reachable over (id_a, id_b), by spreading labels and jumping pointers."""
    both = settle(pairs.select(F.col("id_a").alias("x"), F.col("id_b").alias("y")).union(pairs.select("id_b", "id_a")).distinct(), "edges")
    labels = settle(both.groupBy(F.col("x").alias("node")).agg(F.least(F.min("y"), F.col("node")).alias("cluster_id")), "labels")
    while True:
        heard = both.join(labels, F.col("y") == F.col("node")).groupBy("x").agg(F.min("cluster_id").alias("heard"))
        told = labels.join(heard, F.col("node") == F.col("x"), "left").select("node", F.col("cluster_id").alias("was"), F.least("cluster_id", "heard").alias("cluster_id"))
        up = labels.select(F.col("node").alias("up"), F.col("cluster_id").alias("upper"))
        new = settle(told.join(up, F.col("cluster_id") == F.col("up"), "left").select("node", "was", F.least("cluster_id", "upper").alias("cluster_id")), "labels")
        labels = new.select("node", "cluster_id")
        if not new.where("cluster_id <> was").limit(1).count():
            return labels
