"""Accuracy and cost measures over pairs, mappings, codes and blocks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .codes import copied, with_prf
from .matching import settle


def n_pairs(n) -> Column:
    c = F.col(n) if isinstance(n, str) else n
    return (c * (c - 1) / 2).cast("long")


def prf(tp: Column, fp: Column, fn: Column) -> Column:
    p, r = tp / F.nullif(tp + fp, F.lit(0)), tp / F.nullif(tp + fn, F.lit(0))
    return F.struct(p.alias("p"), r.alias("r"), F.coalesce(2 * p * r / F.nullif(p + r, F.lit(0.0)), F.when(p.isNotNull() & r.isNotNull(), 0.0)).alias("f"))


def match_quality(decisions: DataFrame, reference: DataFrame, by: str = "category") -> DataFrame:
    """(by, tp, n_decided, n_reference, p, r, f) of decided pairs against (offer_id, cluster_id, by).

    Reference pairs are counted by cluster sizes; those that no block brought together count as missed.
    """
    a = reference.select(F.col("offer_id").alias("id_a"), F.col("cluster_id").alias("_ca"), F.col(by).alias("_by"))
    b = reference.select(F.col("offer_id").alias("id_b"), F.col("cluster_id").alias("_cb"))
    decided = decisions.where("is_match").select("id_a", "id_b").join(a, "id_a").join(b, "id_b")
    got = decided.groupBy(F.col("_by").alias(by)).agg(F.count(F.lit(1)).alias("n_decided"), F.count_if(F.col("_ca") == F.col("_cb")).alias("tp"))
    true = reference.groupBy(by, "cluster_id").agg(F.count(F.lit(1)).alias("n")).groupBy(by).agg(F.sum(n_pairs("n")).alias("n_reference"))
    both = true.join(got, by, "left").na.fill(0, ["n_decided", "tp"])
    return with_prf(both, "tp", "n_decided", "n_reference")


def pairs_of_groups(rows: DataFrame, group, by: str, name: str) -> DataFrame:
    """(by, name): how many pairs the groups of (offer_id, group, by) hold, counted for the ``by`` of the smaller id; null groups hold none.

    Pairs are not made: a group with one ``by`` is counted by its size, the others by how many ids follow each id.
    """
    known = rows.dropna(subset=list(group))
    cells = settle(known.groupBy(*group, by).agg(F.count(F.lit(1)).alias("n")), "cells")
    mixed = copied(cells.groupBy(*group).agg(F.count(F.lit(1)).alias("k")).where("k > 1").select(*group), "mixed")
    sizes = cells.join(mixed, list(group), "left_anti").select(by, n_pairs("n").alias(name))
    after = F.row_number().over(Window.partitionBy(*group).orderBy(F.col("offer_id").desc())) - 1
    ranked = known.join(mixed, list(group), "left_semi").select(by, after.cast("long").alias(name))
    return sizes.unionAll(ranked).groupBy(by).agg(F.sum(name).alias(name))


def key_quality(offers: DataFrame, keys, cluster: str, by: str = "category") -> DataFrame:
    """What ``match_quality`` gives for all pairs of offers with equal keys, by counts."""
    got = pairs_of_groups(offers, keys, by, "n_decided").join(pairs_of_groups(offers, [*keys, cluster], by, "tp"), by, "left")
    true = offers.groupBy(by, cluster).agg(F.count(F.lit(1)).alias("n")).groupBy(by).agg(F.sum(n_pairs("n")).alias("n_reference"))
    return with_prf(true.join(got, by, "left").na.fill(0, ["n_decided", "tp"]), "tp", "n_decided", "n_reference")


def macro_average(quality: DataFrame, group) -> DataFrame:
    """Mean F of categories; null F counts as 0."""
    return quality.groupBy(*group).agg(F.avg(F.coalesce("f", F.lit(0.0))).alias("avg_f"), F.count(F.lit(1)).alias("n_categories"))


def micro_average(quality: DataFrame, group) -> DataFrame:
    return with_prf(quality.groupBy(*group).agg(*(F.sum(c).alias(c) for c in ("tp", "n_decided", "n_reference"))), "tp", "n_decided", "n_reference")


def similarity_cdf(pairs: DataFrame, measure: str, grid, by=("category",), weight: str | None = None) -> DataFrame:
    """(by, t, share): share of pairs whose measure is at most t; with ``weight``, each row stands for so many pairs."""
    n = F.col(weight) if weight else F.lit(1)
    parts = [F.struct(F.lit(float(t)).alias("t"), (F.sum(F.when(F.col(measure) <= t, n).otherwise(0)) / F.sum(n)).alias("share")) for t in grid]
    return pairs.groupBy(*by).agg(F.array(*parts).alias("x")).select(*by, F.inline("x"))


def length_histogram(df: DataFrame, text: str, width: int = 10, by=()) -> DataFrame:
    """(by, bin, n, share)."""
    n = df.where(F.col(text).isNotNull()).groupBy(*by, (F.floor(F.length(text) / width) * width).cast("long").alias("bin")).agg(F.count(F.lit(1)).alias("n"))
    return n.withColumn("share", F.col("n") / F.sum("n").over(Window.partitionBy(*(by or (F.lit(1),)))))


def mapping_stats(mapping: DataFrame, by: str = "category", min_size: int = 1) -> DataFrame:
    """(by, clusters, avg_size, pairs)."""
    sizes = mapping.groupBy(by, "cluster_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_size)
    return sizes.groupBy(by).agg(F.count(F.lit(1)).alias("clusters"), F.avg("n").alias("avg_size"), F.sum(n_pairs("n")).alias("pairs"))


def mapping_conflicts(offers: DataFrame, cluster: str, code: str, by=()) -> DataFrame:
    """Pairs of one cluster with different known codes: all pairs less those of equal code."""
    known = offers.where(F.col(code).isNotNull())
    inner = known.groupBy(*by, cluster, code).agg(F.count(F.lit(1)).alias("n"))
    per = inner.groupBy(*by, cluster).agg(F.sum("n").alias("n_all"), F.sum(n_pairs("n")).alias("same"))
    return per.groupBy(*by).agg(F.sum(n_pairs("n_all") - F.col("same")).alias("n_conflicts"))


def values_per(df: DataFrame, group: str, value: str) -> DataFrame:
    """(group, n_values, values) of groups with several values."""
    return df.groupBy(group).agg(F.count_distinct(value).alias("n_values"), F.concat_ws(",", F.sort_array(F.collect_set(F.col(value).cast("string")))).alias("found")).where("n_values > 1")


def compare_mappings(both: DataFrame, a: str, b: str, by=()) -> DataFrame:
    """(by, shared, only_a, only_b) pairs of two cluster columns, by sizes."""
    cell = both.groupBy(*by, a, b).agg(F.count(F.lit(1)).alias("n"))
    shared = cell.groupBy(*by).agg(F.sum(n_pairs("n")).alias("shared"))
    side = lambda c, name: cell.groupBy(*by, c).agg(F.sum("n").alias("n")).groupBy(*by).agg(F.sum(n_pairs("n")).alias(name))
    if not by:
        out = shared.crossJoin(side(a, "in_a")).crossJoin(side(b, "in_b"))
    else:
        out = shared.join(side(a, "in_a"), list(by)).join(side(b, "in_b"), list(by))
    return out.select(*by, "shared", (F.col("in_a") - F.col("shared")).alias("only_a"), (F.col("in_b") - F.col("shared")).alias("only_b"))


def uplift(a: DataFrame, b: DataFrame, on=("category",)) -> DataFrame:
    """(on, f_a, f_b, gain)."""
    x, y = a.select(*on, F.col("f").alias("f_a")), b.select(*on, F.col("f").alias("f_b"))
    return x.join(y, list(on)).withColumn("gain", F.col("f_b") - F.col("f_a"))


def label_accuracy(df: DataFrame, truth: str, predicted: str, by=()) -> DataFrame:
    return df.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col(truth) == F.col(predicted)).alias("n_right"), F.avg((F.col(truth) == F.col(predicted)).cast("double")).alias("accuracy"))


def confusion(df: DataFrame, truth: str, predicted: str) -> DataFrame:
    return df.groupBy(truth, predicted).agg(F.count(F.lit(1)).alias("n"))
