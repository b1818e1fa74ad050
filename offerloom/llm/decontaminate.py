"""Benchmark decontamination with a broadcast set of normalised n-grams (DataFrame functions only).

Item texts become windows of ``n`` consecutive words; a shorter item is one window. A document
position is probed with a hash of four of its window's words inside the generated scan, so a row
leaves the scan only if it meets a window, and the window is then compared word by word.

Defined cases: null or word-less texts have no words and no hits; null items and items without words
give no window; equal windows of several items are one window with all their ids; rows that repeat
in id and text each get their result; further columns are ignored by ``scan`` and kept by ``clean``.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .stage import has

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Windows in one broadcast; a larger set is scanned for in several passes.
BROADCAST_WINDOWS = 200_000


def normal_words(text):
    """Words of a text after A-Z became a-z; an empty string may stand first and last."""
    low = F.when(F.length(text) == F.octet_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))
    return F.split(low, SEPARATORS)


def word_count(words):
    first, last = F.get(words, F.lit(0)) == "", F.get(words, F.size(words) - 1) == ""
    n = F.size(words) - first.cast("int") - (last & (F.size(words) > 1)).cast("int")
    return F.coalesce(F.when(words.isNotNull(), n), F.lit(0)).cast("long")


def probe_key(length: int, at):
    """Hash of four words spread over a window; ``at(i)`` is its i-th word."""
    spots = sorted({0, length // 3, 2 * length // 3, length - 1})
    return F.xxhash64(F.lit(length), *(at(i) for i in spots))


def benchmark_windows(items: DataFrame, n: int = 13) -> DataFrame:
    """(length, win, items): every distinct window with the sorted ids, as strings, of its items."""
    has(items, "item_id", "text")
    words = items.select(F.col("item_id").cast("string").alias("item"), F.filter(normal_words(F.col("text")), lambda w: w != "").alias("w"))
    starts = F.sequence(F.lit(1), F.greatest(F.size("w") - n + 1, F.lit(1)))
    each = words.where(F.size("w") > 0).select("item", F.explode(F.transform(starts, lambda i: F.slice("w", i, n))).alias("win"))
    return each.groupBy("win").agg(F.sort_array(F.collect_set("item")).alias("items")).withColumn("length", F.size("win"))


def hits(docs: DataFrame, windows: DataFrame, n: int = 13, bound: int = BROADCAST_WINDOWS) -> DataFrame:
    """(doc_id, key, pos, end, items): every occurrence of a window in a document, in word positions."""
    sizes = {r["length"]: r["count"] for r in windows.groupBy("length").count().collect()}  # at most n rows
    words = docs.select("doc_id", F.xxhash64("text").alias("key"), normal_words(F.col("text")).alias("w"))
    at_doc = words.select("doc_id", "key", "w", F.posexplode_outer("w").alias("pos", "_"))
    passes = []
    for length, count in sorted(sizes.items()):
        keyed = windows.where(F.col("length") == length).withColumn("probe", probe_key(length, lambda i: F.get("win", F.lit(i))))
        parts = -(-count // bound)
        for part in range(parts):
            some = keyed.where(F.pmod("probe", F.lit(parts)) == part) if parts > 1 else keyed
            probed = at_doc.withColumn("probe", probe_key(length, lambda i: F.get("w", F.col("pos") + i)))
            same = F.slice("w", F.col("pos") + 1, length) == F.col("win")
            passes.append(probed.join(F.broadcast(some.select("probe", "win", "items")), "probe").where(same).select("doc_id", "key", "pos", (F.col("pos") + length).alias("end"), "items"))
    if not passes:
        return at_doc.where(F.lit(False)).select("doc_id", "key", "pos", F.col("pos").alias("end"), F.array(F.lit("")).alias("items"))
    return reduce(DataFrame.unionAll, passes)


def covered(spans):
    """Positions in the union of sorted (pos, end) spans."""
    start = F.struct(F.lit(0).alias("n"), F.lit(0).alias("reach"))
    step = lambda a, s: F.struct((a["n"] + F.greatest(s["end"] - F.greatest(a["reach"], s["pos"]), F.lit(0))).alias("n"), F.greatest(a["reach"], s["end"]).alias("reach"))
    return F.aggregate(spans, start, step, lambda a: a["n"].cast("long"))


def scan(docs: DataFrame, items: DataFrame, n: int = 13, ratio: int = 20, bound: int = BROADCAST_WINDOWS) -> DataFrame:
    """One row a document: doc_id, n_words, n_hit, n_items, items, spans, contaminated.

    ``contaminated``: there are hit words and ``ratio`` times as many as the document's words are at least all of them.
    """
    has(docs, "doc_id", "text")
    docs = docs.select("doc_id", "text")
    found = hits(docs, benchmark_windows(items, n), n, bound).groupBy("doc_id", "key").agg(
        F.sort_array(F.collect_set(F.struct("pos", "end"))).alias("spans"), F.sort_array(F.array_distinct(F.flatten(F.collect_set("items")))).alias("items")
    )
    f = found.select(F.col("doc_id").alias("hit_doc"), F.col("key").alias("hit_key"), "spans", "items", covered(F.col("spans")).alias("n"))
    counted = docs.select("doc_id", F.xxhash64("text").alias("key"), word_count(normal_words(F.col("text"))).alias("n_words"))
    both = counted.join(f, counted.doc_id.eqNullSafe(F.col("hit_doc")) & (F.col("key") == F.col("hit_key")), "left")
    out = both.select("doc_id", "n_words", F.coalesce("n", F.lit(0)).cast("long").alias("n_hit"), F.coalesce("items", F.array().cast("array<string>")).alias("items"), "spans")
    return out.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), "items", "spans", ((F.col("n_hit") > 0) & (ratio * F.col("n_hit") >= F.col("n_words"))).alias("contaminated")
    )


def clean(docs: DataFrame, items: DataFrame, remove: str = "documents", n: int = 13, ratio: int = 20) -> DataFrame:
    """Documents without contamination, all columns kept.

    ``remove="documents"`` drops contaminated documents; ``"spans"`` keeps every document and cuts its
    hit words, each with the separators after it.
    """
    if remove not in ("documents", "spans"):
        raise ValueError("remove: documents or spans")
    found = hits(docs.select("doc_id", "text"), benchmark_windows(items, n), n).groupBy("doc_id", "key").agg(F.sort_array(F.collect_set(F.struct("pos", "end"))).alias("_spans"))
    f = found.select(F.col("doc_id").alias("_doc"), F.col("key").alias("_key"), "_spans")
    both = docs.join(f, docs["doc_id"].eqNullSafe(f["_doc"]) & (F.xxhash64(docs["text"]) == f["_key"]), "left")
    if remove == "documents":
        bad = F.col("_spans").isNotNull() & (ratio * covered(F.col("_spans")) >= word_count(normal_words(docs["text"])))
        return both.where(~bad).select(docs.columns)
    raw = F.split(docs["text"], r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")
    gaps = F.split(docs["text"], r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")
    inside = lambda i: F.exists("_spans", lambda s: (s["pos"] <= i) & (i < s["end"]))
    cut = both.withColumns({"_raw": raw, "_gaps": gaps})
    # A leading separator makes the first word empty; gaps[i] stands before word i where the text starts with a word, after it otherwise.
    after = F.when(F.get("_raw", F.lit(0)) == "", 0).otherwise(1)
    kept = F.array_join(F.transform("_raw", lambda w, i: F.when(inside(i), "").otherwise(F.concat(w, F.coalesce(F.get("_gaps", i + after), F.lit(""))))), "")
    text = F.when(F.col("_spans").isNull(), docs["text"]).otherwise(kept)
    return cut.select(*(text.alias("text") if c == "text" else docs[c] for c in docs.columns))


def digest(docs: DataFrame, items: DataFrame) -> DataFrame:
    """The fixed columns of the operator's query."""
    s = scan(docs, items)
    return s.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")
