"""MinHash near-duplicates by a signature-coordinate inverted join.

Each document is posted under its signature's coordinate values. A value held by one document
meets nothing; a document with fewer than ``least`` other values cannot reach ``least`` collisions.
The rest are posted under their rarest values only: two documents that agree in ``least`` of
``coordinates`` must share a value of these prefixes (prefix filter). Collisions of the pairs met are
counted over whole signatures, pairs above the match threshold are compared on their full shingle sets.

Documents with equal sets are one class from the start. A posting list's members are first compared with its head,
the one whose values are shared most: a copied text rather than one of its changed copies. The members of lists that
are then in several components are compared across them by a prefix filter on their whole shingle sets, rarest first,
which two sets pass only if what follows their first common shingle may suffice. So a group of copies costs about its size, and no link is lost.

Chance of missing a pair at similarity 0.8 with 48 coordinates and 24 collisions: below 1e-6.

Defined cases: null or blank texts have empty sets and are linked with nothing; a text with fewer
words than a shingle is one shingle; rows that repeat an id share its component; a row with a null
id is its own class, with a null component, and is kept; further columns are ignored by ``classes``
and kept by ``clean``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .batches import listed, runs
from .components import components
from .stage import has, ready, scratch, settle
from .tokens import release
from .words import BASE, mix, shingle_sets

COORDINATES = 48
LEAST = 24
SIGNED = "doc_id long, n_shingles long, set_a long, set_b long, signature array<long>"


def multipliers(n: int) -> tuple[np.ndarray, np.ndarray]:
    seeds = mix(np.arange(1, 2 * n + 1, dtype=np.uint64) * np.uint64(BASE))
    return seeds[:n] | np.uint64(1), seeds[n:]


def signed(k: int, coordinates: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        mul, add = multipliers(coordinates)
        for rows, texts in runs(batches):
            sets = shingle_sets(texts, k)
            n = np.array([len(s) for s in sets], dtype=np.int64)
            full = np.flatnonzero(n)
            signature = np.zeros((len(sets), coordinates), dtype=np.uint64)
            a, b = np.zeros(len(sets), dtype=np.uint64), np.zeros(len(sets), dtype=np.uint64)
            if len(full):
                flat = np.concatenate([sets[i] for i in full])
                starts = np.concatenate([[0], np.cumsum(n[full])[:-1]])
                for j in range(coordinates):
                    signature[full, j] = np.minimum.reduceat(mix1(flat * mul[j] + add[j]), starts)
                signature[full] = mix(signature[full] + np.arange(coordinates, dtype=np.uint64))
                a[full] = np.add.reduceat(mix(flat), starts)
                b[full] = np.bitwise_xor.reduceat(mix(flat + np.uint64(BASE)), starts)
            values = pa.FixedSizeListArray.from_arrays(pa.array(signature.view(np.int64).ravel()), coordinates).cast(pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([rows.column("doc_id").cast(pa.int64()), pa.array(n), pa.array(a.view(np.int64)), pa.array(b.view(np.int64)), values], ["doc_id", "n_shingles", "set_a", "set_b", "signature"])

    return run


def mix1(x: np.ndarray) -> np.ndarray:
    """A shorter bijective scrambling."""
    x = x ^ (x >> np.uint64(33))
    return x * np.uint64(0xFF51AFD7ED558CCD)


def whole_sets(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in runs(batches):
            sets = shingle_sets(texts, k)
            digest = np.array([mix(x).sum(dtype=np.uint64) for x in sets], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([pa.array(digest.view(np.int64)), listed([x.view(np.int64) for x in sets], pa.int64())], ["node", "shingles"])

    return run


def signatures(docs: DataFrame, k: int = 4, coordinates: int = COORDINATES) -> DataFrame:
    """doc_id, n_shingles, a 128-bit digest of the set, signature."""
    has(docs, "doc_id", "text")
    ready(docs.sparkSession)
    return docs.select("doc_id", "text").mapInArrow(signed(k, coordinates), SIGNED)


def posted_members(classes: DataFrame, least: int) -> DataFrame:
    """(node, doc_id, n_shingles, met, weight): classes with ``least`` values at least that another class has too.

    ``met`` holds these values, rarest first; ``weight`` grows with the number of classes that share them, so that it is
    largest for the text that a group of copies was made from.
    """
    posted = classes.select("node", F.explode("signature").alias("value"))
    often = posted.groupBy("value").agg(F.count(F.lit(1)).alias("often")).where("often > 1")
    met = posted.join(often, "value").groupBy("node").agg(F.sort_array(F.collect_list(F.struct("often", "value"))).alias("met")).where(F.size("met") >= least)
    weight = F.aggregate("met.often", F.lit(0.0), lambda a, x: a + F.log2(x))
    return met.select("node", F.col("met.value").alias("met"), weight.alias("weight")).join(classes.select("node", "doc_id", "n_shingles"), "node")


def links(docs: DataFrame, classes: DataFrame, k: int, similarity: int, least: int) -> DataFrame:
    """(a, b): links between classes that join them as all links would."""
    members = settle(posted_members(classes, least), "members")
    post = members.select("node", "n_shingles", "weight", F.explode(F.slice("met", F.lit(1), F.size("met") - least + 1)).alias("value"))
    lists = post.groupBy("value").agg(F.max(F.struct("weight", "node")).alias("head"), F.count(F.lit(1)).alias("length")).where("length > 1")
    placed = settle(post.join(lists, "value").select("value", "node", "n_shingles", F.col("head.node").alias("head")), "postings")
    wanted = placed.select("node").distinct().join(members.select("node", "doc_id"), "node").withColumnRenamed("node", "_n")
    full = docs.select("doc_id", "text").join(wanted, "doc_id").select("text").mapInArrow(whole_sets(k), "node long, shingles array<long>")
    # A text of a repeated id may be another class's, or the same one's twice.
    sets = full.repartition("node").dropDuplicates(["node"]).persist(StorageLevel.MEMORY_AND_DISK)

    def confirm(pairs: DataFrame) -> DataFrame:
        """Of (a, b) those that collide often enough and whose full sets are similar."""
        m = [members.select(F.col("node").alias(x), F.col("met").alias(f"met_{x}")) for x in "ab"]
        near = pairs.join(m[0], "a").join(m[1], "b").where(F.size(F.array_intersect("met_a", "met_b")) >= least).select("a", "b")
        s = [sets.select(F.col("node").alias(x), F.col("shingles").alias(f"set_{x}")) for x in "ab"]
        both = settle(near, "pairs").join(s[0], "a").join(s[1], "b").select("a", "b", F.size("set_a").alias("na"), F.size("set_b").alias("nb"), F.size(F.array_intersect("set_a", "set_b")).alias("common"))
        return settle(both.where(F.lit(100) * F.col("common") >= similarity * (F.col("na") + F.col("nb") - F.col("common"))).select("a", "b"), "confirmed")

    ordered = lambda x, y: (F.least(x, y).alias("a"), F.greatest(x, y).alias("b"))
    found = confirm(placed.where("head <> node").select(*ordered("head", "node")).distinct())
    # What is left of lists whose members are in several components.
    parts = components(found).withColumnRenamed("node", "_n")
    now = placed.join(parts, F.col("node") == F.col("_n"), "left").select("value", "node", "n_shingles", F.coalesce("component", "node").alias("part"))
    ends = now.groupBy("value").agg(F.min("part").alias("low"), F.max("part").alias("high")).where("low < high").select("value")
    left = settle(now.join(ends, "value", "left_semi").select("node", "n_shingles", "part").distinct(), "open")
    # A link to another component needs many shingles that other components hold too, the more the larger the sets. Two
    # such sets share one of their rarest; the smaller of them needs more of its own, so it is posted under fewer.
    shingles = settle(sets.join(left, "node").select("node", "part", F.explode("shingles").alias("shingle")), "shingles")
    across = shingles.groupBy("shingle").agg(F.count(F.lit(1)).alias("often"), F.min("part").alias("low"), F.max("part").alias("high")).where("low < high").select("shingle", "often")
    held = shingles.join(across, "shingle").groupBy("node").agg(F.sort_array(F.collect_list(F.struct("often", "shingle"))).alias("held")).join(left, "node").withColumn("u", F.size("held"))
    need = lambda top, bottom: F.ceil(F.lit(top) * F.col("n_shingles") / bottom).cast("int")
    as_larger, as_smaller = F.col("u") - need(similarity, 100) + 1, F.col("u") - need(2 * similarity, 100 + similarity) + 1
    first = held.where(as_larger > 0).select("node", "n_shingles", "part", "u", as_smaller.alias("short"), F.posexplode(F.slice("held", F.lit(1), as_larger)).alias("place", "x"))
    rare = settle(first.select("node", "n_shingles", "part", (F.col("u") - F.col("place")).alias("rest"), "x.shingle", (F.col("place") < F.col("short")).alias("short")), "rare")
    x, y = (rare.select("shingle", "short", F.col("node").alias(i), F.col("part").alias(f"p{i}"), F.col("n_shingles").alias(f"n{i}"), F.col("rest").alias(f"r{i}")) for i in "ab")
    smaller = (F.col("na") < F.col("nb")) | ((F.col("na") == F.col("nb")) & (F.col("a") < F.col("b")))
    fits = (F.lit(100) * F.col("na") >= F.lit(similarity) * F.col("nb")) & ((100 + similarity) * F.least("ra", "rb") >= similarity * (F.col("na") + F.col("nb")))
    rest = x.where("short").drop("short").join(y.drop("short"), "shingle").where(smaller & (F.col("pa") != F.col("pb")) & fits).select("a", "b").distinct()
    found = settle(found.unionAll(confirm(rest)), "links")
    sets.unpersist()
    return found


def classes(docs: DataFrame, k: int = 5, similarity: int = 80, coordinates: int = COORDINATES, least: int = LEAST) -> DataFrame:
    """One row a document: doc_id, n_shingles, class_id (smallest id with an equal set), component_id, kept."""
    with scratch(docs.sparkSession):
        signed_docs = settle(signatures(docs, k, coordinates), "signatures")
        filled = signed_docs.where("n_shingles > 0 AND doc_id IS NOT NULL").withColumnRenamed("set_a", "node")
        distinct = settle(filled.groupBy("node", "set_b", "n_shingles").agg(F.min("doc_id").alias("doc_id"), F.first("signature").alias("signature")), "classes")
        found = links(docs, distinct, k, similarity, least)
        again = filled.groupBy("doc_id").agg(F.min("node").alias("a"), F.max("node").alias("z"), F.count(F.lit(1)).alias("n")).where("n > 1 AND a < z").select("doc_id", "a")
        same_id = filled.select("doc_id", F.col("node").alias("b")).join(again, "doc_id").where("a < b").select("a", "b").distinct()
        parts = components(found.unionAll(same_id)).withColumnRenamed("node", "_n")
        named = distinct.join(parts, F.col("node") == F.col("_n"), "left").select("node", "doc_id", F.coalesce("component", "node").alias("part"))
        least_id = named.groupBy("part").agg(F.min("doc_id").alias("component_id"))
        by_class = named.join(least_id, "part").select(F.col("node").alias("set_a"), F.col("doc_id").alias("class_id"), "component_id")
        known = F.col("doc_id").isNotNull() & (F.col("n_shingles") > 0)
        own = lambda c: F.when(F.col("doc_id").isNotNull(), F.coalesce(c, "doc_id")).alias(c)
        out = signed_docs.select("doc_id", "n_shingles", F.when(known, F.col("set_a")).alias("set_a")).join(by_class, "set_a", "left").select("doc_id", "n_shingles", own("class_id"), own("component_id"))
        return settle(out.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id"))), "near-classes", keep=True)


def clean(docs: DataFrame, k: int = 5, similarity: int = 80) -> DataFrame:
    """One document of each component stays, with all columns; rows that repeat an id stay with it."""
    gone = classes(docs, k, similarity).where("NOT kept").select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti")


def digest(docs: DataFrame) -> DataFrame:
    """The fixed columns of the operator's query: four-word shingles, similarity 0.8."""
    return classes(docs, k=4, similarity=80).select("doc_id", "n_shingles", "component_id", "kept")
