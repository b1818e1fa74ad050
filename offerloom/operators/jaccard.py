"""Exact join of token sets with Jaccard of 0.8 or more, in which tokens are 64-bit digests and equal sets are one class.

Tokens are ordered by about how many rows hold them (counted by hash bucket; any order gives the same pairs). Two sets meet at
the tokens of their prefixes. Whole sets are sent once to the component of the pairs that met, or, of a large component, to
those cells of two of its strips that they have a pair in, and are compared there.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .matching import connected_components, settle

BUCKETS = 1 << 23
RUN = 1 << 18  # tokens sorted at once
SHARD = 2000  # sets that one group compares
WORDS = 4  # 64-bit words in which a set marks whether an odd number of its tokens fell on each bit
PREFIX = "id long, block string, n int, h long, p array<long>, m array<long>"
PAIRS = "block string, x long, y long, common long"


def _levels(sets: DataFrame) -> np.ndarray:
    """For each bucket of digests: the logarithm of how often its tokens occur."""
    counts = sets.select(F.explode("s").alias("k")).groupBy(F.pmod("k", F.lit(BUCKETS)).cast("int").alias("b")).agg(F.count(F.lit(1)).alias("n"))
    found = counts.select("b", F.floor(F.log2("n") * 4).cast("byte").alias("v")).toArrow()
    out = np.zeros(BUCKETS, dtype=np.uint8)
    out[found["b"].to_numpy()] = found["v"].to_numpy()
    return out


def _mixed(k: np.ndarray) -> np.ndarray:
    k = k.view(np.uint64)
    k = (k ^ (k >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return (k ^ (k >> np.uint64(32))) * np.uint64(0x94D049BB133111EB)


def _prefixes(levels: np.ndarray):
    """Of each set: a digest, its size, its first tokens by level and its marks."""

    def some(rows: pa.RecordBatch) -> pa.RecordBatch:
        lists = rows.column("s")
        ends = lists.offsets.to_numpy()
        n = np.diff(ends)
        tokens = lists.flatten().to_numpy()
        first = ends[:-1] - ends[0]
        owner = np.repeat(np.arange(len(n)), n)
        level = levels[tokens % BUCKETS]
        order = np.lexsort((tokens, level, owner))
        keep = n - -(-n * 8 // 10) + 1
        at = order[np.repeat(first - (np.cumsum(keep) - keep), keep) + np.arange(keep.sum())]
        mixed, bits = _mixed(tokens), 64 * WORDS
        digest = np.add.reduceat(mixed, first).view(np.int64)
        odd = np.bincount(owner * bits + (mixed >> np.uint64(40)).astype(np.int64) % bits, minlength=len(n) * bits) % 2
        marks = pa.array(np.packbits(odd.astype(np.uint8)).view(np.int64))
        words = pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1) * WORDS, pa.int32()), marks)
        cuts = pa.array(np.concatenate([[0], np.cumsum(keep)]), pa.int32())
        return pa.RecordBatch.from_arrays([rows.column("id").cast(pa.int64()), rows.column("block"), pa.array(n, pa.int32()), pa.array(digest), pa.ListArray.from_arrays(cuts, pa.array(tokens[at])), words], [c.split()[0] for c in PREFIX.split(", ")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            size, a = np.cumsum(np.diff(rows.column("s").offsets.to_numpy())), 0
            while a < rows.num_rows:
                b = max(a + 1, int(np.searchsorted(size, (size[a - 1] if a else 0) + RUN, side="right")))
                yield some(rows.slice(a, b - a))
                a = b

    return run


def _compared(key, pairs: pa.Table, sets: pa.Table) -> pa.Table:
    lists = sets["s"].combine_chunks()
    lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
    ends = lists.offsets.to_numpy().astype(np.int64)
    ends -= ends[0]
    _, code = np.unique(lists.flatten().to_numpy(), return_inverse=True)
    place = {c: i for i, c in enumerate(zip(sets["k"].to_pylist(), sets["block"].to_pylist(), sets["h"].to_pylist(), strict=True))}
    names = list(zip(pairs["k"].to_pylist(), pairs["block"].to_pylist(), strict=True))
    x, y = (np.array([place[(*k, h)] for k, h in zip(names, pairs[c].to_pylist(), strict=True)], dtype=np.int64) for c in "xy")
    common, mark, size = np.zeros(len(x), dtype=np.int64), np.zeros(len(code) + 1, dtype=bool), np.diff(ends)
    order = np.argsort(x, kind="stable")
    cuts = np.flatnonzero(np.diff(x[order], prepend=-1, append=-1))
    for a, b in zip(cuts[:-1], cuts[1:], strict=True):
        own = code[ends[x[order[a]]] : ends[x[order[a]] + 1]]
        mark[own] = True
        for c in range(a, b, 500):
            some = order[c : min(b, c + 500)]
            others = y[some]
            n = size[others]
            begin = np.cumsum(n) - n
            common[some] = np.add.reduceat(mark[code[np.repeat(ends[others] - begin, n) + np.arange(n.sum())]], begin, dtype=np.int64)
        mark[own] = False
    ok = np.flatnonzero(10 * common >= 8 * (size[x] + size[y] - common))
    return pa.table({"block": pairs["block"].take(pa.array(ok)), "x": pairs["x"].take(pa.array(ok)), "y": pairs["y"].take(pa.array(ok)), "common": common[ok]})


def similar_sets(rows: DataFrame, tokens) -> DataFrame:
    """(id_a, id_b, block, common), id_a < id_b: rows of (id, block, text) of one block whose sets of tokens, made by ``tokens`` of the text, have Jaccard of 0.8 or more."""
    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = rows.where("id IS NOT NULL AND block IS NOT NULL AND text IS NOT NULL")
    digests = lambda df, *keep: df.select(*keep, F.array_distinct(F.transform(tokens(F.col("text")), lambda t: F.xxhash64(t))).alias("s")).where(F.size("s") > 0)
    sets = digests(rows, "id", "block")
    first = settle(sets.mapInArrow(_prefixes(_levels(sets)), PREFIX), "prefixes")
    classes = settle(first.groupBy("block", "h", "n").agg(F.min("id").alias("one"), F.collect_list("id").alias("ids"), F.first("m").alias("m")), "classes")
    posted = first.select("block", "h", "n", F.posexplode("p").alias("i", "k"))
    # Copies of one class are taken out where its tokens meet; a token of many classes meets itself with sizes and places in reach only.
    posted = posted.repartition(n, "k", "block").dropDuplicates(["k", "block", "h"])
    side = lambda s: posted.select("block", "k", *(F.col(c).alias(f"{c}_{s}") for c in ("h", "n", "i")))
    reach = F.least("i_a", "i_b") + 1 + F.least(F.col("n_a") - F.col("i_a") - 1, F.col("n_b") - F.col("i_b") - 1)
    met = side("a").join(side("b").hint("merge"), ["k", "block"]).where("h_a < h_b AND 10 * least(n_a, n_b) >= 8 * greatest(n_a, n_b)").where(18 * reach >= 8 * (F.col("n_a") + F.col("n_b")))
    # The prefix that ends first in the order has no further token in common with the other set: what is left of it bounds the rest.
    counted = met.groupBy("block", F.col("h_a").alias("x"), F.col("h_b").alias("y"), "n_a", "n_b").agg(F.count(F.lit(1)).alias("c"))
    rest = F.greatest(*(F.ceil(F.col(c) * 8 / 10) - 1 for c in ("n_a", "n_b")))
    pairs = settle(counted.where(18 * (F.col("c") + rest) >= 8 * (F.col("n_a") + F.col("n_b"))).select("block", "x", "y"), "candidates")
    # Every token that one set alone holds turns one mark, so that sets with more different marks than tokens they may differ in are apart.
    marks = lambda c: classes.select("block", F.col("h").alias(c), F.col("n").alias(f"n_{c}"), F.col("m").alias(f"m_{c}"))
    turned = F.aggregate(F.zip_with("m_x", "m_y", lambda p, q: F.bit_count(p.bitwiseXOR(q))), F.lit(0), lambda t, v: t + v)
    pairs = pairs.join(marks("x"), ["block", "x"]).join(marks("y"), ["block", "y"]).where(9 * turned <= F.col("n_x") + F.col("n_y"))
    pairs = settle(pairs.select("block", "x", "y"), "alike")
    part = connected_components(pairs.select(F.col("x").alias("id_a"), F.col("y").alias("id_b")))
    parts = part.groupBy("cluster_id").agg(F.ceil(F.count(F.lit(1)) / SHARD).cast("int").alias("strips"))
    nodes = settle(part.join(parts, "cluster_id").select(F.col("node").alias("h"), F.col("cluster_id").alias("c"), "strips", F.pmod(F.xxhash64("node"), "strips").cast("int").alias("strip")), "nodes")
    cell = lambda p, q: F.xxhash64("c", F.least(p, q), F.greatest(p, q)).alias("k")
    other = nodes.select(F.col("h").alias("y"), F.col("strip").alias("other"))
    pairs = settle(pairs.join(nodes.withColumnRenamed("h", "x"), "x").join(other, "y").select("block", "x", "y", cell("strip", "other")), "pairs")
    each = pairs.select("block", "k", F.explode(F.array("x", "y")).alias("h")).distinct().groupBy("block", "h").agg(F.collect_list("k").alias("ks"))
    wanted = settle(classes.select("block", "h", "one").join(each, ["block", "h"]), "wanted")
    shards = max(1, -(-int(wanted.agg(F.coalesce(F.sum(F.size("ks")), F.lit(0))).head()[0]) // SHARD))
    shard = F.pmod(F.xxhash64("k"), F.lit(shards)).alias("shard")
    held = rows.join(wanted.withColumnRenamed("block", "_b"), (F.col("id") == F.col("one")) & (F.col("block") == F.col("_b"))).select("block", "h", "ks", "text")
    whole = digests(held, "block", "h", "ks").select("block", "h", F.explode("ks").alias("k"), "s").select("*", shard)
    found = pairs.select("*", shard).groupBy("shard").cogroup(whole.groupBy("shard")).applyInArrow(_compared, PAIRS)
    ids = lambda s: classes.select("block", F.col("h").alias(s), F.col("ids").alias(f"ids_{s}"))
    across = settle(found, "found").join(ids("x"), ["block", "x"]).join(ids("y"), ["block", "y"]).select("block", "common", F.explode("ids_x").alias("u"), "ids_y").select("block", "common", "u", F.explode("ids_y").alias("v"))
    inside = classes.where(F.size("ids") > 1).select("block", F.col("n").cast("long").alias("common"), F.explode("ids").alias("u"), "ids").select("block", "common", "u", F.explode("ids").alias("v")).where("u < v")
    return across.unionAll(inside).select(F.least("u", "v").alias("id_a"), F.greatest("u", "v").alias("id_b"), "block", "common")
