"""Vector best-fit packing of encoded documents into sequences.

A document is its ids and an end id. Longer ones are cut into whole sequences, which need no search; the
rest of each document, its first piece, is packed: in a group of documents drawn by hash, longest first,
each rest goes to the open sequence that fits best. A sequence has three residual capacities (tokens,
documents, attention cost as the sum of squared lengths) and must hold all three; "fits best" is the smallest
norm of what would be left over (``norm``) or the smallest weighted dot product of demand and residual (``dot``).

Defined cases: a null or empty text is the end id alone; ties go to the sequence opened first; equal rows are
packed separately; an empty table gives no rows; further columns are ignored by ``pack`` and kept by ``sequences``.
Groups have about ``GROUP`` documents whatever the input's size, so memory is bounded and a group loses at most
its last sequence.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .batches import listed, runs
from .stage import has, ready, settle
from .tokens import encoder

GROUP = 16_384


@dataclass(frozen=True)
class Capacity:
    """What a sequence holds, and the weights of the three in the choice.

    A piece that exceeds the attention cost by itself stands alone in its sequence.
    """

    tokens: int = 2048
    documents: int = 2048
    attention: int = 2048 * 2048
    weights: tuple = (1.0, 0.01, 0.05)
    choose: str = "norm"

    def __post_init__(self):
        if self.choose not in ("norm", "dot"):
            raise ValueError("choose: norm or dot")
        if min(self.tokens, self.documents, self.attention) < 1:
            raise ValueError("capacities: at least 1")


def best_fit(lengths: np.ndarray, capacity: Capacity) -> tuple[np.ndarray, np.ndarray]:
    """(sequence, offset) of every item, items taken longest first."""
    full = np.array([capacity.tokens, capacity.documents, capacity.attention], dtype=np.float64)
    weight = np.asarray(capacity.weights) / full**2
    norm = capacity.choose == "norm"
    shortest = lengths.min(initial=capacity.tokens + 1)
    left = np.empty((3, len(lengths)))  # residual capacities of open sequences, in the order they were opened
    name = np.empty(len(lengths), dtype=np.int64)
    n_open = n_opened = 0
    where, offset = np.empty(len(lengths), dtype=np.int64), np.empty(len(lengths), dtype=np.int64)
    for done, i in enumerate(np.argsort(-lengths, kind="stable")):
        need = np.array([lengths[i], 1.0, float(lengths[i]) ** 2])
        b = n_open
        if n_open:
            after = left[:, :n_open] - need[:, None]
            cost = weight @ (after * after) if norm else (weight * need) @ left[:, :n_open]
            for rest in after:
                cost[rest < 0] = np.inf
            best = int(cost.argmin())
            if cost[best] < np.inf:
                b = best
        if b == n_open:
            left[:, b], name[b] = full, n_opened
            n_open, n_opened = n_open + 1, n_opened + 1
        where[i], offset[i] = name[b], capacity.tokens - left[0, b]
        left[:, b] -= need
        if done % 64 == 63:  # sequences that cannot take the shortest item close
            stay = np.flatnonzero((left[0, :n_open] >= shortest) & (left[1, :n_open] >= 1))
            n_open = len(stay)
            left[:, :n_open], name[:n_open] = left[:, stay], name[stay]
    return where, offset


def pieces_of(ids: np.ndarray, tokens: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces: the first may be shorter."""
    first = (len(ids) - 1) % tokens + 1
    return [(0, first), *((s, tokens) for s in range(first, len(ids), tokens))]


def encoded(path: str | None, tokens: int, end: int, with_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(path).encode
        tail = int(end).to_bytes(4, "little")
        for rows, texts in runs(batches):
            ids = [encode(t.decode()) + tail for t in texts]
            sums = [np.array([zlib.crc32(x[4 * s : 4 * (s + n)]) for s, n in pieces_of(np.empty(len(x) // 4), tokens)], dtype=np.int64) for x in ids]
            columns = [rows.column("doc_id"), pa.array([len(x) // 4 for x in ids], pa.int64()), listed(sums, pa.int64())]
            yield pa.RecordBatch.from_arrays(columns + ([pa.array(ids, pa.binary())] if with_ids else []), ["doc_id", "n_ids", "sums"] + ["ids"] * with_ids)

    return run


def packed(capacity: Capacity):
    size = capacity.tokens

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        group = key[0].as_py()
        n = table.column("n_ids").to_numpy()
        sums = table.column("sums").combine_chunks()
        first_sum = sums.flatten().to_numpy()
        count = -(-n // size)
        order = np.lexsort((first_sum[np.concatenate([[0], np.cumsum(count)])[:-1]], table.column("doc_id").fill_null(-1).to_numpy(), n))
        rest = (n - 1) % size + 1
        where, offset = np.empty(len(n), dtype=np.int64), np.empty(len(n), dtype=np.int64)
        where[order], offset[order] = best_fit(rest[order], capacity)
        row = np.repeat(np.arange(len(n)), count)
        piece = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
        later = piece > 0
        sequence = where[row]
        sequence[later] = where.max(initial=-1) + 1 + np.arange(later.sum())
        start = np.where(later, rest[row] + (piece - 1) * size, 0)
        out = {
            "doc_id": table.column("doc_id").take(pa.array(row)), "piece": piece.astype(np.int32), "start": start, "length": np.where(later, size, rest[row]),
            "ids_crc32": first_sum, "sequence_id": sequence + (group << 32), "offset": np.where(later, 0, offset[row]),
        }
        return pa.table(out)

    return run


def pack(docs: DataFrame, capacity: Capacity | None = None, vocabulary: str | None = None, end: int = 0, group: int = GROUP) -> DataFrame:
    """One row a piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    has(docs, "doc_id", "text")
    capacity = capacity or Capacity()
    spark = docs.sparkSession
    ready(spark)
    groups = max(1, -(-docs.count() // group))
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    known = settle(slim.mapInArrow(encoded(vocabulary, capacity.tokens, end, False), "doc_id long, n_ids long, sums array<long>"), "encoded")
    dealt = known.withColumn("group", F.pmod(F.xxhash64("doc_id", "n_ids", "sums", F.monotonically_increasing_id()), F.lit(groups)))
    return dealt.groupBy("group").applyInArrow(packed(capacity), "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def sequences(docs: DataFrame, capacity: Capacity | None = None, vocabulary: str | None = None, end: int = 0) -> DataFrame:
    """One row a sequence: sequence_id, n_ids, doc_ids, lengths and ids (little-endian unsigned 32-bit), in offset order."""
    capacity = capacity or Capacity()
    placed = pack(docs, capacity, vocabulary, end)
    slim = docs.select(F.col("doc_id").cast("long").alias("_d"), F.col("text")).dropDuplicates(["_d", "text"]).withColumnRenamed("_d", "doc_id")
    ids = slim.mapInArrow(encoded(vocabulary, capacity.tokens, end, True), "doc_id long, n_ids long, sums array<long>, ids binary")
    # A repeated id may have several texts: pieces tell them apart by their checksums.
    each = ids.select(F.col("doc_id").alias("_d"), "ids", F.posexplode("sums").alias("_piece", "_sum")).dropDuplicates(["_d", "_piece", "_sum"])
    both = placed.join(each, placed["doc_id"].eqNullSafe(each["_d"]) & (placed["piece"] == each["_piece"]) & (placed["ids_crc32"] == each["_sum"]))
    cut = both.withColumn("ids", F.substring("ids", (4 * F.col("start") + 1).cast("int"), (4 * F.col("length")).cast("int")))
    in_order = cut.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", "doc_id", "length", "ids"))).alias("x"))
    joined = F.aggregate("x", F.lit(b""), lambda a, p: F.concat(a, p["ids"]))
    return in_order.select("sequence_id", F.aggregate("x.length", F.lit(0).cast("long"), lambda a, v: a + v).alias("n_ids"), F.col("x.doc_id").alias("doc_ids"), F.col("x.length").alias("lengths"), joined.alias("ids"))


def digest(docs: DataFrame) -> DataFrame:
    """The fixed columns of the operator's query."""
    return pack(docs)
