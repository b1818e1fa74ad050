"""Token ids in segments, with document borders in Elias-Fano code.

A segment is one record: the ids of consecutive documents as one array of unsigned 16- or 32-bit numbers, and
the ends of its documents as an Elias-Fano sequence: the low bits of each end side by side, the high
bits in unary, and the place of every 64th one for selection. That takes about 2 + log2(ids / documents)
bits a document in place of 64. Segments are written by Spark in Parquet, so that any store Spark knows will do
and failed tasks leave nothing; the payload columns are the binary format.

Defined cases: a null or empty text is the end id alone; null ids stand first; rows that repeat an id stand
together, ordered by text; an empty table gives an empty store.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .batches import runs
from .stage import has, ready, shared_folder
from .tokens import encoder

SEGMENT_IDS = 1 << 20
SAMPLE = 64
#: Starts of more segments than this meet their segments by a shuffle.
BROADCAST_SEGMENTS = 500_000
SEGMENT = "part int, number int, n_docs long, n_ids long, width int, low_bits int, doc_ids array<long>, low binary, high binary, samples binary, ids binary"


class EliasFano:
    """A non-decreasing sequence of non-negative numbers in near-minimal space."""

    def __init__(self, n: int, low_bits: int, low: bytes, high: bytes, samples: bytes):
        self.n, self.low_bits, self.low, self.high = n, low_bits, low, high
        self.samples = np.frombuffer(samples, dtype="<u4")

    @classmethod
    def of(cls, values: np.ndarray) -> EliasFano:
        v = np.asarray(values, dtype=np.int64)
        n, top = len(v), int(v[-1]) + 1 if len(v) else 1
        bits = max(0, (top // max(n, 1)).bit_length() - 1)
        low = np.packbits((v[:, None] >> np.arange(bits)) & 1, bitorder="little").tobytes() if bits else b""
        spots = (v >> bits) + np.arange(n)
        unary = np.zeros(int(spots[-1]) + 1 if n else 0, dtype=np.uint8)
        unary[spots] = 1
        return cls(n, bits, low, np.packbits(unary, bitorder="little").tobytes(), spots[::SAMPLE].astype("<u4").tobytes())

    def _low(self, i: int) -> int:
        at = i * self.low_bits
        return (int.from_bytes(self.low[at >> 3 : (at + self.low_bits + 7) >> 3], "little") >> (at & 7)) & ((1 << self.low_bits) - 1)

    def select(self, i: int) -> int:
        """The i-th number: from the sampled place on, count ones in the unary part."""
        if not 0 <= i < self.n:
            raise IndexError(i)
        at, seen = int(self.samples[i // SAMPLE]), i - i % SAMPLE
        while seen < i:
            at += 1
            seen += self.high[at >> 3] >> (at & 7) & 1
        return (at - i) << self.low_bits | self._low(i)

    def all(self) -> np.ndarray:
        ones = np.flatnonzero(np.unpackbits(np.frombuffer(self.high, dtype=np.uint8), bitorder="little"))[: self.n]
        out = (ones - np.arange(self.n)).astype(np.int64) << self.low_bits
        if self.low_bits and self.n:
            each = np.unpackbits(np.frombuffer(self.low, dtype=np.uint8), bitorder="little")[: self.n * self.low_bits].reshape(self.n, self.low_bits)
            out |= each.astype(np.int64) @ (np.int64(1) << np.arange(self.low_bits))
        return out


def segments(path: str | None, end: int, width: int, segment_ids: int):
    kind = "<u2" if width == 2 else "<u4"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(path).encode
        tail = int(end).to_bytes(4, "little")
        part, number = TaskContext.get().partitionId(), 0
        docs: list = []
        ids: list[bytes] = []
        size = 0

        def record() -> pa.RecordBatch:
            ends = EliasFano.of(np.cumsum([len(x) // 4 for x in ids]))
            wide = np.frombuffer(b"".join(ids), dtype="<u4")
            if width == 2 and len(wide) and int(wide.max()) > 0xFFFF:
                raise ValueError("width: ids above 65,535 need 4 bytes")
            flat = wide.astype(kind).tobytes()
            values = [part, number, len(docs), len(flat) // width, width, ends.low_bits, docs, ends.low, ends.high, ends.samples.tobytes(), flat]
            kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.list_(pa.int64()), *[pa.binary()] * 4]
            return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(values, kinds, strict=True)], [x.split()[0] for x in SEGMENT.split(", ")])

        for rows, texts in runs(batches):
            for d, t in zip(rows.column("doc_id").to_pylist(), texts, strict=True):
                x = encode(t.decode()) + tail
                docs.append(d), ids.append(x)
                size += len(x) // 4
                if size >= segment_ids:
                    yield record()
                    docs, ids, size, number = [], [], 0, number + 1
        if docs:
            yield record()

    return run


def write(docs: DataFrame, path: str, vocabulary: str | None = None, end: int = 2, width: int = 2, segment_ids: int = SEGMENT_IDS) -> None:
    """Encodes whole texts, in ascending id order, into a store at ``path``; ``width``: bytes an id (2 needs a vocabulary under 65,536)."""
    has(docs, "doc_id", "text")
    if width not in (2, 4):
        raise ValueError("width: 2 or 4 bytes")
    spark = docs.sparkSession
    ready(spark)
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    parts = max(slim.rdd.getNumPartitions(), int(spark.conf.get("spark.sql.shuffle.partitions")))
    ordered = slim.repartitionByRange(parts, F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    ordered.mapInArrow(segments(vocabulary, end, width, segment_ids), SEGMENT).write.parquet(path)


def listed_docs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for r in batch.to_pylist():
            ends = EliasFano(r["n_docs"], r["low_bits"], r["low"], r["high"], r["samples"]).all()
            starts = np.concatenate([[0], ends[:-1]])
            ids = np.frombuffer(r["ids"], dtype="<u2" if r["width"] == 2 else "<u4").astype("<u4")
            sums = [zlib.crc32(ids[a:b]) for a, b in zip(starts, ends, strict=True)]
            columns = [pa.array(r["doc_ids"], pa.int64()), pa.array(starts + r["before"]), pa.array(ends - starts), pa.array(sums, pa.int64())]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "start", "n_tokens", "ids_crc32"])


def read(spark: SparkSession, path: str) -> DataFrame:
    """One row a document from a store: doc_id, start (ids before it in the whole store), n_tokens, ids_crc32."""
    ready(spark)
    stored = spark.read.parquet(path)
    order = Window.orderBy("part", "number")
    before = stored.select("part", "number", "n_ids").select(F.col("part").alias("p"), F.col("number").alias("q"), (F.sum("n_ids").over(order) - F.col("n_ids")).alias("before"))
    if before.count() <= BROADCAST_SEGMENTS:  # three numbers a segment; payloads then stay where they are
        before = F.broadcast(before)
    both = stored.join(before, (F.col("part") == F.col("p")) & (F.col("number") == F.col("q"))).drop("p", "q")
    return both.mapInArrow(listed_docs, "doc_id long, start long, n_tokens long, ids_crc32 long")


def digest(docs: DataFrame) -> DataFrame:
    """Writes the store in the shared folder and reads it back."""
    import uuid

    spark = docs.sparkSession
    path = f"{shared_folder(spark)}/token-store-{uuid.uuid4().hex}"
    write(docs, path)
    return read(spark, path)
