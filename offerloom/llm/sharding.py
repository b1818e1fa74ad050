"""Two-pass external shuffle into shards (DataFrame functions only).

Pass one scatters records uniformly into buckets that fit in memory, by a seeded hash of the whole
record. Pass two brings each bucket into a fixed order, permutes it by Fisher-Yates (Spark's
``shuffle``) and numbers its records; the running number over all buckets deals the records out
to shards in turn, so that shard counts differ by one at most and slots have no gaps.

Defined cases: a null text has size 16 and the checksum of no bytes; equal rows are dealt
separately, whichever of them comes first; an empty table gives no rows; all columns are kept.
A key, source or text that many rows share changes nothing: buckets are drawn from the hash of the
record and, for equal records, from their file position.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .stage import has, settle

BUCKET_BYTES = 16 << 20
OVERHEAD = 16
#: More buckets than this are joined by a shuffle.
BROADCAST_BUCKETS = 500_000


def record_size(text: str = "text"):
    """UTF-8 bytes of the text and a fixed share for the record."""
    return (F.coalesce(F.octet_length(F.col(text)), F.lit(0)) + OVERHEAD).cast("long")


def n_buckets(docs: DataFrame, bucket_bytes: int = BUCKET_BYTES) -> int:
    total = docs.agg(F.sum(record_size())).first()[0] or 0
    return max(1, -(-total // bucket_bytes))


def shuffled(docs: DataFrame, seed: int = 7, bucket_bytes: int = BUCKET_BYTES) -> DataFrame:
    """All columns of ``docs`` under ``record``, with ``bucket`` and ``place``, its place in the permuted bucket."""
    buckets = n_buckets(docs, bucket_bytes)
    drawn = F.xxhash64(F.lit(seed), *(F.col(c) for c, t in docs.dtypes if "map<" not in t))
    at = docs.select(F.struct(*docs.columns).alias("record"), drawn.alias("h"), F.monotonically_increasing_id().alias("m"))
    scattered = at.withColumn("bucket", F.pmod(F.xxhash64(F.lit(seed + 1), "h", "m"), F.lit(buckets)).cast("int"))
    dealt = scattered.repartition(buckets, "bucket")
    held = dealt.groupBy("bucket").agg(F.collect_list(F.struct("h", "m", "record")).alias("held"))
    fixed = held.select("bucket", F.sort_array("held").alias("held")).sortWithinPartitions("bucket")
    permuted = fixed.select("bucket", F.shuffle("held", F.lit(seed)).alias("held"))
    return permuted.select("bucket", F.posexplode("held").alias("place", "x")).select("bucket", F.col("place").cast("long").alias("place"), F.col("x.record").alias("record"))


def shard(docs: DataFrame, shards: int = 40, seed: int = 7, bucket_bytes: int = BUCKET_BYTES) -> DataFrame:
    """Columns of ``docs`` under ``record``, ``shard`` and ``slot``."""
    has(docs, "doc_id", "text")
    if shards < 1:
        raise ValueError("shards: at least 1")
    placed = settle(shuffled(docs, seed, bucket_bytes), "shuffled")  # the permutation is drawn once
    counts = placed.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))
    before = counts.select(F.col("bucket").alias("_b"), (F.sum("n").over(Window.orderBy("bucket")) - F.col("n")).alias("before"))
    if n_buckets(docs, bucket_bytes) <= BROADCAST_BUCKETS:  # two numbers a bucket
        before = F.broadcast(before)
    number = F.col("before") + F.col("place")
    return placed.join(before, F.col("bucket") == F.col("_b")).select("record", F.pmod(number, F.lit(shards)).cast("int").alias("shard"), F.floor(number / shards).cast("long").alias("slot"))


def write(docs: DataFrame, path: str, shards: int = 40, seed: int = 7) -> None:
    """Shards as folders of Parquet files, each in slot order."""
    out = shard(docs, shards, seed).select("shard", "slot", "record.*")
    out.repartition(shards, "shard").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)


def digest(docs: DataFrame, shards: int = 40) -> DataFrame:
    """The fixed columns of the operator's query."""
    dealt = shard(docs.select("doc_id", "text"), shards)
    text = F.coalesce(F.col("record.text"), F.lit(""))
    return dealt.select(
        F.col("record.doc_id").alias("doc_id"), (F.octet_length(text) + OVERHEAD).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard")
    )
