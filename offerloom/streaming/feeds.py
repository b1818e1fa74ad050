"""Streaming operators on a replayed event or offer feed.

Each query starts a stream over the table's file, runs all that is there (``availableNow``) into Parquet beside the
checkpoint and returns what was written, so that it can be compared with its batch twin.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import StructType

from offerloom.operators import codes, matching
from offerloom.plans.registry import query
from offerloom.plans.workloads import BEST, PAIRS, index_of, offers_of, rounded

C, L = F.col, F.lit


def event_stream(spark: SparkSession, sf_dir: str, table: str = "events") -> DataFrame:
    """A table's Parquet file as a stream, a file a micro-batch."""
    schema = spark.read.parquet(f"{sf_dir}/{table}.parquet").schema
    path = f"{sf_dir}/{table}.parquet" if table.endswith("/") else f"{sf_dir}/{table}*.parquet"
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


def new_folder(spark: SparkSession, name: str) -> str:
    return f"{matching.stage_folder(spark)}/{name}-{uuid.uuid4().hex}"


def by_batch(stream: DataFrame, folder: str, work: Callable[[DataFrame], DataFrame] = lambda b: b, mode: str = "append") -> None:
    """Runs what is there; each micro-batch replaces its own folder of ``work``'s rows, so that one run twice counts once."""

    def keep(batch: DataFrame, n: int) -> None:
        work(batch).write.mode("overwrite").parquet(f"{folder}/rows/batch={n}")

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", f"{folder}/checkpoint").outputMode(mode).trigger(availableNow=True).start().awaitTermination()


def drained(stream: DataFrame, mode: str = "append", keys=()) -> DataFrame:
    """The stream's whole result: of ``append`` all rows, of ``complete`` the last batch's, of ``update`` the last of each of ``keys``."""
    spark, folder = stream.sparkSession, new_folder(stream.sparkSession, "stream")
    if mode == "append":
        stream.writeStream.format("parquet").option("path", f"{folder}/rows").option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{folder}/rows")
    by_batch(stream, folder, mode=mode)
    rows = spark.read.schema(StructType([*stream.schema.fields]).add("batch", "long")).parquet(f"{folder}/rows")
    if mode == "complete":
        return rows.join(F.broadcast(rows.agg(F.max("batch").alias("batch"))), "batch", "left_semi").drop("batch")
    others = [c for c in stream.columns if c not in keys]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*others), "batch").alias("last")).select(*keys, "last.*")


def _windowed(window):
    def run(spark, sf_dir):
        e = event_stream(spark, sf_dir).withColumn("ts", C("ts").cast("timestamp")).withWatermark("ts", "1 day")
        out = drained(e.groupBy(window(C("ts")).alias("w"), "event_type").agg(F.count(L(1)).alias("n")), "complete")
        return out.select(F.unix_seconds("w.start").alias("start"), "event_type", "n")

    return run


query("SELECT cast(floor(epoch(ts) / 3600) * 3600 AS bigint) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2", "op_stream_tumbling")(_windowed(lambda c: F.window(c, "1 hour")))
query("SELECT cast(floor(epoch(ts) / 1800) * 1800 AS bigint) - k * 1800 AS start, event_type, count(*) AS n FROM events CROSS JOIN (SELECT unnest([0, 1]) AS k) GROUP BY 1, 2", "op_stream_sliding")(_windowed(lambda c: F.window(c, "1 hour", "30 minutes")))


@query("SELECT user_id, count(*) AS sessions FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS b FROM events) WHERE b IS NULL OR ts - b >= INTERVAL 2 HOUR GROUP BY 1")
def op_stream_session(spark, sf_dir):
    e = event_stream(spark, sf_dir).withColumn("ts", C("ts").cast("timestamp")).withWatermark("ts", "1 day")
    s = drained(e.groupBy(F.session_window("ts", "2 hours").alias("w"), "user_id").agg(F.count(L(1)).alias("n")), "complete")
    return s.groupBy("user_id").agg(F.count(L(1)).alias("sessions"))


@query("SELECT DISTINCT user_id, event_type FROM events")
def op_stream_dedup(spark, sf_dir):
    e = event_stream(spark, sf_dir).withColumn("ts", C("ts").cast("timestamp")).withWatermark("ts", "365 days")
    return drained(e.dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type"))


@query("SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def op_stream_static_join(spark, sf_dir):
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_mktsegment")
    return drained(event_stream(spark, sf_dir).join(customers, C("user_id") == C("c_custkey")).select("event_id", "c_mktsegment"))


@query("SELECT a.event_id AS a, b.event_id AS b FROM events AS a JOIN events AS b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def op_stream_interval_join(spark, sf_dir):
    side = lambda kind, n: event_stream(spark, sf_dir).where(C("event_type") == kind).select(C("event_id").alias(n), C("user_id").alias(f"u{n}"), C("ts").cast("timestamp").alias(f"t{n}")).withWatermark(f"t{n}", "1 hour")
    x, y = side("view", "a"), side("purchase", "b")
    return drained(x.join(y, F.expr("ua = ub AND tb >= ta AND tb <= ta + INTERVAL 1 HOUR")).select("a", "b"))


def latest_value(key, frames, state: GroupState):
    """Keeps and emits a key's latest event."""
    best = state.get if state.exists else (pd.Timestamp.min, -1)
    for f in frames:
        if len(f):
            r = f.sort_values(["ts", "event_id"]).iloc[-1]
            best = max(best, (r["ts"], int(r["event_id"])))
    state.update(best)
    yield pd.DataFrame({"user_id": [key[0]], "last_event": [best[1]]})


@query("SELECT user_id, arg_max(event_id, ts) AS last_event FROM events GROUP BY 1")
def op_stream_stateful(spark, sf_dir):
    e = event_stream(spark, sf_dir).select("user_id", C("ts").cast("timestamp").alias("ts"), "event_id")
    s = e.groupBy("user_id").applyInPandasWithState(latest_value, "user_id long, last_event long", "ts timestamp, id long", "update", GroupStateTimeout.NoTimeout)
    return drained(s, "update", ["user_id"])


DAY = 86_400


@query(f"SELECT cast(floor(epoch(ts) / {DAY}) * {DAY} AS bigint) AS start, count(*) AS n FROM events GROUP BY 1 HAVING start + {DAY} <= (SELECT epoch(max(ts)) - 600 FROM events)")
def op_stream_late(spark, sf_dir):
    """Counts of an appending stream: days are emitted once the watermark has passed them, later rows are dropped.

    The feed replays the table in three files: its first half by time, its second half, and the first day's rows once
    more, which are late by then and count nowhere.
    """
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select(C("ts").cast("timestamp").alias("ts"))
    low, high = e.agg(F.unix_seconds(F.min("ts")), F.unix_seconds(F.max("ts"))).first()
    feed, second = new_folder(spark, "feed"), F.unix_seconds("ts")
    if low is None:
        return e.select(second.alias("start"), L(0).cast("long").alias("n"))
    middle = (low + high) // 2
    for part in (e.where(second < middle), e.where(second >= middle), e.where(second < low // DAY * DAY + DAY)):
        part.coalesce(1).write.mode("append").parquet(feed)  # a file a micro-batch, in the order of writing
    late = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(feed).withWatermark("ts", "10 minutes")
    return drained(late.groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(L(1)).alias("n"))).select(F.unix_seconds("w.start").alias("start"), "n")


def offer_feed(offers: DataFrame, files: int = 2) -> DataFrame:
    """Offers as a stream, ``files`` files of them, a file a micro-batch."""
    feed = new_folder(offers.sparkSession, "feed")
    offers.repartition(files, "offer_id").write.parquet(feed)
    return offers.sparkSession.readStream.schema(offers.schema).option("maxFilesPerTrigger", 1).parquet(feed)


@query(f"{BEST} SELECT offer_id, product_code, round(code_score, 6) AS code_score FROM coded")
def op_stream_codes(spark, sf_dir):
    """Codes of an offer feed with frozen statistics: ownership counted before the stream starts, the search corpus as it stands."""
    o = offers_of(spark, sf_dir).select("offer_id", "title", "description", "manufacturer")
    stats, index = matching.settle(codes.token_ownership(o), "ownership"), index_of(spark, sf_dir)
    folder = new_folder(spark, "codes")
    by_batch(offer_feed(o), folder, lambda b: codes.extract_codes(b, index, stats=stats).select("offer_id", "product_code", "code_score"))
    return rounded(spark.read.schema("offer_id long, product_code string, code_score double").parquet(f"{folder}/rows").drop("batch"), "code_score")


def match_batches(new: DataFrame, stored: DataFrame, keys=("manufacturer", "category")) -> DataFrame:
    """(id_a, id_b) of new offers with stored and with new ones, inside the blocks that new offers touch."""
    key = matching.block_key(keys)
    n, s = new.select(C("offer_id").alias("x"), key.alias("block")), stored.select(C("offer_id").alias("y"), key.alias("block"))
    across = n.join(s, "block").select(F.least("x", "y").alias("id_a"), F.greatest("x", "y").alias("id_b"))
    inner = n.join(n.withColumnRenamed("x", "y"), "block").where("x < y").select(C("x").alias("id_a"), C("y").alias("id_b"))
    return across.unionAll(inner)


@query(f"{PAIRS} SELECT id_a, id_b FROM pair")
def incremental_matching(spark, sf_dir):
    """A feed of offers matched as it comes gives the pairs of one batch over all: each micro-batch meets itself and the offers stored before it."""
    o = offers_of(spark, sf_dir).select("offer_id", "manufacturer", "category")
    return matched_feed(offer_feed(o, 3), o.schema)


def matched_feed(stream: DataFrame, schema, keys=("manufacturer", "category")) -> DataFrame:
    """(id_a, id_b) of a stream of offers with new ids."""
    spark = stream.sparkSession
    folder = new_folder(spark, "matched")

    def match(batch: DataFrame, n: int) -> None:
        # A batch run again replaces its own offers and pairs and meets earlier batches only.
        batch.write.mode("overwrite").parquet(f"{folder}/offers/batch={n}")
        every = spark.read.schema(stored).parquet(f"{folder}/offers")
        match_batches(every.where(C("batch") == n), every.where(C("batch") < n), keys).write.mode("overwrite").parquet(f"{folder}/pairs/batch={n}")

    stored = StructType([*schema.fields]).add("batch", "long")
    stream.writeStream.foreachBatch(match).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("id_a long, id_b long").parquet(f"{folder}/pairs").drop("batch")
