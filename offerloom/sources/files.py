"""Offer feeds in and stage tables out."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

OFFER_SCHEMA = "offer_id long, merchant_id long, title string, description string, manufacturer_raw string, category string, price double, upc string"


def load_table(spark: SparkSession, sf_dir: str, name: str, columns=None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_offers(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = OFFER_SCHEMA, mode: str = "PERMISSIVE", **options) -> DataFrame:
    """An offer feed: parquet, orc, csv, json, xml or text; bad records of text formats go to ``_corrupt_record``."""
    if fmt == "text":
        return spark.read.text(path).select(F.col("value").alias("title"))
    reader = spark.read.format(fmt).options(**options)
    if fmt in ("csv", "json", "xml"):
        reader = reader.schema(schema + ", _corrupt_record string").option("mode", mode)
        reader = reader.option("header", True) if fmt == "csv" else reader
        reader = reader.option("rowTag", "offer") if fmt == "xml" else reader
    return reader.load(path)


def read_jdbc(spark: SparkSession, url: str, table: str, key: str, low: int, high: int, parts: int = 32) -> DataFrame:
    return spark.read.jdbc(url, table, column=key, lowerBound=low, upperBound=high, numPartitions=parts)


def read_catalog(spark: SparkSession, name: str) -> DataFrame:
    return spark.table(name)


def conform_offers(df: DataFrame, mapping: dict[str, str]) -> DataFrame:
    """The offer schema from any source: mapped columns cast where they can be, missing ones null."""
    fields = [f.split() for f in OFFER_SCHEMA.split(", ")]
    return df.select(*((F.col(mapping[n]).try_cast(t) if n in mapping else F.lit(None).cast(t)).alias(n) for n, t in fields))


def documents_to_offers(docs: DataFrame) -> DataFrame:
    title = F.split_part("text", F.lit("\n"), F.lit(1))
    return docs.select(F.col("doc_id").alias("offer_id"), title.alias("title"), F.expr("substring(text, length(split_part(text, '\n', 1)) + 2)").alias("description"), F.col("source").alias("manufacturer_raw"), F.col("lang").alias("category"))


def pages_to_offers(pages: DataFrame) -> DataFrame:
    text = F.trim(F.regexp_replace(F.regexp_replace("html", r"(?s)<(script|style).*?</\1>|<[^>]*>", " "), r"\s+", " "))
    return pages.select(F.col("page_id").alias("offer_id"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), text.alias("description"), F.try_parse_url("url", F.lit("HOST")).alias("manufacturer_raw"))


def write_stage(df: DataFrame, path: str, partition_by=("category",), mode: str = "overwrite") -> None:
    df.write.mode(mode).partitionBy(*partition_by).parquet(path)


def export(df: DataFrame, path: str, fmt: str = "csv") -> None:
    writer = df.write.mode("overwrite").format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(path)


def upsert_batch(path: str, key: str = "batch") -> Callable[[DataFrame, int], None]:
    """For foreachBatch: each batch overwrites its own partition, so a replayed batch changes nothing."""

    def run(df: DataFrame, batch_id: int) -> None:
        df.withColumn(key, F.lit(batch_id)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(key).parquet(path)

    return run


class SearchCache:
    """Results of a search back-end kept in a folder; only new queries are asked."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def get_or_fetch(self, queries: DataFrame, backend, top_k: int = 10) -> DataFrame:
        asked = queries.select("query").distinct()
        schema = "query string, rank int, snippet string"
        try:
            old = self.spark.read.schema(schema).parquet(self.path)
            old.limit(1).count()
        except Exception as e:
            if "PATH_NOT_FOUND" not in str(e):
                raise
            old = self.spark.createDataFrame([], schema)
        new = backend.search(asked.join(old.select("query").distinct(), "query", "left_anti"), top_k).select("query", F.col("rank").cast("int").alias("rank"), "snippet")
        new.write.mode("append").parquet(self.path)
        return self.spark.read.schema(schema).parquet(self.path).join(asked, "query", "left_semi")
