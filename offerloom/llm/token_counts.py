"""Exact histogram of encoded lengths, and what its suffix sums answer for every context limit.

Defined cases: a null or empty text has length zero; an empty table gives no rows; rows count as often as
they occur; further columns are ignored. The histogram has a row for each distinct length at most.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .batches import runs
from .stage import has, ready
from .tokens import encoder


def counted(path: str | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(path).encode
        for _, texts in runs(batches):
            yield pa.RecordBatch.from_arrays([pa.array([len(encode(t.decode())) // 4 for t in texts], pa.int64())], ["length"])

    return run


def histogram(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """(length, n_docs) of whole texts."""
    has(docs, "text")
    ready(docs.sparkSession)
    return docs.select("text").mapInArrow(counted(vocabulary), "length long").groupBy("length").agg(F.count(F.lit(1)).alias("n_docs"))


def limits(lengths: DataFrame) -> DataFrame:
    """For every observed length taken as context limit: documents and tokens up to it and beyond, total and truncated tokens, rank share.

    Between two observed lengths a, b the truncated total at limit c is that of a plus (c - a) times a's ``n_longer``.
    """
    up, down = Window.orderBy("length"), Window.orderBy(F.col("length").desc())
    own = F.col("n_docs") * F.col("length")
    sums = lengths.select(
        "length", "n_docs", F.sum("n_docs").over(up).alias("n_fit"), (F.sum("n_docs").over(down) - F.col("n_docs")).alias("n_longer"), F.sum(own).over(up).alias("tokens_fit"), F.sum(own).over(down).alias("tokens_from")
    )
    total = F.col("tokens_fit") + F.col("tokens_from") - own
    return sums.select(
        "length", "n_docs", "n_fit", "n_longer", total.alias("tokens_total"), (F.col("tokens_fit") + F.col("n_longer") * F.col("length")).alias("tokens_truncated"), (F.col("n_fit") / (F.col("n_fit") + F.col("n_longer"))).alias("share_fit")
    )


def quantile(lengths: DataFrame, share: float) -> int | None:
    """The smallest length that at least ``share`` of all documents do not exceed; None without documents."""
    row = limits(lengths).where(F.col("share_fit") >= share).agg(F.min("length")).first()
    return row[0]


def digest(docs: DataFrame) -> DataFrame:
    return limits(histogram(docs))
