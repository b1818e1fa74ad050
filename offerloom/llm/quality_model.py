"""Quality scores learned from preference pairs (Bradley-Terry).

A pair is a document labelled 1 and one labelled 0; the model learns a score whose difference gives the odds
that the first is preferred, by logistic loss on feature differences. The cut between good and bad is the
quantile of the training scores at the share of bad labels; scores are mapped to 0..1 so that it lies at 0.3.

Every labelled document is learned from. All pairs of both labels would grow with the square of the input, so documents
are dealt to groups of about ``GROUP`` by a hash of the id, and each is compared with all of the other label in its group;
groups are fewer where a label is rare, so that each holds about ``LEAST`` of it. Mean, spread, gradient and curvature
are sums over all groups, and the cut is found in counts of all scores. Every text is scored whole.

Defined cases: null and empty texts have the features of no words; null or other labels than 0 and 1 are
not learned from; documents labelled twice count twice; without labels of both kinds every score is 0.5; repeated
rows have equal scores; further columns pass through ``scored``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .batches import listed, runs
from .stage import has, ready, scratch, settle
from .words import hash_words

GROUP = 2_048
LEAST = 32
BINS = 4_096
CUT = 0.3
MARKS = (b"#*$%&", b"|", b"<>", b"!", b"?.", b",;:", b"0123456789", b"@/_=+~^\\{}[]")


def features(texts: list[bytes]) -> np.ndarray:
    """One row a text: shares and sizes of words, marks, capitals, lines and repetitions."""
    h, owner, size = hash_words(texts)
    n = len(texts)
    words = np.bincount(owner, minlength=n).astype(float)
    some = np.maximum(words, 1)
    ends = np.cumsum([len(t) + 1 for t in texts])
    starts = ends - [len(t) + 1 for t in texts]
    data = np.frombuffer(b" ".join(texts) + b" ", dtype=np.uint8)

    def count(mask: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0], np.cumsum(mask)])
        return (total[ends] - total[starts]).astype(float)

    columns = [np.log1p(words), np.log1p(np.bincount(owner, weights=size, minlength=n) / some)]
    for marks in MARKS:
        kind = np.zeros(256, dtype=bool)
        kind[list(marks)] = True
        share = count(kind[data]) / some
        columns += [np.minimum(share, 2), np.log1p(100 * share)]
    capital = count((data >= 65) & (data <= 90)) / np.maximum(np.bincount(owner, weights=size, minlength=n), 1)
    columns += [capital, np.log1p(100 * capital)]
    lines = count(data == 10) + 1
    columns += [np.log1p(some / lines), np.log1p(lines)]
    # repetitions: words equal to the one before, distinct words, words in pairs seen before
    same = np.zeros(len(h), dtype=bool)
    pair = np.zeros(len(h), dtype=np.uint64)
    if len(h) > 1:
        in_text = owner[1:] == owner[:-1]
        same[1:] = (h[1:] == h[:-1]) & in_text
        pair[1:] = h[1:] * np.uint64(31) + h[:-1]
    own = owner.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    for values in (h ^ own, pair ^ own):
        distinct = np.zeros(len(h), dtype=bool)
        distinct[np.unique(values, return_index=True)[1]] = True
        share = np.bincount(owner, weights=~distinct, minlength=n) / some
        columns += [share, share * np.log1p(words)]
    again = np.bincount(owner, weights=same, minlength=n) / some
    columns += [again, np.log1p(100 * again)]
    line = [len(set(x)) / max(len(x), 1) for x in ([y for y in t.split(b"\n") if y.strip()] for t in texts)]
    columns.append(1 - np.array(line))
    return np.stack(columns, axis=1)


WIDTH = features([b""]).shape[1]


def featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for rows, texts in runs(batches):
        yield pa.RecordBatch.from_arrays([rows.column("doc_id"), listed(list(features(texts)), pa.float64())], ["doc_id", "x"])


def packed(group: pa.Table) -> pa.Table:
    """A group as one row: the features of its good and of its bad documents, as bytes."""
    group = group.sort_by([("doc_id", "ascending")])
    x, y = np.array(group["x"].to_pylist(), dtype=float), group["quality"].to_numpy()
    return pa.table({"good": [x[y == 1].tobytes()], "bad": [x[y == 0].tobytes()]})


@dataclass(frozen=True)
class Ranking:
    """score = sigmoid(scale * (weights . standardised features - cut) + logit of CUT)."""

    mean: np.ndarray
    spread: np.ndarray
    weights: np.ndarray
    cut: float
    scale: float

    def raw(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.mean) / self.spread, -6, 6) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        z = self.scale * (self.raw(x) - self.cut) + np.log(CUT / (1 - CUT))
        return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def total(groups: DataFrame, part) -> np.ndarray:
    """The sum of ``part(good, bad)`` over all groups."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = None
        for batch in batches:
            for good, bad in zip(batch.column("good"), batch.column("bad"), strict=True):
                got = part(*(np.frombuffer(v.as_py()).reshape(-1, WIDTH) for v in (good, bad)))
                out = got if out is None else out + got
        if out is not None:
            yield pa.RecordBatch.from_arrays([listed([out], pa.float64())], ["v"])

    return np.sum([r["v"] for r in groups.mapInArrow(run, "v array<double>").collect()], axis=0)  # one short row a task


def pair_sums(good: np.ndarray, bad: np.ndarray, w: np.ndarray) -> np.ndarray:
    """(pairs, gradient, curvature) of the logistic loss over all pairs of a good and a bad document."""
    out = np.zeros(1 + len(w) + len(w) ** 2)
    for i in range(0, len(good), GROUP):  # a group with a rare label may be large
        a = good[i : i + GROUP]
        for j in range(0, len(bad), GROUP):
            b = bad[j : j + GROUP]
            p = 1 / (1 + np.exp(np.clip((a @ w)[:, None] - (b @ w)[None, :], -40, 40)))
            q = p * (1 - p)
            cross = a.T @ q @ b
            curve = (a * q.sum(axis=1)[:, None]).T @ a + (b * q.sum(axis=0)[:, None]).T @ b - cross - cross.T
            out += np.concatenate([[p.size], p.sum(axis=1) @ a - p.sum(axis=0) @ b, curve.ravel()])
    return out


def nth(groups: DataFrame, score, rank: int, lo: float, hi: float) -> float:
    """The score of that rank, from 0, by counts in ever finer bins."""
    for _ in range(4):
        edges = np.linspace(lo, hi, BINS + 1)

        def counts(good, bad, edges=edges):
            return np.bincount(np.searchsorted(edges, score(np.concatenate([good, bad])), side="right"), minlength=BINS + 2).astype(float)

        at = int(np.searchsorted(np.cumsum(total(groups, counts)), rank, side="right"))
        lo, hi = edges[min(max(at, 1), BINS) - 1], edges[min(max(at, 1), BINS)]
        if hi - lo <= 1e-12 * max(1.0, abs(hi)):
            break
    return float((lo + hi) / 2)


def quantile(groups: DataFrame, score, share: float, lo: float, hi: float, rows: int) -> float:
    """The score that ``share`` of all documents lie below, between the two next to it."""
    rank = int(share * (rows - 1))
    a, b = nth(groups, score, rank, lo, hi), nth(groups, score, min(rank + 1, rows - 1), lo, hi)
    return a + (b - a) * (share * (rows - 1) - rank)


def learn(groups: DataFrame, penalty: float = 1e-4, rounds: int = 40) -> Ranking:
    """Newton steps on the pairwise logistic loss over all groups."""
    sums = total(groups, lambda g, b: np.concatenate([[len(g), len(b)], g.sum(axis=0) + b.sum(axis=0)]))
    rows, mean = int(sums[0] + sums[1]), sums[2:] / sums[:2].sum()
    spread = np.sqrt(total(groups, lambda g, b: ((g - mean) ** 2).sum(axis=0) + ((b - mean) ** 2).sum(axis=0)) / rows) + 1e-9
    standard = lambda x: np.clip((x - mean) / spread, -6, 6)
    w = np.zeros(WIDTH)
    for _ in range(rounds):
        got = total(groups, lambda g, b, w=w: pair_sums(standard(g), standard(b), w))
        pairs = max(got[0], 1.0)
        gradient = got[1 : 1 + WIDTH] / pairs - penalty * w
        curve = got[1 + WIDTH :].reshape(WIDTH, WIDTH) / pairs + (penalty + 1e-6) * np.eye(WIDTH)
        step = np.linalg.solve(curve, gradient)
        step *= min(1.0, 2.0 / (np.linalg.norm(step) + 1e-12))
        w = w + step
        if np.linalg.norm(step) < 1e-5:
            break

    def score(x):
        return standard(x) @ w

    def moments(g, b):
        s = score(np.concatenate([g, b]))
        return np.array([s.sum(), (s**2).sum()])

    # The widest score that clipped features allow bounds all scores.
    most = 6 * float(np.abs(w).sum()) + 1e-9
    first, second = total(groups, moments) / rows
    cut = quantile(groups, score, sums[1] / rows, -most, most, rows)
    return Ranking(mean, spread, w, cut, float(1 / (np.sqrt(max(second - first**2, 0.0)) + 1e-9)) * 2)


def scoring(ranking: Ranking | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in runs(batches):
            score = ranking.score(features(texts)) if ranking else np.full(len(texts), 0.5)
            keep = [c for c in rows.schema.names if c != "text"]
            yield pa.RecordBatch.from_arrays([*(rows.column(c) for c in keep), pa.array(score)], [*keep, "score"])

    return run


def train(docs: DataFrame, labels: DataFrame) -> Ranking | None:
    """Learns from all labelled rows given; ``labels`` has doc_id and quality."""
    has(docs, "doc_id", "text")
    has(labels, "doc_id", "quality")
    spark = docs.sparkSession
    ready(spark)
    usable = labels.where("doc_id IS NOT NULL AND quality IN (0, 1)").select("doc_id", F.col("quality").cast("int").alias("quality"))
    with scratch(spark):
        x = docs.select("doc_id", "text").mapInArrow(featured, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, x array<double>")
        every = settle(x.join(usable, "doc_id"), "labelled")
        n = {r["quality"]: r["n"] for r in every.groupBy("quality").agg(F.count(F.lit(1)).alias("n")).collect()}
        if len(n) < 2:
            return None
        groups = max(1, min(-(-sum(n.values()) // GROUP), min(n.values()) // LEAST))
        dealt = every.withColumn("g", F.pmod(F.xxhash64(F.col("doc_id").cast("string")), F.lit(groups)))
        return learn(settle(dealt.groupBy("g").applyInArrow(packed, "good binary, bad binary"), "groups"))


def scored(docs: DataFrame, ranking: Ranking | None) -> DataFrame:
    """All columns but the text, and ``score``."""
    ready(docs.sparkSession)
    docs = docs.drop("score")
    kinds = [f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields if f.name != "text"]
    return docs.mapInArrow(scoring(ranking), ", ".join([*kinds, "score double"]))


def held_out(column: str = "doc_id"):
    return F.pmod(F.crc32(F.col(column).cast("string").cast("binary")), F.lit(5)) == 0


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The fixed columns of the operator's query; held-out rows are never learned from."""
    ranking = train(docs, labels.where(~held_out()))
    out = scored(docs.select("doc_id", "text"), ranking)
    return out.select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"))
