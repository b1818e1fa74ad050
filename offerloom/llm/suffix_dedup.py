"""Repeated byte strings by per-shard suffix arrays.

A byte goes if a string of ``span`` bytes over it also starts anywhere else. Each string belongs to an anchor, ``ANCHOR``
of its own bytes chosen by content, so that equal strings have equal anchors at equal offsets: only strings around an
anchor that occurs twice can repeat.

* An anchor around which all strings are equal at all its places is settled by their digest.
* The strings of the others are taken in blocks of ``BLOCK`` offsets. All strings of a block share its core. A core that
  occurs once repeats nothing; one whose blocks are all equal repeats everywhere; both are settled by digests.
* The blocks left, in which repetition begins or ends, go to shards with all blocks of their core, each different one once.
  The core stands in them as one symbol, repeated so that every string of ``span`` bytes is ``BLOCK`` codes. A shard sorts its
  suffixes by Larsson-Sadakane refinement in numpy and takes common prefixes by Kasai's rule, run for all its blocks
  side by side; a common prefix of ``BLOCK`` codes marks both.
* A core with more different blocks than a shard takes is halved by offset, and the halves settled as blocks are, until all fit.

Routing by cores replaces the merging of shards by binary search, whose cost grows with the square of their number: equal
strings meet in one shard, so shards need no comparison with each other; the halving is a binary search over offsets.

Defined cases: a null text is empty and stays null where texts are returned; texts shorter than ``span``
stay whole; matches never cross documents; equal rows repeat each other; removal may leave a text that is not
valid UTF-8, whose broken characters are dropped from ``text`` (never from the digest); all columns stay.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .batches import listed, runs
from .stage import has, ready, scratch, settle
from .tokens import release, trim
from .words import BASE, BYTE_VALUE, INVERSE, mix, powers

SPAN = 200
ANCHOR = 64
BLOCK = 35
SHARD_STRINGS = 6000
#: Cores with more different blocks than this are halved.
GROUP_STRINGS = 4000
#: Bytes of texts taken at once: some twenty words a byte are held for them, and a worker keeps what it once had.
RUN = 1 << 18
PLACES = "doc_id long, key int, at array<int>, low array<int>, high array<int>, anchor array<long>, around array<long>"
STRINGS = "around long, n long, lo array<int>, hi array<int>, core array<long>, whole array<long>, left array<binary>, right array<binary>"
#: The code that stands for a core.
CORE = 257
OURS = ("n_bytes", "n_removed", "n_spans", "kept_sha256", "kept_text", "spans", "_d", "_k")


def sliding(x: np.ndarray, width: int, choose) -> np.ndarray:
    """choose (minimum or maximum) over x[i : i + width] for every i where that fits."""
    done = 1
    while done * 2 <= width:
        x = choose(x[:-done], x[done:])
        done *= 2
    rest = width - done
    return choose(x[:-rest], x[rest:]) if rest else x


def sums_of(data: np.ndarray):
    """A function of (from, to) that digests these parts of the data, equal for equal bytes wherever they stand."""
    total = np.zeros(len(data) + 1, dtype=np.uint64)
    np.cumsum(BYTE_VALUE[data] * powers(len(data), BASE, "up"), dtype=np.uint64, out=total[1:])
    down = powers(len(data) + 1, INVERSE, "down")
    return lambda a, b: (total[b] - total[a]) * down[a]


def anchors_of(texts: list[bytes], span: int) -> list[tuple[np.ndarray, ...]]:
    """For each text (each of ``span`` bytes at least): places of its anchors, least and largest offset back to the strings that belong to them, values, digests of these strings."""
    width, slack = span - ANCHOR + 1, span - ANCHOR
    top = np.uint32(0xFFFFFFFF)
    sizes = np.array([len(t) for t in texts], dtype=np.int64)
    first = np.concatenate([[0], np.cumsum(sizes)])
    data = np.frombuffer(b"".join(texts), dtype=np.uint8)
    n = len(data)
    part = sums_of(data)
    values = mix(part(slice(0, n - ANCHOR + 1), slice(ANCHOR, n + 1)))
    value = (values >> np.uint64(32)).astype(np.uint32)
    low = sliding(value, width, np.minimum)  # of the strings that start here
    for e in first[1:-1]:
        low[max(0, e - span + 1) : e] = 0  # they would cross into the next text
    padded = np.concatenate([np.zeros(slack, np.uint32), low, np.zeros(slack, np.uint32)])
    best = sliding(padded, width, np.maximum)
    place = np.flatnonzero((best == value) & (value != 0) & (value != top))
    owner = np.searchsorted(first, place, side="right") - 1
    ok = place + ANCHOR <= first[owner + 1]
    place, owner = place[ok], owner[ok]
    # Strings belong to the anchor of their least value; those of one anchor start side by side.
    begin = np.concatenate([[0], np.flatnonzero(low[1:] != low[:-1]) + 1])
    end = np.append(begin[1:], len(low)) - 1
    run = np.searchsorted(begin, np.maximum(place - slack, 0), side="right") - 1
    other = np.flatnonzero(low[begin[run]] != value[place])
    while len(other):
        run[other] += 1
        other = other[low[begin[run[other]]] != value[place[other]]]
    a, z = np.maximum(begin[run], np.maximum(place - slack, 0)), np.minimum(end[run], place)
    around = mix(mix(part(a, z + span)) + ((place - a) * 1024 + (place - z)).astype(np.uint64))
    cut = np.searchsorted(owner, np.arange(len(texts) + 1))
    return [(place[x:y] - first[i], (place - z)[x:y], (place - a)[x:y], values[place[x:y]], around[x:y]) for i, (x, y) in enumerate(zip(cut[:-1], cut[1:], strict=True))]


def placed(span: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        for rows, texts in runs(batches, RUN):
            at = [i for i, t in enumerate(texts) if len(t) >= span]
            if not at:
                continue
            found = anchors_of([texts[i] for i in at], span)
            some = rows.take(pa.array(at))
            small = [listed([x[k].astype(np.int32) for x in found], pa.int32()) for k in range(3)]
            large = [listed([x[k].view(np.int64) for x in found], pa.int64()) for k in (3, 4)]
            yield pa.RecordBatch.from_arrays([some.column("doc_id").cast(pa.int64()), some.column("key"), *small, *large], [x.split()[0] for x in PLACES.split(", ")])

    return run


def packed_codes(codes: np.ndarray) -> np.ndarray:
    """Seven codes from each place on in a word."""
    n = len(codes)
    packed = np.zeros(n, dtype=np.int64)
    for j in range(7):
        packed <<= 9
        packed[: n - j] |= codes[j:]
    return packed


def suffix_order(codes: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """(suffix array, ranks) of codes up to 257 by their first ``most`` codes at least, by Larsson-Sadakane refinement; suffixes that tie in them have one rank.

    Suffixes are first sorted by seven codes packed into a word; then only groups that still tie are
    sorted again, by the rank of the suffix as many codes on as are settled, which doubles each time.
    """
    n = len(codes)
    packed = packed_codes(codes)
    order = np.argsort(packed)
    step = np.concatenate([[True], np.diff(packed[order]) != 0])
    heads = np.flatnonzero(step)
    rank = np.empty(n + 1, dtype=np.int64)
    rank[order] = np.repeat(heads, np.diff(np.append(heads, n)))
    rank[n] = -1
    done = 7
    while done < most:
        sizes = np.diff(np.append(heads, n))
        tied = np.flatnonzero(np.repeat(sizes > 1, sizes))
        if not len(tied):
            break
        here = order[tied]
        key = rank[here] * (n + 2) + rank[np.minimum(here + done, n)] + 1
        again = np.argsort(key)
        here, key = here[again], key[again]
        order[tied] = here
        step = np.zeros(n, dtype=bool)
        step[heads] = True
        step[tied[1:]] |= np.diff(key) != 0
        heads = np.flatnonzero(step)
        rank[order] = np.repeat(heads, np.diff(np.append(heads, n)))
        done *= 2
    return order, rank


def long_prefixes(codes: np.ndarray, order: np.ndarray, rank: np.ndarray, start: np.ndarray, size: np.ndarray, most: int) -> np.ndarray:
    """For every suffix: whether it shares ``most`` codes with the one before it in the array.

    Kasai's rule (a suffix shares with its predecessor at least one less than the suffix before it did)
    runs along all strings at once, one lane a string. Prefixes grow by words of seven codes; only where
    ``most`` is in reach single codes are looked at, so what is carried on may be a few codes too low.
    """
    n = len(codes)
    packed = packed_codes(codes)
    before = np.full(n, -1, dtype=np.int64)
    before[order[1:]] = order[:-1]
    out = np.zeros(n, dtype=bool)
    have = np.zeros(len(start), dtype=np.int64)
    lanes = np.flatnonzero(size >= most)
    for t in range(int(size.max(initial=0)) - most + 1):
        lanes = lanes[size[lanes] - t >= most]  # a shorter suffix cannot share so much
        i = start[lanes] + t
        j = before[i]
        tied = (j >= 0) & (rank[i] == rank[j])
        h = np.where(tied, most, np.maximum(have[lanes] - 1, 0))
        go = np.flatnonzero((j >= 0) & (h < most))
        while len(go):
            go = go[packed[i[go] + h[go]] == packed[j[go] + h[go]]]
            h[go] += 7
            go = go[h[go] + 7 <= most]
        go = np.flatnonzero((j >= 0) & (h < most) & (h + 7 > most))
        while len(go):
            go = go[codes[i[go] + h[go]] == codes[j[go] + h[go]]]
            h[go] += 1
            go = go[h[go] < most]
        h[j < 0] = 0
        have[lanes] = np.where(tied, 0, h)  # what follows tied suffixes may stand in another order
        out[i] = h >= most
    return out


def shard_matches(left: list[bytes], right: list[bytes], core: np.ndarray, width: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """(blocks, starts): starts in a block, counted from its first byte, whose string another block of its core has at the same offset.

    ``width`` is the number of offsets of a block's core less one, ``hi`` the offset of its first start.
    """
    before, after = (np.array([len(x) for x in xs], dtype=np.int64) for xs in (left, right))
    size = before + after + BLOCK - width
    start = np.concatenate([[0], np.cumsum(size + 1)])[:-1]
    codes = np.full(int(size.sum()) + len(size), CORE, dtype=np.int64)
    codes[start + size] = 0
    for xs, n, at in ((left, before, start), (right, after, start + size - after)):
        there = np.arange(n.sum()) + np.repeat(at - np.concatenate([[0], np.cumsum(n)[:-1]]), n)
        codes[there] = np.frombuffer(b"".join(xs), dtype=np.uint8).astype(np.int64) + 1
    order, rank = suffix_order(codes, BLOCK)
    shared = long_prefixes(codes, order, rank, start, size, BLOCK)[order]
    alike = shared | np.append(shared[1:], False)
    at, equal = order[alike], np.cumsum(~shared)[alike]  # suffixes and the class of equal strings they are in
    lane = np.searchsorted(start, at, side="right") - 1
    t = at - start[lane]
    place = np.unique(core, return_inverse=True)[1][lane] * 2048 + hi[lane] - t
    _, which, n = np.unique(equal * (2048 * (len(size) + 1)) + place, return_inverse=True, return_counts=True)
    hit = n[which] > 1
    return np.stack([lane[hit], t[hit]])


def matched(span: int):
    def run(table: pa.Table) -> pa.Table:
        # ``part`` tells blocks, and with them their cores, apart.
        _, first, which = np.unique(table.column("part").to_numpy(), return_index=True, return_inverse=True)
        each = table.take(pa.array(first))
        number = lambda c: each.column(c).to_numpy().astype(np.int64)
        hi = number("hi")
        block, t = shard_matches(each.column("left").to_pylist(), each.column("right").to_pylist(), number("core"), number("far") - number("near"), hi)
        a, b = np.full(len(first), span, dtype=np.int64), np.full(len(first), -span, dtype=np.int64)
        np.minimum.at(a, block, t - hi[block])
        np.maximum.at(b, block, t - hi[block] + span)
        hit = np.flatnonzero((a < b)[which])
        return pa.table({"whole": table.column("whole").take(pa.array(hit)), "a": a[which[hit]].astype(np.int32), "b": b[which[hit]].astype(np.int32)})

    return run


def strings_of(span: int):
    """The strings of chosen places in blocks: offsets, digests of the core and of the whole, bytes left and right of the core."""
    slack = span - ANCHOR

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in runs(batches, RUN):
            spots = rows.column("spots").combine_chunks() if hasattr(rows.column("spots"), "combine_chunks") else rows.column("spots")
            flat = spots.flatten()
            column = lambda c: flat.field(c).to_numpy(zero_copy_only=False).astype(np.int64)  # noqa: E731, B023
            sizes = np.array([len(t) for t in texts], dtype=np.int64)
            data = b"".join(texts)
            at = column("at") + np.repeat(np.cumsum(sizes) - sizes, np.diff(spots.offsets.to_numpy()))
            low, high = column("low"), column("high")
            part = sums_of(np.frombuffer(data, dtype=np.uint8))
            first, count = low // BLOCK, high // BLOCK - low // BLOCK + 1
            ends = np.concatenate([[0], np.cumsum(count)])
            spot = np.repeat(np.arange(len(at)), count)
            block = first[spot] + np.arange(len(spot)) - np.repeat(ends[:-1], count)
            near, far = block * BLOCK, np.minimum(block * BLOCK + BLOCK - 1, slack)
            lo, hi, p = np.maximum(low[spot], near), np.minimum(high[spot], far), at[spot]
            core = mix(part(p - near, p - far + span) + (block + 1).astype(np.uint64))
            whole = mix(mix(core + part(p - hi, p - lo + span)) + (hi * 1024 + lo).astype(np.uint64))
            left = [data[a:b] for a, b in zip((p - hi).tolist(), (p - near).tolist(), strict=True)]
            right = [data[a:b] for a, b in zip((p - far + span).tolist(), (p - lo + span).tolist(), strict=True)]
            cuts = pa.array(ends, pa.int32())
            lists = [pa.array(lo, pa.int32()), pa.array(hi, pa.int32()), pa.array(core.view(np.int64)), pa.array(whole.view(np.int64)), pa.array(left, pa.binary()), pa.array(right, pa.binary())]
            yield pa.RecordBatch.from_arrays([flat.field("around"), flat.field("n"), *(pa.ListArray.from_arrays(cuts, x) for x in lists)], [x.split()[0] for x in STRINGS.split(", ")])

    return run


def judged(nodes: DataFrame, part: str) -> DataFrame:
    """Rows of cores that occur twice at least, with ``mixed``: whether their parts differ."""
    cores = nodes.groupBy(F.col("core").alias("_c")).agg(F.sum("n").alias("_n"), F.min(part).alias("_lo"), F.max(part).alias("_hi")).where("_n > 1").select("_c", (F.col("_lo") != F.col("_hi")).alias("mixed"))
    return nodes.join(cores, F.col("core") == F.col("_c")).drop("_c")


def halved(blocks: DataFrame, span: int, group: int) -> tuple[DataFrame, list[DataFrame]]:
    """Blocks with cores that fit in a shard, and (whole, a, b) of what was settled on the way.

    near to far are the offsets that a core stands for, lo to hi those that a row has strings at.
    """
    todo, fit, settled = blocks, [], []
    c = F.col
    part_of = lambda x, a, b: F.substring(x, a + 1, b - a)
    while True:
        large = settle(todo.groupBy(c("core").alias("_c")).agg(F.count(F.lit(1)).alias("_n")).where(f"_n > {group}").select("_c"), "large")
        if large.isEmpty():
            fit.append(todo)
            break
        fit.append(todo.join(large, c("core") == c("_c"), "left_anti"))
        hot = todo.join(large, c("core") == c("_c"), "left_semi")
        mid = F.floor((c("near") + c("far")) / 2).cast("int")
        half = F.explode(F.array(F.struct(c("near").alias("x"), mid.alias("y")), F.struct((mid + 1).alias("x"), c("far").alias("y"))))
        cut = hot.withColumn("half", half).select("*", "half.x", "half.y", F.greatest("lo", "half.x").alias("l"), F.least("hi", "half.y").alias("h")).where("l <= h")
        core = F.xxhash64("core", "x", "y", part_of(c("left"), c("hi") - c("x"), c("hi") - c("near")), part_of(c("right"), F.lit(0), c("far") - c("y")))
        left, right = part_of(c("left"), c("hi") - c("h"), c("hi") - c("x")), part_of(c("right"), c("far") - c("y"), c("far") - c("l"))
        named = cut.select("whole", "n", core.alias("core"), c("l").alias("lo"), c("h").alias("hi"), c("x").alias("near"), c("y").alias("far"), left.alias("left"), right.alias("right"))
        todo = settle(judged(named.withColumn("part", F.xxhash64("core", "lo", "hi", "left", "right")), "part"), "halved")
        settled.append(todo.where("NOT mixed").select("whole", (-c("hi")).alias("a"), (F.lit(span) - c("lo")).alias("b")))
        todo = todo.where("mixed").drop("mixed")
    out = fit[0]
    for f in fit[1:]:
        out = out.unionByName(f)
    return out, settled


def _repeated(docs: DataFrame, span: int, group: int, shard: int) -> DataFrame:
    if span < ANCHOR + 2 or span > 1000:
        raise ValueError(f"span: from {ANCHOR + 2} to 1000")
    slack = span - ANCHOR
    keyed = docs.select("doc_id", F.hash("text").alias("key"), "text")
    ready(docs.sparkSession)
    columns = ("at", "low", "high", "anchor", "around")
    each = keyed.mapInArrow(placed(span), PLACES).select("doc_id", "key", F.explode(F.arrays_zip(*columns)).alias("x")).select("doc_id", "key", *(f"x.{c}" for c in columns))
    twice = each.groupBy("anchor").agg(F.count(F.lit(1)).alias("n"), F.min("around").alias("least"), F.max("around").alias("most")).where("n > 1").select("anchor", (F.col("least") != F.col("most")).alias("mixed"))
    spots = settle(each.join(twice, "anchor").drop("anchor"), "anchors")
    same = spots.where("NOT mixed").select("doc_id", "key", (F.col("at") - F.col("high")).alias("a"), (F.col("at") - F.col("low") + span).alias("b"))
    mixed = spots.where("mixed").drop("mixed")
    one = mixed.groupBy("around").agg(F.min(F.struct("doc_id", "key", "at", "low", "high")).alias("one"), F.count(F.lit(1)).alias("n"))
    per_doc = one.groupBy(F.col("one.doc_id").alias("d"), F.col("one.key").alias("k")).agg(F.collect_list(F.struct("around", "one.at", "one.low", "one.high", "n")).alias("spots"))
    cut = keyed.join(per_doc, keyed.doc_id.eqNullSafe(F.col("d")) & (keyed.key == F.col("k")))
    strings = settle(cut.select("text", "spots").mapInArrow(strings_of(span), STRINGS), "strings")
    fields = ("lo", "hi", "core", "whole")
    nodes = strings.select("around", "n", F.explode(F.arrays_zip(*fields)).alias("x")).select("around", "n", *(f"x.{c}" for c in fields))
    nodes = settle(judged(nodes, "whole"), "nodes")
    sure = nodes.where("NOT mixed").select("around", (-F.col("hi")).alias("a"), (F.lit(span) - F.col("lo")).alias("b"))
    unsure = nodes.where("mixed")
    kinds = unsure.groupBy("whole").agg(F.min(F.struct("around", "core", "lo", "hi")).alias("x"), F.sum("n").alias("n")).select("whole", "n", "x.*")
    sides = strings.select("around", F.col("lo").alias("los"), "left", "right").dropDuplicates(["around"])
    near = (F.floor(F.col("lo") / BLOCK) * BLOCK).cast("int")
    far = F.least(near + BLOCK - 1, F.lit(slack)).cast("int")
    i = F.array_position("los", F.col("lo")).cast("int")
    side = lambda c: F.element_at(c, i).alias(c)
    blocks = settle(kinds.join(sides, "around").select("whole", "n", "core", "lo", "hi", near.alias("near"), far.alias("far"), side("left"), side("right"), F.col("whole").alias("part")), "blocks")
    fit, settled = halved(blocks, span, group)
    shards = max(1, -(-blocks.count() // shard))
    found = fit.select("core", "part", "whole", "near", "far", "hi", "left", "right", F.pmod("core", F.lit(shards)).alias("shard")).groupBy("shard").applyInArrow(matched(span), "whole long, a int, b int")
    often = blocks.where("n > 1").select("whole", (-F.col("hi")).alias("a"), (F.lit(span) - F.col("lo")).alias("b"))
    # Every range holds the anchor, so the ranges of a block and of a string are one.
    for s in [often, *settled]:
        found = found.unionAll(s)
    per_block = found.groupBy("whole").agg(F.min("a").alias("a"), F.max("b").alias("b"))
    per_string = sure.unionAll(unsure.select("around", "whole").join(per_block, "whole").select("around", "a", "b"))
    per_string = per_string.groupBy("around").agg(F.min("a").alias("a"), F.max("b").alias("b"))
    other = mixed.join(per_string, "around").select("doc_id", "key", (F.col("at") + F.col("a")).alias("a"), (F.col("at") + F.col("b")).alias("b"))
    return same.unionAll(other).groupBy("doc_id", "key").agg(F.collect_set(F.struct("a", "b")).alias("spans"))


def repeated(docs: DataFrame, span: int = SPAN, group: int = GROUP_STRINGS, shard: int = SHARD_STRINGS) -> DataFrame:
    """(doc_id, key, spans): byte ranges, maybe overlapping, of repeated strings; ``key`` is the text's hash."""
    with scratch(docs.sparkSession):
        return settle(_repeated(docs, span, group, shard), "spans", keep=True)


def kept_of(text: bytes, spans) -> tuple[bytes, int, int]:
    """(remaining bytes, bytes removed, maximal removed runs)."""
    parts, at, runs_, gone = [], 0, 0, 0
    reach = -1
    for a, b in sorted(((s["a"], min(s["b"], len(text))) for s in spans)):
        if a > reach:
            runs_ += 1
            if reach >= 0:
                gone += reach - at
                at = reach
            parts.append(text[at:a])
            at = a
            reach = b
        else:
            reach = max(reach, b)
    if reach >= 0:
        gone += reach - at
        at = reach
    parts.append(text[at:])
    return b"".join(parts), gone, runs_


def finished(text_out: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in runs(batches):
            done = [kept_of(t, s or ()) for t, s in zip(texts, rows.column("spans").to_pylist(), strict=True)]
            columns = {
                "n_bytes": pa.array([len(t) for t in texts], pa.int64()), "n_removed": pa.array([d[1] for d in done], pa.int64()),
                "n_spans": pa.array([d[2] for d in done], pa.int64()), "kept_sha256": pa.array([hashlib.sha256(d[0]).hexdigest() for d in done], pa.string()),
            }
            if text_out:
                null = rows.column("text").is_null().to_pylist()
                columns["kept_text"] = pa.array([None if x else d[0].decode("utf-8", "ignore") for x, d in zip(null, done, strict=True)], pa.string())
            keep = [c for c in rows.schema.names if c != "spans" and (text_out or c != "text")]
            yield pa.RecordBatch.from_arrays([*(rows.column(c) for c in keep), *columns.values()], [*keep, *columns])
        trim()

    return run


def remove(docs: DataFrame, span: int = SPAN, text_out: bool = True, **how) -> DataFrame:
    """All columns of ``docs`` (``text`` only if ``text_out``) with n_bytes, n_removed, n_spans, kept_sha256 and, if asked for, kept_text.

    Columns of ``docs`` that have one of these names are kept as ``own_<name>``.
    """
    has(docs, "doc_id", "text")
    docs = docs.withColumnsRenamed({c: f"own_{c}" for c in docs.columns if c in OURS})
    found = repeated(docs.select("doc_id", "text"), span, **how).select(F.col("doc_id").alias("_d"), F.col("key").alias("_k"), "spans")
    rows = docs.join(found, docs["doc_id"].eqNullSafe(found["_d"]) & (F.hash(docs["text"]) == found["_k"]), "left").select(*docs.columns, "spans")
    kinds = [f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields if text_out or f.name != "text"]
    schema = ", ".join([*kinds, "n_bytes long, n_removed long, n_spans long, kept_sha256 string", *(["kept_text string"] if text_out else [])])
    return rows.mapInArrow(finished(text_out), schema)


def clean(docs: DataFrame, span: int = SPAN) -> DataFrame:
    """Documents with the repeated bytes cut out of ``text`` (and ``n_chars``, if there, counted again); none is dropped."""
    out = remove(docs, span)
    new = {"text": F.col("kept_text"), "n_chars": F.length("kept_text").cast("long")} | {c: F.col(f"own_{c}") for c in docs.columns if c in OURS}
    return out.select(*(new.get(c, F.col(c)).alias(c) for c in docs.columns))


def digest(docs: DataFrame) -> DataFrame:
    """The fixed columns of the operator's query."""
    return remove(docs.select("doc_id", "text"), text_out=False)
