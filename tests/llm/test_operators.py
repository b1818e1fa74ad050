import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from offerloom.llm import decontaminate, html_extract, near_dedup, packing, quality_model, quality_rules, sharding, suffix_dedup, token_counts, token_store
from offerloom.llm.token_store import EliasFano

SCHEMA = "doc_id long, text string, lang string, spans string, score double"
RNG = random.Random(5)
WORDS = ["".join(RNG.choice("abcdefghijklmno") for _ in range(RNG.randint(2, 8))) for _ in range(400)]


def prose(n):
    return " ".join(RNG.choice(WORDS) for _ in range(n))


LONG = prose(9000)
SHARED = prose(60)
ROWS = [(1, None), (2, ""), (3, " \n "), (4, "one two"), (5, LONG), (6, LONG), (7, prose(80) + " " + SHARED + " " + prose(30)), (8, SHARED + " " + prose(50)), (9, "ab" * 300), (9, "ab" * 300), (None, prose(40)), (11, "É " * 30 + SHARED), (12, " ".join(LONG.split()[:8800]))]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, "en", "x", 0.1) for i, t in ROWS], SCHEMA).cache()


def test_decontamination(spark, docs):
    words = SHARED.split()
    items = spark.createDataFrame([(1, " ".join(words[:20])), (2, "ONE, two"), (3, None), (4, "...")], "item_id long, text string")
    got = {(r.doc_id, r.n_words): r for r in decontaminate.digest(docs, items).collect()}
    assert got[(1, 0)].n_hit == 0 and not got[(1, 0)].contaminated
    assert got[(4, 2)].n_hit == 2 and got[(4, 2)].items_sha256 == hashlib.sha256(b"2").hexdigest()
    assert got[(7, 170)].n_hit == 20 and got[(7, 170)].contaminated
    assert sum(r.n_items == 0 for r in got.values()) == len(got) - 4
    assert decontaminate.digest(docs, items).count() == len(ROWS)
    assert decontaminate.digest(docs.limit(0), items).count() == 0 and decontaminate.digest(docs, items.limit(0)).where("n_hit > 0").count() == 0
    kept = decontaminate.clean(docs, items)
    assert kept.columns == docs.columns and kept.count() == len(ROWS) - 4
    cut = {r.doc_id: r.text for r in decontaminate.clean(docs, items, "spans").collect()}
    assert cut[4] == "" and cut[8].split() == ROWS[7][1].split()[20:]


def test_quality_rules(spark, docs):
    rows = {r.doc_id: r for r in quality_rules.digest(docs).collect()}
    assert rows[1].n_words == 0 and rows[1].base_failed and not rows[1].kept
    t = spark.createDataFrame([(1, "a b c d e f a b c d e\n x\nx\n x", "n")], "doc_id long, text string, n_words string")
    r = quality_rules.digest(t).first()
    assert (r.n_words, r.n_dup_lines, r.n_repeat_words) == (14, 1, 10)
    assert quality_rules.apply_policy(t, "base-1").columns == t.columns
    a = {x.rule: x for x in quality_rules.ablations(quality_rules.ledger(docs)).collect()}
    assert a["few_words"].n_rows == len(ROWS) and a["few_words"].n_failed == 6
    assert quality_rules.digest(docs.limit(0)).count() == 0


def brute_repeats(rows, span=200):
    seen = {}
    for _, t in rows:
        b = (t or "").encode()
        for k in range(len(b) - span + 1):
            seen[b[k : k + span]] = seen.get(b[k : k + span], 0) + 1
    out = []
    for i, t in rows:
        b = (t or "").encode()
        gone = np.zeros(len(b), bool)
        for k in range(len(b) - span + 1):
            if seen[b[k : k + span]] > 1:
                gone[k : k + span] = True
        runs = int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum())
        out.append((i, len(b), int(gone.sum()), runs, hashlib.sha256(bytes(np.frombuffer(b, np.uint8)[~gone])).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("group", [4000, 2])
def test_suffix_dedup(spark, docs, group):
    got = suffix_dedup.remove(docs.select("doc_id", "text"), text_out=False, group=group)
    assert sorted((tuple(r) for r in got.collect()), key=str) == brute_repeats(ROWS)


def test_suffix_dedup_texts(spark, docs):
    out = suffix_dedup.clean(docs)
    assert out.columns == docs.columns and out.count() == len(ROWS)
    assert {r.doc_id: r.text for r in out.collect()}[6] == "" and suffix_dedup.clean(docs.limit(0)).count() == 0


def test_sharding(spark, docs):
    rows = sharding.digest(docs, 4).collect()
    by = {}
    for r in rows:
        by.setdefault(r.shard, []).append(r.slot)
    assert all(sorted(v) == list(range(len(v))) for v in by.values()) and max(map(len, by.values())) - min(map(len, by.values())) <= 1
    assert sorted((str(r.doc_id), r["size"], r.text_crc32) for r in rows) == sorted((str(i), len((t or "").encode()) + 16, zlib.crc32((t or "").encode())) for i, t in ROWS)
    assert sharding.digest(docs.limit(0)).count() == 0


@pytest.mark.parametrize("choose", ["norm", "dot"])
def test_packing(spark, docs, choose):
    rows = packing.pack(docs, packing.Capacity(tokens=512, documents=5, attention=512 * 512, choose=choose)).collect()
    by = {}
    for r in rows:
        by.setdefault(r.sequence_id, []).append(r)
    for v in by.values():
        at = 0
        for r in sorted(v, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 512 and len(v) <= 5
    assert sum(r.length for r in rows if r.doc_id == 1) == 1 and packing.pack(docs.limit(0)).count() == 0
    s = packing.sequences(docs.where("doc_id < 9"))
    assert all(len(r.ids) == 4 * r.n_ids <= 4 * 2048 for r in s.collect())


def test_near_dedup(spark, docs):
    rows = {r.doc_id: r for r in near_dedup.digest(docs).collect() if r.doc_id is not None}
    assert rows[1].n_shingles == 0 and rows[1].component_id == 1 and rows[4].n_shingles == 1
    assert [rows[i].component_id for i in (5, 6, 12)] == [5, 5, 5] and rows[9].component_id == 9 and rows[8].kept
    assert near_dedup.clean(docs).count() == len(ROWS) - 2 and near_dedup.digest(docs.limit(0)).count() == 0


def test_token_counts_and_store(spark, docs, tmp_path):
    from offerloom.llm.tokens import PieceEncoder

    e = PieceEncoder()
    lengths = [len(e.encode(t)) // 4 for _, t in ROWS]
    hist = token_counts.histogram(docs)
    for r in token_counts.limits(hist).collect():
        assert r.tokens_truncated == sum(min(n, r.length) for n in lengths) and r.n_fit == sum(n <= r.length for n in lengths)
    assert token_counts.quantile(hist, 0.5) == sorted(lengths)[(len(lengths) + 1) // 2 - 1] and token_counts.quantile(hist.limit(0), 0.5) is None
    token_store.write(docs, str(tmp_path / "s"), segment_ids=500)
    order = sorted(ROWS, key=lambda r: (r[0] is not None, r[0] or 0))
    at, want = 0, []
    for i, t in order:
        x = e.encode(t) + b"\2\0\0\0"
        want.append((i, at, len(x) // 4, zlib.crc32(x)))
        at += len(x) // 4
    assert sorted(map(tuple, token_store.read(spark, str(tmp_path / "s")).collect()), key=lambda r: r[1]) == want


def test_encoder_equals_library():
    from offerloom.llm.tokens import PieceEncoder

    e = PieceEncoder(memory=5)
    for t in ("½ x² 二 漢字 a\x1cb  \n\n c '  it's WE'RE don't  _foo_ 12a3 ١٢ ⅷ é 🤖", " ", "a  ", LONG[:500]):
        assert np.frombuffer(e.encode(t), "<u4").tolist() == e.tokenizer.encode(t, add_special_tokens=False).ids


@pytest.mark.parametrize("text", ["end here<|endoftext|> next", "<|endoftext|>", " a  <|endoftext|><|endoftext|>\n\n漢字<|endoftext", "it's <|endof<|endoftext|>text|> 12"])
def test_encoder_matches_added_tokens(text):
    from offerloom.llm.tokens import PieceEncoder

    e = PieceEncoder()
    got = np.frombuffer(e.encode(text), "<u4").tolist()
    assert got == e.tokenizer.encode(text, add_special_tokens=False).ids and 50256 in got


def test_elias_fano():
    for v in ([0], [5, 5, 9, 1000], list(range(0, 9000, 7)), []):
        e = EliasFano.of(np.array(v, dtype=np.int64))
        assert e.all().tolist() == v and [EliasFano(e.n, e.low_bits, e.low, e.high, e.samples.tobytes()).select(i) for i in range(len(v))] == v


def test_html(spark):
    cases = {
        None: "", "": "", "plain &amp; text": "plain & text", "<nav>a b</nav><article><p>x<b>y</b> z<br>w</p><aside>no</aside></article><footer>f g</footer>": "xy z w",
        '<div class="content"><p>one two three</p><!-- c --><script>q()</script><div class="comments">hey</div></div>': "one two three",
    }
    df = spark.createDataFrame([(i, "u", h, "k") for i, h in enumerate(cases)], "page_id long, url string, html string, main_text string")
    assert [r.text for r in html_extract.digest(df).orderBy("page_id").collect()] == list(cases.values())


@pytest.mark.parametrize("inner", ["<div class='ad'>{}</div>", "<nav><ul>{}</ul></nav>", "<aside>{}</aside>", "<form>{}</form>"])
@pytest.mark.parametrize("main", ["<article>{}</article>", "<main>{}</main>", "<div class='content'>{}</div>"])
def test_html_foreign_elements_inside(main, inner):
    first, last, foreign = "long " * 100, "last " * 25, "<li><a href=x>foreign words</a></li>" * 90
    outer = "<body class='post'><nav>{0}</nav>{1}<footer>{0}</footer>"
    for a, b in ((first, last), ("title", first), (last, first), (first, "end")):
        page = outer.format("home news " * 20, main.format(f"<p>{a}</p>{inner.format(foreign)}<p>{b}</p>"))
        assert html_extract.extract(page).split() == (a + " " + b).split()


def test_quality_model(spark):
    rows = [(i, prose(60) if i % 3 else " ".join(w + "***" for w in prose(60).split())) for i in range(300)] + [(999, None)]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 3 > 0)) for i in range(300)] + [(None, 1), (5, None)], "doc_id long, quality int")
    out = quality_model.digest(d, labels).collect()
    assert len(out) == 301 and all(0 <= r.score <= 1 for r in out)
    test = [r for r in out if r.held_out and r.doc_id < 300]
    assert np.mean([r.predicted == int(r.doc_id % 3 > 0) for r in test]) > 0.95
    assert {r.score for r in quality_model.digest(d, labels.limit(0)).collect()} == {0.5}


def test_pipeline(spark):
    import corpus_pipeline

    t = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert t.columns == ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"] and t.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 2048").count() == 0


def brute_components(rows, k, similarity):
    sets = {}
    for i, t in rows:
        w = re.sub("[A-Z]", lambda m: m[0].lower(), t or "")
        w = [x for x in re.split("[\x20\x09-\x0d]+", w) if x]
        sets[i] = {tuple(w[j : j + k]) for j in range(max(1, len(w) - k + 1))} if w else set()
    up = {i: i for i in sets}

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in sets:
        for j in sets:
            if i < j and sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= similarity * len(sets[i] | sets[j]):
                a, b = sorted((top(i), top(j)))
                up[b] = a
    return {i: (len(s), top(i)) for i, s in sets.items()}


def test_near_dedup_boundary(spark):
    """Chains, hot passages and changed copies about the similarity of 0.8 are linked as brute force links them."""
    draw = random.Random(3)
    base, hot = prose(120).split(), prose(60)
    rows = [(i, " ".join(w if draw.random() > 0.004 * (i % 9) else "edit" + str(draw.randrange(40)) for w in base)) for i in range(150)]
    rows += [(200 + i, hot + " " + prose(draw.randint(5, 40))) for i in range(60)]
    chain = prose(100).split()
    rows += [(300 + i, " ".join(["new" + str(j) for j in range(8 * i)] + chain[8 * i :])) for i in range(8)]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.digest(d).collect()}
    assert got == brute_components(rows, 4, 80)


def test_near_dedup_repeated_ids(spark):
    a, b = prose(50), prose(60)
    d = spark.createDataFrame([(5, a), (5, b), (5, b), (7, b), (8, a), (9, prose(30)), (None, a)], "doc_id long, text string")
    got = {(r.doc_id, r.component_id, r.kept) for r in near_dedup.digest(d).collect()}
    assert got == {(5, 5, True), (7, 5, False), (8, 5, False), (9, 9, True), (None, None, True)}


def test_policy_runs_to_its_end(spark):
    rows = [(1, prose(60), "x"), (1, "few", "y"), (None, prose(70), "z"), (3, None, None)]
    t = spark.createDataFrame([(i, x, 4, s) for i, x, s in rows], "doc_id long, text string, n_words long, failed_bits string")
    for policy in ("base-1", "prose-1"):
        kept = quality_rules.apply_policy(t, policy)
        assert kept.columns == t.columns and sorted(r.failed_bits for r in kept.collect()) == ["x", "z"]
    assert quality_rules.apply_policy(t.limit(0)).count() == 0


def test_suffix_dedup_clashing_columns(spark):
    t = prose(80)
    d = spark.createDataFrame([(1, t, "x", 7), (2, t, "y", 8), (3, "short", None, None)], "doc_id long, text string, spans string, n_bytes long")
    out = {r.doc_id: r for r in suffix_dedup.clean(d).collect()}
    assert list(out[1].asDict()) == d.columns and (out[1].text, out[1].spans, out[1].n_bytes) == ("", "x", 7) and out[3].text == "short"
    assert {r.doc_id: r.n_bytes for r in suffix_dedup.remove(d).collect()} == {1: len(t), 2: len(t), 3: 5}


def test_suffix_dedup_worker_memory():
    """A worker holds the arrays of few bytes at once, however many short texts a batch has."""
    import tracemalloc

    texts = [prose(150) for _ in range(3000)]
    rows = pa.RecordBatch.from_arrays([pa.array(range(3000), pa.int64()), pa.array([0] * 3000, pa.int32()), pa.array(texts)], ["doc_id", "key", "text"])
    tracemalloc.start()
    try:
        got = sum(b.num_rows for b in suffix_dedup.placed(200)(iter([rows])))
        most = tracemalloc.get_traced_memory()[1] / 1e6
    finally:
        tracemalloc.stop()
    assert got == len(texts) and most < 60


def test_html_broken_markup():
    """Broken, nested and long pages end quickly and never raise; marks of labels in pages mean nothing."""
    import time

    e = html_extract.extract
    assert e('<p data-main="1">hi there</p>') == "hi there" and e('<div><p data-main="1">x</p>y</div>') == "x y"
    began = time.time()
    for page in ("<a " + "'\"" * 4000, "<div>" * 20_000 + "words here", "<p x='" * 5000, "<!" * 20_000, "</div>" * 20_000, "<" * 20_000, "<b>" * 9000 + "</i>" * 9000, "<!--" * 5000, "<script>" * 5000):
        assert isinstance(e(page), str)
    long = "<article>" + "<p>one two three</p>" * 30_000 + "</article><footer>f g</footer>"
    assert e(long) == " ".join(["one two three"] * 30_000) and time.time() - began < 20
    assert e("<article>a<b c</article>") is not None and e("<div") == "<div"


def test_html_best_region():
    draw = random.Random(2)
    for _ in range(300):
        scores = [draw.choice((-2.0, -1.0, -0.5, 0.0, 0.5, 1.0, 2.0)) for _ in range(draw.randrange(12))]
        a, b = html_extract.best_region(scores)
        most = max((sum(scores[i:j]) for i in range(len(scores)) for j in range(i + 1, len(scores) + 1)), default=0.0)
        assert sum(scores[a:b]) == max(most, 0.0)


def test_html_tables(spark):
    kind = "page_id long, url string, html string, main_text string"
    assert html_extract.digest(spark.createDataFrame([], kind)).count() == 0
    twice = spark.createDataFrame([(1, "u", "<article>a b</article>", "mine")] * 2, kind)
    assert [r.text for r in html_extract.digest(twice).collect()] == ["a b"] * 2
    assert {(r.main_text, r.own_main_text) for r in html_extract.main_texts(twice).collect()} == {("a b", "mine")}


@pytest.mark.parametrize("tokens, documents, attention", [(100, 1000, 10**6), (100, 3, 10**6), (100, 1000, 1500)])
def test_best_fit_capacities(tokens, documents, attention):
    """Every capacity binds when it is the tightest, and plain best-fit decreasing needs as many sequences."""
    draw = np.random.default_rng(1)
    lengths = draw.integers(1, 60, 400)
    capacity = packing.Capacity(tokens, documents, attention)
    where, offset = packing.best_fit(lengths, capacity)
    full = False
    for w in set(where.tolist()):
        held = lengths[where == w]
        assert held.sum() <= tokens and len(held) <= documents and (len(held) == 1 or (held**2).sum() <= attention)
        assert sorted(offset[where == w].tolist()) == np.concatenate([[0], np.cumsum(held[np.argsort(offset[where == w])])[:-1]]).tolist()
        full = full or len(held) == documents or (held**2).sum() > attention - 100
    assert full or documents == 1000 and attention == 10**6
    if documents == 1000 and attention == 10**6:
        assert len(set(where.tolist())) <= 1.02 * -(-lengths.sum() // tokens) + 1


def test_packing_against_library(spark, docs):
    """Pieces, starts and checksums equal the library's ids; sequences are few and hold each text's own ids."""
    from offerloom import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = []
    for i, t in ROWS:
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 0], dtype="<u4")
        first = (len(ids) - 1) % 2048 + 1
        cuts = [0, *range(first, len(ids), 2048), len(ids)]
        want += [(i, k, a, b - a, zlib.crc32(ids[a:b].tobytes())) for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True))]
    rows = packing.digest(docs).collect()
    assert sorted((tuple(r)[:5] for r in rows), key=str) == sorted(want, key=str)
    assert len({r.sequence_id for r in rows}) <= -(-sum(w[3] for w in want) // 2048) + 1
    twice = spark.createDataFrame([(1, "first text"), (1, "another text here"), (None, "no id")], "doc_id long, text string")
    ids = b"".join(r.ids for r in packing.sequences(twice).collect())
    texts = sorted(x for x in library.decode(np.frombuffer(ids, "<u4").tolist(), skip_special_tokens=False).split("!") if x)
    assert texts == sorted(["first text", "another text here", "no id"])


def test_store_edges(spark, tmp_path):
    kind = "doc_id long, text string, ids binary, part int"
    token_store.write(spark.createDataFrame([], kind), str(tmp_path / "none"))
    assert token_store.read(spark, str(tmp_path / "none")).count() == 0
    with pytest.raises(Exception, match="need 4 bytes"):
        token_store.write(spark.createDataFrame([(1, "a", b"x", 3)], kind), str(tmp_path / "wide"), end=70_000)
    assert token_counts.digest(spark.createDataFrame([], kind)).count() == 0


def test_sharding_clashing_columns(spark):
    d = spark.createDataFrame([(i, "same", i % 2, "r") for i in range(9)] + [(None, None, 1, None)], "doc_id long, text string, shard int, record string")
    rows = sharding.shard(d, 3).collect()
    assert sorted((r["shard"], r.slot) for r in rows) == [(s, k) for s in range(3) for k in range(4 if s == 0 else 3)]
    assert sorted(str(r.record.doc_id) for r in rows) == sorted(map(str, [*range(9), None]))


def test_quality_model_edges(spark):
    d = spark.createDataFrame([(1, "a b", 0.3), (1, "a b", 0.4), (None, None, None)], "doc_id long, text string, score double")
    labels = spark.createDataFrame([(1, 1)], "doc_id long, quality int")
    assert quality_model.digest(d, labels).count() == 3 and quality_model.digest(d.limit(0), labels).count() == 0


def test_quality_model_learns_from_every_label(spark):
    rng = random.Random(3)
    d = spark.createDataFrame([(i, " ".join(rng.choice(["word", "thing", "#$%", "A1"] if i % 3 else ["prose", "of", "some", "kind"]) for _ in range(40))) for i in range(400)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(400)], "doc_id long, quality int")
    rows = d.join(labels, "doc_id").orderBy("doc_id").collect()
    x = quality_model.features([r.text.encode() for r in rows])
    whole = quality_model.train(d, labels)
    # The first word pair of a text depends on the text before it in its batch.
    assert np.allclose(whole.mean, x.mean(axis=0), rtol=0.05, atol=0.01)
    assert abs(whole.cut - np.quantile(whole.raw(x), np.mean([1 - r.quality for r in rows]))) < np.ptp(whole.raw(x)) / 20


def test_quality_model_pair_sums():
    rng = np.random.default_rng(5)
    a, b, w = rng.normal(size=(7, 4)), rng.normal(size=(5, 4)), rng.normal(size=4)
    d = (a[:, None] - b[None, :]).reshape(-1, 4)
    p = 1 / (1 + np.exp(d @ w))
    got = quality_model.pair_sums(a, b, w)
    assert got[0] == 35 and np.allclose(got[1:5], d.T @ p) and np.allclose(got[5:].reshape(4, 4), (d * (p * (1 - p))[:, None]).T @ d)


def test_quality_model_beyond_the_old_bound(spark):
    from pyspark.sql import Row

    n = 12_200
    d = spark.range(n).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 2 == 0, "plain words of prose here").otherwise("#$% #$% 1 2 3 !!").alias("text"))
    labels = spark.range(n).select(F.col("id").alias("doc_id"), (F.col("id") % 2 == 0).cast("int").alias("quality"))
    extra = spark.createDataFrame([Row(doc_id=n + i, text="x " * 5000) for i in range(2)])
    more = labels.unionAll(spark.createDataFrame([(n, 1), (n + 1, 1)], "doc_id long, quality int"))
    every = quality_model.train(d.unionAll(extra.select("doc_id", "text")), more)
    x = quality_model.features([b"plain words of prose here"] * (n // 2) + [b"#$% #$% 1 2 3 !!"] * (n // 2) + [b"x " * 5000] * 2)
    assert np.allclose(every.mean, x.mean(axis=0), rtol=1e-3, atol=0)
