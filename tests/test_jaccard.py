import random

from pyspark.sql import functions as F

from offerloom.operators import jaccard


def texts():
    rng = random.Random(3)
    words = [f"w{i}" for i in range(500)]
    out = [None, "", "a", "a", "a b"]
    for n in (5, 9, 40, 300):
        base = rng.sample(words, n)
        out += [" ".join(base)] * 3
        for cut in range(1, 8):
            some = list(base)
            for k in rng.sample(range(n), max(1, n * cut // 40)):
                some[k] = rng.choice(words)
            out.append(" ".join(some))
    return out


def test_similar_sets(spark, monkeypatch):
    """Pairs of copies and near copies equal brute force, whatever the sizes of cells and with all tokens in one bucket."""
    rows = [(i, None if i == 7 else "xy"[i % 5 == 0], t) for i, t in enumerate(texts())]
    sets = [(i, b, set(t.split(" "))) for i, b, t in rows if t is not None and b]
    want = {(i, j, b, len(s & u)) for i, b, s in sets for j, c, u in sets if i < j and b == c and 10 * len(s & u) >= 8 * len(s | u)}
    for shard, buckets in ((jaccard.SHARD, jaccard.BUCKETS), (3, 1)):
        monkeypatch.setattr(jaccard, "SHARD", shard)
        monkeypatch.setattr(jaccard, "BUCKETS", buckets)
        got = jaccard.similar_sets(spark.createDataFrame(rows, "id long, block string, text string"), lambda t: F.split(t, " ")).collect()
        assert len(got) == len(want) and set(map(tuple, got)) == want


def test_no_set_is_sent_for_each_pair(spark, monkeypatch):
    """Sets of one cluster of near copies are sent to one cell, not once a pair."""
    stages = {}
    settle = jaccard.settle
    monkeypatch.setattr(jaccard, "settle", lambda df, name: stages.setdefault(name, settle(df, name)))
    rows = [(i, "x", " ".join([f"w{j}" for j in range(60)] + [f"own{i}"])) for i in range(30)]
    got = jaccard.similar_sets(spark.createDataFrame(rows, "id long, block string, text string"), lambda t: F.split(t, " "))
    assert got.count() == 30 * 29 // 2
    assert stages["wanted"].select(F.sum(F.size("ks"))).head()[0] == 30
