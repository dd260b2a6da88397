import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from crowdgrid.llm import neardup as n
from crowdgrid.llm.common import word_hashes
from crowdgrid.llm.components import components
from crowdgrid.llm.queries import op2_near_duplicates


def brute(rows, idf, threshold=0.8):
    """Classes by comparing all texts: equal words first, then weighted Jaccard similarity of different ones."""
    weights, first, parent = [], {}, {}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for k, (_, text) in enumerate(rows):
        parent[k] = k
        if text is None:
            weights.append(None)
            continue
        h = word_hashes(text.encode())
        key = tuple(h.tolist()) or ("raw", text)
        weights.append(n.shingle_weights(h, idf))
        if key in first:
            parent[k] = first[key]
        else:
            first[key] = k
    kept = [k for k in first.values() if len(weights[k][0])]
    where = {}
    for k in kept:
        for x in weights[k][0].tolist():
            where.setdefault(x, []).append(k)
    pairs = {(a, b) for ks in where.values() for i, b in enumerate(ks) for a in ks[:i]}
    for a, b in pairs:
        if n.weighted_jaccard(weights[a], weights[b]) >= threshold - 1e-9:
            x, y = root(a), root(b)
            parent[max(x, y)] = min(x, y)
    return [root(k) for k in range(len(rows))]


def test_sampling_matches_weighted_similarity():
    idf = (np.arange(n.BUCKETS) % 5 + 1).astype(np.float32)
    base = word_hashes(" ".join(f"w{k}" for k in range(400)).encode())
    agree, real = [], []
    for trial in range(120):
        a = base + np.uint64(trial << 20)
        b = a.copy()
        b[np.random.default_rng(trial).integers(0, 400, 9)] += np.uint64(7)
        x, y = n.shingle_weights(a, idf), n.shingle_weights(b, idf)
        agree.append((n.sample(*x) == n.sample(*y)).mean())
        real.append(n.weighted_jaccard(x, y))
    assert abs(np.mean(agree) - np.mean(real)) < 0.02 and 0.6 < np.mean(real) < 0.95


def test_components(spark):
    links = [(1, 2), (2, 3), (10, 11), (3, 4)] + [(100, k) for k in range(101, 160)] + [(k, k + 1) for k in range(200, 230)]
    got = {r.node: r.label for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got[4] == 1 and got[11] == 10 and got[159] == 100 and got[230] == 200 and len(got) == 4 + 2 + 60 + 31
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


@pytest.mark.parametrize("block", [None, 7])
def test_classes_against_brute_force(spark, monkeypatch, block):
    rng = random.Random(2)
    text = lambda m: " ".join(f"w{rng.randrange(4000)}" for _ in range(m))

    def edit(t, m):
        w = t.split()
        for _ in range(m):
            w[rng.randrange(len(w))] = f"x{rng.randrange(9999)}"
        return " ".join(w)

    base, shared = text(300), text(60)
    rows = [(k, edit(base, rng.randrange(1, 4))) for k in range(60)] + [(100 + k, shared + " " + text(50)) for k in range(80)]
    rows += [(200, "one two three"), (201, "One, two three!"), (202, "one two four"), (203, None), (204, None), (205, ""), (206, "..."), (207, "..."), (208, base), (208, base), (None, base.upper()), (209, text(30000))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    idf = n.inverse_frequencies(docs, "text")
    expect = brute(rows, idf)
    if block:  # regions larger than this go through stars and blocks
        monkeypatch.setattr(n, "BLOCK", block)
    got = {}
    for r in n.near_duplicates(docs.withColumn("k", F.lit(1)).withColumn("label", F.lit("x"))).collect():
        got.setdefault(r.k.id, r.class_k)
    for k, (i, _) in enumerate(rows):
        for m in range(k):
            assert (got[i] == got[rows[m][0]]) == (expect[k] == expect[m]), (i, rows[m][0])
    assert n.near_duplicates(docs.limit(0)).count() == 0


def test_chained_bucket_is_settled(spark, monkeypatch):
    """Contents that are unlike their bucket's head but like each other are linked by the block step."""
    monkeypatch.setattr(n, "BLOCK", 3)
    key = lambda k: (k, 0)
    sig = lambda k: np.full(48, k, "<u2").tobytes()
    same = {3: 9, 4: 9, 6: 9}
    contents = [(key(k), sig(same.get(k, k))) for k in range(1, 8)] + [(key(k), sig(1)) for k in (8, 9)] + [(key(k), sig(3)) for k in (20, 21)]
    crowded = [((0, 1), key(k), 50, key(1)) for k in range(1, 8)] + [((0, 2), key(k), 50, key(8)) for k in (8, 9)] + [((1, 7), key(k), 50, key(20)) for k in (20, 21)]  # the first shared bucket of 20 and 21 is another
    labels = [(key(2), key(1)), (key(1), key(1)), (key(8), key(8)), (key(9), key(8))]
    kind = "struct<id:long,h:long>"
    paired = n.block_pairs(
        spark.createDataFrame(crowded, f"bucket struct<band:int,key:long>, k {kind}, size long, a {kind}"),
        spark.createDataFrame(labels, f"node {kind}, label {kind}"),
        spark.createDataFrame(contents, f"k {kind}, sig binary"),
    )
    assert not paired.where("bucket.key = 2").count()  # all of the head's component
    left = n.with_candidates(paired)
    assert {r.k.id for r in left.collect()} == {3, 4, 6}
    idf = spark.sparkContext.broadcast(np.ones(n.BUCKETS, np.float32))
    base = " ".join(f"w{k}" for k in range(100))
    texts = spark.createDataFrame([(key(3), base), (key(4), base + " x"), (key(6), "other words of a text that only has the samples")], f"k {kind}, text string")
    links = n.settled_links(left, texts, idf, 0.8).collect()
    assert [{r.a.id, r.b.id} for r in links] == [{3, 4}] and links[0].similarity > 0.9


def test_whole_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    rows = sorted(tuple(r) for r in docs.collect())
    expect = brute(rows, n.inverse_frequencies(docs, "text"))
    got = {r.doc_id: r.class_id for r in op2_near_duplicates(spark, sf).collect()}
    wrong = [i for k, (i, _) in enumerate(rows) if got[i] != rows[expect[k]][0]]
    assert len(got) == len(rows) and not wrong


def test_floor_keeps_pairs_that_only_few_samples_show():
    """28 of 48 samples are enough for exact verification, 27 are not."""
    import pyarrow as pa

    from crowdgrid.llm import neardup

    found = {}
    for same in (27, 28, 31):
        sig = [np.arange(48, dtype="<u2"), np.where(np.arange(48) < same, np.arange(48), 99).astype("<u2")]
        rows = [{"bucket": {"band": 0}, "i": 0, "j": 0, "own": 0, "k": k, "label": {"id": k, "h": k}, "sig": x.tobytes()} for k, x in enumerate(sig)]
        found[same] = len(neardup.agreeing(pa.Table.from_pylist(rows))[1])
    assert found == {27: 0, 28: 1, 31: 1}
