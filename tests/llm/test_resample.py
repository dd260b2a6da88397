import math
from collections import Counter

from pyspark.sql import functions as F

from crowdgrid.llm import resample as r
from crowdgrid.llm.queries import op8_quality


def test_weights_equal_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    good = spark.read.parquet(f"{sf}/labels.parquet").where("quality = 1").select("doc_id")
    texts = {x.doc_id: r.features((x.text or "").encode()).tolist() for x in docs.collect()}
    wanted = {x.doc_id for x in good.collect()}
    raw, target = Counter(), Counter()
    for i, f in texts.items():
        raw.update(f)
        if i in wanted:
            target.update(f)
    n_raw, n_target = sum(raw.values()) + r.BUCKETS, sum(target.values()) + r.BUCKETS
    expect = {i: sum(math.log((target[x] + 1) / n_target) - math.log((raw[x] + 1) / n_raw) for x in f) for i, f in texts.items()}
    out = op8_quality(spark, sf).collect()
    assert len(out) == len(texts)
    for x in out:
        assert abs(x.log_weight - expect[x.doc_id]) < 1e-6
    drawn = sorted((x.sample_key for x in out), reverse=True)
    k = len(out) // 2
    assert sum(x.selected for x in out) == k and {x.sample_key for x in out if x.selected} == set(drawn[:k])


def test_noise_draws_in_proportion(spark):
    """Over many seeds, the top draw follows the weights."""
    table = spark.createDataFrame([(1, math.log(6.0)), (2, math.log(3.0)), (3, 0.0)], "doc_id long, w double").crossJoin(spark.range(3000).withColumnRenamed("id", "seed"))
    noise = r.gumbel(F.struct("doc_id", "seed"), 3)
    best = table.groupBy("seed").agg(F.max(F.struct((F.col("w") + noise).alias("x"), "doc_id")).alias("b")).groupBy("b.doc_id").count()
    got = {x.doc_id: x["count"] / 3000 for x in best.collect()}
    assert abs(got[1] - 0.6) < 0.04 and abs(got[2] - 0.3) < 0.04


def test_equal_draws_whatever_the_partitions(spark):
    """Copies, equal ids of other texts, and null ids: the same rows are drawn from any layout."""
    rows = [(k % 7 if k % 5 else None, f"word{k % 3} word{k % 4}") for k in range(90)]
    good = spark.createDataFrame([(1,), (2,), (None,)], "doc_id long")
    drawn = []
    for parts in (1, 5):
        docs = spark.createDataFrame(rows[:: 1 if parts == 1 else -1], "doc_id long, text string").repartition(parts)
        drawn.append(sorted(map(str, r.resample(docs, good, 0.4).collect())))
        assert sum("selected=True" in x for x in drawn[-1]) == 36
    assert drawn[0] == drawn[1]


def test_target_rows_are_bounded_by_hash(spark, monkeypatch):
    monkeypatch.setattr(r, "TARGET_ROWS", 2)
    docs = spark.createDataFrame([(k, f"a{k}") for k in range(9)], "doc_id long, text string")
    least = [x.doc_id for x in docs.select("doc_id").orderBy(F.xxhash64("doc_id")).limit(2).collect()]
    whole, part = (sorted(map(tuple, r.weigh(docs, g).collect())) for g in (docs.select("doc_id"), docs.where(F.col("doc_id").isin(least)).select("doc_id")))
    assert whole == part


def test_edges(spark):
    rows = [(1, "good words here", 1), (1, "good words here", 1), (1, "good words here", 1), (2, None, 2), (3, "", 3), (None, "!!", 4), (4, "bad junk " * 3000, 5)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, selected int").withColumns({"_i": F.lit(1), "_good": F.lit("x"), "text_hash": F.lit(0)})
    good = spark.createDataFrame([(1,), (1,)], "doc_id long")
    for share in (0.0, 0.3, 0.5, 1.0):
        out = r.resample(docs, good, share).collect()
        assert len(out) == 7 and sum(x.selected for x in out) == int(7 * share)
    assert {x.log_weight for x in r.weigh(docs, good.limit(0)).collect()} == {0.0}
    assert all(x.log_weight == 0 for x in out if x.n_features == 0)
    assert r.resample(docs.limit(0), good).count() == 0


def test_draw_is_by_the_undivided_ratio(spark):
    """Keys hold the whole log weight, so long texts of the target's words go before long texts of other words."""
    rows = [(k, " ".join(f"{'fine' if k % 2 else 'poor'}{(k + 7 * j) % 40}" for j in range(200))) for k in range(100)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    good = docs.where("doc_id % 2 = 1 and doc_id < 40").select("doc_id")
    noise = docs.select("doc_id", r.gumbel(F.struct("doc_id", F.xxhash64("text").alias("text_hash")), 1).alias("noise"))
    out = r.resample(docs, good).join(noise, "doc_id").collect()
    for x in out:
        assert abs(x.sample_key - x.noise - x.log_weight) < 1e-6
    assert {x.doc_id for x in out if x.selected} == {k for k in range(100) if k % 2}
