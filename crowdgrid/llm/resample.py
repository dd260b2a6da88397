"""Importance resampling of raw texts towards a target: hashed n-gram models and Gumbel top-k.

Features are a text's words and word pairs, hashed into ``BUCKETS`` buckets. Two generative models are fitted: the target's
(texts labelled good) and the raw corpus's (all texts), each a distribution over buckets from summed counts with additive
smoothing. A text's log weight is the sum over its features of ``ln target - ln raw``. Sampling without replacement in
proportion to the weights takes the k texts with the largest ``log weight + Gumbel noise``; the noise comes from a keyed
hash of the row, so a rerun, a retry or another partitioning draws the same sample. The draw is by the undivided
ratio of the two models.

The raw model counts all texts. The target model is fitted on at most ``TARGET_ROWS`` target ids, those with the least hash,
so their table can be broadcast and one narrow pass over the texts counts both models, without a join of texts.

The k-th largest key is found without sorting the corpus: rounds of one aggregation over 4,096 equal ranges narrow the
range that holds it, until one distinct key is left. Rows with the last key are ordered by a hash of id and text; what is then
still equal are copies of one row, of which any may be taken, as the result is the same table.

Edge cases: null, empty or wordless texts have weight 0 (as likely under both models) and can be drawn; repeated rows
have equal weights and keys, and as many of them are drawn as fit; null ids are kept, and null target ids are ignored; without
target texts all weights are 0; k is the rounded-down share of all rows; an empty table gives an empty result; other columns
aren't read, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crowdgrid.llm.common import mix64, sliced, text_batches, utf8_column, word_hashes, written

BUCKETS = 1 << 16
SMOOTH = 1.0
RANGES = 4096
TARGET_ROWS = 50_000  # target ids that the target model is fitted on, at most


def features(data: bytes) -> np.ndarray:
    """Buckets of a text's words and pairs."""
    w = word_hashes(data)
    pairs = mix64(w[:-1] * np.uint64(0x9E3779B97F4A7C15) + w[1:]) if len(w) > 1 else w[:0]
    return (np.concatenate([w, pairs]) >> np.uint64(48)).astype(np.int64)


def counts(texts: DataFrame) -> np.ndarray:
    """Two rows of BUCKETS sums over ``text, good``: all texts, and good ones."""

    def count(batches: Iterator) -> Iterator:
        import pyarrow as pa

        seen = np.zeros((2, BUCKETS), np.int64)
        for batch in sliced(batches, 0):
            for data, good in zip(utf8_column(batch.column(0)), batch.column(1).to_pylist(), strict=True):
                n = features(data)
                if good:
                    np.add.at(seen[1], n, 1)
                np.add.at(seen[0], n, 1)
        at = np.flatnonzero(seen[0])
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(seen[0, at]), pa.array(seen[1, at])], names=["bucket", "raw", "good"])

    got = texts.mapInArrow(count, "bucket int, raw long, good long").groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("good").alias("good")).toArrow()  # BUCKETS rows at most
    out = np.zeros((2, BUCKETS))
    at = got.column("bucket").to_numpy()
    out[0, at], out[1, at] = got.column("raw").to_numpy(), got.column("good").to_numpy()
    return out


def log_ratio(sums: np.ndarray) -> np.ndarray:
    if not sums[1].any():
        return np.zeros(BUCKETS)
    raw, good = (x + SMOOTH for x in sums)
    return np.log(good / good.sum()) - np.log(raw / raw.sum())


def gumbel(row: Column, seed: int) -> Column:
    """Standard Gumbel noise from a keyed hash of the row."""
    uniform = (F.shiftrightunsigned(F.xxhash64(F.lit(seed), row), 12).cast("double") + 0.5) / F.lit(float(1 << 52))
    return -F.log(-F.log(uniform))


def kth_largest(keys: DataFrame, column: str, k: int) -> tuple[float, int]:
    """The k-th largest value and how many are larger, by rounds of counts over ranges."""
    lo, hi = keys.agg(F.min(column), F.max(column)).first()
    above = 0
    while lo < hi:
        width = (hi - lo) / RANGES
        part = F.least(F.floor((F.col(column) - lo) / width), F.lit(RANGES - 1)) if width > 0 else F.lit(0)
        inside = keys.where(F.col(column).between(lo, hi)).groupBy(part.alias("r")).agg(F.count("*").alias("n"), F.min(column).alias("lo"), F.max(column).alias("hi")).collect()  # RANGES rows at most
        for r in sorted(inside, key=lambda r: -r["hi"]):
            if above + r["n"] >= k:
                lo, hi = r["lo"], r["hi"]
                break
            above += r["n"]
    return lo, above


def weigh(docs: DataFrame, good: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, text_hash, n_features, log_weight``; ``good`` holds the ids of target texts."""
    text_batches(docs.sparkSession)
    spark = docs.sparkSession
    ids = good.select(F.col(good.columns[0]).alias("_i")).where("_i is not null").distinct()
    marks = written(ids.orderBy(F.xxhash64("_i"), "_i").limit(TARGET_ROWS).withColumn("_good", F.lit(True)), "targets")
    rows = docs.select(F.col(id_col).alias("_i"), F.col(text_col).alias("_text"))
    marked = rows.join(F.broadcast(marks), "_i", "left").select("_text", F.coalesce("_good", F.lit(False)).alias("_good"))
    ratio = spark.sparkContext.broadcast(log_ratio(counts(marked)))

    def score(batches: Iterator) -> Iterator:
        import pyarrow as pa

        weight = ratio.value
        for batch in sliced(batches, 1):
            n, out = [], []
            for data in utf8_column(batch.column(1)):
                f = features(data)
                n.append(len(f))
                out.append(float(weight[f].sum()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(n, pa.int64()), pa.array(out, pa.float64())], names=["doc_id", "text_hash", "n_features", "log_weight"])

    kind = docs.schema[id_col].dataType.simpleString()
    return rows.select("_i", "_text", F.xxhash64("_text")).mapInArrow(score, f"doc_id {kind}, text_hash long, n_features long, log_weight double")


def largest(keys: DataFrame, by: list[str], k: int) -> Column:
    """A condition for the k rows with the largest values of ``by`` (doubles, the later ones for ties of the earlier)."""
    column, *rest = by
    last, above = kth_largest(keys, column, k)
    tied = keys.where(F.col(column) == last)
    need = k - above
    if not rest or tied.count() == need:
        return F.col(column) >= last
    return (F.col(column) > last) | ((F.col(column) == last) & largest(tied, rest, need))


def resample(docs: DataFrame, good: DataFrame, share: float = 0.5, seed: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_features, log_weight, sample_key, selected``: ``selected`` marks the drawn share of all rows."""
    noise = gumbel(F.struct("doc_id", "text_hash"), seed)
    place = lambda *c: F.shiftrightunsigned(F.xxhash64(F.lit(seed), *c), 12).cast("double")
    keyed = weigh(docs, good, id_col, text_col).withColumn("sample_key", F.col("log_weight") + noise)
    keyed = written(keyed.withColumn("_t1", place("doc_id", "text_hash")).withColumn("_t2", place(F.monotonically_increasing_id())), "weights")
    k = int(keyed.count() * share)
    drawn = largest(keyed, ["sample_key", "_t1", "_t2"], k) if k else F.lit(False)
    return keyed.withColumn("selected", drawn).drop("text_hash", "_t1", "_t2")
