"""Near-duplicate classes by improved consistent weighted sampling over TF-IDF shingles.

A text's shingles are its runs of five words (all its words if there are fewer). A shingle weighs its count in the text
times the mean inverse document frequency of its words, ``1 + log10((1 + documents) / (1 + documents with the word))``.
Document frequencies cover the whole corpus; words are counted in ``BUCKETS`` hash buckets, so the table that all tasks
get has a fixed size.

Signature: for each of ``BANDS * ROWS`` hashes, a shingle draws two Gamma(2, 1) values and a uniform one from its own hash,
and the shingle with the least ``ln c - r (t + 1 - beta)``, ``t = floor(ln w / r + beta)``, is the sample, with its ``t``.
Two texts share a sample with a probability equal to their weighted Jaccard similarity. Draws come from 65,536-step
quantile tables. Texts that share a band are candidates.

Work, in order:

1. texts with equal words are one content (its representative is the least row key);
2. contents that meet in buckets (band and key), directly or over others, form a *region*; no candidate leaves it. Only the
   texts of contents in a region are fetched, and each is sent once;
3. a region of at most ``BLOCK`` contents and ``BLOCK_BYTES`` is settled by one task in memory: of the pairs that share a
   band, those with ``FLOOR`` equal samples are verified by exact weighted Jaccard similarity (at least ``threshold``), best
   first, leaving out pairs that are joined already;
4. a larger region is taken apart. In ``STAR_ROUNDS`` rounds each content is verified against the head (least content) of
   the bucket that it shares most with one, in groups of ``PART`` contents. That settles real copies in linear work. In each
   bucket, contents that are still apart from its head's component are compared by signatures with all of the bucket, in
   blocks; those of the head's component aren't compared among each other. Contents with candidates come back with their texts
   and are verified as above. A pair belongs to the first band that it shares. No candidate is dropped by a cap.

By the binomial ``FLOOR`` misses 0.02 % of the pairs exactly at the threshold and the bands miss 0.18 %, so 99.8 % of those
are found, and 99.98 % at 0.85.

Edge cases: a null text is a class of its own; texts without words are one class if they are equal; repeated rows share a
class; null ids are kept; an empty table gives no rows. The class id is the least id of the class.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh3_128_digest

from crowdgrid.llm.common import by_runs, mix64, only_keys, release, sliced, text_batches, turn_to, utf8_column, window_hashes, with_row_key, word_hashes, words_of, written
from crowdgrid.llm.components import components

SHINGLE, BANDS, ROWS, THRESHOLD = 5, 12, 4, 0.8
BUCKETS = 1 << 18
BLOCK, BLOCK_BYTES, FLOOR = 2048, 16 << 20, 28 / 48
STAR_ROUNDS, PART = 2, 256
CHUNK = 2048


def _gamma_steps(n: int = 1 << 16) -> np.ndarray:
    """Quantiles of Gamma(2, 1) at the middles of n equal steps: inverts 1 - (1 + x) exp(-x)."""
    p = (np.arange(n) + 0.5) / n
    lo, hi = np.zeros(n), np.full(n, 60.0)
    for _ in range(70):
        mid = (lo + hi) / 2
        low = 1 - (1 + mid) * np.exp(-mid) < p
        lo, hi = np.where(low, mid, lo), np.where(low, hi, mid)
    return (lo + hi) / 2


_tables: tuple[np.ndarray, np.ndarray] | None = None
SEEDS = mix64(np.arange(1, BANDS * ROWS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


def sample(shingles: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """One sample id (uint64) for each hash, of different shingles with positive weights."""
    global _tables
    if _tables is None:
        steps = _gamma_steps()
        _tables = steps.astype(np.float32), np.log(steps).astype(np.float32)
    scale, log_scale = _tables
    best = np.full(len(SEEDS), np.inf, np.float32)
    out = np.zeros(len(SEEDS), np.uint64)
    column = np.arange(len(SEEDS))
    for start in range(0, len(shingles), CHUNK):
        s = shingles[start : start + CHUNK, None]
        h = s * SEEDS[None, :]
        h ^= h >> np.uint64(32)
        h *= np.uint64(0xD6E8FEB86659FD93)
        h ^= h >> np.uint64(32)
        r = scale[h & np.uint64(0xFFFF)]
        lc = log_scale[(h >> np.uint64(16)) & np.uint64(0xFFFF)]
        beta = ((h >> np.uint64(32)) & np.uint64(0xFFFF)).astype(np.float32) * np.float32(1 / 65536)
        t = np.floor(np.log(weights[start : start + CHUNK, None]) / r + beta)
        a = lc - r * (t + 1 - beta)
        at = a.argmin(0)
        least = a[at, column]
        win = least < best
        best[win] = least[win]
        ids = mix64(s[at, 0] + t[at, column].astype(np.int64).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
        out[win] = ids[win]
    return out


def shingle_weights(words: np.ndarray, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Different shingles in ascending order and their weights."""
    size = min(SHINGLE, len(words))
    if not size:
        return np.zeros(0, np.uint64), np.zeros(0, np.float32)
    h = window_hashes(words, size)
    total = np.concatenate([[0.0], np.cumsum(idf[(words & np.uint64(BUCKETS - 1)).astype(np.int64)], dtype=np.float64)])
    mean = (total[size:] - total[:-size]) / size
    shingles, first, count = np.unique(h, return_index=True, return_counts=True)
    return shingles, (count * np.round(mean[first], 4)).astype(np.float32)


def weighted_jaccard(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    if len(a[0]) > len(b[0]):
        a, b = b, a
    least = 0.0
    if len(a[0]):
        at = np.minimum(np.searchsorted(b[0], a[0]), len(b[0]) - 1)
        least = float(np.minimum(a[1], b[1][at])[b[0][at] == a[0]].sum(dtype=np.float64))
    whole = float(a[1].sum(dtype=np.float64)) + float(b[1].sum(dtype=np.float64)) - least
    return least / whole if whole else 1.0


def inverse_frequencies(docs: DataFrame, text_col: str) -> np.ndarray:
    """The weight of each word bucket, from all documents; BUCKETS float32 values."""

    def count(batches: Iterator) -> Iterator:
        import pyarrow as pa

        turn_to("neardup")
        seen = np.zeros(BUCKETS, np.int64)
        n = 0
        for batch in sliced(batches, 0):
            for data in utf8_column(batch.column(0)):
                h = word_hashes(data) & np.uint64(BUCKETS - 1)
                seen[np.unique(h).astype(np.int64)] += 1
                n += 1
        at = np.flatnonzero(seen)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1).astype(np.int32)), pa.array(np.append(seen[at], n))], names=["bucket", "n"])

    got = docs.select(text_col).mapInArrow(count, "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n")).toArrow()  # BUCKETS + 1 rows at most
    at, n = got.column("bucket").to_numpy(), got.column("n").to_numpy()
    total = int(n[at == -1].sum())
    df = np.zeros(BUCKETS)
    df[at[at >= 0]] = n[at >= 0]
    return (1 + np.log10((1 + total) / (1 + df))).astype(np.float32)


def signatures(keyed: DataFrame, text_col: str, idf) -> DataFrame:
    """``k, content`` (16 bytes; null for null text), ``sig`` (16 bits of each sample; empty without words), ``size`` (bytes)."""

    def sign(batches: Iterator) -> Iterator:
        import pyarrow as pa

        turn_to("neardup")
        weights = idf.value
        for batch in sliced(batches, 1):
            content, sig, size = [], [], []
            valid = batch.column(1).is_valid().to_pylist()
            for data, ok in zip(utf8_column(batch.column(1)), valid, strict=True):
                words = words_of(data)
                size.append(len(data))
                content.append((xxh3_128_digest(b" ".join(words) if words else b"\0" + data)) if ok else None)
                sig.append((sample(*shingle_weights(word_hashes(data), weights)) & np.uint64(0xFFFF)).astype("<u2").tobytes() if words else b"")
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(content, pa.binary()), pa.array(sig, pa.binary()), pa.array(size, pa.int64())], names=["k", "content", "sig", "size"])

    kind = keyed.schema["k"].dataType.simpleString()
    return keyed.select("k", text_col).mapInArrow(sign, f"k {kind}, content binary, sig binary, size long")


def buckets_of(contents: DataFrame) -> DataFrame:
    """``bucket, k, size, a``: contents of buckets with several, and the bucket's head ``a`` (its least content). A band's key is its samples."""
    bands = F.transform(F.sequence(F.lit(0), F.lit(BANDS - 1)), lambda b: F.substring("sig", b * (2 * ROWS) + 1, F.lit(2 * ROWS)))
    banded = contents.where(F.octet_length("sig") > 0).select("k", "size", F.posexplode(bands).alias("band", "key")).select(F.struct("band", "key").alias("bucket"), "k", "size")
    heads = banded.groupBy("bucket").agg(F.min("k").alias("a"), F.count("*").alias("n")).where("n > 1").select("bucket", "a")
    return banded.join(heads, "bucket")


def _bands(sig: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(sig).view("<u8") if ROWS == 4 else sig.reshape(len(sig), BANDS, ROWS)


def _signature_rows(column) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), "<u2").reshape(len(column), -1)


def agreement(sig: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Equal samples of each row of ``left`` with each of ``right``."""
    same = np.zeros((len(left), len(right)), np.int16)
    for c in range(sig.shape[1]):
        same += sig[left, c][:, None] == sig[right, c][None, :]
    return same


def joined(x: np.ndarray, y: np.ndarray, same: np.ndarray, parent: list[int], of: list[int], texts: list[bytes], idf: np.ndarray, threshold: float) -> list[tuple[int, int, float]]:
    """Verify the candidates, best first; ``parent`` holds components, ``of`` a row's. Returns the links that joined two."""
    vectors, links = {}, []

    def root(c: int) -> int:
        while parent[c] != c:
            parent[c] = c = parent[parent[c]]
        return c

    def vector(n: int):
        if n not in vectors:
            v = shingle_weights(word_hashes(texts[n]), idf)
            vectors[n] = v, float(v[1].sum(dtype=np.float64))
        return vectors[n]

    for t in np.argsort(-same, kind="stable").tolist():
        a, b = int(x[t]), int(y[t])
        p, q = root(of[a]), root(of[b])
        if p == q:
            continue
        (u, m), (v, n) = vector(a), vector(b)
        if min(m, n) >= (threshold - 1e-6) * max(m, n) and (s := weighted_jaccard(u, v)) >= threshold - 1e-9:
            parent[max(p, q)] = min(p, q)
            links.append((a, b, s))
    for n in range(len(parent)):
        parent[n] = root(n)
    return links


def region_classes(rows: DataFrame, idf, threshold: float) -> DataFrame:
    """``node, label`` of whole regions (``region, k, sig, text``); the label is the least content that it is linked with, over others."""

    def settle(table):
        import pyarrow as pa

        sig = _signature_rows(table.column("sig"))
        bands, n = _bands(sig), len(sig)
        xs, ys, counts = [], [], []
        for start in range(0, n, 512):
            left, right = np.arange(start, min(n, start + 512)), np.arange(start, n)
            same = agreement(sig, left, right)
            ok = (same >= FLOOR * sig.shape[1]) & (left[:, None] < right[None, :])
            i, j = np.nonzero(ok)
            i, j, same = left[i], right[j], same[i, j]
            shares = np.concatenate([(bands[i[k : k + 65536]] == bands[j[k : k + 65536]]).any(1) for k in range(0, len(i), 65536)]) if len(i) else np.zeros(0, bool)
            xs.append(i[shares])
            ys.append(j[shares])
            counts.append(same[shares])
        parent = list(range(n))
        joined(np.concatenate(xs), np.concatenate(ys), np.concatenate(counts), parent, list(range(n)), utf8_column(table.column("text")), idf.value, threshold)
        k = table.column("k").combine_chunks()
        return pa.table({"node": k, "label": k.take(pa.array(parent, pa.int64()))})

    kind = rows.schema["k"].dataType.simpleString()
    return by_runs(rows.select("region", "k", "sig", "text"), ["region"], f"node {kind}, label {kind}", settle, ("k",))


def star_pairs(votes: DataFrame, labels: DataFrame | None, tried: DataFrame | None) -> DataFrame:
    """``a, b``: for each content ``b`` the bucket head ``a`` that it meets most often, of those untried and in another component."""
    if labels is not None:
        mine, theirs = (labels.select(F.col("node").alias(x), F.col("label").alias(f"{x}_label")) for x in ("a", "b"))
        votes = votes.join(tried, ["a", "b"], "left_anti").join(mine, "a", "left").join(theirs, "b", "left")
        votes = votes.where(F.coalesce("a_label", "a") != F.coalesce("b_label", "b"))
    return votes.groupBy("b").agg(F.max(F.struct("n", "a")).alias("best")).select("best.a", "b")


def star_links(pairs: DataFrame, texts: DataFrame, idf, threshold: float) -> DataFrame:
    """``a, b, similarity`` of the pairs that reach the threshold. A head is sent once to each part of about PART partners, these once."""

    def compare(table):
        import pyarrow as pa

        texts = utf8_column(table.column("text"))
        head = shingle_weights(word_hashes(texts[0]), idf.value)
        found = [weighted_jaccard(head, shingle_weights(word_hashes(x), idf.value)) for x in texts[1:]]
        keep = [n + 1 for n, x in enumerate(found) if x >= threshold - 1e-9]
        if not keep:
            return None
        return pa.table({"a": table.column("a").take(pa.array(keep)), "b": table.column("k").take(pa.array(keep)), "similarity": pa.array([found[n - 1] for n in keep], pa.float64())})

    kind = pairs.schema["a"].dataType.simpleString()
    parts = pairs.groupBy("a").agg(F.ceil(F.count("*") / PART).alias("parts"))
    dealt = pairs.join(parts, "a").select("a", F.pmod(F.xxhash64("b"), F.col("parts")).alias("part"), F.lit(1).alias("role"), F.col("b").alias("k"))
    heads = parts.select("a", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part"), F.lit(0).alias("role"), F.col("a").alias("k"))
    return by_runs(dealt.unionByName(heads).join(texts, "k").select("a", "part", "role", "k", "text"), ["a", "part"], f"a {kind}, b {kind}, similarity double", compare, ("role", "k"))


def block_pairs(crowded: DataFrame, labels: DataFrame, contents: DataFrame) -> DataFrame:
    """``bucket, i, j, own, k, label, sig``: the contents of buckets with several components, once in each pair of blocks.

    The first blocks hold contents apart from the head's component; a pair of blocks has at least one of these.
    """
    own = labels.withColumnRenamed("node", "k")
    heads = crowded.where(F.col("k") == F.col("a")).select("bucket", "k").join(own, "k", "left").select("bucket", F.coalesce("label", "k").alias("head"))
    named = crowded.join(own, "k", "left").select("bucket", "k", "size", F.coalesce("label", "k").alias("label")).join(heads, "bucket").withColumn("apart", F.col("label") != F.col("head"))
    blocks = lambda c: F.ceil(F.greatest(F.sum(c.cast("int")) / BLOCK, F.sum(F.when(c, F.col("size")).otherwise(0)) / BLOCK_BYTES)).cast("int")
    open_buckets = named.groupBy("bucket").agg(blocks(F.col("apart")).alias("na"), blocks(~F.col("apart")).alias("nh")).where("na > 0")
    deal = lambda n: F.pmod(F.xxhash64("k"), F.greatest(n, F.lit(1)).cast("long")).cast("int")
    dealt = named.join(open_buckets, "bucket").withColumn("own", F.when(F.col("apart"), deal(F.col("na"))).otherwise(F.col("na") + deal(F.col("nh"))))
    held = dealt.select("bucket", "k", "label", "own", F.when(F.col("apart"), F.col("na") + F.col("nh")).otherwise(F.col("na")).alias("n")).join(contents.select("k", "sig"), "k")
    paired = held.select("*", F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("other"))
    return paired.select("bucket", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "k", "label", "sig")


def agreeing(table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of one pair of blocks: each row's component number, and the candidates' rows and agreement."""
    sig = _signature_rows(table.column("sig"))
    bands = _bands(sig)
    own, i, j = table.column("own").to_numpy(), table.column("i")[0].as_py(), table.column("j")[0].as_py()
    labels = [(x["id"], x["h"]) for x in table.column("label").to_pylist()]
    number = {x: n for n, x in enumerate(dict.fromkeys(labels))}
    label = np.array([number[x] for x in labels])
    left, right = np.flatnonzero(own == i), np.flatnonzero(own == j)
    same = agreement(sig, left, right)
    ok = (same >= FLOOR * sig.shape[1]) & (label[left][:, None] != label[right][None, :])
    for c in range(table.column("bucket")[0].as_py()["band"]):  # pairs of an earlier bucket
        ok &= bands[left, c][:, None] != bands[right, c][None, :]
    if i == j:
        ok &= left[:, None] < right[None, :]
    x, y = np.nonzero(ok)
    return label, left[x], right[y], same[x, y]


def with_candidates(paired: DataFrame) -> DataFrame:
    """The rows of ``block_pairs`` that are in a candidate of their pair of blocks."""

    def keep(table):
        _, x, y, _ = agreeing(table)
        return table.take(np.union1d(x, y)) if len(x) else None

    kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in paired.schema)
    return by_runs(paired, ["bucket", "i", "j"], kinds, keep)


def settled_links(candidates: DataFrame, texts: DataFrame, idf, threshold: float) -> DataFrame:
    """``a, b, similarity``: verified pairs that joined two components of their pair of blocks."""

    def settle(table):
        import pyarrow as pa

        label, x, y, same = agreeing(table)
        links = joined(x, y, same, list(range(int(label.max()) + 1)), label.tolist(), utf8_column(table.column("text")), idf.value, threshold)
        if not links:
            return None
        k = table.column("k").combine_chunks()
        a, b, s = zip(*links, strict=True)
        return pa.table({"a": k.take(pa.array(a, pa.int64())), "b": k.take(pa.array(b, pa.int64())), "similarity": pa.array(s, pa.float64())})

    kind = candidates.schema["k"].dataType.simpleString()
    return by_runs(candidates.join(texts, "k").select(*candidates.columns, "text"), ["bucket", "i", "j"], f"a {kind}, b {kind}, similarity double", settle)


def large_region_labels(crowded: DataFrame, votes: DataFrame, contents: DataFrame, texts: DataFrame, idf, threshold: float) -> DataFrame:
    """``node, label`` of the contents of large regions that have a link: stars first, then blocks of what is still apart."""
    links = tried = labels = None
    for _ in range(STAR_ROUNDS):
        pairs = written(star_pairs(votes, labels, tried), "pairs")
        found = written(star_links(pairs, texts, idf, threshold), "links")
        links, tried = (found, pairs) if links is None else (links.unionByName(found), tried.unionByName(pairs))
        labels = components(links)
        release(crowded.sparkSession)
    left = written(with_candidates(block_pairs(crowded, labels, contents)), "candidates")
    return components(links.unionByName(written(settled_links(left, texts, idf, threshold), "links")))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """Per row: ``k`` (id and text hash) and ``class_k``, the least key of its class."""
    text_batches(docs.sparkSession)
    spark = docs.sparkSession
    keyed = with_row_key(docs.select(F.col(id_col), F.col(text_col)), id_col, text_col, "k").select("k", F.col(text_col).alias("text"))
    idf = spark.sparkContext.broadcast(inverse_frequencies(keyed, "text"))
    signed = written(signatures(keyed, "text", idf), "signatures")
    contents = written(signed.where("content is not null").groupBy("content").agg(F.min(F.struct("k", "sig", "size")).alias("r")).select("content", "r.*"), "contents")
    crowded = written(buckets_of(contents), "buckets")
    release(spark)
    votes = written(crowded.where("k <> a").groupBy("a", F.col("k").alias("b")).agg(F.count("*").alias("n")), "votes")
    regions = components(votes)
    members = regions.select(F.col("node").alias("k"), F.col("label").alias("region")).join(contents.select("k", "sig", "size"), "k")
    sizes = members.groupBy("region").agg(F.count("*").alias("n"), F.sum("size").alias("bytes"))
    large = (F.col("n") > BLOCK) | (F.col("bytes") > BLOCK_BYTES)
    members = written(members.join(sizes, "region").select("k", "region", "sig", large.alias("large")), "regions")
    texts = written(only_keys(keyed, members.select("k"), "k").groupBy("k").agg(F.min("text").alias("text")), "texts")
    release(spark)
    labels = region_classes(members.where("not large").join(texts, "k"), idf, threshold)
    if not members.where("large").isEmpty():
        wide = members.where("large").select("k")
        crowded, votes = written(crowded.join(wide, "k", "left_semi"), "buckets"), votes.join(wide.withColumnRenamed("k", "b"), "b", "left_semi")
        labels = written(labels, "labels").unionByName(large_region_labels(crowded, votes, contents, texts, idf, threshold))
    labels = written(labels.where("node <> label"), "labels")
    release(spark)
    classes = contents.select("content", "k").join(labels.withColumnRenamed("node", "k"), "k", "left").select("content", F.coalesce("label", "k").alias("class_k"))
    return signed.select("k", "content").join(classes, "content", "left").select("k", F.coalesce("class_k", "k").alias("class_k"))
