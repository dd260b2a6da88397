"""Exact removal of repeated substrings: threshold-bounded interval expansion on Burrows-Wheeler transforms of buckets.

Every byte covered by a ``LENGTH``-byte string that also starts elsewhere in the corpus is removed. A suffix array of 100 TB
can't be made in one place, so strings that can be equal are first brought together, exactly:

1. *Anchors.* A window of LENGTH bytes has as its anchor the GRAM-byte string with the least hash in it (the leftmost of
   equals). The anchor depends on the window's content only, so equal windows have equal anchors at equal offsets. Windows
   next to each other mostly share an anchor; such a run of windows is a *segment*. Each window is in one segment.
2. *Classes.* Segments with equal anchor and equal bytes (by 64-bit hash) are one class. A class with two or more segments
   is repeated as a whole. Anchors that occur once are dropped; of anchors with different classes, one segment of each class
   is fetched from its text.
3. *Transform.* The segments of an anchor go to one bucket, many buckets to a chunk of bounded size. A chunk's suffixes are
   sorted to a depth of at least LENGTH (prefix doubling), which fixes the Burrows-Wheeler transform as far as strings of
   that length can tell. Starting from single bytes, intervals of strings are extended backwards breadth first; an
   extension whose right border has no value yet gives that border the current length as its common prefix, and is kept
   for the next level, otherwise it is dropped. So prefix lengths come in ascending order, and the expansion stops at
   LENGTH: borders without a value have a longer common prefix, and the windows on both sides are repeated.
4. *Hot anchors.* A bucket of more than CROWD classes is split by content before: windows with more context on the left of
   the anchor go by the anchor and the nearer half of that context, the others by the right one. Equal windows stay
   together, equal pieces become one class, single ones drop out; after at most eight rounds the anchor is the whole window.

Edge cases: null text is empty; texts below LENGTH bytes keep all; a string may repeat within one text, overlapping
itself; repeated rows repeat each other; null ids are kept; texts of any length are cut into pieces of bounded size that
overlap by LENGTH - 1 bytes, so each window is seen once; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowdgrid.llm.common import mix64, release, utf8_column, with_row_key, written

LENGTH, GRAM = 200, 50
CROWD = 300
CHUNK = 2 << 20
PIECE = 4 << 20
BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
INVERSE = np.uint64(pow(int(BASE), -1, 1 << 64))
VALUE = mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03))
SPANS = "array<struct<b:int,e:int>>"

_powers = np.ones((2, 1), np.uint64)


def powers(n: int) -> np.ndarray:
    global _powers
    if _powers.shape[1] < n:
        grown = np.empty((2, max(n, 1 << 17)), np.uint64)
        grown[0], grown[1] = BASE, INVERSE
        grown[:, 0] = 1
        _powers = np.multiply.accumulate(grown, axis=1)
    return _powers


class Hashes:
    """Polynomial hashes of any substring of a text, from prefix sums."""

    def __init__(self, raw: np.ndarray):
        self.up, self.down = powers(len(raw) + 1)
        self.sums = np.zeros(len(raw) + 1, np.uint64)
        np.cumsum(VALUE[raw] * self.up[: len(raw)], out=self.sums[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix64((self.sums[end] - self.sums[start]) * self.down[start] + (end - start).astype(np.uint64))

    def grams(self, size: int) -> np.ndarray:
        n = len(self.sums) - size
        return mix64((self.sums[size:] - self.sums[:n]) * self.down[:n])


def sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    """Least value of each run of ``width`` values, by block-wise running minima from both sides."""
    n = len(x)
    blocks = -(-n // width)
    padded = np.full(blocks * width, np.iinfo(np.uint64).max, np.uint64)
    padded[:n] = x
    grid = padded.reshape(blocks, width)
    ahead = np.minimum.accumulate(grid, axis=1).ravel()
    behind = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[: n - width + 1], ahead[width - 1 : n])


def segments(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of a text: each segment's start, length, anchor's offset in it, anchor's hash, and own hash."""
    out = []
    for base in range(0, max(1, len(data) - LENGTH + 1), PIECE):
        raw = np.frombuffer(data, np.uint8)[base : base + PIECE + LENGTH - 1]
        if len(raw) < LENGTH:
            continue
        hashes = Hashes(raw)
        grams = hashes.grams(GRAM)
        low = np.uint64((1 << 24) - 1)
        least = sliding_least((grams & ~low) | np.arange(len(grams), dtype=np.uint64), LENGTH - GRAM + 1)
        place = (least & low).astype(np.int64)
        start = np.flatnonzero(np.diff(place, prepend=-1))
        count = np.diff(np.append(start, len(place)))
        anchor = place[start]
        size = count + LENGTH - 1
        out.append((start + base, size, anchor - start, grams[anchor].view(np.int64), hashes.of(start, start + size).view(np.int64)))
    if not out:
        return tuple(np.zeros(0, np.int64) for _ in range(5))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


# ---------------------------------------------------------------------------------------------------------------------
# The transform of a chunk


def suffix_order(text: np.ndarray, depth: int) -> np.ndarray:
    """Suffixes of a text of symbols below 512, sorted by at least ``depth`` symbols."""
    n = len(text)
    padded = np.concatenate([text, np.zeros(7, np.uint16)]).astype(np.int64)
    key = np.zeros(n, np.int64)
    for k in range(7):
        key = (key << 9) | padded[k : k + n]
    order = np.argsort(key, kind="stable")
    sorted_key = key[order]
    rank = np.empty(n, np.int64)
    rank[order] = np.cumsum(np.concatenate([[0], sorted_key[1:] != sorted_key[:-1]]))
    known = 7
    while known < depth and rank[order[-1]] < n - 1:
        after = np.zeros(n, np.int64)
        after[: n - known] = rank[known:] + 1
        key = rank * np.int64(n + 1) + after
        order = np.argsort(key, kind="stable")
        sorted_key = key[order]
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(np.concatenate([[0], sorted_key[1:] != sorted_key[:-1]]))
        known *= 2
    return order


def short_prefixes(text: np.ndarray, order: np.ndarray, length: int) -> np.ndarray:
    """For each place in the order, whether its common prefix with the one before is shorter than ``length``.

    Strings that hold a separator (symbol 0) are never extended, so values next to them may stay open.
    """
    n = len(text)
    bwt = text[order - 1]
    by_symbol = np.argsort(bwt, kind="stable")
    step = np.empty(n, np.int64)
    step[by_symbol] = np.arange(n)
    first = np.searchsorted(bwt[by_symbol], np.arange(1, 514))
    known = np.zeros(n + 1, bool)
    known[0] = known[n] = True
    lo, hi = first[:-1], first[1:]
    some = hi > lo
    lo, hi = lo[some], hi[some]
    known[hi] = True
    for _ in range(1, length):
        if not len(lo):
            break
        width = hi - lo
        one = width == 1
        places = lo[one]
        places = step[places[bwt[places] != 0]]
        kids = [(places, places + 1)]
        if not one.all():
            lo, width = lo[~one], width[~one]
            own = np.repeat(np.arange(len(lo)), width)
            inside = np.arange(len(own)) - np.repeat(np.cumsum(width) - width, width) + np.repeat(lo, width)
            real = bwt[inside] != 0
            inside, own = inside[real], own[real]
            target = step[inside]
            turn = np.argsort(target, kind="stable")
            target, own, symbol = target[turn], own[turn], bwt[inside[turn]]
            if len(target):
                cut = np.ones(len(target), bool)
                cut[1:] = (target[1:] != target[:-1] + 1) | (own[1:] != own[:-1]) | (symbol[1:] != symbol[:-1])
                begin = np.flatnonzero(cut)
                kids.append((target[begin], target[np.append(begin[1:], len(target)) - 1] + 1))
        lo, hi = (np.concatenate(x) for x in zip(*kids, strict=True))
        open_ = ~known[hi]
        lo, hi = lo[open_], hi[open_]
        known[hi] = True
    return known[:n]


def repeated_windows(pieces: list[bytes], length: int = LENGTH) -> list[np.ndarray]:
    """Starts, in each piece, of windows that occur at two or more places of the pieces."""
    sizes = np.array([len(p) for p in pieces])
    text = np.frombuffer(b"\0".join(pieces) + b"\0", np.uint8).astype(np.uint16) + np.uint16(1)
    ends = np.cumsum(sizes + 1) - 1
    text[ends] = 0
    order = suffix_order(text, length)
    room = np.repeat(ends, sizes + 1) - np.arange(len(text))
    whole = room[order] >= length
    same = ~short_prefixes(text, order, length) & whole
    same[1:] &= whole[:-1]
    same[0] = False
    again = same.copy()
    again[:-1] |= same[1:]
    places = np.sort(order[again])
    starts = ends - sizes
    which = np.searchsorted(starts, places, "right") - 1
    cuts = np.searchsorted(which, np.arange(len(pieces) + 1))
    return [places[cuts[k] : cuts[k + 1]] - starts[k] for k in range(len(pieces))]


def spans_of(starts: np.ndarray, length: int = LENGTH) -> list[dict[str, int]]:
    """Maximal runs of bytes that windows at sorted starts cover."""
    if not len(starts):
        return []
    cut = np.flatnonzero(np.diff(starts) > length)
    return [{"b": int(b), "e": int(e) + length} for b, e in zip(starts[np.append(0, cut + 1)], starts[np.append(cut, len(starts) - 1)], strict=True)]


# ---------------------------------------------------------------------------------------------------------------------
# Plans


def found_segments(keyed: DataFrame) -> DataFrame:
    """Per text, its different classes: ``k``, and ``seg``: array of h (anchor), s (class), c (count), a, n, q (of the first: start, length, anchor's offset)."""

    def find(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            rows = []
            for data in utf8_column(batch.column(1)):
                start, size, offset, h, s = segments(data)
                pair = np.stack([h, s], 1)
                _, first, count = np.unique(pair, axis=0, return_index=True, return_counts=True) if len(h) else (0, np.zeros(0, np.int64), np.zeros(0, np.int64))
                rows.append((h[first], s[first], count, start[first], size[first], offset[first]))
            ends = np.cumsum([0] + [len(r[0]) for r in rows])
            kinds = (np.int64, np.int64, np.int64, np.int32, np.int32, np.int32)
            flat = pa.StructArray.from_arrays([pa.array(np.concatenate([r[k] for r in rows]).astype(kind) if rows else np.zeros(0, kind)) for k, kind in enumerate(kinds)], names=["h", "s", "c", "a", "n", "q"])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), flat)], names=["k", "seg"])

    kind = keyed.schema["k"].dataType.simpleString()
    return keyed.mapInArrow(find, f"k {kind}, seg array<struct<h:bigint,s:bigint,c:bigint,a:int,n:int,q:int>>")


def fetched(classes: DataFrame, keyed: DataFrame) -> DataFrame:
    """The bytes of each class's first segment: ``g, e, c, bytes, q, w`` (w: bytes of the anchor)."""
    wanted = classes.groupBy("k").agg(F.collect_list(F.struct("h", "s", "c", "a", "n", "q")).alias("want"))
    joined = keyed.join(wanted, "k").select("text", "want")

    def cut(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            rows = []
            for data, want in zip(utf8_column(batch.column(0)), batch.column(1).to_pylist(), strict=True):
                rows += [(x["h"], x["s"], x["c"], data[x["a"] : x["a"] + x["n"]], x["q"], GRAM) for x in want]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kind) for k, kind in enumerate((pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.int32(), pa.int32()))], names=["g", "e", "c", "bytes", "q", "w"])

    return joined.mapInArrow(cut, "g long, e long, c long, bytes binary, q int, w int").dropDuplicates(["g", "e"])


def expanded(bucketed: DataFrame) -> DataFrame:
    """Step 3 for buckets of bounded size: ``g, e, spans`` of the classes in which windows are repeated."""

    def solve(batches: Iterator) -> Iterator:
        import pyarrow as pa

        rows, size, last = [], 0, None

        def done():
            spans = [spans_of(x) for x in repeated_windows([r[2] for r in rows])]
            keep = [k for k, x in enumerate(spans) if x]
            kind = pa.list_(pa.struct([("b", pa.int32()), ("e", pa.int32())]))
            return pa.RecordBatch.from_arrays([pa.array([rows[k][0] for k in keep], pa.int64()), pa.array([rows[k][1] for k in keep], pa.int64()), pa.array([spans[k] for k in keep], kind)], names=["g", "e", "spans"])

        for batch in batches:
            for g, e, data in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if size > CHUNK and g != last:
                    yield done()
                    rows, size = [], 0
                rows.append((g, e, data))
                size += len(data) + 1
                last = g
        if rows:
            yield done()

    return bucketed.select("g", "e", "bytes").repartition("g").sortWithinPartitions("g").mapInArrow(solve, f"g long, e long, spans {SPANS}")


def halved(classes: DataFrame) -> DataFrame:
    """Step 4: each class's pieces by the side on which its windows have more context: owner (``g, e``), ``at`` (offset), ``g2, e2, c, bytes, q, w``."""

    def split(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            rows = []
            for g, e, c, data, q, w in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                windows = len(data) - LENGTH + 1
                free = LENGTH - w
                near = (free + 1) // 2
                hashes = Hashes(np.frombuffer(data, np.uint8))
                # Windows from 0 to q - near have at least that many bytes on the left; the others have more on the right.
                mid = min(windows, max(0, q - near + 1))
                for begin, end, lo, hi in ((0, mid, q - near, q + w), (mid, windows, q, q + w + free - near + 1)):
                    if end > begin:
                        piece = data[begin : end + LENGTH - 1]
                        at = np.array([lo, begin]), np.array([hi, begin + len(piece)])
                        core, own = hashes.of(*at).view(np.int64).tolist()
                        rows.append((g, e, begin, hash_pair(g, core, lo == q), own, c, piece, lo - begin, hi - lo))
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.int32(), pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kind) for k, kind in enumerate(kinds)], names=["g", "e", "at", "g2", "e2", "c", "bytes", "q", "w"])

    return classes.select("g", "e", "c", "bytes", "q", "w").mapInArrow(split, "g long, e long, at int, g2 long, e2 long, c long, bytes binary, q int, w int")


def hash_pair(g: int, core: int, right: bool) -> int:
    x = np.array([(g * 3 + core * 5 + right) & (2**64 - 1)], np.uint64)
    return int(mix64(x).view(np.int64)[0])


def solved(classes: DataFrame) -> DataFrame:
    """``g, e, spans`` for classes ``g, e, c, bytes, q, w``: repeated as a whole, or found by expansion; hot buckets are split first."""
    groups = classes.groupBy("g").agg(F.count("*").alias("d")).where("d > 1")
    marked = written(classes.join(groups, "g"), "classes")
    out = expanded(marked.where(F.col("d") <= CROWD))
    hot = marked.where(F.col("d") > CROWD).drop("d")
    if not hot.isEmpty():
        pieces = written(halved(hot), "halves")
        one = pieces.groupBy(F.col("g2").alias("g"), F.col("e2").alias("e")).agg(F.sum("c").alias("c"), F.min(F.struct("bytes", "q", "w")).alias("x")).select("g", "e", "c", "x.*")
        one = written(one, "classes")
        whole = one.where("c > 1").select("g", "e", F.array(F.struct(F.lit(0).alias("b"), F.octet_length("bytes").alias("e"))).cast(SPANS).alias("spans"))
        below = whole.unionByName(solved(one)).select(F.col("g").alias("g2"), F.col("e").alias("e2"), "spans")
        back = pieces.select("g", "e", "at", "g2", "e2").join(below, ["g2", "e2"])
        out = out.unionByName(back.select("g", "e", F.transform("spans", lambda x: F.struct((x["b"] + F.col("at")).alias("b"), (x["e"] + F.col("at")).alias("e"))).cast(SPANS).alias("spans")))
    return out


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_text: bool = True) -> DataFrame:
    """Per row: ``doc_id, n_bytes, n_removed, n_spans, kept_sha256`` and, if asked, ``kept`` (binary: a cut may split a character)."""
    spark = docs.sparkSession
    keyed = with_row_key(docs.select(id_col, text_col), id_col, text_col, "k").select("k", F.col(text_col).alias("text"))
    held = written(found_segments(keyed), "segments")
    each = held.select("k", F.explode("seg").alias("x")).select("x.*", "k")
    again = each.groupBy("h").agg(F.sum("c").alias("t")).where("t > 1").select("h")
    each = written(each.join(again, "h"), "repeated")
    release(spark)
    classes = written(each.groupBy("h", "s").agg(F.sum("c").alias("c"), F.min(F.struct("k", "a", "n", "q")).alias("x")).select("h", "s", "c", "x.*"), "classes")
    whole = classes.where("c > 1").select(F.col("h").alias("g"), F.col("s").alias("e"), F.array(F.struct(F.lit(0).alias("b"), F.col("n").alias("e"))).cast(SPANS).alias("spans"))
    mixed = classes.groupBy("h").agg(F.count("*").alias("d")).where("d > 1").select("h")
    release(spark)
    parts = written(fetched(classes.join(mixed, "h"), keyed), "bytes")
    release(spark)
    found = written(whole.unionByName(solved(parts)), "found")
    release(spark)
    spans = each.select("h", "s", "k").join(found.select(F.col("g").alias("h"), F.col("e").alias("s"), "spans"), ["h", "s"])
    lists = written(spans.groupBy("k").agg(F.collect_list(F.struct("h", "s", "spans")).alias("found")), "lists")
    release(spark)
    joined = keyed.join(lists, "k", "left").select(F.col("k.id").alias("doc_id"), "text", "found")

    def remove(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            rows = []
            for data, found_here in zip(utf8_column(batch.column(1)), batch.column(2).to_pylist(), strict=True):
                cover = np.zeros(len(data) + 1, np.int32)
                if found_here:
                    spans: dict[tuple[int, int], list] = {}
                    for x in found_here:
                        spans.setdefault((x["h"], x["s"]), []).extend((y["b"], y["e"]) for y in x["spans"])
                    start, _, _, h, s = segments(data)
                    for at, key in zip(start.tolist(), zip(h.tolist(), s.tolist(), strict=True), strict=True):
                        for b, e in spans.get(key, ()):
                            cover[at + b] += 1
                            cover[at + e] -= 1
                gone = np.cumsum(cover[:-1]) > 0
                kept = np.frombuffer(data, np.uint8)[~gone].tobytes()
                runs = int(np.count_nonzero(np.diff(gone.view(np.int8), prepend=np.int8(0)) == 1))
                rows.append((len(data), int(gone.sum()), runs, hashlib.sha256(kept).hexdigest(), kept if keep_text else None))
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array([r[k] for r in rows], kind) for k, kind in enumerate(kinds))], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])

    kind = joined.schema["doc_id"].dataType.simpleString()
    return joined.mapInArrow(remove, f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
