"""Benchmark decontamination with a distributed positional inverted index.

Index. Training documents are laid end to end in segments of about ``SEGMENT`` words, with a gap after each, and every
segment keeps, for each term, the sorted list of places where it stands. Segments are dealt by document, so no term's
list is ever gathered in one place, however common the term. The index is a table in the shared folder.

Search. Test items are cut into windows. In a segment, a window's terms are taken from the rarest on: the rarest's list,
shifted back by the term's place in the window, gives possible starts, and each further list, shifted alike, keeps those
it holds. What is left are the exact phrase matches. With a slop, a list keeps a start if the term stands at most that
many words from its place (proximity match); the gap between documents is wider than a match can reach, a match belongs to
the document of its rarest term, and it covers places of that document only.

Items are queries: the driver reads them one block of at most ``BLOCK_WORDS`` words at a time (a checked bound), broadcasts it
and makes one pass over the index, whose hits are written. Blocks change the work, not the result: a row's hits meet by id and
text hash. Terms that no item has are left out of the index if one block holds all items (``terms``).

Words: A-Z in lower case, runs of digits, a-z and bytes from 0x80 up. Edge cases: null or wordless texts have no words and
no hits; null ids are kept; items without words match nothing; repeated items count once for each id; repeated rows give
repeated results; an empty table on either side gives no hits; other columns aren't read, whatever their names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import repeat

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh3_64_intdigest

from crowdgrid.llm.common import sliced, text_batches, turn_to, utf8_column, words_of, written

SEGMENT = 1 << 20
BLOCK_WORDS = 2_000_000
WINDOW = 10
INDEX = "docs array<long>, starts array<int>, sizes array<int>, terms array<long>, ends array<int>, places binary, hashes array<long>"


def term_key(word: bytes) -> int:
    return xxh3_64_intdigest(word) - (1 << 63)


def build_index(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", terms: set[bytes] | None = None, size: int = WINDOW, slop: int = 0) -> DataFrame:
    """The index's segments, one a row, for windows of up to ``size`` words and a slop of up to ``slop``; ``terms`` (at most BLOCK_WORDS) limits the lists that are kept, not the places."""
    if terms is not None and len(terms) > BLOCK_WORDS:
        terms = None
    gap = size + 2 * slop
    known = docs.sparkSession.sparkContext.broadcast({w: k for k, w in enumerate(sorted(terms))} if terms is not None else None)
    keys = np.array([term_key(w) for w in sorted(terms)], np.int64) if terms is not None else None

    def segments(batches: Iterator) -> Iterator:
        import pyarrow as pa

        turn_to("decontaminate")
        number = known.value

        def row(ids: list, sizes: list[int], kept: list[np.ndarray], hashes: list[int]):
            words = np.array(sizes, np.int64)
            starts = np.cumsum(words + gap) - words - gap
            term = np.concatenate(kept)
            inside = np.concatenate([np.arange(n) for n in sizes]) + np.repeat(starts, words)
            if number is not None:
                inside, term = inside[term >= 0], term[term >= 0]
            order = np.argsort(term.astype(np.uint16) if number is not None and len(number) <= 1 << 16 else term, kind="stable")
            term = term[order]
            first = np.flatnonzero(np.diff(term, prepend=term[:1] - 1)) if len(term) else np.zeros(0, np.int64)
            names = keys[term[first]] if number is not None else term[first].astype(np.int64)
            ends = np.append(first[1:], len(term)) if len(term) else first
            return pa.RecordBatch.from_arrays(
                [
                    pa.array([ids], pa.list_(pa.int64())),
                    pa.array([starts.tolist()], pa.list_(pa.int32())),
                    pa.array([sizes], pa.list_(pa.int32())),
                    pa.array([names.tolist()], pa.list_(pa.int64())),
                    pa.array([ends.tolist()], pa.list_(pa.int32())),
                    pa.array([inside[order].astype("<i4").tobytes()], pa.binary()),
                    pa.array([hashes], pa.list_(pa.int64())),
                ],
                names=["docs", "starts", "sizes", "terms", "ends", "places", "hashes"],
            )

        ids, sizes, kept, hashes, total = [], [], [], [], 0
        for batch in sliced(batches, 1):
            for i, data, mark in zip(batch.column(0).to_pylist(), utf8_column(batch.column(1)), batch.column(2).to_pylist(), strict=True):
                words = words_of(data)
                if number is None:
                    term = np.fromiter(map(term_key, words), np.int64, len(words))
                else:
                    term = np.fromiter(map(number.get, words, repeat(-1)), np.int32, len(words))
                if total and total + len(words) > SEGMENT:
                    yield row(ids, sizes, kept, hashes)
                    ids, sizes, kept, hashes, total = [], [], [], [], 0
                ids.append(i)
                sizes.append(len(words))
                kept.append(term)
                hashes.append(mark)
                total += len(words) + gap
        if ids:
            yield row(ids, sizes, kept, hashes)

    return docs.select(F.col(id_col).cast("long"), F.col(text_col), F.xxhash64(F.col(text_col))).mapInArrow(segments, INDEX)


class Segment:
    """One segment's lists."""

    def __init__(self, terms: list[int], ends: list[int], places: bytes):
        self.places = np.frombuffer(places, "<i4").astype(np.int64)
        self.span = dict(zip(terms, zip([0, *ends[:-1]], ends, strict=True), strict=True)) if terms else {}

    def matches(self, window: tuple[int, ...], slop: int = 0) -> tuple[np.ndarray, int]:
        """Starts of a window's matches, by intersecting its terms' shifted lists from the rarest on, and that term's place in the window."""
        spans = []
        for offset, term in enumerate(window):
            span = self.span.get(term)
            if span is None:
                return np.zeros(0, np.int64), 0
            spans.append((span[1] - span[0], offset, span))
        spans.sort()
        _, rarest, (a, b) = spans[0]
        starts = self.places[a:b] - rarest
        for _, offset, (a, b) in spans[1:]:
            if not len(starts):
                break
            held = self.places[a:b]
            at = np.searchsorted(held, starts + offset - slop)
            ok = at < len(held)
            starts, at = starts[ok], at[ok]
            starts = starts[held[at] <= starts + offset + slop]
        return starts, rarest


def windows_of(items: list[tuple], size: int) -> dict[tuple[int, ...], list[int]]:
    """Each different window and the items (by place) that have it."""
    found: dict[tuple[int, ...], list[int]] = {}
    for k, (_, text) in enumerate(items):
        terms = [term_key(w) for w in words_of((text or "").encode("utf-8", "surrogatepass"))]
        for start in range(max(1, len(terms) - size + 1) if terms else 0):
            held = found.setdefault(tuple(terms[start : start + size]), [])
            if not held or held[-1] != k:
                held.append(k)
    return found


def search(index: DataFrame, items: list[tuple], size: int = WINDOW, slop: int = 0) -> DataFrame:
    """For each indexed document ``doc_id, n_words, hit`` (array of word places that matches cover), ``items`` (their ids, as text), ``text_hash``."""
    found = index.sparkSession.sparkContext.broadcast(list(windows_of(items, size).items()))
    names = [str(i) for i, _ in items]

    def look(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            for row in range(batch.num_rows):
                ids, starts, sizes, terms, ends, places, hashes = (batch.column(k)[row].as_py() for k in range(7))
                segment = Segment(terms, ends, places)
                starts = np.array(starts, np.int64)
                ends_at = starts + np.array(sizes, np.int64)
                cover = np.zeros(int(ends_at[-1]) + 1, np.int32)
                named: dict[int, set[int]] = {}
                for window, which in found.value:
                    hits, rarest = segment.matches(window, slop)
                    if len(hits):
                        of = np.searchsorted(starts, hits + rarest, "right") - 1
                        np.add.at(cover, np.maximum(hits, starts[of]), 1)
                        np.add.at(cover, np.minimum(hits + len(window), ends_at[of]), -1)
                        for d in np.unique(of).tolist():
                            named.setdefault(d, set()).update(which)
                covered = np.cumsum(cover) > 0
                held = [np.flatnonzero(covered[a : a + n]).tolist() if k in named else [] for k, (a, n) in enumerate(zip(starts.tolist(), sizes, strict=True))]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(ids, pa.int64()),
                        pa.array(sizes, pa.int64()),
                        pa.array(held, pa.list_(pa.int32())),
                        pa.array([sorted({names[x] for x in named.get(k, ())}) for k in range(len(ids))], pa.list_(pa.string())),
                        pa.array(hashes, pa.int64()),
                    ],
                    names=["doc_id", "n_words", "hit", "items", "text_hash"],
                )

    return index.mapInArrow(look, "doc_id long, n_words long, hit array<int>, items array<string>, text_hash long")


def blocks_of(items: DataFrame, id_col: str, text_col: str) -> Iterator[list[tuple]]:
    """The test items in blocks of at most BLOCK_WORDS words (a longer item is a block of its own)."""
    block, words = [], 0
    for i, text in items.select(id_col, text_col).toLocalIterator():
        n = len(words_of((text or "").encode("utf-8", "surrogatepass")))
        if block and words + n > BLOCK_WORDS:
            yield block
            block, words = [], 0
        block.append((i, text))
        words += n
    if block:
        yield block


def contamination(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text", size: int = WINDOW) -> DataFrame:
    """Per document: ``doc_id, n_words, n_hit, n_items, items_sha256, contaminated``, and ``hit``, ``items``, ``text_hash`` (with the id, a key of the row)."""
    text_batches(docs.sparkSession)
    blocks = blocks_of(items, item_id, item_text)
    block, after = next(blocks, []), next(blocks, None)
    terms = {w for _, text in block for w in words_of((text or "").encode("utf-8", "surrogatepass"))} if after is None else None
    index = written(build_index(docs, id_col, text_col, terms, size), "index")
    found = search(index, block, size)
    if after is not None:
        rows = lambda found: written(found.where("size(items) > 0").dropDuplicates(["doc_id", "text_hash"]), "hits")
        every = rows(found)
        while after is not None:
            every, after = every.unionByName(rows(search(index, after, size))), next(blocks, None)
        merged = every.groupBy(F.col("doc_id").alias("_i"), F.col("text_hash").alias("_h")).agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("hit")))).alias("hit"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
        empty = search(index, [], size).drop("hit", "items")
        none = lambda c, kind: F.coalesce(c, F.array().cast(kind)).alias(c)
        found = empty.join(merged, F.col("doc_id").eqNullSafe(F.col("_i")) & F.col("text_hash").eqNullSafe(F.col("_h")), "left").select("doc_id", "n_words", none("hit", "array<int>"), none("items", "array<string>"), "text_hash")
    return found.select(
        "doc_id",
        "n_words",
        F.size("hit").cast("long").alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"),
        (F.size("hit") > 0).alias("contaminated"),
        "hit",
        "items",
        "text_hash",
    )


def digest(items: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()
