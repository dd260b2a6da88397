"""SentencePiece encoding and decoding of whole texts for merge-type (byte-pair) vocabularies.

Method. A text's symbols are its characters after the model's own normalisation. An agenda holds every adjacent pair of
symbols whose joined text is in the vocabulary, ordered by the joined piece's score and then by place; the best pair is
joined and its new neighbours enter, until the agenda is empty. What is left and is not in the vocabulary falls back to
bytes. No piece of such a vocabulary holds a space mark after another character (checked when the model is loaded), so
no merge crosses the start of a space run: a text is cut there and each different chunk is encoded once per worker
(a bounded memo). Short chunks run in step, one agenda row each, as numpy matrices; long ones use a heap.

Checks against the library, in each Arrow batch: a share of the chunks that are new to the worker (``check_share``, by
hash) is encoded by the library too, and any difference stops the job. Decoding is the library's.

Edge cases: null text counts as empty (no ids, empty decoded text); very long chunks use the heap, O(n log n); repeated
rows give repeated results; columns of the input that clash with result names are dropped in favour of the results.
"""

from __future__ import annotations

import hashlib
import heapq
import re
from collections.abc import Callable, Iterator
from itertools import chain

import numpy as np
from pyspark.sql import DataFrame
from xxhash import xxh32_intdigest

from crowdgrid.llm.common import keeps, text_batches, turn_to

MARK = "▁"
IN_STEP = 40  # longest chunk, in symbols, that is encoded as a matrix row
MEMO = 600_000  # chunks a worker remembers
ROWS = 2_048  # texts encoded together, at most; the batch they come in is small in bytes too (``text_batches``)
NONE = np.int32(2**31 - 1)


class MergeVocabulary:
    """A merge-type model's pieces as a table of symbol pairs, and the agenda that uses it."""

    def __init__(self, model_file: str):
        from sentencepiece import SentencePieceProcessor

        self.library = lib = SentencePieceProcessor(model_file=model_file)
        size = lib.get_piece_size()
        plain = [i for i in range(size) if not (lib.is_control(i) or lib.is_unknown(i) or lib.is_byte(i) or lib.is_unused(i))]
        text = {i: lib.id_to_piece(i) for i in plain}
        if any(b == MARK and a != MARK for p in text.values() for a, b in zip(p, p[1:], strict=False)):
            raise ValueError("a piece holds a space mark after another character: chunks can't be cut there")
        self.symbol = {p: i for i, p in text.items()}
        for c in sorted({c for p in text.values() for c in p}):  # characters that only longer pieces hold
            self.symbol.setdefault(c, len(self.symbol) + size)
        scores = sorted({lib.get_score(i) for i in plain}, reverse=True)
        place = {s: k for k, s in enumerate(scores)}
        self.rank = {i: place[lib.get_score(i)] for i in plain}
        self.byte = [lib.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.has_bytes = all(lib.is_byte(i) for i in self.byte)
        self.unknown, self.size = lib.unk_id(), size
        self.pairs = {}
        for i, p in text.items():
            for cut in range(1, len(p)):
                a, b = self.symbol.get(p[:cut]), self.symbol.get(p[cut:])
                if a is not None and b is not None:
                    self.pairs[a, b] = i
        keys = np.array([(a << 32) | b for a, b in self.pairs], np.int64)
        order = np.argsort(keys)
        self.keys, self.joined = keys[order], np.array(list(self.pairs.values()), np.int32)[order]
        self.ranks = np.array([self.rank[i] for i in self.joined], np.int32)
        self.words: dict[str, tuple[int, ...]] = {}  # word: ids of the mark and the word
        self.memo: dict[str, tuple[int, ...]] = {}  # chunks of texts with runs of spaces

    def _ids(self, symbols: list[tuple[int, str]]) -> tuple[int, ...]:
        """Symbols (id or -1, character) as ids: those outside the vocabulary fall back to bytes, or to one unknown id per run."""
        out: list[int] = []
        lost = False
        for i, c in symbols:
            if 0 <= i < self.size:
                out.append(i)
            elif self.has_bytes:
                out.extend(self.byte[b] for b in c.encode())
            elif not lost:
                out.append(self.unknown)
            lost = not 0 <= i < self.size
        return tuple(out)

    def by_heap(self, chunk: str) -> tuple[int, ...]:
        """The agenda as a heap over a linked list of symbols."""
        sym = [self.symbol.get(c, -1) for c in chunk]
        n = len(sym)
        after, before, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        agenda: list[tuple[int, int, int, int, int]] = []

        def offer(a: int, b: int) -> None:
            if a >= 0 and b < n and (j := self.pairs.get((sym[a], sym[b]))) is not None:
                heapq.heappush(agenda, (self.rank[j], a, b, sym[a], sym[b]))

        for k in range(n - 1):
            offer(k, k + 1)
        while agenda:
            _, a, b, was_a, was_b = heapq.heappop(agenda)
            if not (alive[a] and alive[b]) or after[a] != b or (sym[a], sym[b]) != (was_a, was_b):
                continue  # a neighbour was joined since
            sym[a] = self.pairs[was_a, was_b]
            alive[b] = False
            after[a] = after[b]
            if after[a] < n:
                before[after[a]] = a
            offer(before[a], a)
            offer(a, after[a])
        return self._ids([(sym[k], chunk[k]) for k in range(n) if alive[k]])

    def _look(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank and joined id of each pair; NONE where there is none."""
        key = (left.astype(np.int64) << 32) | (right.astype(np.int64) & 0xFFFFFFFF)
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        hit = (self.keys[at] == key) & (left >= 0) & (right >= 0)
        return np.where(hit, self.ranks[at], NONE), np.where(hit, self.joined[at], -1)

    def in_step(self, chunks: list[str]) -> list[tuple[int, ...]]:
        """Chunks of one length as rows of a matrix with links: in each step every row joins the best pair of its agenda."""
        width, rows = len(chunks[0]), len(chunks)
        text = np.frombuffer("".join(chunks).encode("utf-32-le", "surrogatepass"), np.int32).reshape(rows, width)
        known = np.unique(text)
        sym = np.array([self.symbol.get(chr(c), -1) for c in known.tolist()], np.int32)[np.searchsorted(known, text)]
        alive = np.ones((rows, width), bool)
        if width > 1:
            # one more column at each end, so that neighbours beyond the text exist and never join
            rank, joined = np.full((rows, width), NONE), np.empty((rows, width), np.int32)
            rank[:, :-1], joined[:, :-1] = self._look(sym[:, :-1], sym[:, 1:])
            after = np.tile(np.arange(1, width + 1, dtype=np.int32), (rows, 1))
            before = np.tile(np.arange(-1, width - 1, dtype=np.int32), (rows, 1))
            row = np.arange(rows)
            while len(row):
                have = rank[row] if len(row) < rows else rank
                a = have.argmin(1)
                go = have[np.arange(len(row)), a] != NONE
                row, a = row[go], a[go]
                b = after[row, a]
                sym[row, a] = joined[row, a]
                alive[row, b], rank[row, b] = False, NONE
                c, z = after[row, b], before[row, a]
                after[row, a] = c
                inside = c < width
                r, a2, c2 = row[inside], a[inside], c[inside]
                before[r, c2] = a2
                rank[row, a] = NONE
                rank[r, a2], joined[r, a2] = self._look(sym[r, a2], sym[r, c2])
                inside = z >= 0
                r, a2, z2 = row[inside], a[inside], z[inside]
                rank[r, z2], joined[r, z2] = self._look(sym[r, z2], sym[r, a2])
        flat, ends = sym[alive], np.cumsum(alive.sum(1)).tolist()
        lost = set(np.flatnonzero((((sym < 0) | (sym >= self.size)) & alive).any(1)).tolist())
        ids, out, start = flat.tolist(), [], 0
        for k, end in enumerate(ends):
            if k in lost:
                out.append(self._ids([(int(sym[k, m]), chunks[k][m]) for m in np.flatnonzero(alive[k])]))
            else:
                out.append(tuple(ids[start:end]))
            start = end
        return out

    def encode_chunks(self, chunks: list[str], check_share: float) -> list[tuple[int, ...]]:
        """Ids of different chunks, in their order; a share of them is compared with the library's."""
        by_width: dict[int, list[int]] = {}
        out: list[tuple[int, ...]] = [()] * len(chunks)
        for k, c in enumerate(chunks):
            if len(c) > IN_STEP:
                out[k] = self.by_heap(c)
            else:
                by_width.setdefault(len(c), []).append(k)
        for group in by_width.values():
            for start in range(0, len(group), 8192):
                part = group[start : start + 8192]
                for k, ids in zip(part, self.in_step([chunks[k] for k in part]), strict=True):
                    out[k] = ids
        # The library puts a mark before a text that is not empty, so only chunks of a mark and more can be given to it.
        some = [k for k, c in enumerate(chunks) if c[0] == MARK != c and xxh32_intdigest(c) < check_share * 2**32]
        theirs = self.library.encode([chunks[k][1:].replace(MARK, " ") for k in some], num_threads=1) if some else []
        for k, ids in zip(some, theirs, strict=True):
            if tuple(ids) != out[k]:
                raise AssertionError(f"ids of {chunks[k]!r} differ from the library's: {out[k]} and {ids}")
        return out

    def encode(self, texts: list[str], check_share: float) -> list[list[int]]:
        """Ids of whole texts. Most texts have single spaces only: their chunks are words, remembered without the mark."""
        texts = self.library.normalize(texts)
        plain = [t[:1] == MARK and MARK + MARK not in t for t in texts]
        cuts = [t[1:].split(MARK) if p else _RUNS.findall(t) for t, p in zip(texts, plain, strict=True)]
        for memo, kind in ((self.words, True), (self.memo, False)):
            if len(memo) > MEMO:
                memo.clear()
            new = list(set().union(*(x for x, p in zip(cuts, plain, strict=True) if p is kind)).difference(memo))
            memo.update(zip(new, self.encode_chunks([MARK + c for c in new] if kind else new, check_share), strict=True))
        get = {True: self.words.__getitem__, False: self.memo.__getitem__}
        return [list(chain.from_iterable(map(get[p], x))) for x, p in zip(cuts, plain, strict=True)]


_RUNS = re.compile(f"{MARK}+[^{MARK}]*|[^{MARK}]+")


def decimals(ids: list[list[int]]) -> list[str]:
    """Each text's ids as decimals joined by commas, made by columns: ids are many, and each would cost a Python string."""
    import pyarrow as pa
    import pyarrow.compute as pc

    return pc.binary_join(pa.array(ids, pa.list_(pa.int32())).cast(pa.list_(pa.string())), ",").to_pylist()


_LOADED: dict[str, MergeVocabulary] = {}
keeps("pieces", _LOADED.clear)


def vocabulary(model_file: str) -> MergeVocabulary:
    """The model, loaded once per worker process."""
    if model_file not in _LOADED:
        _LOADED[model_file] = MergeVocabulary(model_file)
    return _LOADED[model_file]


def encode_documents(docs: DataFrame, model_file: str | Callable[[], str], text_col: str = "text", check_share: float = 1 / 16, keep_ids: bool = True, keep_text: bool = True) -> DataFrame:
    """Append ``n_tokens``, ``ids_sha256``, ``decoded_sha256`` and, if kept, ``ids`` (array<int>) and ``decoded``.

    Narrow: one pass in Arrow batches, no shuffle. ``model_file`` is a path, or a function that finds it on the executor.
    """
    text_batches(docs.sparkSession)
    extra = ["n_tokens", "ids_sha256", "decoded_sha256", *["ids"] * keep_ids, *["decoded"] * keep_text]
    carried = [c for c in docs.columns if c.lower() not in extra]
    at = docs.columns.index(text_col)
    source = docs.select(*[docs[c] for c in carried], docs[docs.columns[at]].alias("_piece_text"))

    def encode(batches: Iterator) -> Iterator:
        import pyarrow as pa

        turn_to("pieces")
        vocab = vocabulary(model_file if isinstance(model_file, str) else model_file())
        for whole in batches:
            for start in range(0, whole.num_rows, ROWS):
                batch = whole.slice(start, ROWS)
                texts = [x or "" for x in batch.column(batch.num_columns - 1).to_pylist()]
                ids = vocab.encode(texts, check_share)
                decoded = vocab.library.decode(ids, num_threads=1) if ids else []
                sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
                columns = batch.columns[:-1] + [
                    pa.array([len(x) for x in ids], pa.int64()),
                    pa.array([sha(x) for x in decimals(ids)], pa.string()),
                    pa.array([sha(x) for x in decoded], pa.string()),
                ]
                if keep_ids:
                    columns.append(pa.array(ids, pa.list_(pa.int32())))
                if keep_text:
                    columns.append(pa.array(decoded, pa.string()))
                yield pa.RecordBatch.from_arrays(columns, names=[*carried, *extra])

    from pyspark.sql import types as T

    kinds = {"n_tokens": T.LongType(), "ids": T.ArrayType(T.IntegerType())}
    schema = T.StructType([T.StructField(c, docs.schema[c].dataType) for c in carried] + [T.StructField(c, kinds.get(c, T.StringType())) for c in extra])
    return source.mapInArrow(encode, schema)
