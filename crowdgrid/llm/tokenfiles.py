"""Token ids in sorted string tables: immutable shards, keyed by document id, that binary search can look up.

Layout of a shard (all integers little-endian unless said):

* data blocks of about ``BLOCK`` bytes, zstd-compressed, each followed by the CRC-32 of its compressed bytes. An entry is
  varints ``shared, unshared, value length``, then the unshared key bytes and the value. Every ``RESTART`` entries a key is
  written in full; the block ends with the uint32 places of these restarts and their count.
* the sparse index: for each block varint key length, its last key, uint64 offset, uint32 length.
* a Bloom filter over the keys (``BITS`` per key, ``PROBES`` probes by double hashing of xxh3-64).
* the footer: index offset, index length, filter offset, filter length, entries, tokens (uint64 each), bytes per token
  (uint8), seven zero bytes, magic.

A key is the id as 8 bytes, big-endian with the sign bit turned, so byte order is number order; a null id is the empty
key and comes first. A value is the ids as uint16 or uint32, whichever the vocabulary needs.

Writing: rows are dealt to shards by id ranges (``shards.ranged``), sorted, written under a temporary name and renamed; a
retried task writes the same bytes. The manifest is a table that exists only when all tasks succeeded, and readers see
only what it lists.

Edge cases: null text is empty (only the end id); repeated ids are kept as separate entries; an empty table makes no
shard and no rows; other columns of the input are not carried.
"""

from __future__ import annotations

import bisect
import json
import re
import struct
import zlib
from array import array
from collections.abc import Callable, Iterator
from itertools import chain

import numpy as np
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from xxhash import xxh3_64_intdigest

from crowdgrid.llm.common import fresh_folder, open_store
from crowdgrid.llm.shards import one_task_each, plan_ranges, task_tag

MAGIC = b"CGSSTAB1"
FOOTER = struct.Struct("<6QB7x8s")
BLOCK, RESTART, BITS, PROBES = 64 << 10, 16, 10, 7
TARGET = 64 << 20  # bytes of text behind a shard
MEMO = 600_000


def key_bytes(i: int | None) -> bytes:
    return b"" if i is None else ((i + (1 << 63)) & (2**64 - 1)).to_bytes(8, "big")


def key_id(k: bytes) -> int | None:
    return int.from_bytes(k, "big") - (1 << 63) if k else None


def varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def read_varint(data: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        b = data[at]
        at += 1
        n |= (b & 127) << shift
        if b < 128:
            return n, at
        shift += 7


def probes(key: bytes, bits: int) -> list[int]:
    h = xxh3_64_intdigest(key)
    a, b = h & 0xFFFFFFFF, (h >> 32) | 1
    return [(a + k * b) % bits for k in range(PROBES)]


class ShardWriter:
    """Builds one shard from entries in ascending key order."""

    def __init__(self, store, path: str, temp: str, width: int):
        import zstandard

        self.store, self.path, self.temp, self.width = store, path, temp, width
        self.pack = zstandard.ZstdCompressor(level=1).compress
        store.create_dir(path.rpartition("/")[0], recursive=True)
        self.out = store.open_output_stream(temp)
        self.at = self.entries = self.tokens = 0
        self.index, self.keys = [], []
        self._block()

    def _block(self) -> None:
        self.block, self.restarts, self.in_block, self.last = bytearray(), [], 0, b""

    def add(self, key: bytes, value: bytes) -> None:
        if self.in_block % RESTART == 0:
            self.restarts.append(len(self.block))
            shared = 0
        else:
            shared = next((k for k, (a, b) in enumerate(zip(self.last, key, strict=False)) if a != b), min(len(self.last), len(key)))
        self.block += varint(shared) + varint(len(key) - shared) + varint(len(value)) + key[shared:]
        self.block += value
        self.last = key
        self.in_block += 1
        self.entries += 1
        self.tokens += len(value) // self.width
        self.keys.append(xxh3_64_intdigest(key))
        if len(self.block) >= BLOCK:
            self._flush()

    def _flush(self) -> None:
        if not self.in_block:
            return
        self.block += struct.pack(f"<{len(self.restarts) + 1}I", *self.restarts, len(self.restarts))
        data = self.pack(bytes(self.block))
        self.out.write(data + struct.pack("<I", zlib.crc32(data)))
        self.index.append(varint(len(self.last)) + self.last + struct.pack("<QI", self.at, len(data)))
        self.at += len(data) + 4
        self._block()

    def close(self) -> None:
        self._flush()
        index = b"".join(self.index)
        bits = max(64, len(self.keys) * BITS)
        bits += -bits % 8
        marks = np.zeros(bits, bool)
        h = np.array(self.keys, np.uint64)
        a, b = h & np.uint64(0xFFFFFFFF), (h >> np.uint64(32)) | np.uint64(1)
        for k in range(PROBES):
            marks[(a + np.uint64(k) * b) % np.uint64(bits)] = True
        bloom = np.packbits(marks, bitorder="little").tobytes()
        self.out.write(index + bloom + FOOTER.pack(self.at, len(index), self.at + len(index), len(bloom), self.entries, self.tokens, self.width, MAGIC))
        self.out.close()
        self.store.move(self.temp, self.path)


class ShardReader:
    """Reads a shard in order, or looks a key up: filter, then binary search of index and restarts."""

    def __init__(self, store, path: str):
        self.file = store.open_input_file(path)
        size = self.file.size()
        tail = self.file.read_at(FOOTER.size, size - FOOTER.size)
        at, length, bloom_at, bloom_length, self.entries, self.tokens, self.width, magic = FOOTER.unpack(tail)
        if magic != MAGIC:
            raise ValueError(f"{path} is not a token shard")
        data = self.file.read_at(length, at)
        self.bloom = self.file.read_at(bloom_length, bloom_at)
        self.last, self.places, p = [], [], 0
        while p < len(data):
            n, p = read_varint(data, p)
            self.last.append(data[p : p + n])
            self.places.append(struct.unpack_from("<QI", data, p + n))
            p += n + 12

    def _load(self, k: int) -> tuple[bytes, list[int], int]:
        import zstandard

        at, length = self.places[k]
        raw = self.file.read_at(length + 4, at)
        if zlib.crc32(raw[:-4]) != struct.unpack("<I", raw[-4:])[0]:
            raise ValueError("a block's checksum is wrong")
        data = zstandard.ZstdDecompressor().decompress(raw[:-4])
        n = struct.unpack_from("<I", data, len(data) - 4)[0]
        end = len(data) - 4 * (n + 1)
        return data, list(struct.unpack_from(f"<{n}I", data, end)), end

    def _from(self, data: bytes, at: int, end: int) -> Iterator[tuple[bytes, bytes]]:
        key = b""
        while at < end:
            shared, at = read_varint(data, at)
            own, at = read_varint(data, at)
            size, at = read_varint(data, at)
            key = key[:shared] + data[at : at + own]
            yield key, data[at + own : at + own + size]
            at += own + size

    def __iter__(self) -> Iterator[tuple[bytes, bytes]]:
        for k in range(len(self.places)):
            data, _, end = self._load(k)
            yield from self._from(data, 0, end)

    def get(self, i: int | None) -> list[int] | None:
        """The ids of the first document with this id; None if there is none."""
        key = key_bytes(i)
        if not all(self.bloom[p >> 3] >> (p & 7) & 1 for p in probes(key, len(self.bloom) * 8)):
            return None
        k = bisect.bisect_left(self.last, key)
        if k == len(self.last):
            return None
        data, restarts, end = self._load(k)
        full = [next(self._from(data, r, end))[0] for r in restarts]
        start = restarts[max(0, bisect.bisect_left(full, key) - 1)]
        for found, value in self._from(data, start, end):
            if found >= key:
                return np.frombuffer(value, f"<u{self.width}").tolist() if found == key else None
        return None


class WordTokenizer:
    """A byte-level tokenizer of the tokenizers library behind a memo of words.

    The vocabulary's splitting rule always cuts before a space that other text follows, and around a line feed that
    stands between other text. So a text in which every space or line feed is followed and preceded by something else is
    encoded word by word. A word that is new is cut by the same rule (letters, digits and other marks apart) and each new
    part is given to the library once per worker. Any other text (a word that is empty or has white space at an end is
    remembered as None), and one that holds a special token's string, goes to the library whole. All texts do if the file has a
    normalizer, or any other step before the model than the plain byte-level one.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            steps = json.load(f)
        before = steps.get("pre_tokenizer") or {}
        self.by_words = steps.get("normalizer") is None and before.get("type") == "ByteLevel" and not before.get("add_prefix_space", True) and before.get("use_regex", True) and steps["model"].get("type") == "BPE" and not steps["model"].get("dropout")
        self.special = [t.content for t in self.library.get_added_tokens_decoder().values()]
        self.width = 2 if self.library.get_vocab_size(with_added_tokens=True) <= 1 << 16 else 4
        self.code = "H" if self.width == 2 else "I"
        self.line_feed = self._library(["\n"])[0]
        self.letters = self._letters()
        self.first: dict[str, bytes | None] = {}  # words at a line's start
        self.later: dict[str, bytes | None] = {}  # words behind a space
        self.parts: dict[str, bytes] = {}

    def _letters(self) -> dict[int, str]:
        """The letter that stands for each byte, asked of the library's own byte-level step."""
        from tokenizers import pre_tokenizers

        own = pre_tokenizers.ByteLevel.alphabet()
        plain = [b for b in range(256) if chr(b) in own]  # bytes that stand for themselves; the others follow from 256 up
        rest = iter(range(256, 512))
        return {b: chr(b) if b in set(plain) else chr(next(rest)) for b in range(256)}

    def _library(self, texts: list[str]) -> list[bytes]:
        return [array(self.code, e.ids).tobytes() for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def _parts(self, parts: list[str]) -> list[bytes]:
        """Ids of parts that the splitting rule leaves whole: the library's byte-level letters and its model, without what it adds for offsets."""
        tokenize, letters = self.library.model.tokenize, self.letters
        return [array(self.code, [t.id for t in tokenize(p.encode().decode("latin-1").translate(letters))]).tobytes() for p in parts]

    def _learn(self, memo: dict[str, bytes | None], lead: str, words: set[str]) -> None:
        new = list(words.difference(memo))
        cuts = [_PARTS.findall(lead + w) if w and not w[0].isspace() and not w[-1].isspace() else None for w in new]
        parts = list(set().union(*(x for x in cuts if x)).difference(self.parts))
        self.parts.update(zip(parts, self._parts(parts), strict=True))
        get = self.parts.__getitem__
        memo.update((w, None if x is None else b"".join(map(get, x))) for w, x in zip(new, cuts, strict=True))

    def encode(self, texts: list[str]) -> list[bytes]:
        """Each text's ids as packed integers."""
        if not self.by_words:
            return self._library(texts)
        for memo in (self.first, self.later, self.parts):
            if len(memo) > MEMO:
                memo.clear()
        lines = [[x.split(" ") for x in t.split("\n")] for t in texts]
        self._learn(self.first, "", {w[0] for x in lines for w in x})
        self._learn(self.later, " ", set().union(*(w[1:] for x in lines for w in x)))
        first, later, out = self.first, self.later.__getitem__, []
        for t, x in zip(texts, lines, strict=True):
            whole = any(c in t for c in self.special)
            if not whole:
                try:
                    out.append(self.line_feed.join([first[w[0]] + b"".join(map(later, w[1:])) for w in x]))
                except TypeError:  # a None: white space that doesn't stand alone
                    whole = True
            if whole:
                out.append(self._library([t])[0])
        return out


# The byte-level splitting rule of the vocabulary.
_PARTS = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")


_LOADED: dict[str, WordTokenizer] = {}


def tokenizer(path: str) -> WordTokenizer:
    if path not in _LOADED:
        _LOADED[path] = WordTokenizer(path)
    return _LOADED[path]


def encoded(docs: DataFrame, tokenizer_file: str | Callable[[], str], end_id: int, id_col: str, text_col: str) -> DataFrame:
    """``key_id`` (long) and ``ids`` (binary: width byte, then the packed ids with the end id)."""

    def encode(batches: Iterator) -> Iterator:
        import pyarrow as pa

        tok = tokenizer(tokenizer_file if isinstance(tokenizer_file, str) else tokenizer_file())
        end = end_id.to_bytes(tok.width, "little")
        head = bytes([tok.width])
        for whole in batches:
            for start in range(0, whole.num_rows, 256):
                batch = whole.slice(start, 256)
                texts = [x or "" for x in batch.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([head + x + end for x in tok.encode(texts)], pa.binary())], names=["key_id", "ids"])

    return docs.select(F.col(id_col).cast("long").alias("key_id"), F.col(text_col)).mapInArrow(encode, "key_id long, ids binary")


def write_tokens(docs: DataFrame, tokenizer_file: str | Callable[[], str], end_id: int = 0, id_col: str = "doc_id", text_col: str = "text", folder: str | None = None, target: int = TARGET) -> DataFrame:
    """Write the shards; return the manifest: ``at, path, entries, tokens, bytes``, and ``start`` (tokens before it)."""
    spark = docs.sparkSession
    folder = folder or fresh_folder(spark, "tokens")
    # Ranges come from the texts' bytes, which need no encoding, so each text is encoded once.
    light = docs.select(F.col(id_col).cast("long").alias("key_id"), (F.coalesce(F.octet_length(F.col(text_col)), F.lit(0)) + 8).alias("_w"))
    deal = plan_ranges(light, "key_id", F.col("_w"), target)
    dealt = deal(encoded(docs, tokenizer_file, end_id, id_col, text_col), "key_id").select("_shard", "key_id", "ids")

    def write(batches: Iterator) -> Iterator:
        import pyarrow as pa

        store, base = open_store(folder)
        tag, shard, done = task_tag(), None, []
        writer: ShardWriter | None = None

        def close() -> None:
            writer.close()
            done.append((shard, f"{folder}/{shard:08d}.sst", writer.entries, writer.tokens, store.get_file_info(writer.path).size))

        for batch in batches:
            for s, i, ids in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if s != shard:
                    if writer:
                        close()
                    shard = s
                    writer = ShardWriter(store, f"{base}/{s:08d}.sst", f"{base}/_tmp-{tag}-{s}", ids[0])
                writer.add(key_bytes(i), ids[1:])
        if writer:
            close()
        yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(zip(*done, strict=True) if done else [[]] * 5, (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int64()), strict=True)], names=["at", "path", "entries", "tokens", "bytes"])

    manifest = dealt.mapInArrow(write, "at long, path string, entries long, tokens long, bytes long")
    manifest.write.parquet(f"{folder}/manifest")  # Spark commits it by renaming, after all tasks
    listed = spark.read.parquet(f"{folder}/manifest")
    return listed.withColumn("start", F.coalesce(F.sum("tokens").over(Window.orderBy("at").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))


def read_tokens(manifest: DataFrame) -> DataFrame:
    """Per document from the files: ``doc_id, start, n_tokens, ids_crc32, ids`` (array<long>)."""

    def read(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            for path, start in zip(batch.column("path").to_pylist(), batch.column("start").to_pylist(), strict=True):
                folder, _, name = path.rpartition("/")
                store, base = open_store(folder)
                shard = ShardReader(store, f"{base}/{name}")
                rows: list[tuple] = []
                for key, value in chain(shard, [(None, None)]):
                    if key is None or len(rows) == 512:
                        if rows:
                            yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(zip(*rows, strict=True), (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary()), strict=True)], names=["doc_id", "start", "n_tokens", "ids_crc32", "ids"])
                        rows = []
                    if key is not None:
                        ids = np.frombuffer(value, f"<u{shard.width}").astype("<u4")
                        rows.append((key_id(key), start, len(ids), zlib.crc32(ids), ids.tobytes()))
                        start += len(ids)

    return one_task_each(manifest).mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long, ids binary")
