import hashlib
import zlib

import numpy as np
import pytest

from crowdgrid.llm.common import open_store
from crowdgrid.llm.pieces import MARK, MergeVocabulary, encode_documents
from crowdgrid.llm.queries import BYTE_PAIRS, PIECES
from crowdgrid.llm.tokenfiles import ShardReader, WordTokenizer, read_tokens, write_tokens

ODD = [
    "a  b\n c\t d", " lead", "", "   ", "é́ 日本語 😀 <s> </s> ▁x", "▁", " ▁ ▁", "\0▁ x", "\0ab \0ab", "x" * 500 + " " + "ab" * 3000, "ﬁ①  ", "a▁b",
    " wide　space", " " * 77 + "z", "it's we'll<|endoftext|> x", "one.\n\ntwo \n three", "12 345,6", "tail ", "\x1cab \x1ccd",
]


@pytest.fixture(scope="module")
def texts(spark, sf):
    return [r[0] for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()] + ODD


def test_pieces_equal_library(texts):
    vocab = MergeVocabulary(PIECES())
    assert vocab.encode(texts, 1.0) == vocab.library.encode(texts)
    some = list(vocab.words)[:3000]
    assert [vocab.by_heap(MARK + w) for w in some] == [vocab.words[w] for w in some]


def test_piece_documents_edges(spark):
    rows = [(1, "the same", 5), (1, "the same", 5), (2, None, 6), (3, "", None), (None, "x" * 9000, 7)]
    out = encode_documents(spark.createDataFrame(rows, "doc_id long, text string, n_tokens int"), PIECES, check_share=1.0).collect()
    lib = MergeVocabulary(PIECES()).library
    assert len(out) == 5
    for r in out:
        ids = lib.encode(r.text or "")
        assert r.ids == ids and r.n_tokens == len(ids) and r.decoded == lib.decode(ids)
        assert r.ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert encode_documents(empty, PIECES).count() == 0


def test_token_files_round_trip(spark, texts):
    rows = [(i * 3 - 20, t) for i, t in enumerate(texts)] + [(8, None), (8, None), (None, "no id")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    manifest = write_tokens(docs, BYTE_PAIRS, end_id=0, target=100_000)
    assert manifest.count() > 3
    out = read_tokens(manifest).collect()
    lib = WordTokenizer(BYTE_PAIRS()).library
    expect = sorted(((i is not None, i or 0), lib.encode(t or "", add_special_tokens=False).ids + [0]) for i, t in rows)
    got = sorted((((r.doc_id is not None, r.doc_id or 0), r) for r in out), key=lambda x: x[0])
    assert len(got) == len(expect)
    start = 0
    for (key, ids), r in zip(expect, sorted(out, key=lambda r: r.start), strict=True):
        assert key == (r.doc_id is not None, r.doc_id or 0) and (r.start, r.n_tokens) == (start, len(ids))
        assert r.ids_crc32 == zlib.crc32(np.array(ids, "<u4").tobytes())
        start += len(ids)
    want = {i: ids for (has, i), ids in expect if has}
    for m in manifest.collect():
        store, path = open_store(m.path)
        shard = ShardReader(store, path)
        keys = [k for k, _ in shard]
        assert keys == sorted(keys) and len(keys) == m.entries
        for k in keys[:: max(1, len(keys) // 7)]:
            if k:
                i = int.from_bytes(k, "big") - (1 << 63)
                assert shard.get(i) == want[i]
        assert shard.get(10**15) is None and shard.get(-(10**15)) is None


def test_token_files_empty(spark):
    assert read_tokens(write_tokens(spark.createDataFrame([], "doc_id long, text string"), BYTE_PAIRS)).count() == 0


def test_ids_as_decimals():
    from crowdgrid.llm.pieces import decimals

    ids = [[], [5], [0, 31999, 7], []]
    assert decimals(ids) == [",".join(map(str, x)) for x in ids] and decimals([]) == []
