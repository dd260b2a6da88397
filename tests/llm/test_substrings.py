import hashlib
import random
from collections import Counter

import numpy as np

from crowdgrid.llm import substrings as s
from crowdgrid.llm.queries import op5_substrings


def brute(rows, length=200):
    where = Counter()
    data = [(t or "").encode() for _, t in rows]
    for d in data:
        for k in range(len(d) - length + 1):
            where[d[k : k + length]] += 1
    out = []
    for (i, _), d in zip(rows, data, strict=True):
        gone = np.zeros(len(d), bool)
        for k in range(len(d) - length + 1):
            if where[d[k : k + length]] > 1:
                gone[k : k + length] = True
        kept = bytes(b for b, g in zip(d, gone, strict=True) if not g)
        runs = int((np.diff(gone.astype(int), prepend=0) == 1).sum())
        out.append((i, len(d), int(gone.sum()), runs, hashlib.sha256(kept).hexdigest()))
    return out


def key(r):
    return (r[0] is None, r[0] or 0, *r[1:])


def test_expansion_equals_brute_force():
    rng = random.Random(3)
    for alphabet, length in ((b"ab", 8), (b"abcdef", 5), (bytes(range(256)), 3)):
        pieces = [bytes(rng.choice(alphabet) for _ in range(rng.randrange(0, 120))) for _ in range(30)]
        pieces += [pieces[3][5:60] + b"\0\xff", pieces[3][5:60], b"", pieces[7]]
        where = Counter(p[k : k + length] for p in pieces for k in range(len(p) - length + 1))
        got = s.repeated_windows(pieces, length)
        for p, x in zip(pieces, got, strict=True):
            assert x.tolist() == [k for k in range(len(p) - length + 1) if where[p[k : k + length]] > 1]


def test_each_window_is_in_one_segment(monkeypatch):
    data = bytes(random.Random(1).randrange(256) for _ in range(5000)) + b"x" * 700
    for piece in (4 << 20, 777):
        monkeypatch.setattr(s, "PIECE", piece)
        start, size, offset, h, own = s.segments(data)
        seen = np.concatenate([np.arange(a, a + n - 199) for a, n in zip(start, size, strict=True)])
        assert np.array_equal(np.sort(seen), np.arange(len(data) - 199))


def test_small_corpus_with_hot_passages(spark, monkeypatch):
    monkeypatch.setattr(s, "CROWD", 5)
    rng = random.Random(5)
    word = lambda n: "".join(rng.choice("abcdefgh éß") for _ in range(n))
    passage, edge, near = word(420), word(205), word(900)
    rows = [(k, word(rng.randrange(0, 400)) + passage + word(rng.randrange(0, 300))) for k in range(30)]
    rows += [(100 + k, word(150) + edge[: rng.randrange(190, 206)] + word(90)) for k in range(25)]
    for k in range(20):
        at = rng.randrange(900)
        rows.append((200 + k, near[:at] + "#" + near[at + 1 :]))
    rows += [(300, None), (301, ""), (302, "z" * 900), (303, "ab" * 300), (None, "q" * 199), (None, "q" * 201), (305, rows[3][1]), (305, rows[3][1]), (306, word(30) + "z" * 210)]
    docs = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, n_bytes string").repartition(4)
    got = [tuple(r)[:5] for r in s.remove_repeats(docs).collect()]
    assert sorted(got, key=key) == sorted(brute(rows), key=key)
    assert s.remove_repeats(docs.limit(0)).count() == 0


def test_whole_table(spark, sf):
    rows = [tuple(r) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    got = [tuple(r)[:5] for r in op5_substrings(spark, sf).collect()]
    assert sorted(got, key=key) == sorted(brute(rows), key=key)
