import re

from crowdgrid.llm import decontaminate as d
from crowdgrid.llm.queries import op9_decontaminate

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
LOWER = {c: c + 32 for c in range(65, 91)}


def words(text):
    return WORD.findall((text or "").translate(LOWER))


def brute(docs, items, size=10):
    where = {}
    for i, text in items:
        w = words(text)
        for k in range(max(1, len(w) - size + 1) if w else 0):
            where.setdefault(tuple(w[k : k + size]), set()).add(str(i))
    lengths = sorted({len(w) for w in where})
    out = []
    for i, text in docs:
        w = words(text)
        hit, named = set(), set()
        for n in lengths:
            for k in range(len(w) - n + 1):
                if (held := where.get(tuple(w[k : k + n]))) is not None:
                    hit.update(range(k, k + n))
                    named |= held
        out.append((i, len(w), len(hit), len(named), d.digest(list(named)), bool(hit)))
    return out


def key(row):
    return (row[0] is None, row[0] or 0, *row[1:])


def same(got, expect):
    assert sorted(map(tuple, got), key=key) == sorted(expect, key=key)


def test_whole_table(spark, sf):
    docs = [tuple(r) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    items = [tuple(r) for r in spark.read.parquet(f"{sf}/benchmark.parquet").select("item_id", "text").collect()]
    expect = brute(docs, items)
    assert sum(r[5] for r in expect) > 0
    same(op9_decontaminate(spark, sf).collect(), expect)


def test_edges_segments_and_blocks(spark, monkeypatch):
    passage = "One two three four FIVE six seven eight nine ten eleven twelve"
    docs = [(1, f"x {passage} y"), (1, f"x {passage} y"), (2, None), (3, ""), (4, "!!! ..."), (None, "tiny item"), (5, "a tiny Item, " * 4000), (6, "two three four five six seven eight nine ten"), (7, "ééé tiny"), (8, "item\n" + passage)]
    items = [(1, passage), (2, "tiny item"), (3, None), (4, "?!"), (5, passage), (5, passage), (6, "ééé")]
    expect = brute(docs, items)
    table, tests = spark.createDataFrame(docs, "doc_id long, text string").repartition(1), spark.createDataFrame(items, "item_id long, text string")
    names = ["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"]
    same(d.contamination(table, tests).select(*names).collect(), expect)
    same(d.contamination(table, tests.limit(0)).select(*names).collect(), brute(docs, []))
    assert d.contamination(table.limit(0), tests).count() == 0
    full = d.search(d.build_index(table), items).collect()  # no limit on the terms
    assert sorted(((r.doc_id or 0, len(r.hit)) for r in full)) == sorted((r[0] or 0, r[2]) for r in expect)
    distinct = [r for r in docs if r[0] != 1] + docs[:1]
    monkeypatch.setattr(d, "BLOCK_WORDS", 13)
    got = d.contamination(spark.createDataFrame(distinct, "doc_id long, text string"), tests).select(*names).where("doc_id is not null").collect()
    same(got, [r for r in brute(distinct, items) if r[0] is not None])


def test_proximity(spark):
    table = spark.createDataFrame([(1, "alpha beta extra gamma"), (2, "alpha beta gamma"), (3, "alpha b c d beta gamma")], "doc_id long, text string")
    index = d.build_index(table, slop=3)
    found = lambda slop: {r.doc_id for r in d.search(index, [(1, "alpha beta gamma")], slop=slop).collect() if r.items}
    assert found(0) == {2} and found(1) == {1, 2} and found(3) == {1, 2, 3}


def test_proximity_stays_in_its_document(spark):
    """A wide slop reaches neither the next document nor places before the first."""
    table = spark.createDataFrame([(1, "gamma one alpha beta"), (2, "gamma delta"), (3, "delta x alpha beta gamma")], "doc_id long, text string").repartition(1)
    index = d.build_index(table, slop=10)
    got = {r.doc_id: r.hit for r in d.search(index, [(1, "alpha beta gamma delta")], slop=10).collect() if r.items}
    assert list(got) == [3] and got[3] == [2, 3, 4]


def test_rows_with_one_id_keep_their_own_hits_across_blocks(spark, tmp_path, monkeypatch):
    from corpus_pipeline import clean_of_tests
    from crowdgrid.llm import decontaminate as dc

    bad, good = " ".join(f"w{k}" for k in range(12)), " ".join(f"v{k}" for k in range(12))
    docs = spark.createDataFrame([(1, bad), (1, good), (None, bad), (None, good), (2, None)], "doc_id long, text string").withColumns({"items": dc.F.lit("x"), "text_hash": dc.F.lit(1)})
    items = spark.createDataFrame([(1, bad), (2, "some other words that no row holds at all in this table")], "item_id long, text string")
    want = sorted([(1, bad, 12), (1, good, 0), (None, bad, 12), (None, good, 0), (2, None, 0)], key=str)
    text = docs.selectExpr("doc_id as i", "text", "xxhash64(text) as h")
    for words in (2_000_000, 12):
        monkeypatch.setattr(dc, "BLOCK_WORDS", words)
        out = dc.contamination(docs, items)
        got = out.join(text, out.doc_id.eqNullSafe(text.i) & (out.text_hash == text.h)).select("doc_id", "text", "n_hit").collect()
        assert sorted(map(tuple, got), key=str) == want
    items.write.parquet(f"{tmp_path}/benchmark.parquet")
    kept = clean_of_tests(spark, docs, str(tmp_path)).select("doc_id", "text").collect()
    assert sorted(map(tuple, kept), key=str) == sorted([(1, good), (None, good), (2, None)], key=str)
