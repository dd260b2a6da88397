import numpy as np

from crowdgrid.llm import langid
from crowdgrid.llm.queries import op3_language


def test_held_out_accuracy(spark, sf):
    out = op3_language(spark, sf)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = out.join(docs.select("doc_id", "lang"), "doc_id").where("held_out and lang is not null").selectExpr("avg(cast(lang_pred = lang as double)) a", "count(*) n", "min(score) lo", "max(score) hi").first()
    assert out.count() == docs.count()
    assert got.n > 20 and got.a > 0.9 and 0 <= got.lo <= got.hi <= 1


def test_bundle_is_the_sum_of_bound_runs():
    text = "Ab, cab"
    slot = langid.slots()
    row = [langid.GAP, slot[ord("a")], slot[ord("b")], langid.GAP, slot[ord("c")], slot[ord("a")], slot[ord("b")], langid.GAP]
    keys = np.array([(a << 20) | (b << 10) | c for a, b, c in zip(*[np.array(row, np.int64)[k : k + 6] for k in range(3)])])
    got, letters = langid.profiles([text, "", "123"])
    assert letters.tolist() == [True, False, False]
    assert np.array_equal(got[0], langid.run_vectors(keys).sum(0)) and not got[1:].any()


def test_batches_do_not_matter():
    texts = ["un texte", "ein Text hier", "", "some text and more text " * 50]
    whole, _ = langid.profiles(texts)
    for k, t in enumerate(texts):
        assert np.array_equal(langid.profiles([t])[0][0], whole[k])


def test_edges(spark):
    rows = [(1, "the cat and the dog", "en", "x"), (1, "the cat and the dog", "en", "x"), (2, None, "en", None), (3, "", None, "y"), (4, "12 34 !", "fr", "z"), (None, "le chat et le chien", "fr", "z"), (5, "les chats " * 20000, "fr", "q")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, score string")
    model = langid.fit(docs)
    out = {(r.doc_id, r.text and r.text[:9]): (r.lang_pred, r.score) for r in langid.predict(docs, model).collect()}
    assert out[2, None] == out[3, ""] == out[4, "12 34 !"] == ("und", 0.0)
    assert out[1, "the cat a"][0] == "en" and out[None, "le chat e"][0] == "fr" and out[5, "les chats"][0] == "fr"
    assert langid.identify(docs.limit(0)).count() == 0
    assert {r.lang_pred for r in langid.identify(docs.drop("lang").selectExpr("*", "cast(null as string) lang")).collect()} == {"und"}
