import hashlib

import corpus_pipeline as p
from crowdgrid.llm.langid import identify
from crowdgrid.llm.neardup import inverse_frequencies
from crowdgrid.llm.pieces import MergeVocabulary
from crowdgrid.llm.pii import pseudonymize
from crowdgrid.llm.queries import PIECES, PII_KEY
from tests.llm.test_decontaminate import brute as leaks
from tests.llm.test_neardup import brute as classes


def test_whole_run_against_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = sorted(docs.select("doc_id", "text").collect())
    language = {r.doc_id: r.lang_pred for r in identify(docs).collect()}
    rows = [tuple(r) for r in rows if language[r.doc_id] != "und"]
    seen = docs.where(docs.doc_id.isin([i for i, _ in rows]))
    root = classes(rows, inverse_frequencies(seen, "text"))
    rows = [r for k, r in enumerate(rows) if root[k] == k]
    items = [tuple(r) for r in spark.read.parquet(f"{sf}/benchmark.parquet").select("item_id", "text").collect()]
    hit = {r[0] for r in leaks(rows, items) if r[5]}
    rows = [r for r in rows if r[0] not in hit]
    masked = {r.doc_id: r.text for r in pseudonymize(spark.createDataFrame(rows, "doc_id long, text string"), PII_KEY).collect()}
    lib = MergeVocabulary(PIECES()).library
    out = {r.doc_id: r for r in p.run(spark, sf).collect()}
    assert out.keys() == masked.keys() and hit
    for i, text in masked.items():
        ids = lib.encode(text)
        assert out[i].ids == ids and out[i].ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()


def test_stages_keep_columns_and_survive_edges(spark, sf):
    rows = [(1, "the cat sat on the mat with the dog", "en", "s", 35), (1, "the cat sat on the mat with the dog", "en", "s", 35), (2, None, None, None, None), (3, "", "en", "s", 0), (None, "le chat est sur le tapis avec le chien", "fr", "s", 38)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in p.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns
        out.collect()
    assert {r.doc_id for r in p.language(spark, docs, sf).collect()} == {1, None}
    assert sorted(str(r.doc_id) for r in p.one_of_each(spark, docs, sf).collect()) == ["1", "2", "3", "None"]
    empty = docs.limit(0)
    for _, stage in p.STAGES:
        assert stage(spark, empty, sf).count() == 0


def test_workers_keep_the_tables_of_one_stage_only(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").repartition(8)
    assert identify(docs).count() == p.encoded(spark, docs, sf).count()
    identify(docs).write.format("noop").mode("overwrite").save()
    p.encoded(spark, docs, sf).write.format("noop").mode("overwrite").save()

    def held(batches):
        import pyarrow as pa

        from crowdgrid.llm import langid, pieces

        for _ in batches:
            pass
        yield pa.RecordBatch.from_pydict({"runs": [len(langid._runs)], "models": [len(pieces._LOADED)]})

    rows = spark.range(8).repartition(8).mapInArrow(held, "runs long, models long").collect()
    assert any(r.models for r in rows) and not any(r.runs and r.models for r in rows)


def test_run_vectors_stay_right_as_a_worker_learns_more():
    import numpy as np

    from crowdgrid.llm import langid

    langid._forget()
    rng = np.random.default_rng(3)
    for n in (50, 400, 3000):
        keys = np.unique((rng.integers(0, 1024, n) << 20) | (rng.integers(0, 1024, n) << 10) | rng.integers(0, 1024, n))
        assert (langid.vectors_of(keys) == langid.run_vectors(keys)).all()
        assert (langid.vectors_of(keys[::2]) == langid.run_vectors(keys[::2])).all()
    langid._forget()
