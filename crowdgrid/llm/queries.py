"""The registered queries: each thin wrapper applies one operator to its whole table and derives the result's columns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crowdgrid.llm.common import table


def _public(name: str):
    """A finder of a public tokenizer's file, for use on executors."""

    def find() -> str:
        from crowdgrid import _tokenizer_assets

        return _tokenizer_assets.path(name)

    return find


PIECES = _public("piece_bpe_32k.model")
BYTE_PAIRS = _public("byte_bpe_50k.json")


def op7_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    from crowdgrid.llm.pieces import encode_documents

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return encode_documents(docs, PIECES, keep_ids=False, keep_text=False).drop("text")


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from crowdgrid.llm.warc import read_archive, write_archive

    return read_archive(write_archive(table(spark, sf_dir, "pages"))).drop("url", "payload")


def op5_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    from crowdgrid.llm.substrings import remove_repeats

    return remove_repeats(table(spark, sf_dir, "documents"), keep_text=False).drop("kept")


def op6_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from crowdgrid.llm.tokenfiles import read_tokens, write_tokens

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return read_tokens(write_tokens(docs, BYTE_PAIRS, end_id=0)).drop("ids")


def op1_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recordings are rendered from the vectors; every one whose id is divisible by 20 is looked up among all."""
    from crowdgrid.llm.audio import rendered, search

    vectors = table(spark, sf_dir, "embeddings")
    return search(rendered(vectors, vectors.columns[0], "embedding"), F.col("id") % 20 == 0).withColumnRenamed("id", "vec_id")


def op2_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from crowdgrid.llm.neardup import near_duplicates

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return near_duplicates(docs).select(F.col("k.id").alias("doc_id"), F.col("class_k.id").alias("class_id"))


def op3_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from crowdgrid.llm.langid import identify, is_held_out

    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    return identify(docs).select("doc_id", is_held_out().alias("held_out"), "lang_pred", "score")


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from crowdgrid.llm.resample import resample

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    good = table(spark, sf_dir, "labels").where("quality = 1").select("doc_id")
    return resample(docs, good)


def op9_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from crowdgrid.llm.decontaminate import contamination

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return contamination(docs, table(spark, sf_dir, "benchmark")).drop("hit", "items", "text_hash")


PII_KEY = "corpus-surrogates-1"


def op10_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from crowdgrid.llm.pii import pseudonymize

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return pseudonymize(docs, PII_KEY).withColumn("kinds", F.array_join("kinds", ","))


QUERIES = {
    "op1_audio": op1_audio,
    "op2_near_duplicates": op2_near_duplicates,
    "op3_language": op3_language,
    "op4_warc": op4_warc,
    "op5_substrings": op5_substrings,
    "op6_token_files": op6_token_files,
    "op7_pieces": op7_pieces,
    "op8_quality": op8_quality,
    "op9_decontaminate": op9_decontaminate,
    "op10_pii": op10_pii,
}
# Base32 of a digest: each five hex digits are four characters.
_BASE32 = """array_to_string(list_transform(range(8), lambda g: array_to_string(list_transform([15, 10, 5, 0], lambda b: 
  substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + ((('0x' || substr(hex, 5 * g + 1, 5))::BIGINT >> b) & 31)::INT, 1)), '')), '')"""

# Words of a text: A-Z in lower case, then runs of digits, a-z and everything beyond ASCII.
_WORDS = r"""regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"""

ORACLES: dict[str, str] = {
    "op9_decontaminate": f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, {_WORDS} AS w FROM documents),
b AS (SELECT item_id::VARCHAR AS item, {_WORDS} AS w FROM benchmark),
bw AS (SELECT DISTINCT item, least(len(w), 10) AS k, array_to_string(w[i : i + least(len(w), 10) - 1], ' ') AS win
  FROM (SELECT item, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS i FROM b WHERE len(w) > 0)),
dw AS (SELECT r, k, i, array_to_string(w[i : i + k - 1], ' ') AS win
  FROM (SELECT r, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM d, (SELECT DISTINCT k FROM bw) WHERE len(w) >= k)),
hits AS (SELECT r, i, k, item FROM dw JOIN bw USING (k, win)),
covered AS (SELECT r, count(DISTINCT p) AS n_hit FROM (SELECT r, unnest(range(i, i + k)) AS p FROM hits) GROUP BY r),
named AS (SELECT r, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS s FROM (SELECT DISTINCT r, item FROM hits) GROUP BY r)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(s, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN covered USING (r) LEFT JOIN named USING (r)""",
    "op4_warc": f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS body FROM pages),
h AS (SELECT page_id, octet_length(encode(body))::BIGINT AS payload_bytes, sha1(body) AS hex FROM p),
t AS (SELECT *, max(page_id) OVER (PARTITION BY hex) AS top FROM h)
SELECT page_id, payload_bytes, {_BASE32} AS payload_digest,
  CASE WHEN page_id = top THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id = top THEN NULL ELSE top END AS refers_to FROM t""",
}
