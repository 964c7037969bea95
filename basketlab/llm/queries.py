"""The thin queries over the ten operators, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .arrowtext import read

PIECE_MODEL = "piece_bpe_32k.model"
BYTE_RANKS = "byte_bpe_50k.tiktoken"


def learnable(ids, modulus: int, left_out: int):
    """The contract's split: True where crc32 of the id as text leaves another remainder."""
    from pyspark.sql import functions as F

    return F.pmod(F.crc32(ids.cast("string")), F.lit(modulus)) != left_out


def op1_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import functions as F

    from . import langid

    docs = read(spark, sf_dir, "documents")
    model = langid.fit(docs.where(learnable(F.col("doc_id"), 3, 1)))
    return langid.predict(docs, model).select("doc_id", (~learnable(F.col("doc_id"), 3, 1)).alias("held_out"), "lang_pred", "score", "rejected")


def op2_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .licences import fit, scan

    docs = read(spark, sf_dir, "documents")
    return scan(docs, fit(docs)).where("confirmed")


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import functions as F

    from . import toxicity

    docs = read(spark, sf_dir, "documents")
    labels = read(spark, sf_dir, "labels")
    model = toxicity.fit(docs, labels.where(learnable(F.col("doc_id"), 5, 0)))
    scored = toxicity.predict(docs, model)
    return scored.select("doc_id", (~learnable(F.col("doc_id"), 5, 0)).alias("held_out"), "score", "predicted", "evidence")


def op4_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .jaccard_join import join

    return join(read(spark, sf_dir, "documents"))


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontaminate import report

    return report(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))


def op6_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from basketlab import _tokenizer_assets

    from .byte_bpe import digests

    return digests(read(spark, sf_dir, "documents"), _tokenizer_assets.path(BYTE_RANKS), _tokenizer_assets.PATTERN)


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from basketlab import _tokenizer_assets

    from .piece_counts import token_counts

    return token_counts(read(spark, sf_dir, "documents"), _tokenizer_assets.path(PIECE_MODEL))


def op8_pivot_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .pivot_search import search

    return search(read(spark, sf_dir, "embeddings"))


def op9_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .html_labeller import extract, fit

    pages = read(spark, sf_dir, "pages")
    return extract(pages, fit(pages)).select("page_id", "url", "text", "n_chars")


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import fit, predict

    docs = read(spark, sf_dir, "documents")
    return predict(docs, fit(docs))


def queries() -> dict:
    return {k: v for k, v in globals().items() if k.startswith("op") and callable(v)}


SHINGLE_COMPONENTS = """
WITH RECURSIVE words AS (
    SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w
    FROM {docs}),
shingles AS (
    SELECT doc_id, list_distinct(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))
                                      WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s
    FROM words),
flat AS (SELECT doc_id, len(s) AS n, unnest(s) AS one FROM shingles),
edges AS (
    SELECT a.doc_id AS a, b.doc_id AS b FROM flat a JOIN flat b ON a.one = b.one AND a.doc_id <> b.doc_id
    GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 75 * (a.n + b.n - count(*))),
reach(a, b) AS (SELECT doc_id, doc_id FROM shingles UNION SELECT r.a, e.b FROM reach r JOIN edges e ON r.b = e.a),
least_of AS (SELECT a, min(b) AS component_id FROM reach GROUP BY a)
"""


TOP_PRODUCTS = """
WITH v AS (
    SELECT DISTINCT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS e FROM embeddings
    WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
    SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(list_zip(q.e, c.e), lambda p: p[1] * p[2]))::BIGINT AS score
    FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id)
SELECT query_id, rank, vec_id, score
FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM s)
WHERE rank <= 5
"""


def oracle_sql() -> dict[str, str]:
    return {
        "op4_jaccard_join": SHINGLE_COMPONENTS.format(docs="documents")
        + "SELECT s.doc_id, len(s.s)::BIGINT AS n_shingles, l.component_id FROM shingles s JOIN least_of l ON l.a = s.doc_id",
        "op8_pivot_search": TOP_PRODUCTS,
    }
