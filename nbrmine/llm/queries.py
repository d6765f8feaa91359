"""The text operators' queries over the given tables, and the SQL for those that SQL can express."""

from __future__ import annotations

import warnings

from nbrmine import _tokenizer_assets
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, decontam, jaccard, langid, lattice, pii, quality, sharding, template
from .common import documents


#: The rank file and the split pattern of the byte-level operators.
RANKS = ("byte_bpe_multi_50k.tiktoken", _tokenizer_assets.PATTERN)


def _ranks() -> tuple[str, str]:
    return _tokenizer_assets.path(RANKS[0]), RANKS[1]


def _remainder(divisor: int, doc_id: str = "doc_id") -> Column:
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % divisor


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    return bpe.encode(docs, *_ranks(), columns=("n_tokens", "ids_sha256", "decoded_sha256")).drop("text")


def op2_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = template.extract(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html"))
    return found.select("page_id", "url", "text", "n_chars")


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontam.decontaminate(documents(spark, sf_dir).select("doc_id", "text"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.select("doc_id", "contaminated", F.array_sort(F.array_distinct(F.col("overlaps.item_id"))).alias("item_ids"), F.coalesce(F.array_max(F.col("overlaps.n_equal")), F.lit(0)).alias("n_equal"))


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of each line of each document; a token that crosses a line's end goes to its first character's line."""
    return bpe.section_counts(documents(spark, sf_dir).select("doc_id", "text"), *_ranks(), rule="first")


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text", "lang")
    held_out = F.coalesce(_remainder(4) == 2, F.lit(False))
    samples = langid.learn(docs, ~held_out)
    found = langid.identify(docs.select("doc_id", "text"), samples)
    return found.select("doc_id", held_out.alias("held_out"), "lang_pred", "score")


def op6_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.near_duplicates(documents(spark, sf_dir), jaccard.Similarity(k=3, num=90, den=100))


_OP6_SQL = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(w) < 3 THEN array_to_string(w, ' ') ELSE w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] END AS g
      FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 1, 2))) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
meet AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (SELECT a, b FROM meet JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 90 * (x.n + y.n - c)),
e AS (SELECT a, b FROM link UNION SELECT b, a FROM link),
reach AS (SELECT a, b FROM e UNION SELECT reach.a, e.b FROM reach JOIN e ON reach.b = e.a)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, least(d.doc_id, coalesce((SELECT min(b) FROM reach WHERE reach.a = d.doc_id), d.doc_id)) AS component_id
FROM d LEFT JOIN n USING (doc_id)
"""


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    book = quality.ledger(quality.measure(documents(spark, sf_dir).select("doc_id", "text")))
    return quality.verdict(book, quality.POLICIES["v1"]).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "fail_bits"
    )


_OP7_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT r, doc_id, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS w,
             list_filter(string_split(t, chr(10)), lambda l: regexp_matches(l, '[^\x20\x09-\x0D]')) AS l FROM d),
win AS (SELECT r, i, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] AS s FROM (SELECT r, w, unnest(range(1, len(w) - 1)) AS i FROM w)),
rep AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, s) AS c FROM win) WHERE c > 1),
cov AS (SELECT r, count(DISTINCT i + j) AS c FROM rep, (VALUES (0), (1), (2)) AS o(j) GROUP BY r),
m AS (SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words,
             CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars,
             CAST(len(regexp_extract_all(t, '[#*$%&|<>]')) AS BIGINT) AS n_symbols,
             CAST(len(l) AS BIGINT) AS n_lines,
             CAST(len(l) - len(list_distinct(l)) AS BIGINT) AS n_dup_lines,
             CAST(coalesce(c, 0) AS BIGINT) AS n_repeat_words,
             CAST(len(regexp_extract_all(t, '!')) AS BIGINT) AS n_shouts
      FROM w LEFT JOIN cov USING (r)),
b AS (SELECT *, CAST(
        CASE WHEN n_words < 50 THEN 1 ELSE 0 END + CASE WHEN 100 * n_repeat_words > 50 * n_words THEN 2 ELSE 0 END
      + CASE WHEN n_words > 100000 THEN 4 ELSE 0 END + CASE WHEN word_chars < 2 * n_words THEN 8 ELSE 0 END
      + CASE WHEN word_chars > 15 * n_words THEN 16 ELSE 0 END + CASE WHEN 10 * n_symbols > 2 * n_words THEN 32 ELSE 0 END
      + CASE WHEN 100 * n_dup_lines > 30 * n_lines THEN 64 ELSE 0 END + CASE WHEN 10 * n_shouts > 5 * n_words THEN 128 ELSE 0 END
      AS BIGINT) AS fail_bits FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (fail_bits & 3) <> 0 AS base_failed,
       fail_bits = 0 AS kept, fail_bits FROM b
"""


def op8_lattice_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    held_out = F.coalesce(_remainder(7) == 2, F.lit(False))
    return lattice.score_texts(documents(spark, sf_dir), ~held_out, held_out, lattice.Vocabulary(_tokenizer_assets.path("piece_bpe_32k.model")))


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = sharding.histogram_shards(documents(spark, sf_dir), 16)
    return placed.select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard")
    )


#: The setting that holds the key of the pseudonyms, and the key of examples and tests.
PII_SETTING, EXAMPLE_KEY = "spark.nbrmine.pii.key", "example key, replace it"


def pii_key(spark: SparkSession) -> bytes:
    """The key of the session's setting; without one the example's, with a warning, since everybody knows that one."""
    found = spark.conf.get(PII_SETTING, None)
    if not found:
        warnings.warn(f"{PII_SETTING} is not set: pseudonyms are made with the example key and hide nothing", stacklevel=2)
    return (found or EXAMPLE_KEY).encode()


def op10_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    new = pii.pseudonymise(documents(spark, sf_dir).select("doc_id", "text"), pii_key(spark))
    return new.select("doc_id", "text", F.size("pii").cast("long").alias("n_values"), F.array_sort(F.array_distinct(F.col("pii.kind"))).alias("kinds"))


QUERIES = {
    "op1_byte_bpe": op1_byte_bpe,
    "op2_main_text": op2_main_text,
    "op3_decontamination": op3_decontamination,
    "op4_token_counts": op4_token_counts,
    "op5_language_id": op5_language_id,
    "op6_jaccard_join": op6_jaccard_join,
    "op7_quality_rules": op7_quality_rules,
    "op8_lattice_score": op8_lattice_score,
    "op9_sharding": op9_sharding,
    "op10_pseudonyms": op10_pseudonyms,
}

ORACLES = {
    "op6_jaccard_join": _OP6_SQL,
    "op7_quality_rules": _OP7_SQL,
}
