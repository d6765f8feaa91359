"""The corpus pipeline: language, near duplicates, benchmark passages, personal data, tokens.

Every stage works on all that its predecessor kept and is written as Parquet before the next one reads it. All but
the last return the columns of their input, whatever they are called.

Null or empty texts: the first stage drops them, as it drops texts without a letter; a later stage alone keeps them.
Null languages teach nothing. Null and repeated ids: rows are told apart by a key of their own; of equal rows one
stays. A null in any other column stays as it is. An empty table gives an empty table.
"""

from __future__ import annotations

from nbrmine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nbrmine.llm import bpe, decontam, jaccard, langid, pii
from nbrmine.llm.common import compact, documents, is_small, materialise, split_by, store_for
from nbrmine.llm.queries import RANKS, pii_key


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops texts whose language can't be told: null texts and those without a letter."""
    samples = langid.learn(docs, F.lit(True))
    return compact(langid.identify(docs, samples).where(F.col("lang_pred") != langid.UNDETERMINED).select(*docs.columns), docs)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document with the least id of each group of near duplicates (five words, similarity 0.8).

    If an id is null or comes twice, rows are told apart by a key of their own; a null id is the greatest.
    """
    how, key, rows, store = jaccard.Similarity(k=5, num=80, den=100), "doc_id", docs, store_for(docs)
    if docs.groupBy("doc_id").count().where("doc_id IS NULL OR count > 1").limit(1).count():
        key, rows = "_row", store(docs.withColumn("_row", F.monotonically_increasing_id()), "rows")
    found = store(jaccard.near_duplicates(rows, how, doc_id=key), "groups")
    if key == "doc_id":
        gone = found.where(F.col("doc_id") != F.col("component_id")).select(F.col("doc_id").alias("_gone"))
    else:
        least = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "_row"))["_row"].alias("_least")
        firsts = found.join(rows.select("_row", "doc_id"), "_row").groupBy("component_id").agg(least).select("_least")
        gone = store(found.join(firsts, F.col("_row") == F.col("_least"), "left_anti").select(F.col("_row").alias("_gone")), "gone")
    if is_small(gone):
        kept = rows.join(F.broadcast(gone), F.col(key) == F.col("_gone"), "left_anti")
    else:  # only rows that may be gone are exchanged
        maybe, kept = split_by(rows, key, gone, "_gone")
        kept = kept.unionByName(maybe.join(gone, F.col(key) == F.col("_gone"), "left_anti"))
    return compact(kept.select(*docs.columns), docs)


def without_benchmarks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents with a passage of the benchmark."""
    found = decontam.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return compact(found.where(~F.col("contaminated")).select(*docs.columns), docs)


def pseudonyms(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces personal data in the texts; n_chars follows."""
    new = pii.pseudonymise(docs, pii_key(spark))
    if "n_chars" in docs.columns:
        new = new.withColumn("n_chars", F.when(F.size("pii") > 0, F.char_length("text").cast("long")).otherwise(F.col("n_chars")))
    return compact(new.select(*docs.columns), docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The ids of each text, and digests of the ids and of what they decode to."""
    path = _tokenizer_assets.path(RANKS[0])
    kept = [c for c in docs.columns if c != "text"]
    return compact(bpe.encode(docs, path, RANKS[1], columns=("n_tokens", "ids", "ids_sha256", "decoded_sha256")).select(*kept, "n_tokens", "ids", "ids_sha256", "decoded_sha256"), docs)


STAGES = [
    ("language_id", known_language),
    ("near_duplicates", one_of_each_group),
    ("decontamination", without_benchmarks),
    ("pseudonyms", pseudonyms),
    ("byte_bpe", tokens),
]

#: SQL can't express the stages; tests compare them with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
