import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def make(spark, texts, langs=None, ids=None):
    ids = ids if ids is not None else range(len(texts))
    langs = langs or ["en"] * len(texts)
    rows = [(i, t, lang, "s", None if t is None else len(t)) for i, t, lang in zip(ids, texts, langs)]
    return spark.createDataFrame(rows, SCHEMA)


#: Texts that every operator must take.
ODD = [None, "", " \n\t ", "one", "a b", "!!! ###", "été 中文 😀 x\x0by", "word " * 5000, "word " * 5000, "\n\n\n", "Z" * 20000]


@pytest.fixture
def odd(spark):
    """Nulls in every column, empty and long texts, repeated rows, extra columns with names that operators use."""
    docs = make(spark, ODD)
    from pyspark.sql import functions as F

    docs = docs.unionByName(docs.where("doc_id = 3")).unionByName(make(spark, ["null id"], ids=[None]))
    extra = ("size", "shard", "slot", "score", "ids", "starts", "node", "n", "pii", "overlaps", "fail_bits", "n_words", "section", "token", "kind", "_id", "a", "b")
    return docs.withColumn("lang", F.when(F.col("doc_id") == 2, None).otherwise(F.col("lang"))).withColumns({c: F.lit("x") for c in extra})
