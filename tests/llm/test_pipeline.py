import corpus_pipeline
from nbrmine.llm import common, queries
from nbrmine.plans.inspect import physical
from pyspark.sql import functions as F

from .conftest import make

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    bench = spark.read.parquet(f"{SF}/benchmark.parquet").first().text
    long = " ".join(f"word{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(200))
    near = long.replace("wordzb", "other")
    texts = ["123 456", long, near, long, "something else about 97.51.17.173 and more", "text " + bench, None, "short clean text"]
    docs = make(spark, texts)
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF)
        kept[name] = sorted(r.doc_id for r in docs.collect())
        if name != "byte_bpe":
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        if name == "pseudonyms":
            assert not docs.where(F.col("text").contains("97.51.17.173")).count()
    assert kept == {"language_id": [1, 2, 3, 4, 5, 7], "near_duplicates": [1, 4, 5, 7], "decontamination": [1, 4, 7], "pseudonyms": [1, 4, 7], "byte_bpe": [1, 4, 7]}


def test_run_and_registry(spark):
    out = corpus_pipeline.run(spark, SF)
    assert {"doc_id", "n_tokens", "ids", "ids_sha256"} <= set(out.columns) and 0 < out.count() <= 200
    names = {q.split("_")[0] for q in queries.QUERIES}
    assert names == {f"op{n}" for n in range(1, 11)} and set(queries.ORACLES) <= set(queries.QUERIES)


def test_equal_and_null_ids(spark):
    long = lambda tag: " ".join(f"{tag}{i}" for i in range(60))
    texts = [long("a"), long("b"), long("b"), long("c"), long("d"), long("d"), long("d") + " more", long("e"), None, None]
    docs = make(spark, texts, ids=[1, 1, 0, 2, None, None, 7, None, None, 3])
    got = corpus_pipeline.one_of_each_group(spark, docs, SF)
    assert got.columns == docs.columns
    want = [(1, texts[0]), (0, texts[2]), (2, texts[3]), (7, texts[6]), (None, texts[7]), (None, None), (3, None)]
    assert sorted(((r.doc_id, r.text) for r in got.collect()), key=str) == sorted(want, key=str)


def test_odd_rows_pass_all_stages(spark, odd):
    """Nulls, empty and long texts, repeated rows, clashing columns, and an empty table."""
    columns, docs, none = odd.columns, odd, odd.limit(0)
    for name, stage in corpus_pipeline.STAGES:
        docs, none = stage(spark, docs, SF), stage(spark, none, SF)
        assert none.count() == 0 and none.columns == docs.columns
        if name != "byte_bpe":
            assert docs.columns == columns
    # texts without a letter go, equal ones (ids 7 and 8, and the repeated row 3) stay once
    assert sorted((r.doc_id for r in docs.collect()), key=str) == sorted([3, 4, 6, 7, 10, None], key=str)


def test_many_gone_rows_are_not_sent_through_the_driver(spark, monkeypatch):
    """more ids than SMALL_ROWS stay in an exchange; only the bits of a filter are broadcast."""
    assert common.SMALL_ROWS * 64 <= 1 << 23
    monkeypatch.setattr(common, "SMALL_ROWS", 1)
    monkeypatch.setattr(common, "FILTER_WORDS", 2)  # many rows share a bit
    long = lambda i: " ".join(f"w{i}x{j}" for j in range(40))
    docs = make(spark, [long(i % 20) for i in range(50)] + [None])
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        kept = corpus_pipeline.one_of_each_group(spark, docs, SF)
        assert sorted(r.doc_id for r in kept.collect()) == [*range(20), 50]
        plan = physical(kept)
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert "SortMergeJoin" in plan and "LeftAnti" in plan
    assert not any("BroadcastHashJoin" in line and "LeftAnti" in line for line in plan.splitlines())
