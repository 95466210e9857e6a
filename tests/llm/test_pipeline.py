import os

from pyspark.sql import functions as F

import corpus_pipeline
from rolereach.llm import queries

SF = "/root/testdata/sf0.001"


def test_stages_keep_the_columns_and_take_effect(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").withColumn("size", F.lit(1))
    counts = [docs.count()]
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SF)
        if name != "encoding":
            assert out.columns == docs.columns and [f.dataType for f in out.schema] == [f.dataType for f in docs.schema], name
        out = corpus_pipeline.written(out, "test")
        counts.append(out.count())
        last, docs = docs, out
    assert counts[1] < counts[0] and counts[2] == counts[1] and counts[3] < counts[2] and counts[5] == counts[4]
    assert docs.filter("NOT exact").count() == 0
    again = {r.doc_id: r["count"] for r in last.groupBy("doc_id").count().collect()}
    assert max(again.values()) <= 3


def test_stages_on_odd_rows_and_empty_tables(spark):
    rows = [(None, None, None, None, None), (1, None, "en", "a", 0), (2, "", None, None, None), (2, "", None, None, None), (3, "x " * 30_000, "en", "a", 3), (4, "w\nw", "de", "b", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for table in (docs, docs.limit(0)):
        for name, stage in corpus_pipeline.STAGES:
            n = stage(spark, table, SF).count()
            assert n <= 3 * table.count(), name


def test_stages_keep_columns_of_any_name(spark):
    names = ["_id", "_copy", "_row", "n_lines", "n_dropped", "kept_text", "_twice", "_gone", "_first", "_text", "_c0", "carried", "id", "size", "src", "rank", "row", "a.b", "copies", "hi", "lo", "named"]
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(60).withColumns({n: F.concat(F.lit(n), F.col("doc_id").cast("string")) for n in names})
    docs = corpus_pipeline.written(docs, "named")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, SF)
        assert out.columns == docs.columns, name
        assert all(r[n] == n + str(r["doc_id"]) for r in out.collect() for n in names), name


def test_every_query_is_registered():
    assert sorted(int(n[2:].split("_")[0]) for n in queries.queries()) == list(range(1, 11))
    assert os.path.exists(SF)


def test_rows_that_share_an_id_are_judged_by_their_own_text(spark):
    text = {k: " ".join(f"{k}{i}" for i in range(60)) for k in "abcdefg"}
    near = text["a"].replace("a59", "other")
    rows = [(1, text["a"]), (None, text["a"]), (None, text["b"]), (None, text["c"]), (None, text["c"]), (7, near), (7, text["d"]), (8, text["e"]), (8, text["e"]), (9, text["f"]), (9, text["f"] + " end"), (3, text["g"])]
    docs = spark.createDataFrame([(i, t, "en", "a", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    kept = corpus_pipeline.near_dedup(spark, docs, SF)
    assert kept.columns == docs.columns
    got = sorted((str(r.doc_id), r.text.split()[0][0]) for r in kept.collect())
    assert got == sorted([("1", "a"), ("None", "b"), ("None", "c"), ("7", "d"), ("8", "e"), ("9", "f"), ("3", "g")])
    some = docs.filter("doc_id IS NULL OR doc_id = 7")
    mixed = corpus_pipeline.source_mix(spark, some, SF)
    assert mixed.columns == docs.columns and mixed.count() == some.count()
