import __spark_entry__ as entry


def test_entry_and_names(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_coll_s2_whole_keeps_all_words(spark, tmp_path):
    text = "A b, " * 70 + "last"
    spark.createDataFrame([(1, text), (2, "")], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = dict(entry.queries()["coll_s2_whole"](spark, str(tmp_path)).collect())
    assert got == {1: "a>b>" * 70 + "last", 2: ""}
    assert len(dict(entry.queries()["coll_s2"](spark, str(tmp_path)).collect())[1].split(">")) == 50
