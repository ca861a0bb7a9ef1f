"""Each pair of words is hashed once, however often it occurs."""

from foresweep.sources import graphs


def test_pairs_are_hashed_once(spark, tmp_path):
    rows = [(1, "a b a b A-b", "en"), (2, "b a", "en"), (3, "c", "en"), (4, "", "en"), (5, None, "en"), (6, "a b", "de")]
    spark.createDataFrame(rows, "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    e = graphs.wordflow(spark, str(tmp_path))
    assert e._jdf.queryExecution().optimizedPlan().toString().count("md5") == 2
    assert sorted(r.w for r in e.collect()) == [3.0, 3.0]
