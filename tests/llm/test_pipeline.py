import corpus_pipeline
from foresweep.llm import common, ngram_join, phrase_index, toxicity

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = common.table(spark, SF, "documents")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "line_dedup", "ngram_join", "decontamination", "piece_codec"]
    columns, before = docs.columns, {r.doc_id: r for r in docs.collect()}
    model = toxicity.train(docs, common.table(spark, SF, "labels"))
    tox = {r.doc_id for r in toxicity.score(docs, model).where("predicted = 1").collect()}
    kept = common.saved(corpus_pipeline.drop_toxic(spark, docs, SF), "t1")
    assert kept.columns == columns and {r.doc_id for r in kept.collect()} == set(before) - tox
    lined = common.saved(corpus_pipeline.drop_repeated_passages(spark, kept, SF), "t2")
    rows = lined.collect()
    assert lined.columns == columns and all(set(r.text.split("\n")) <= set(before[r.doc_id].text.split("\n")) for r in rows if r.text)
    assert all(r.n_chars == len(r.text) for r in rows if r.text != before[r.doc_id].text)
    lines = [x for r in rows for x in (r.text or "").split("\n") if len(x.split()) > 50]
    assert len(lines) == len(set(lines))
    alone = common.saved(corpus_pipeline.drop_near_duplicates(spark, lined, SF), "t3")
    want = {r.doc_id for r in ngram_join.similar_documents(lined, 5, 80).where("doc_id = component_id").collect()}
    assert {r.doc_id for r in alone.collect()} == want
    clean = common.saved(corpus_pipeline.drop_contaminated(spark, alone, SF), "t4")
    bad = {r.doc_id for r in phrase_index.decontaminate(alone, common.table(spark, SF, "benchmark")).where("contaminated").collect()}
    assert {r.doc_id for r in clean.collect()} == want - bad
    out = corpus_pipeline.encode_pieces(spark, clean, SF).collect()
    assert {r.doc_id for r in out} == want - bad and all(r.round_trip and r.n_tokens == len(r.ids) for r in out)


def test_nulls_repeats_and_empty_tables(spark):
    docs = common.table(spark, SF, "documents")
    item = common.table(spark, SF, "benchmark").where("text is not null").orderBy("item_id").first().text
    more = [(None, item), (None, None), (None, "no id"), (1, ""), (1, item), (2, "plain words here"), (2, "plain words here")]
    odd = spark.createDataFrame([(i, t, "en", "s", None) for i, t in more], "doc_id long, text string, lang string, source string, n_chars long").selectExpr("doc_id", "text", "lang", "source", "n_chars", "1 as contaminated", "2 as _key")
    clean = corpus_pipeline.drop_contaminated(spark, odd, SF)
    assert clean.columns == odd.columns
    assert sorted((str(r.doc_id), str(r.text)) for r in clean.collect()) == sorted((str(i), str(t)) for i, t in more if t != item)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.where("false"), SF).count() == 0


def test_stages_hand_python_small_batches(spark):
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    spark.conf.set(key, 10_000)
    docs = spark.createDataFrame([(1, "a", "en", "s", 1)], "doc_id long, text string, lang string, source string, n_chars long")
    dict(corpus_pipeline.STAGES)["ngram_join"](spark, docs, "")
    assert int(spark.conf.get(key)) == common.BATCH[key]
    spark.conf.set(key, 100)
    common.small_batches(spark)
    assert int(spark.conf.get(key)) == 100
    spark.conf.unset(key)
