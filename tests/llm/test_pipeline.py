import pytest

import corpus_pipeline


def test_pipeline_stages(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = corpus_pipeline.run(spark, sf)
    rows = out.collect()
    assert 0 < len(rows) < docs.count() and all(r.round_trip for r in rows)
    assert {r.doc_id for r in rows} <= {r.doc_id for r in docs.collect()}
    assert all(len(r.ids) == r.n_pieces for r in rows)


@pytest.mark.parametrize("empty", [False, True])
def test_pipeline_on_odd_rows(spark, tmp_path, empty):
    rows = [(1, None, "en"), (2, "", "en"), (3, "one two", None), (3, "one two", None), (None, "no id here", "en"), (5, "you idiot clown", "en"), (6, "w " * 30_000, "en"), (7, "call me: 4111 1111 1111 1111", "fr"), (8, "the test item is in here", "en")]
    schema = "doc_id long, text string, lang string, source string, n_chars long, score double, component string, at int"
    docs = spark.createDataFrame([(i, t, g, None, None, 0.1, "c", 1) for i, t, g in rows], schema)
    tables = {
        "documents": docs, "labels": spark.createDataFrame([(5, 1, 1), (3, 1, 0), (None, 0, 1)], "doc_id long, quality int, toxic int"),
        "benchmark": spark.createDataFrame([(1, "The test item"), (2, None), (3, "")], "item_id long, text string"),
    }
    for name, t in tables.items():
        (t.where("false") if empty else t).write.parquet(f"{tmp_path}/{name}.parquet")
    now, columns = spark.read.parquet(f"{tmp_path}/documents.parquet"), docs.columns
    for _, stage in corpus_pipeline.STAGES[:-1]:
        now = stage(spark, now, str(tmp_path))
        assert now.columns == columns
    got = {r.doc_id: r for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    if empty:
        assert not got
    else:
        assert set(got) == {1, 2, 3, None, 5, 6, 7} and got[1].n_pieces == 0 and got[6].round_trip


def test_a_stage_begins_with_the_heap_given_back(spark):
    def collections():
        beans = spark.sparkContext._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
        return sum(b.getCollectionCount() for b in beans)

    docs, before = spark.createDataFrame([(1, "a")], "doc_id long, text string"), collections()
    dict(corpus_pipeline.STAGES)["pii"](spark, docs, "")  # runs nothing by itself
    assert collections() >= before + spark.sparkContext.defaultParallelism
