from corpuslab import storage


def test_staged_tables_lie_in_the_shared_folder(spark):
    df = spark.range(5).selectExpr("id", "id * 2 AS twice")
    again = storage.stage(df, "unit")
    assert sorted(again.collect()) == df.collect() and again.dtypes == df.dtypes
    (path,) = {p for _, p in storage._STAGED if "corpuslab-unit-" in p}
    assert path.startswith(spark.conf.get("spark.checkpoint.dir"))
    storage.release(spark, path)


def test_new_names_clash_with_none(spark):
    df = spark.createDataFrame([(1, 2)], "a int, A_ int")
    assert storage.fresh(df, "a") == "a__" and storage.fresh(df, "b") == "b"
