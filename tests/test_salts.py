"""The salted join."""


def test_salted_copies_are_not_broadcast(spark):
    from leakscope.operators.intervals import salted_join

    big = spark.range(200).selectExpr("id % 3 as k", "id as x")
    met = salted_join(big, spark.createDataFrame([(0, "a"), (1, "b"), (2, "c")], "k long, name string"), "k", 4)
    assert met.count() == 200 and "Broadcast" not in met._jdf.queryExecution().executedPlan().toString()
