from cubefind.llm.simhash import near_duplicates


def test_no_table_is_built_in_the_driver(spark):
    docs = spark.createDataFrame([(i, f"one two three four {i % 5}") for i in range(50)], "doc_id long, text string")
    found = near_duplicates(docs)
    assert found.count() == 50
    assert "Broadcast" not in found._jdf.queryExecution().executedPlan().toString()
