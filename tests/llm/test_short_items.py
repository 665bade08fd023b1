"""Benchmark items of one to four words."""

from graphshard.llm import decontaminate


def test_short_items_are_found_in_long_and_short_documents(spark):
    items = ["Who wrote this book?", "今天天气很好", "red fox", "red fox", "what is it", "five words make one shingle", None, "?!"]
    texts = ["x " * 300 + "who wrote, this book " + "y " * 300, "他说：今天天气很好。", "Red Fox", "red", "the fox red", "what is", "a what is it", "five words make one shingle", None, ""]
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = sorted(map(tuple, decontaminate.contained_items(docs, bench).collect()))
    assert got == [(0, 0, 1, 1), (1, 1, 1, 1), (2, 2, 1, 1), (2, 3, 1, 1), (6, 4, 1, 1), (7, 5, 1, 1)]
    assert sorted(r["doc_id"] for r in decontaminate.keep_uncontaminated(docs, bench).collect()) == [3, 4, 5, 8, 9]
