"""Decontamination keeps clean rows whose id is null or shared with a contaminated row."""

from stsketch.llm import decontam


def test_clean_rows_with_null_or_shared_ids_stay(spark):
    passage = "one two three four five six seven eight nine ten eleven"
    items = spark.createDataFrame([(1, passage)], "item_id long, text string")
    rows = [(None, f"x {passage} y"), (None, "clean without an id"), (7, passage), (7, "clean with a shared id"), (7, None), (8, "clean"), (9, passage)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("doc_id", "text", "'k' AS source")
    got = decontam.clean(docs, items)
    assert got.columns == ["doc_id", "text", "source"]
    assert sorted(map(str, got.select("doc_id", "text").collect())) == sorted(map(str, docs.select("doc_id", "text").filter("text IS NULL OR text LIKE 'clean%'").collect()))
