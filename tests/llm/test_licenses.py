"""Places of phrases behind characters beyond U+FFFF."""

from topsieve.llm import licenses


def test_first_word_behind_emoji(spark):
    texts = ["\U0001F600" * 4 + " mit license here", "a " + "\U0001F600 " * 30 + "mit license, mit license", "mit license", "\U0001F600 none"]
    rows = licenses.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).orderBy("doc_id").select("license.*").collect()
    assert [(r["first_word"], r["last_word"], r["n_base"]) for r in rows] == [(1, 1, 1), (31, 33, 2), (0, 0, 1), (None, None, 0)]
