"""The SQL table function over whole texts, against loops."""

from collections import Counter

from gramlens.plans import queries as Q


def test_grams_behind_the_opening_count(spark, sf, tmp_path):
    texts = ["a" * 19 + "bcd", "bcd " * 30, "é" * 25, "", None, "x"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {(r.n, r.gram): r.c for r in Q.QUERIES["grams_table_function_whole"](spark, str(tmp_path)).collect()}
    assert got == Counter((n, t[i:i + n]) for t in texts if t for n in (1, 2) for i in range(len(t) - n + 1))
    assert got[2, "cd"] == 31
