"""Splitting, numbering in ranges, wrapping, filters."""

import textwrap

import pytest
from pyspark.sql import Window, functions as F

from gramlens.sources.corpus import cap_bytes, html_language, html_text, split_corpus, strip_digits, test_strings as short_strings, to_lines, train_texts, with_ranges, wrap


@pytest.fixture(scope="module")
def lines(spark, sf):
    return to_lines(spark.read.parquet(f"{sf}/documents.parquet")).cache()


def test_lines_skip_blank_and_null(spark):
    docs = spark.createDataFrame([(1, "a\n\n  \nb", "en", "s"), (2, None, "en", "s"), (3, "", "en", "s")], "doc_id long, text string, lang string, source string")
    assert [(r.doc_id, r.line_no, r.text) for r in to_lines(docs).orderBy("line_no").collect()] == [(1, 0, "a"), (1, 3, "b")]


@pytest.mark.parametrize("ranges", [40, 1])
def test_numbers_equal_one_window(lines, ranges):
    whole = lines.withColumn("want", F.row_number().over(Window.partitionBy("language").orderBy("doc_id", "line_no")))
    split = split_corpus(lines, dev_min_bytes=40_000, ranges=ranges)
    both = split.join(whole.select("doc_id", "line_no", "want"), ["doc_id", "line_no"])
    assert both.count() == lines.count() and both.filter("ordinal <> want").count() == 0
    assert both.filter("(ordinal % 30 = 0) <> (split = 'test')").count() == 0
    left = Window.partitionBy("language").orderBy("ordinal")
    rest = both.filter("split <> 'test'").withColumn("n", F.row_number().over(left))
    by = {r.language for r in rest.filter("split = 'dev'").select("language").distinct().collect()}
    assert by and rest.filter(F.col("language").isin(*by) & ((F.col("n") % 30 == 0) != (F.col("split") == "dev"))).count() == 0


def test_stride_and_leaks(lines):
    split = split_corpus(lines, stride_by_language={"de": 5})
    assert split.filter("language = 'de' and (ordinal % 5 = 0) <> (split = 'test')").count() == 0
    exact = split_corpus(lines, dedup="exact")
    held, known = exact.filter("split = 'test'"), exact.filter("split = 'train'")
    assert held.join(known, ["language", "text"], "left_semi").count() == 0 and held.count() < split_corpus(lines).filter("split = 'test'").count()
    with pytest.raises(ValueError):
        split_corpus(lines, dedup="near")


def test_wrap(spark, lines):
    for width in (20, 65):
        a = wrap(lines, width).orderBy("doc_id", "line_no", "piece_no").collect()
        b = wrap(lines, width, "vectorised").orderBy("doc_id", "line_no", "piece_no").collect()
        assert a == b and all(0 < len(r.text) <= width for r in a)
    docs = spark.createDataFrame([(1, 0, "en", "the quick brown fox jumps over " + "x" * 70 + " the dog")], "doc_id long, line_no long, language string, text string")
    got = [r.text for r in wrap(docs, 20).orderBy("piece_no").collect()]
    assert got[:2] == textwrap.wrap("the quick brown fox jumps over", 20)[:1] + ["jumps over"] and "".join(got).replace(" ", "") == "thequickbrownfoxjumpsover" + "x" * 70 + "thedog"


def test_strings_and_models(spark, lines):
    held = split_corpus(lines).filter("split = 'test'")
    got = short_strings(held, max_strings=20, min_strings=5, exclude=("fr",)).collect()
    counts = {}
    for r in got:
        counts[r.language] = counts.get(r.language, 0) + 1
        assert r.n_bytes >= 25 and len(r.text) <= 65 and r.n_bytes == len(r.text.encode())
    assert counts and max(counts.values()) <= 20 and min(counts.values()) >= 5 and "fr" not in counts
    capped = cap_bytes(lines.withColumn("model_id", F.col("language")), 5000, ranges=30)
    assert all(r.b <= 5000 for r in capped.groupBy("model_id").agg(F.sum(F.octet_length("text")).alias("b")).collect())
    ids = {r.model_id for r in train_texts(lines, None, ("language", "source"), ("UTF-8", "ISO-8859-1")).select("model_id").distinct().collect()}
    assert "en1" in ids and len(ids) > 8
    assert spark.range(1).select(strip_digits(F.lit("en12"))).first()[0] == "en"


def test_html(spark):
    page = '<HTML class="x" lang="FR"><head><script>var a = "<b>";</script><style>p{}</style></head><body><!-- no --><p>Un &amp; deux</p>\n<p>trois</p></body></html>'
    r = spark.createDataFrame([(page,), (None,), ("<html><p>x",)], "html string").select(html_text(F.col("html")).alias("t"), html_language(F.col("html")).alias("l")).collect()
    assert [tuple(x) for x in r] == [("Un & deux trois", "fr"), (None, None), ("x", None)]


def test_null_and_tied_rows_stay(spark):
    """Null ids and languages, equal ids and repeated rows: no line is lost, every line has a number and every string an id."""
    rows = [(None, "n one\nn two", "en", "s"), (None, None, "en", "s"), (1, "a a\na b", "en", "s"), (1, "a c\na b", "en", "s"), (1, "a a\na b", "en", "s"), (2, "x\ny", None, "s"), (3, "last", "en", None)]
    docs = spark.createDataFrame(rows * 8, "doc_id long, text string, lang string, source string")
    lines = to_lines(docs)
    for ranges in (1, 3):
        split = split_corpus(lines, stride=5, dev_min_bytes=50, ranges=ranges)
        assert split.count() == lines.count() == 88
        for language, n in (("en", 72), (None, 16)):
            assert sorted(r.ordinal for r in split.filter(F.col("language").eqNullSafe(F.lit(language))).collect()) == list(range(1, n + 1))
        assert sorted((r.doc_id or 0, r.ordinal) for r in split.filter("language = 'en'").collect()) == [(d, k + 1) for k, d in enumerate([0] * 16 + [1] * 48 + [3] * 8)]
        held = short_strings(split.filter("split = 'test'"), min_bytes=1, min_strings=1)
        assert held.count() == held.select("string_id").distinct().count() == split.filter("split = 'test' and language = 'en'").count()
        kept = train_texts(split.filter("split = 'train'"), 10_000)
        assert kept.count() == split.filter("split = 'train' and language = 'en'").count()
        assert cap_bytes(kept, 20, ranges=ranges).agg(F.sum(F.octet_length("text"))).first()[0] <= 20
    numbered = train_texts(split.filter("split = 'train'"), None, ("language", "source"))
    assert numbered.count() == kept.count() and {r.model_id for r in numbered.select("model_id").distinct().collect()} == {"en1", "en2"}


def test_ranges_follow_the_ids(spark):
    """Hashed ids, spread over all longs, and ids in one dense stretch give ranges of about equal size."""
    ids = spark.range(4000).select(F.when(F.col("id") < 2000, F.col("id")).otherwise(F.xxhash64("id")).alias("doc_id"))
    sizes = [r["count"] for r in with_ranges(ids, 16).groupBy("__range").count().collect()]
    assert len(sizes) >= 14 and max(sizes) < 700


def test_cap_leaves_ranges_out_before_the_window(spark, lines):
    """The capped lines are those of one global window, and ranges beyond the cap are told by a broadcast before any text is shuffled."""
    rows = lines.withColumn("model_id", F.col("language")).filter("language is not null")
    whole = Window.partitionBy("model_id").orderBy("doc_id", "line_no", "text").rowsBetween(Window.unboundedPreceding, 0)
    want = rows.withColumn("u", F.sum(F.octet_length("text")).over(whole)).filter("u <= 9000").select("doc_id", "line_no", "text")
    got = cap_bytes(rows, 9000, ranges=30)
    assert got.columns == rows.columns
    assert sorted(map(tuple, got.select("doc_id", "line_no", "text").collect())) == sorted(map(tuple, want.collect()))
    assert "strategy=broadcast" in got._jdf.queryExecution().optimizedPlan().toString()


def test_numbering_shuffles_its_rows_once(spark, lines):
    """Offsets of ranges are broadcast; a join on null-safe keys by shuffle would deal out every line a second time."""
    plan = split_corpus(with_ranges(lines, 6))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("strategy=broadcast") >= 2
