"""From documents to training, development and test text.

Documents become lines; every thirtieth line of a language is held out for testing; where enough text remains, every
thirtieth of the rest is a development line; the others train. Held-out lines are wrapped to short strings.

Lines are numbered per language in the order (doc_id, line_no, text), null ids first, in two levels: ids are cut into
ranges at their quantiles, lines are counted by language and range, ranges get offsets from a running sum over the
counts, and a window within each range adds the rest. So no task holds a whole language, however large and however the
ids are spread, and the numbers equal those of one global window. Rows that tie in all three are alike, and each has a
number of its own.

A null text has no lines. Lines with a null language are numbered and split as a group of their own, and take no part
in training or testing, which need a language; lines with a null id or source are lines like any other.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from operator import and_

import pyarrow as pa
from pyspark.ml.feature import Bucketizer
from pyspark.sql import Column, DataFrame, Window, functions as F

def to_lines(docs: DataFrame, text: str = "text", language: str = "lang", source: str = "source", doc_id: str = "doc_id") -> DataFrame:
    """One row per line that has something other than blanks; null texts give none."""
    return (docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(language).alias("language"), F.col(source).alias("source"), F.posexplode(F.split(F.col(text), "\n")).alias("line_no", "text"))
            .filter(F.trim("text") != "").select("doc_id", F.col("line_no").cast("bigint").alias("line_no"), "language", "source", "text"))


def with_ranges(rows: DataFrame, ranges: int | None = None) -> DataFrame:
    """The rows with __range: which stretch of ids, between quantiles, a row's id is in (-1 for a null id).

    One pass over the ids finds the quantiles; what reaches the driver is one number for each range. By default there
    are as many ranges as shuffle partitions, which are sized to the data.
    """
    n = ranges or int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ids = rows.select(F.col("doc_id").cast("double").alias("d"))
    cuts = sorted(set(ids.approxQuantile("d", [k / n for k in range(1, n)], 0.25 / n))) if n > 1 else []
    if not cuts:
        return rows.withColumn("__range", F.when(F.col("doc_id").isNull(), -1.0).otherwise(0.0))
    found = Bucketizer(splits=[float("-inf"), *cuts, float("inf")], inputCol="__id", outputCol="__range").setHandleInvalid("keep")
    rows = found.transform(rows.withColumn("__id", F.coalesce(F.col("doc_id").cast("double"), F.lit(0.0))))
    return rows.withColumn("__range", F.when(F.col("doc_id").isNull(), -1.0).otherwise(F.col("__range"))).drop("__id")


def null_safe(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner", small: bool = False) -> DataFrame:
    """A join on equal or both null columns; `right` is broadcast if it is known to be small."""
    other = right.select(*[F.col(c).alias(f"__on_{c}") if c in on else F.col(c) for c in right.columns])
    same = reduce(and_, [F.col(c).eqNullSafe(F.col(f"__on_{c}")) for c in on])
    return left.join(F.broadcast(other) if small else other, same, how).drop(*[f"__on_{c}" for c in on])


def running(rows: DataFrame, by: list[str], value: Column, name: str, ranges: int | None = None, most: int | None = None) -> DataFrame:
    """The rows with the sum of `value` over the rows of the same `by` up to this one, in the order (doc_id, line_no, text).

    A __range that the rows bring along (with_ranges) is used as it is and stays. With `most`, only rows whose sum is at
    most that, for values that are never negative: ranges that begin beyond it are left out before anything is shuffled.
    """
    known = "__range" in rows.columns
    rows = (rows if known else with_ranges(rows, ranges)).withColumn("__v", value)
    sums = rows.groupBy(*by, "__range").agg(F.sum("__v").alias("__sum"))
    before = Window.partitionBy(*by).orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(*by, "__range", F.coalesce(F.sum("__sum").over(before), F.lit(0)).alias("__offset"))
    if most is not None:
        rows = null_safe(rows, offsets.filter(F.col("__offset") <= most), [*by, "__range"], small=True).drop("__offset")
    inside = Window.partitionBy(*by, "__range").orderBy("doc_id", "line_no", "text").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    # One number for each `by` and range, so it is broadcast: a shuffled join on null-safe keys would deal all rows out a second time.
    out = null_safe(rows.withColumn("__own", F.sum("__v").over(inside)), offsets, [*by, "__range"], small=True).withColumn(name, F.col("__offset") + F.col("__own"))
    out = out if most is None else out.filter(F.col(name) <= most)
    return out.drop("__v", "__own", "__offset", *([] if known else ["__range"]))


def split_corpus(lines: DataFrame, stride: int = 30, dev_min_bytes: int = 3_200_000, stride_by_language: dict[str, int] | None = None, dedup: str = "none", ranges: int | None = None) -> DataFrame:
    """The lines with ordinal (per language, from 1) and split ("train", "dev" or "test").

    dedup="exact" drops held-out lines whose text also stands in the training part of the same language.
    """
    if dedup not in ("none", "exact"):
        raise ValueError(f"unknown dedup {dedup!r}")
    every = F.lit(stride)
    for code, s in (stride_by_language or {}).items():
        every = F.when(F.col("language") == code, s).otherwise(every)
    rows = running(lines, ["language"], F.lit(1).cast("bigint"), "ordinal", ranges).withColumn("__every", every)
    test = F.col("ordinal") % F.col("__every") == 0
    # The ordinal among the lines that are left follows from the ordinal, without a second window.
    rest = F.col("ordinal") - F.floor(F.col("ordinal") / F.col("__every"))
    left = rows.groupBy("language").agg(F.sum(F.when(test, 0).otherwise(F.octet_length("text"))).alias("__left"))
    rows = null_safe(rows, left, ["language"], small=True)  # one row per language
    dev = (F.col("__left") > dev_min_bytes) & (rest % F.lit(stride) == 0)
    out = rows.withColumn("split", F.when(test, "test").when(dev, "dev").otherwise("train")).drop("__every", "__left")
    if dedup == "exact":
        known = out.filter("split = 'train'").select("language", "text").distinct().withColumn("held", F.lit(False))
        marked = out.withColumn("held", F.col("split") != "train")
        out = null_safe(marked.filter("held"), known.drop("held"), ["language", "text"], "left_anti").unionByName(marked.filter("not held")).drop("held").select(*out.columns)
    return out


def wrapped(text: Column, width: int) -> Column:
    """The text as an array of pieces of at most `width` characters, broken at spaces; longer words are cut."""
    chop = lambda w: F.when(F.length(w) <= width, F.array(w)).otherwise(F.transform(F.sequence(F.lit(0), F.floor((F.length(w) - 1) / width).cast("int")), lambda k: F.substring(w, k * width + 1, F.lit(width))))
    parts = F.flatten(F.transform(F.filter(F.split(text, " "), lambda w: w != ""), chop))
    start = F.struct(F.array().cast("array<string>").alias("done"), F.lit("").alias("line"))

    def step(acc: Column, word: Column) -> Column:
        fits = F.length(acc["line"]) + 1 + F.length(word) <= width
        return (F.when(acc["line"] == "", F.struct(acc["done"].alias("done"), word.alias("line")))
                .when(fits, F.struct(acc["done"].alias("done"), F.concat(acc["line"], F.lit(" "), word).alias("line")))
                .otherwise(F.struct(F.array_append(acc["done"], acc["line"]).alias("done"), word.alias("line"))))
    return F.aggregate(parts, start, step, lambda acc: F.when(acc["line"] == "", acc["done"]).otherwise(F.array_append(acc["done"], acc["line"])))


def wrap_text(text: str, width: int) -> list[str]:
    """The Arrow engine's form of `wrapped`, linear in the text."""
    out, line = [], ""
    for word in text.split(" "):
        for k in range(0, len(word), width):
            part = word[k:k + width]
            if not line:
                line = part
            elif len(line) + 1 + len(part) <= width:
                line += " " + part
            else:
                out.append(line)
                line = part
    return [*out, line] if line else out


def wrap(lines: DataFrame, width: int = 65, engine: str = "relational") -> DataFrame:
    """Pieces of every line: doc_id, line_no, piece_no (from 0), language, text, and ordinal where lines have one.

    The vectorised engine suits very long lines.
    """
    key = ["doc_id", "line_no", "language", *(["ordinal"] if "ordinal" in lines.columns else [])]
    if engine == "relational":
        return lines.select(*key, F.posexplode(wrapped(F.col("text"), width)).alias("piece_no", "text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at, no, texts = [], [], []
            for i, t in enumerate(batch.column("text").to_pylist()):
                pieces = wrap_text(t or "", width)
                at += [i] * len(pieces)
                no += range(len(pieces))
                texts += pieces
            who = pa.array(at, pa.int64())
            yield pa.RecordBatch.from_arrays([*(batch.column(c).take(who) for c in key), pa.array(no, pa.int32()), pa.array(texts, pa.string())],
                                             names=[*key, "piece_no", "text"])
    rows = lines.select(*key, "text")
    return rows.mapInArrow(run, ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in rows.select(*key).schema) + ", piece_no int, text string")


def test_strings(held: DataFrame, width: int = 65, min_bytes: int = 25, max_strings: int | None = 1000, min_strings: int = 50, exclude: tuple[str, ...] = (), engine: str = "relational") -> DataFrame:
    """Short strings of held-out lines: long enough, the first max_strings of a language, of languages with min_strings at least.

    string_id is made of what tells a string from all others: language, number of its line and of its piece; for lines
    without a number (ordinal), of ids, text and language, where rows that are alike in all have one id.
    """
    held = held.filter(F.col("language").isNotNull())
    pieces = wrap(held, width, engine).withColumn("n_bytes", F.octet_length("text")).filter((F.col("n_bytes") >= min_bytes) & ~F.col("language").isin(*exclude) if exclude else F.col("n_bytes") >= min_bytes)
    line = ["ordinal"] if "ordinal" in held.columns else ["doc_id", "line_no"]
    if max_strings is not None:
        order = Window.partitionBy("language").orderBy(*line, "piece_no")
        pieces = pieces.withColumn("__n", F.row_number().over(order)).filter(F.col("__n") <= max_strings).drop("__n")
    enough = pieces.groupBy("language").agg(F.count("*").alias("__c")).filter(F.col("__c") >= min_strings).select("language")
    pieces = pieces.join(enough, "language", "left_semi")
    said = F.concat_ws(":", "language", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in (*line, "piece_no")], *([] if line == ["ordinal"] else [F.md5("text")]))
    return pieces.select(F.conv(F.substring(F.md5(said), 1, 15), 16, 10).cast("bigint").alias("string_id"), "doc_id", "line_no", "piece_no", "language", "text", "n_bytes")


test_strings.__test__ = False  # not a test, whatever its name says to pytest


def cap_bytes(train: DataFrame, most: int, by: tuple[str, ...] = ("model_id",), ranges: int | None = None) -> DataFrame:
    """The lines of each model up to `most` bytes in all, in the order (doc_id, line_no)."""
    return running(train, list(by), F.octet_length("text").cast("bigint"), "__upto", ranges, most).drop("__upto")


def train_texts(lines: DataFrame, max_bytes: int | None = 2_500_000, by: tuple[str, ...] = ("language",), charsets: tuple[str, ...] = ("UTF-8",)) -> DataFrame:
    """Training lines with model ids: the language, followed by a digit sequence where a language has several models."""
    lines = lines.filter(F.col("language").isNotNull())
    rows = lines.withColumn("charset", F.explode(F.array(*map(F.lit, charsets)))) if len(charsets) > 1 else lines.withColumn("charset", F.lit(charsets[0]))
    kinds = [c for c in by if c != "language"] + (["charset"] if len(charsets) > 1 else [])
    if kinds:
        models = rows.select("language", *kinds).distinct().withColumn("__m", F.dense_rank().over(Window.partitionBy("language").orderBy(*kinds)))
        rows = null_safe(rows, models, ["language", *kinds], small=True).withColumn("model_id", F.concat("language", F.col("__m").cast("string"))).drop("__m")
    else:
        rows = rows.withColumn("model_id", F.col("language"))
    rows = rows.select("model_id", "language", "doc_id", "line_no", "text", "charset", *(["__range"] if "__range" in rows.columns else []))
    return (rows if max_bytes is None else cap_bytes(rows, max_bytes)).drop("__range")


def strip_digits(model_id: Column) -> Column:
    return F.regexp_replace(model_id, "[0-9]+$", "")


def corpus_stats(lines: DataFrame) -> DataFrame:
    """Per language: documents, sources, lines and bytes; and over all, with quartiles of the bytes per language."""
    by = lines.groupBy("language").agg(F.count_distinct("doc_id").alias("n_docs"), F.count_distinct("source").alias("n_sources"), F.count("*").alias("n_lines"), F.sum(F.octet_length("text")).cast("bigint").alias("n_bytes"))
    q = by.agg(*[F.percentile("n_bytes", p).alias(f"q{round(100 * p)}") for p in (0.25, 0.5, 0.75)], F.count("*").alias("n_languages"))
    return by.crossJoin(F.broadcast(q))


def html_text(html: Column) -> Column:
    """Readable text of a page: scripts, styles, comments and tags out, common entities decoded, blanks collapsed."""
    out = F.regexp_replace(html, "(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    out = F.regexp_replace(out, "(?s)<!--.*?-->", " ")
    out = F.regexp_replace(out, "<[^>]*>", " ")
    for entity, char in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        out = F.replace(out, F.lit(entity), F.lit(char))
    return F.trim(F.regexp_replace(out, "[ \t\n\r]+", " "))


def html_language(html: Column) -> Column:
    """The lang attribute of the html element, null if there is none."""
    found = F.regexp_extract(html, "(?i)<html[^>]*\\slang=[\"']?([a-z]+)", 1)
    return F.when(found != "", F.lower(found))
