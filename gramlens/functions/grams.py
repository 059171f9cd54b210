"""N-grams of texts: characters, bytes, and bytes cut at barriers. One row per occurrence."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F


def collapse_blanks(text: Column) -> Column:
    """Runs of blanks (space, tab) become one space; blanks at the ends go."""
    return F.trim(F.regexp_replace(text, "[ \t]+", " "))


#: Characters of a chunk; within one, finding the i-th character is cheap.
CHUNK = 128


def _cut(df: DataFrame, names: list[str], value: str, lo: int, hi: int, most: int | None = None) -> DataFrame:
    """The rows times the pieces value[i, i + n), lo <= n <= hi: n, gram, __i (from 1).

    Lengths and places are generated as numbers and the piece is cut behind them, so that all of it is one span of
    generated code; arrays of pieces would be made by interpreted lambdas. The generates are outer ones: for an inner
    one the optimizer infers a filter on the array and pushes it to the scan, where the text would be read a second time.
    """
    last = F.length(value) - F.col("n") + 1
    last = last if most is None else F.least(last, F.lit(most))
    rows = df.withColumn("n", F.explode_outer(F.sequence(F.lit(lo), F.lit(hi)))).withColumn("__i", F.explode_outer(F.when(F.col(value).isNotNull() & (last >= 1), F.sequence(F.lit(1), last))))
    return rows.filter("__i is not null").select(*names, "n", F.substring(F.col(value), F.col("__i"), F.col("n")).alias("gram"), "__i")


def char_grams(df: DataFrame, lo: int, hi: int, text: str = "text") -> DataFrame:
    """The rows of df times the character n-grams of their text: n, gram (string), pos (from 1). Null texts give none."""
    # A character is found by walking from the start of its string, so long texts are cut into overlapping chunks.
    chunks = F.sequence(F.lit(0), F.floor(F.greatest(F.length(text) - 1, F.lit(0)) / CHUNK).cast("int"))
    rows = df.withColumn("__k", F.explode_outer(F.when(F.length(text) >= lo, chunks))).withColumn("__v", F.substring(F.col(text), F.col("__k") * CHUNK + 1, F.lit(CHUNK + hi - 1)))
    return _cut(rows, [*df.columns, "__k"], "__v", lo, hi, CHUNK).select(*df.columns, "n", "gram", (F.col("__i") + F.col("__k") * CHUNK).alias("pos"))


def byte_grams(df: DataFrame, lo: int, hi: int, charset: str = "UTF-8", text: str = "text") -> DataFrame:
    """As char_grams, of the text's bytes in a charset (gram: binary); characters may be cut."""
    return _cut(df.withColumn("__v", F.encode(text, charset)), df.columns, "__v", lo, hi).withColumnRenamed("__i", "pos")


def barrier_grams(df: DataFrame, n: int = 6, boundary: str = "truncate", text: str = "text") -> DataFrame:
    """Byte n-grams that end at control characters and at runs of two blanks or more.

    boundary="truncate": a gram that starts before a barrier is cut short there and kept; "drop": it is dropped.
    """
    if boundary not in ("truncate", "drop"):
        raise ValueError(f"unknown boundary {boundary!r}")
    rows = df.withColumn("__part", F.explode_outer(F.split(text, "[\\x00-\\x1F\\x7F]+| {2,}"))).withColumn("__v", F.encode("__part", "UTF-8"))
    last = F.length("__v") if boundary == "truncate" else F.length("__v") - n + 1
    rows = rows.withColumn("__i", F.explode_outer(F.when(last >= 1, F.sequence(F.lit(1), last)))).filter("__i is not null")
    return rows.select(*df.columns, F.substring(F.col("__v"), F.col("__i"), F.lit(n)).alias("gram"))


def with_encodings(df: DataFrame, charsets: tuple[str, ...] = ("UTF-8", "ISO-8859-1"), text: str = "text") -> DataFrame:
    """Every row once per charset, with the text's bytes as raw; a text that a single-byte charset can't hold is left out there."""
    rows = df.withColumn("charset", F.explode(F.array(*map(F.lit, charsets))))
    fits = (F.col("charset") == "UTF-8") | ~F.col(text).rlike("[^\\x00-\\xFF]")
    rows = rows.filter(fits)
    raw = F.lit(None).cast("binary")
    for c in charsets:
        raw = F.when(F.col("charset") == c, F.encode(F.when(F.col("charset") == c, F.col(text)), c)).otherwise(raw)
    return rows.withColumn("raw", raw)
