"""Gram counts, probabilities and the choice of the commonest grams."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from gramlens.functions.grams import byte_grams, char_grams, collapse_blanks


def count_grams(texts: DataFrame, lo: int, hi: int, unit: str = "byte", blanks: bool = False) -> DataFrame:
    """(model_id, n, gram, cnt) over training texts; unit is "byte" or "char" (grams then in UTF-8), blanks collapses them.

    Counting combines on the map side, so a language with most of the text shuffles its vocabulary, not its text.
    """
    rows = texts.select("model_id", *(["charset"] if unit == "byte" and "charset" in texts.columns else []), (collapse_blanks(F.col("text")) if blanks else F.col("text")).alias("text"))
    if unit == "char":
        grams = char_grams(rows, lo, hi).select("model_id", "n", F.encode("gram", "UTF-8").alias("gram"))
    elif "charset" in rows.columns:
        latin = byte_grams(rows.filter("charset = 'ISO-8859-1'").filter(~F.col("text").rlike("[^\\x00-\\xFF]")), lo, hi, "ISO-8859-1")
        grams = byte_grams(rows.filter("charset = 'UTF-8'"), lo, hi).union(latin).select("model_id", "n", "gram")
    else:
        grams = byte_grams(rows, lo, hi).select("model_id", "n", "gram")
    return grams.groupBy("model_id", "n", "gram").agg(F.count("*").alias("cnt"))


#: Parts that the grams of a model are dealt to before the first choice.
PARTS = 64


def top_grams(counts: DataFrame, size: int | None) -> DataFrame:
    """The `size` commonest grams of each model over all lengths, with their rank; ties by bytes.

    Chosen in two steps: the `size` commonest of each of PARTS parts of a model (by a hash of the gram), then of what is
    left, so that no task sorts the whole vocabulary of a language, whatever the session's settings.
    """
    order = [F.desc("cnt"), F.asc("gram")]
    if size is not None:
        part = Window.partitionBy("model_id", F.pmod(F.xxhash64("gram"), F.lit(PARTS))).orderBy(*order)
        counts = counts.withColumn("__r", F.row_number().over(part)).filter(F.col("__r") <= size).drop("__r")
    rows = counts.withColumn("rank", F.row_number().over(Window.partitionBy("model_id").orderBy(*order)))
    return rows if size is None else rows.filter(F.col("rank") <= size)


def rank_of_count(counts: DataFrame, by: str = "model_id") -> DataFrame:
    """The counts with rank, the place by falling count (ties by bytes): the implicit mapping that ranks are."""
    return counts.withColumn("rank", F.row_number().over(Window.partitionBy(by).orderBy(F.desc("cnt"), "gram")))


def probabilities(counts: DataFrame, denominator: str = "per_length") -> DataFrame:
    """The counts with p = cnt over the model's total of that gram length ("per_length") or of all lengths ("all")."""
    by = ["model_id", "n"] if denominator == "per_length" else ["model_id"]
    return counts.join(counts.groupBy(*by).agg(F.sum("cnt").alias("__total")), by).withColumn("p", F.col("cnt") / F.col("__total")).drop("__total")


def drop_contained(model: DataFrame, ratio: float, unit: str = "byte") -> DataFrame:
    """Without grams that a longer gram of the model contains with at least `ratio` of their count."""
    inner = model.select("model_id", F.col("cnt").alias("__c"), F.col("n").alias("__n"), "gram").filter(F.col("__n") > 1)
    parts = inner.select("model_id", "__c", F.explode(F.transform(F.sequence(F.lit(1), F.col("__n") - 1), lambda m: F.transform(F.sequence(F.lit(1), F.col("__n") - m + 1), lambda i: F.substring(F.col("gram"), i, m)))).alias("__s"))
    best = parts.select("model_id", "__c", F.explode("__s").alias("gram")).groupBy("model_id", "gram").agg(F.max("__c").alias("__most"))
    return model.join(best, ["model_id", "gram"], "left").filter(F.col("__most").isNull() | (F.col("__most") < F.lit(ratio) * F.col("cnt"))).drop("__most")


def best_of(scores: DataFrame, highest: bool = True, top: int = 1, granularity: str = "language") -> DataFrame:
    """The best model of every string with its margin to the best of another language (or model, by granularity).

    Scores are compared after rounding to 9 places; ties go to the smaller language, then the smaller model id.
    """
    s = F.round("score", 9)
    key: Column = -s if highest else s
    by_language = (scores.withColumn("language", F.col("model_id") if granularity == "model" else F.regexp_replace("model_id", "[0-9]+$", ""))
                   .groupBy("string_id", "language").agg(F.min(F.struct(key.alias("key"), F.col("model_id"), F.col("score"))).alias("b"))
                   .select("string_id", F.struct(F.col("b.key").alias("key"), "language", F.col("b.model_id").alias("model_id"), F.col("b.score").alias("score")).alias("b")))
    listed = by_language.groupBy("string_id").agg(F.array_sort(F.collect_list("b")).alias("all"))
    if top == 1:
        first = F.get("all", F.lit(0))
        return listed.select("string_id", first["language"].alias("language"), first["model_id"].alias("model_id"), first["score"].alias("score"), (F.get("all", F.lit(1))["key"] - first["key"]).alias("margin"))
    return listed.select("string_id", F.posexplode(F.slice("all", 1, top)).alias("place", "b")).select("string_id", "place", "b.language", "b.model_id", "b.score")
