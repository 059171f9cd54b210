"""Measures over predictions, models and corpora. A missing prediction counts as wrong."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from gramlens.functions.mappings import Mapping


def judged(strings: DataFrame, predictions: DataFrame) -> DataFrame:
    """Strings with truth, language (predicted) and wrong."""
    rows = strings.select("string_id", F.col("language").alias("truth")).join(predictions.drop("truth"), "string_id", "left")
    return rows.withColumn("wrong", ~F.coalesce(F.col("language") == F.col("truth"), F.lit(False)))


def _errors() -> list[Column]:
    return [F.count("*").alias("n_strings"), F.count_if("wrong").alias("n_errors"), (100 * F.count_if("wrong") / F.count("*")).alias("error_pct")]


def error_rate(rows: DataFrame) -> DataFrame:
    """Wrong strings in percent of all, pooled over languages: one row."""
    return rows.agg(*_errors())


def by_language(rows: DataFrame) -> DataFrame:
    """Per true language: strings, errors, error share, precision, recall and F1 in percent."""
    truth = rows.groupBy(F.col("truth").alias("language")).agg(*_errors(), F.count_if(~F.col("wrong")).alias("right"))
    said = rows.filter("language is not null").groupBy("language").agg(F.count("*").alias("said"))
    p, r = 100 * F.col("right") / F.coalesce("said", F.lit(0)), 100 * F.col("right") / F.col("n_strings")
    p = F.when(F.coalesce("said", F.lit(0)) > 0, p).otherwise(0.0)
    return (truth.join(said, "language", "left").withColumn("precision", p).withColumn("recall", r)
            .withColumn("f1", F.when(F.col("right") > 0, 2 * F.col("precision") * F.col("recall") / (F.col("precision") + F.col("recall"))).otherwise(0.0)).drop("right", "said"))


def relative_change(base: Column, mapped: Column) -> Column:
    """Change of errors in percent of the base; negative is better, null for a base of 0."""
    return F.when(base != 0, 100 * (mapped - base) / base)


def confusion(rows: DataFrame) -> DataFrame:
    """(truth, language, n): who is taken for whom."""
    return rows.groupBy("truth", F.coalesce("language", F.lit("none")).alias("language")).agg(F.count("*").alias("n"))


def confusion_pivot(rows: DataFrame, languages: list[str]) -> DataFrame:
    return rows.groupBy("truth").pivot("language", languages).agg(F.count(F.lit(1))).na.fill(0)


def spacing(model: DataFrame, mapping: Mapping) -> DataFrame:
    """Gaps of consecutive mapped probabilities by rank: what a map does to the spacing of values."""
    w = Window.partitionBy("model_id").orderBy("rank")
    return model.withColumn("v", mapping.column(F.col("p"))).withColumn("gap", F.lag("v").over(w) - F.col("v")).select("model_id", "rank", "p", "v", "gap")


def model_overlap(model: DataFrame) -> DataFrame:
    """(a, b, shared): grams that two models share, a < b; joined on grams, so no pair of models without one is built."""
    left, right = model.select(F.col("model_id").alias("a"), "n", "gram"), model.select(F.col("model_id").alias("b"), "n", "gram")
    return left.join(right, ["n", "gram"]).filter("a < b").groupBy("a", "b").agg(F.count("*").alias("shared"))


def majority_baseline(train: DataFrame, strings: DataFrame) -> DataFrame:
    """Every string gets the language with most training lines."""
    top = train.groupBy("language").count().agg(F.min(F.struct((-F.col("count")).alias("c"), "language")).alias("b")).select(F.col("b.language").alias("language"))
    return strings.select("string_id").crossJoin(F.broadcast(top))
