"""Readers and writers: documents in several formats, models and predictions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from gramlens.functions.mappings import IDENTITY, Mapping


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_lines(spark: SparkSession, path: str, language: str, source: str) -> DataFrame:
    """Plain text files as documents, one per file."""
    return spark.read.text(path, wholetext=True).select(F.xxhash64(F.input_file_name()).alias("doc_id"), F.col("value").alias("text"), F.lit(language).alias("lang"), F.lit(source).alias("source"))


def read_documents(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """Documents from Parquet, JSON lines or CSV, with an explicit schema."""
    schema = "doc_id bigint, text string, lang string, source string, n_chars bigint"
    reader = spark.read.schema(schema)
    if kind == "csv":
        return reader.option("header", True).option("multiLine", True).option("escape", '"').csv(path)
    return reader.format(kind).load(path)


def read_raw(spark: SparkSession, path: str, charset: str) -> DataFrame:
    """Binary files decoded from a charset."""
    return spark.read.format("binaryFile").load(path).select("path", F.decode("content", charset).alias("text"))


def save_model(model: DataFrame, path: str) -> None:
    """Parquet by n-gram length, counts and probabilities unmapped."""
    model.write.mode("overwrite").partitionBy("n").option("compression", "zstd").parquet(path)


def load_model(spark: SparkSession, path: str, mapping: Mapping = IDENTITY) -> DataFrame:
    """A model with v, its mapped probability: the map costs nothing at scoring time, where the linear identifiers use v."""
    return spark.read.parquet(path).withColumn("v", mapping.column(F.col("p")))


def save_predictions(predictions: DataFrame, path: str, kind: str = "parquet") -> None:
    predictions.write.mode("overwrite").format(kind).save(path)


def save_bucketed(model: DataFrame, name: str, buckets: int = 64) -> None:
    """A model as a table bucketed and sorted by gram, so that joins on grams need no shuffle of the model."""
    model.write.mode("overwrite").bucketBy(buckets, "gram").sortBy("gram").format("parquet").saveAsTable(name)
