"""Identification and grams as functions for SQL and for columns."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.types import DoubleType

from gramlens.functions.mappings import IDENTITY, Mapping


def identify_udf(ident, model: DataFrame, mapping: Mapping = IDENTITY):
    """A pandas UDF text -> language over a packed, broadcast model of checked size."""
    from gramlens.operators.vectorised import label, packed

    shared = model.sparkSession.sparkContext.broadcast(packed(ident, model, mapping))

    @F.pandas_udf("string")
    def language(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in parts:
            yield pd.Series(label(ident, shared.value, list(range(len(texts))), texts.tolist())["language"], dtype=object)
    return language


@F.pandas_udf(DoubleType())
def posterior_mean(values: pd.Series) -> float:
    """Mean of a trial's posteriors, as a grouped aggregate."""
    return float(values.mean()) if len(values) else 0.0


class Grams:
    """Table function grams(text, lo, hi): every character n-gram of a text with its position."""

    def eval(self, text: str, lo: int, hi: int):
        for n in range(lo, hi + 1):
            for i in range(len(text or "") - n + 1):
                yield n, i + 1, text[i:i + n]


def register(spark: SparkSession) -> None:
    """grams(text, lo, hi) and posterior_mean(value) for spark.sql in this session."""
    spark.udf.register("posterior_mean", posterior_mean)
    spark.udtf.register("grams", F.udtf(Grams, returnType="n int, pos int, gram string"))
