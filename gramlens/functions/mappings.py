"""Monotone maps of [0, 1] onto itself, as Spark columns, NumPy arrays and SQL text that agree.

gamma        x ** g                                  g > 0; below 1 it lifts low values, above 1 it lowers them
loglike      ln(1 + c x) / ln(1 + c)                 c = 10 ** t ("decade") or c = t ("direct"); never lowers a value
inverse      ((1 + c) ** y - 1) / c                  the inverse of loglike; never lifts a value
log_count    ln(1 + n)                               of a count, not normalised
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

#: Kinds added by register_mapping: name -> (column form, NumPy form).
_ADDED: dict[str, tuple[Callable, Callable]] = {}


@dataclass(frozen=True)
class Mapping:
    """One map. Nulls stay null in the column form; the identity has no parameter."""

    kind: str = "identity"
    param: float | None = None
    scale: str = "decade"

    def __post_init__(self):
        if self.kind not in ("identity", "gamma", "loglike", "inverse_loglike", "log_count", *_ADDED):
            raise ValueError(f"unknown mapping {self.kind!r}")
        if self.kind == "gamma" and not (self.param is not None and self.param > 0 and math.isfinite(self.param)):
            raise ValueError("gamma needs a finite parameter above 0")
        if self.kind in ("loglike", "inverse_loglike"):
            if self.scale not in ("decade", "direct"):
                raise ValueError(f"unknown scale {self.scale!r}")
            if self.param is None or not math.isfinite(self.param) or self.scale == "direct" and self.param <= 0:
                raise ValueError(f"{self.kind} needs a finite parameter, above 0 in the direct form")

    @staticmethod
    def identity() -> Mapping:
        return Mapping()

    @property
    def c(self) -> float:
        return 10.0 ** self.param if self.scale == "decade" else float(self.param)

    def column(self, x: Column) -> Column:
        if self.kind == "identity":
            return x
        if self.kind == "gamma":
            return F.pow(x, F.lit(float(self.param)))
        if self.kind == "loglike":
            return F.log1p(F.lit(self.c) * x) / F.lit(math.log1p(self.c))
        if self.kind == "inverse_loglike":
            return F.expm1(x * F.lit(math.log1p(self.c))) / F.lit(self.c)
        if self.kind == "log_count":
            return F.log1p(x)
        return _ADDED[self.kind][0](x, self.param)

    def numpy(self, x: np.ndarray) -> np.ndarray:
        x = np.asarray(x, float)
        if self.kind == "identity":
            return x
        if self.kind == "gamma":
            return x ** self.param
        if self.kind == "loglike":
            return np.log1p(self.c * x) / math.log1p(self.c)
        if self.kind == "inverse_loglike":
            return np.expm1(x * math.log1p(self.c)) / self.c
        if self.kind == "log_count":
            return np.log1p(x)
        return _ADDED[self.kind][1](x, self.param)

    def sql(self, x: str) -> str:
        """The map as a SQL expression for any engine with pow, ln and exp."""
        if self.kind == "identity":
            return f"({x})"
        if self.kind == "gamma":
            return f"pow({x}, {float(self.param)!r})"
        if self.kind == "loglike":
            return f"(ln(1 + {self.c!r} * ({x})) / {math.log1p(self.c)!r})"
        if self.kind == "inverse_loglike":
            return f"((exp(({x}) * {math.log1p(self.c)!r}) - 1) / {self.c!r})"
        if self.kind == "log_count":
            return f"ln(1 + ({x}))"
        raise ValueError(f"{self.kind} has no SQL form")


IDENTITY = Mapping()


def gamma(x: Column, g: float) -> Column:
    return Mapping("gamma", g).column(x)


def loglike(x: Column, t: float, scale: str = "decade") -> Column:
    return Mapping("loglike", t, scale).column(x)


def inverse_loglike(y: Column, t: float, scale: str = "decade") -> Column:
    return Mapping("inverse_loglike", t, scale).column(y)


def log_count(n: Column) -> Column:
    return F.log1p(n)


def register_mapping(name: str, column: Callable[[Column, float], Column], array: Callable[[np.ndarray, float], np.ndarray]) -> None:
    """Add a kind of one's own: its column form and its NumPy form, each of (values, parameter)."""
    _ADDED[name] = column, array


def penalty_table(spark: SparkSession, most: int, mapping: Mapping) -> DataFrame:
    """(distance, penalty): every whole distance 0..most as a share of most, mapped, scaled back and rounded half up."""
    d = spark.range(most + 1).select(F.col("id").cast("int").alias("distance"))
    share = F.col("distance") / F.lit(float(most)) if most else F.lit(0.0)
    return d.select("distance", F.floor(mapping.column(share) * F.lit(float(most)) + F.lit(0.5)).cast("int").alias("penalty"))


def penalty_array(most: int, mapping: Mapping) -> np.ndarray:
    """The same table for the Arrow engine."""
    return np.floor(mapping.numpy(np.arange(most + 1) / max(most, 1)) * most + 0.5).astype(np.int64)


def log_tf_idf(model: DataFrame) -> DataFrame:
    """The model with v = (1 + ln count) * ln(models / models that hold the gram)."""
    df = model.groupBy("n", "gram").agg(F.count_distinct("model_id").alias("df"))
    total = model.agg(F.count_distinct("model_id").alias("models"))
    return model.join(df, ["n", "gram"]).join(F.broadcast(total), how="cross").withColumn("v", (1 + F.ln("cnt")) * F.ln(F.col("models") / F.col("df"))).drop("df", "models")
