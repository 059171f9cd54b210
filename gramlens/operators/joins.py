"""Joins that Spark has no operator for, as compositions of those it has."""

from __future__ import annotations

from functools import reduce
from operator import and_

from pyspark.sql import DataFrame, Window, functions as F


def as_of(left: DataFrame, right: DataFrame, ts: str, by: list[str], value: str, bucket: str = "day") -> DataFrame:
    """Each left row with the last `value` of right at or before its time, null where there is none.

    One union of both sides, in time buckets, so that a key with most of the rows is many tasks: a window within key and
    bucket finds the last value of the bucket; what earlier buckets leave over comes from a second window over one row
    for each key and bucket. No pairs are built.
    """
    a = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias("__v"), F.lit(1).alias("__side"))
    b = right.select(*[F.col(c) if c in (*by, ts) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], F.col(value).alias("__v"), F.lit(0).alias("__side"))
    rows = a.unionByName(b.filter(F.col(value).isNotNull())).withColumn("__b", F.date_trunc(bucket, F.col(ts)) if left.schema[ts].dataType.typeName().startswith("timestamp") else F.floor(F.col(ts) / 86_400))
    w = Window.partitionBy(*by, "__b").orderBy(ts, "__side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ends = rows.groupBy(*by, "__b").agg(F.max_by("__v", F.when(F.col("__side") == 0, F.col(ts))).alias("__end"))
    before = Window.partitionBy(*by).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    ends = ends.withColumn("__before", F.last("__end", ignorenulls=True).over(before)).select(*[F.col(c).alias(f"__on_{c}") for c in (*by, "__b")], "__before")
    same = reduce(and_, [F.col(c).eqNullSafe(F.col(f"__on_{c}")) for c in (*by, "__b")])
    found = rows.withColumn("__own", F.last("__v", ignorenulls=True).over(w)).join(ends, same)
    return found.filter("__side = 1").select(*left.columns, F.coalesce("__own", "__before").alias(value))


def interval_join(left: DataFrame, right: DataFrame, ts: str, other: str, by: str, seconds: int) -> DataFrame:
    """Pairs of rows with the same `by` whose times differ by `seconds` at most: an equality join on time buckets.

    Each right row goes to its bucket and both neighbours, so a pair meets in exactly one bucket.
    """
    bucket = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (seconds * 1_000_000))
    a = left.withColumn("__b", bucket(ts))
    b = right.withColumn("__b", F.explode(F.transform(F.array(F.lit(-1), F.lit(0), F.lit(1)), lambda d: bucket(other) + d)))
    near = F.abs(F.unix_micros(F.col(ts).cast("timestamp")) - F.unix_micros(F.col(other).cast("timestamp"))) <= seconds * 1_000_000
    return a.join(b, [by, "__b"]).filter(near).drop("__b")


def range_join(values: DataFrame, value: str, bands: DataFrame, lo: str, hi: str, width: float) -> DataFrame:
    """Rows with the bands lo <= value < hi: bands are spread over bins of `width`, and bins are joined by equality."""
    spread = bands.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return values.withColumn("__bin", F.floor(F.col(value) / width)).join(spread, "__bin").filter((F.col(value) >= F.col(lo)) & (F.col(value) < F.col(hi))).drop("__bin")
