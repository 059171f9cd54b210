"""Column expressions shared by the operators that run on DataFrame functions alone."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, functions as F

BLANKS = " \t\n\x0b\x0c\r"
BLANK_RUN = r"[\x20\x09-\x0D]+"


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """`body(value)` with value computed once per row, also where body uses it inside lambdas."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words(text: Column) -> Column:
    """The runs of characters other than ASCII white space, in order; text must not be null."""
    inner = F.trim(text, F.lit(BLANKS))
    return F.when(inner == "", F.array().cast("array<string>")).otherwise(F.split(inner, BLANK_RUN))


def text_key(*columns: str) -> list[Column]:
    """128 bits in two longs that stand for the given columns, null included."""
    same = [F.col(c) for c in columns]
    marks = [F.col(c).isNull() for c in columns]
    return [F.xxhash64(*same, *marks).alias("__k1"), F.xxhash64(F.lit(1), *same, *marks).alias("__k2")]


def quoted(name: str) -> str:
    """A column name as Spark's parser reads it, dots and backticks included."""
    return "`" + name.replace("`", "``") + "`"


def whole_row(df: DataFrame, name: str = "__r") -> Column:
    """All columns of a table as one struct, so that no helper column can clash with them."""
    return F.struct(*[F.col(quoted(c)) for c in df.columns]).alias(name)


def fields_of(names, row: str = "__r") -> list[Column]:
    """The columns of a struct made by `whole_row`."""
    return [F.col(row).getField(c).alias(c) for c in names]


def free_name(taken, name: str) -> str:
    """`name`, with underscores in front as long as a column is called so."""
    while name in taken:
        name = f"_{name}"
    return name


#: A group is hot if it has more than one in HOT_SHARE of all rows; there are at most HOT_SHARE hot groups.
HOT_SHARE = 2000


def hot_join(rows: DataFrame, groups: DataFrame, on: list[str], count: str, total: int, how: str = "left_semi") -> DataFrame:
    """rows joined with groups (one row per value of `on`, `count` saying how many rows have it) without hot tasks.

    Hot groups are broadcast, which their definition bounds to HOT_SHARE rows whatever the size of the data; so none
    of their rows is shuffled. All other groups join by shuffle, and none of them holds more than one in HOT_SHARE
    of the rows. `how` is "left_semi" or "inner"; `groups` should be a written table, as it is read twice.
    """
    hot = F.col(count) > total / HOT_SHARE
    few, many = F.broadcast(groups.filter(hot)), groups.filter(~hot)
    rest = rows.join(F.broadcast(groups.filter(hot).select(*on)), on, "left_anti")
    return rows.join(few, on, how).unionByName(rest.join(many, on, how))


def bounded_sample(rows: DataFrame, row_id: str, text: str, most: int, labels: DataFrame | None = None) -> DataFrame:
    """At most `most` of the different (id, text) rows: those with the smallest hashes; rows with a null id stay out.

    With `labels` (one row per id) only rows that have a label count, and they get its columns. Rows are counted first and
    only those below a share that holds a few more than `most` are sorted, so that no task sorts more than about `most`
    keys however many there are. Only ids and hashes are shuffled for the choice; the texts chosen are found by a broadcast
    of their keys. Rows that repeat, by id and text, count once.
    """
    rows = rows.filter(F.col(row_id).isNotNull()).withColumn("__t", F.xxhash64(F.coalesce(F.col(text).cast("string"), F.lit(""))))
    keys = rows.select(row_id, "__t")
    keys = (keys if labels is None else keys.join(labels.select(row_id), row_id, "left_semi")).distinct()
    n = keys.count()
    few = keys
    if n > most:
        h = F.shiftrightunsigned(F.xxhash64(row_id, "__t"), 1)
        few = keys.filter(h / F.lit(float(1 << 63)) < most * (1 + 8 / most ** 0.5) / n).orderBy(h, row_id, "__t").limit(most)
    out = rows.join(F.broadcast(few), [row_id, "__t"], "left_semi").dropDuplicates([row_id, "__t"]).drop("__t")
    return out if labels is None else out.join(labels, row_id)
