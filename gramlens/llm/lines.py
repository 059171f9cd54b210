"""Cross-site boilerplate: lines that spread over many sites.

Every non-blank line, trimmed of ASCII white space, is hashed to 128 bits. A HyperLogLog sketch of the sites of each
hash merges by aggregation, so a line that a third of all documents carry shuffles one sketch per map task. Lines
whose estimate is near the threshold get exact distinct counts; the others are decided by the sketch alone. A line
on `min_sites` sites or more is boilerplate: it is removed everywhere but where it stands first in the document with
the smallest id, so nothing is lost from the collection.

Documents stay, also where all their lines go; blank lines stay. A null site counts as one site of its own; a null
text has no lines and stays null. Documents with a null id never hold the place where a line stays, unless all do.
Repeated rows are treated alike. All other columns stay as they are, whatever their names; only an __n_lines or
__n_removed of the input gives way to the result's.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from gramlens.llm.common import Workspace
from gramlens.llm.native import BLANKS, fields_of, hot_join, let, text_key, whole_row

#: Distinct sites from which on a line is boilerplate.
MIN_SITES = 5
#: Estimates within this share of the threshold (and one site) are near; a sketch of 2**12 slots errs by 1.6 %.
NEAR = 0.25
_LG_K = 12


def _lines(docs: DataFrame, text: str, site: str, doc_id: str) -> DataFrame:
    """One row per non-blank line: document key, id, site, position and line hash."""
    rows = docs.select(*text_key(doc_id, text), F.col(doc_id).alias("__d"), F.coalesce(F.col(site).cast("string"), F.lit("")).alias("__s"), F.posexplode(F.split(text, "\n")).alias("__p", "__x"))
    rows = rows.withColumn("__x", F.trim("__x", F.lit(BLANKS))).filter("__x != ''")
    return rows.select("__k1", "__k2", "__d", "__s", "__p", F.xxhash64("__x").alias("__h1"), F.xxhash64(F.lit(1), "__x").alias("__h2"))


def boilerplate(lines: DataFrame, space: Workspace, min_sites: int) -> tuple[DataFrame, int]:
    """Hashes of the lines on min_sites sites or more, with their number of places (n) and the id of the document that keeps
    each; and the number of places of all lines that were looked at closely, which tells hot lines."""
    found = (lines.groupBy("__h1", "__h2").agg(F.count("*").alias("n"), F.min("__d").alias("__first"), F.hll_sketch_agg("__s", _LG_K).alias("sketch"))
             .filter(F.col("n") >= min_sites).withColumn("sites", F.hll_sketch_estimate("sketch")).drop("sketch")
             .filter(F.col("sites") >= min_sites * (1 - NEAR) - 1))
    found = space.keep(found, "spread")
    total = found.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    near = F.col("sites") <= min_sites * (1 + NEAR) + 1
    exact = (hot_join(lines.select("__h1", "__h2", "__s"), found.filter(near).select("__h1", "__h2", "n"), ["__h1", "__h2"], "n", total).distinct()
             .groupBy("__h1", "__h2").agg(F.count("*").alias("m")).filter(F.col("m") >= min_sites).select("__h1", "__h2"))
    sure = found.filter(~near).select("__h1", "__h2", "__first", "n")
    return space.keep(sure.union(found.filter(near).join(exact, ["__h1", "__h2"]).select("__h1", "__h2", "__first", "n")), "boilerplate"), total


def remove_boilerplate(docs: DataFrame, min_sites: int = MIN_SITES, text: str = "text", site: str = "source", doc_id: str = "doc_id") -> DataFrame:
    """The documents with boilerplate lines taken out of their texts, and __n_lines and __n_removed (non-blank lines)."""
    space = Workspace(docs.sparkSession, "lines")
    lines = _lines(docs, text, site, doc_id)
    known, total = boilerplate(lines, space, min_sites)
    kept_here = F.coalesce(F.col("__d") == F.col("__first"), F.col("__first").isNull())
    gone = (hot_join(lines, known, ["__h1", "__h2"], "n", total, "inner").groupBy("__k1", "__k2", "__h1", "__h2")
            .agg(F.array_sort(F.collect_set("__p")).alias("p"), F.first(kept_here).alias("keep"))
            .groupBy("__k1", "__k2").agg(F.flatten(F.collect_list(F.when(F.col("keep"), F.slice("p", F.lit(2), F.size("p"))).otherwise(F.col("p")))).alias("__gone")))
    gone = space.keep(gone.filter(F.size("__gone") > 0), "gone")
    space.drop("spread", "boilerplate")
    names = [c for c in docs.columns if c not in ("__n_lines", "__n_removed")]
    joined = docs.select(*text_key(doc_id, text), whole_row(docs)).join(gone.hint("shuffle_hash"), ["__k1", "__k2"], "left")
    raw = F.col("__r").getField(text)
    all_lines = F.split(raw, "\n")
    stay = F.array_except(F.sequence(F.lit(0), F.size(all_lines) - 1), F.col("__gone"))
    rest = let(all_lines, lambda x: F.array_join(F.transform(stay, lambda i: F.get(x, i)), "\n"))
    cleaned = F.when(F.col("__gone").isNull(), raw).otherwise(rest)
    n_lines = F.coalesce(F.size(F.filter(all_lines, lambda x: F.trim(x, F.lit(BLANKS)) != "")), F.lit(0))
    return joined.select(*[cleaned.alias(c) if c == text else column for c, column in zip(names, fields_of(names))],
                         F.when(raw.isNull(), 0).otherwise(n_lines).cast("bigint").alias("__n_lines"),
                         F.coalesce(F.size("__gone"), F.lit(0)).cast("bigint").alias("__n_removed"))
