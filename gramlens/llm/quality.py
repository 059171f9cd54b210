"""Quality rules: a decision list learned by sequential covering over native text statistics.

Statistics of a text are DataFrame expressions. Rules are conjunctions of thresholds on them. Learning grows a rule
condition by condition (largest information gain on the growing rows), prunes its tail on the pruning rows, keeps it
if it is precise enough on both, takes the rows that it covers away and goes on. All counts are aggregations; the
driver sees only counts by statistic and bin. The list becomes one ordered conditional expression.

A null text has no words, no lines and statistics of 0; it fails the base rules like any text of under 10 words.
Rows without a label don't take part in learning; without labelled rows the list is empty and keeps what the base
keeps. Repeated rows give repeated results and are learnt from once; rows with a null id take no part in learning. Ties between conditions go to the first statistic and the smallest threshold. Other columns of the input stay
out of the way. Very long texts cost time in proportion to their length times its logarithm (a sort of window hashes).
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, functions as F

from gramlens.llm.common import Workspace
from gramlens.llm.native import BLANKS, bounded_sample, let, words

WINDOW = 5
#: Statistics that rules may use.
FEATURES = ("n_words", "mean_word_chars", "symbol_share", "upper_share", "digit_share", "mark_share", "dup_line_share", "repeat_share", "words_per_line", "distinct_share")
_NAMES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def _repeats(hashes: Column) -> Column:
    """Words covered by windows whose hash stands twice or more among a text's windows."""
    pairs = F.array_sort(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    again = lambda s: F.filter(s, lambda x, k: (F.coalesce(F.get(s, k - 1)["h"] == x["h"], F.lit(False)) & (k > 0)) | F.coalesce(F.get(s, k + 1)["h"] == x["h"], F.lit(False)))
    places = lambda s: F.array_sort(F.transform(again(s), lambda x: x["i"]))
    covered = lambda p: F.aggregate(F.transform(p, lambda v, k: F.least(F.lit(WINDOW), F.coalesce(F.get(p, k + 1) - v, F.lit(WINDOW)))), F.lit(0), lambda a, b: a + b)
    return let(pairs, lambda s: let(places(s), covered))


def with_statistics(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, the base counts, base_failed and the FEATURES of every document (and the columns of `keep`)."""
    lost = lambda pattern: F.length("__t") - F.length(F.regexp_replace("__t", pattern, ""))
    rows = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), *keep, F.coalesce(F.col(text).cast("string"), F.lit("")).alias("__t"))
    rows = rows.withColumn("__w", words(F.col("__t"))).withColumn("__l", F.filter(F.split("__t", "\n"), lambda x: F.trim(x, F.lit(BLANKS)) != ""))
    rows = rows.withColumn("__h", F.when(F.size("__w") >= WINDOW, F.transform(F.sequence(F.lit(1), F.size("__w") - WINDOW + 1), lambda i: F.xxhash64(F.slice("__w", i, WINDOW))))
                           .otherwise(F.array().cast("array<bigint>")))
    counted = rows.select(
        "doc_id", *keep, F.size("__w").cast("bigint").alias("n_words"), F.length(F.array_join("__w", "")).cast("bigint").alias("word_chars"),
        lost(r"[#*$%&|<>]+").cast("bigint").alias("n_symbols"), lost("[A-Z]+").alias("__upper"), lost("[0-9]+").alias("__digits"), lost("[!?]+").alias("__marks"),
        F.size("__l").alias("__lines"), (F.size("__l") - F.size(F.array_distinct("__l"))).cast("bigint").alias("n_dup_lines"), F.size(F.array_distinct("__w")).alias("__kinds"),
        F.when(F.size(F.array_distinct("__h")) == F.size("__h"), 0).otherwise(_repeats(F.col("__h"))).cast("bigint").alias("n_repeat_words"))
    share = lambda a, b: F.when(F.col(b) > 0, F.col(a) / F.col(b)).otherwise(0.0)
    return counted.select(
        "doc_id", *keep, *_NAMES, ((F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))).alias("base_failed"),
        share("word_chars", "n_words").alias("mean_word_chars"), share("n_symbols", "word_chars").alias("symbol_share"), share("__upper", "word_chars").alias("upper_share"),
        share("__digits", "word_chars").alias("digit_share"), share("__marks", "word_chars").alias("mark_share"), share("n_dup_lines", "__lines").alias("dup_line_share"),
        share("n_repeat_words", "n_words").alias("repeat_share"), share("n_words", "__lines").alias("words_per_line"), share("__kinds", "n_words").alias("distinct_share"))


@dataclass(frozen=True)
class Condition:
    feature: str
    above: bool
    threshold: float

    def column(self) -> Column:
        return F.col(self.feature) > self.threshold if self.above else F.col(self.feature) <= self.threshold

    def __str__(self) -> str:
        return f"{self.feature} {'>' if self.above else '<='} {self.threshold:g}"


@dataclass(frozen=True)
class DecisionList:
    """Rules in order; a row that a rule covers is rejected, a row that none covers is kept."""

    rules: tuple[tuple[Condition, ...], ...] = ()

    def verdict(self) -> Column:
        """True for rows to keep, as one ordered conditional expression."""
        out = F.lit(True)
        for rule in reversed(self.rules):
            out = F.when(_all(rule), False).otherwise(out)
        return out

    def __str__(self) -> str:
        return "; ".join(f"reject if {' and '.join(map(str, r))}" for r in self.rules) or "keep all"


def _all(rule) -> Column:
    out = F.lit(True)
    for c in rule:
        out = out & c.column()
    return out


def _gain(p: float, n: float, p0: float, n0: float) -> float:
    """Information gained by a condition that narrows (p0, n0) to (p, n)."""
    return p * (math.log2(p / (p + n)) - math.log2(p0 / (p0 + n0))) if p else 0.0


def learn(labelled: DataFrame, most: int = 12_000, bins: int = 24, max_rules: int = 8, max_conditions: int = 3, min_precision: float = 0.85, min_covered: int = 4) -> DecisionList:
    """Learn from (doc_id, text, bad) on at most `most` rows: those with the smallest hashes of their ids.

    The bound caps the work of learning and is the only place where rows are left out.
    """
    space = Workspace(labelled.sparkSession, "quality")
    rows = with_statistics(bounded_sample(labelled, "doc_id", "text", most), keep=("bad",))
    rows = space.keep(rows.select(*FEATURES, "bad", (F.pmod(F.xxhash64("doc_id", F.lit("fold")), F.lit(3)) == 0).alias("held")), "statistics")
    try:
        return _cover(rows, bins, max_rules, max_conditions, min_precision, min_covered)
    finally:
        space.drop("statistics")


def _cover(rows: DataFrame, bins: int, max_rules: int, max_conditions: int, min_precision: float, min_covered: int) -> DecisionList:
    points = [i / bins for i in range(bins)]
    cuts = rows.agg(*[F.percentile_approx(f, points, 10_000).alias(f) for f in FEATURES], *[F.percentile_approx(F.when(F.col("bad"), F.col(f)), points, 10_000).alias(f"b_{f}") for f in FEATURES]).first()
    edges = {f: sorted({*map(float, cuts[f] or ()), *map(float, cuts[f"b_{f}"] or ())}) for f in FEATURES}
    if not any(edges.values()):
        return DecisionList()
    place = lambda f: F.size(F.filter(F.array(*map(F.lit, edges[f])), lambda e: F.col(f) > e))
    binned = rows.select("*", F.array(*[F.struct(F.lit(f).alias("f"), place(f).alias("b")) for f in FEATURES]).alias("bins"))
    rules: list[tuple[Condition, ...]] = []
    left = F.lit(True)
    while len(rules) < max_rules:
        rule: list[Condition] = []
        while len(rule) < max_conditions:
            table = (binned.filter(left & ~F.col("held") & _all(rule)).select("bad", F.inline("bins")).groupBy("f", "b")
                     .agg(F.count_if("bad").alias("p"), F.count_if(~F.col("bad")).alias("n")).collect())
            p0, n0 = (sum(r[k] for r in table if r.f == FEATURES[0]) for k in ("p", "n"))
            if not p0 or not n0:
                break
            best = (1e-9, None)
            for f in FEATURES:
                at = {r.b: (r.p, r.n) for r in table if r.f == f}
                p = n = 0
                for k, edge in enumerate(edges[f]):  # bin k holds values above k edges
                    p, n = p + at.get(k, (0, 0))[0], n + at.get(k, (0, 0))[1]
                    for above, (a, b) in ((False, (p, n)), (True, (p0 - p, n0 - n))):
                        if a >= min_covered and (g := _gain(a, b, p0, n0)) > best[0]:
                            best = (g, Condition(f, above, edge))
            if best[1] is None:
                break
            rule.append(best[1])
        if not rule:
            break
        sums = [F.count_if(_all(rule[:k]) & F.col("bad") & F.col("held")) for k in range(1, len(rule) + 1)]
        sums += [F.count_if(_all(rule[:k]) & ~F.col("bad") & F.col("held")) for k in range(1, len(rule) + 1)]
        sums += [F.count_if(_all(rule[:k]) & F.col("bad")) for k in range(1, len(rule) + 1)]
        sums += [F.count_if(_all(rule[:k])) for k in range(1, len(rule) + 1)]
        seen = rows.filter(left).agg(*[s.alias(f"c{i}") for i, s in enumerate(sums)]).first()
        k = len(rule)
        worth = lambda i: (seen[i] - seen[k + i]) / max(1, seen[i] + seen[k + i])
        size = max(range(k), key=lambda i: (worth(i), -i))
        if seen[2 * k + size] < min_covered or seen[2 * k + size] < min_precision * seen[3 * k + size]:
            break
        rules.append(tuple(rule[:size + 1]))
        left = left & ~_all(rules[-1])
    return DecisionList(tuple(rules))


def labelled_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, text, bad) of the documents with a quality label; of several labels the smallest counts."""
    marks = labels.filter(F.col("quality").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg((F.min("quality") == 0).alias("bad"))
    return docs.select("doc_id", "text").join(marks, "doc_id")


def judge(docs: DataFrame, rules: DecisionList) -> DataFrame:
    """Statistics of every document with base_failed and the list's verdict as kept. No shuffle, no Python."""
    return with_statistics(docs).withColumn("kept", ~F.col("base_failed") & rules.verdict())
