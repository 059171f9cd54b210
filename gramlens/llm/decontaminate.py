"""Benchmark decontamination by template canonicalisation.

A text is cut into tokens (numbers and words). Numbers, units of measure and names become typed placeholders, all else
is lower-cased: that is the text's template. Windows of template tokens of benchmark items are hash-joined with those
of the documents, so a question asked with other numbers or names still meets its original.

Texts are read in two ways. The first takes capitalised words within a sentence for names, each a token of its own. The
second takes every capitalised word for a name, also one that opens a text, sentence or line, and a run of them is one
placeholder, so that a name of another word count shifts nothing; its windows need LITERALS plain words, as all that
opens a sentence is a placeholder there.

Matches of a reading on one diagonal (document position less item position) belong together; their slots must be
consistent: where the item repeats a value, the document repeats one value too. The diagonals of an item in a document
are put together, those that cover most first, as long as their slots stay consistent. A document is contaminated by an
item if they cover together at least MIN_COVERAGE of the item's tokens (a run of names counts by its words). The column
`covered` tells what the strictest evidence that suffices covers: one diagonal of the first reading, or else all.

The benchmark's windows are broadcast only if their counted number is at most `broadcast_windows`; beyond it the
windows are joined by a shuffle of hashes. Windows that several items share are one row of the join, and matches are
counted by document, item and diagonal, so no pairs of documents ever arise.

Null and empty texts and items have no windows and match nothing. Items shorter than a window are matched as a whole.
Repeated document rows give one row; rows with equal ids and different texts are different documents. Repeated item
rows count once. Other columns of the input are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from gramlens.llm.native import fields_of, text_key, whole_row

#: Template tokens of a window, and the share of an item's tokens that must be covered.
WINDOW, MIN_COVERAGE = 8, 0.5
#: Plain words that a window of the second reading must hold.
LITERALS = 3
#: Benchmark windows up to which they are broadcast (about 50 bytes each).
BROADCAST_WINDOWS = 500_000
#: Units of measure.
UNITS = ("mm", "cm", "m", "km", "inch", "inches", "foot", "feet", "yard", "yards", "mile", "miles", "meter", "meters", "mg", "g", "kg", "gram", "grams", "lb", "lbs", "pound", "pounds", "oz",
         "ml", "l", "liter", "liters", "second", "seconds", "minute", "minutes", "hour", "hours", "day", "days", "week", "weeks", "month", "months", "year", "years",
         "dollar", "dollars", "cent", "cents", "euro", "euros", "percent", "degree", "degrees", "mph", "kmh", "watt", "watts", "volt", "volts")
_MARK = "\x01"
NAME_START = r"([\p{Ll}\p{N},;:] )(\p{Lu})"
#: Repeated groups are possessive: nothing follows them that could need what they took, and a greedy group costs a frame of
#: the stack for each turn, so that some thousand capitalised words in a row would end the executor.
TOKEN = "[0-9]+(?:[.,][0-9]+)*+|\x01?\\p{L}+"
#: The second reading: every capital that starts a word, and runs of marked words.
CAPITAL = r"(?<!\p{L})(\p{Lu})"
RUN_TOKEN = "[0-9]+(?:[.,][0-9]+)*+|\x01\\p{L}+(?:[ '’-]\x01\\p{L}+)*+|\\p{L}+"


def tokens(text: Column, runs: bool = False) -> Column:
    """Numbers and words in order, lower-cased; a word that stands for a name bears a mark. With runs: the second reading."""
    plain = F.replace(text, F.lit(_MARK), F.lit(" "))
    marked = F.regexp_replace(plain, CAPITAL, f"{_MARK}$1") if runs else F.regexp_replace(plain, NAME_START, f"$1{_MARK}$2")
    return F.regexp_extract_all(F.lower(marked), F.lit(RUN_TOKEN if runs else TOKEN), 0)


def _typed(t: Column) -> Column:
    """A token or its placeholder."""
    return (F.when(t.startswith(_MARK), "<name>").when((t >= "0") & (t < ":"), "<num>")
            .when(t.isin(*UNITS), "<unit>").otherwise(t))


def template(raw: Column) -> Column:
    """Every token or its placeholder."""
    return F.transform(raw, _typed)


def _hashes(raw: Column) -> Column:
    """A hash of every token of the template."""
    return F.transform(raw, lambda t: F.xxhash64(_typed(t)))


def _with_windows(rows: DataFrame, size: int, at: str) -> DataFrame:
    """The rows times the windows of their token hashes (column hs, which goes): its place `at` and its hash h.

    Places are generated as numbers and hashed behind, all in one span of generated code; slices would be made by
    interpreted lambdas. The generate is an outer one: for an inner one the optimizer infers a filter on the array's
    size and pushes it to the scan, where it would make the template anew.
    """
    places = F.when(F.size("hs") >= size, F.sequence(F.lit(0), F.size("hs") - size))
    rows = rows.withColumn(at, F.explode_outer(places)).filter(F.col(at).isNotNull())
    return rows.withColumn("h", F.xxhash64(F.lit(size), *[F.get("hs", F.col(at) + k) for k in range(size)])).drop("hs")


def _words(token: Column) -> Column:
    """How many words a token has."""
    return F.greatest(F.lit(1), F.size(F.split(token, _MARK)) - 1)


def _slots(said: Column, read: Column) -> Column:
    """(item value, document value) of the placeholders of a window; names of equally many words give a pair for each word."""
    def pairs(x: Column) -> Column:
        mine, its = F.regexp_extract_all(x["said"], F.lit("\\p{L}+"), 0), F.regexp_extract_all(x["read"], F.lit("\\p{L}+"), 0)
        one = lambda a, b: F.struct(a.alias("said"), b.alias("read"))
        whole = lambda a, b: F.array(one(F.concat(F.lit(_MARK), F.array_join(a, " ")), F.concat(F.lit(_MARK), F.array_join(b, " "))))
        rest = lambda w: F.slice(w, 2, F.size(w) - 1)
        opens = (F.get(mine, F.lit(0)) == F.get(its, F.lit(0))) & (F.least(F.size(mine), F.size(its)) > 1)
        named = (F.when(F.size(mine) == F.size(its), F.zip_with(mine, its, lambda a, b: one(F.concat(F.lit(_MARK), a), F.concat(F.lit(_MARK), b))))
                 .when(opens, whole(rest(mine), rest(its))).otherwise(whole(mine, its)))
        return F.when(x["said"].startswith(_MARK), named).otherwise(F.array(one(x["said"], x["read"])))
    slot = lambda x: x["said"].startswith(_MARK) | (x["said"] < ":") | x["said"].isin(*UNITS)
    return F.array_distinct(F.flatten(F.transform(F.filter(F.arrays_zip(said.alias("said"), read.alias("read")), slot), pairs)))


def _consistent(slots: Column) -> Column:
    return F.size(slots) == F.size(F.array_distinct(F.transform(slots, lambda x: x["said"])))


def _covered(spans: Column) -> Column:
    """How many words the sorted spans (a up to b) cover."""
    step = lambda s, x: F.struct(F.greatest(s["end"], x["b"]).alias("end"), (s["sum"] + F.greatest(F.lit(0), x["b"] - F.greatest(x["a"], s["end"]))).alias("sum"))
    return F.aggregate(spans, F.struct(F.lit(0).alias("end"), F.lit(0).alias("sum")), step, lambda s: s["sum"])


def _met(docs: DataFrame, items: DataFrame, runs: bool, window: int, broadcast_windows: int, text: str, doc_id: str) -> DataFrame:
    """Windows of the documents that are windows of items, in one of the two readings."""
    items = items.withColumn("raw", tokens(F.col("said_by"), runs)).withColumn("t", template(F.col("raw"))).withColumn("size", F.least(F.lit(window), F.size("t")))
    items = items.withColumn("words", F.transform("raw", _words))
    sizes = sorted(r[0] for r in items.select("size").distinct().collect())  # at most `window` values
    rows = docs.select(*text_key(doc_id, text), F.col(doc_id).alias("d"), tokens(F.col(text), runs).alias("raw"))
    found = None
    upto = lambda k: F.aggregate(F.slice("words", 1, k), F.lit(0), lambda a, b: a + b)
    for size in sizes or [window]:
        parts = _with_windows(items.filter(F.col("size") == size).select("item", "n", "raw", "words", "t", _hashes(F.col("raw")).alias("hs")), size, "q")
        if runs:
            parts = parts.filter(F.size(F.filter(F.slice("t", F.col("q") + 1, size), lambda t: ~t.startswith("<"))) >= LITERALS)
        use = F.struct("item", "n", "q", upto(F.col("q")).alias("a"), upto(F.col("q") + size).alias("b"), F.slice("raw", F.col("q") + 1, size).alias("said"))
        parts = parts.groupBy("h").agg(F.collect_list(use).alias("uses"))
        few = parts.count() <= broadcast_windows
        # The generate and the join share one stage of generated code, which hands rows on only where a window meets the benchmark.
        seen = _with_windows(rows.select("__k1", "__k2", "d", *(["raw"] if few else []), _hashes(F.col("raw")).alias("hs")), size, "p")
        met = seen.join(F.broadcast(parts) if few else parts, "h")
        if not few:
            met = met.join(rows.select("__k1", "__k2", "raw").dropDuplicates(["__k1", "__k2"]), ["__k1", "__k2"])
        met = met.select("__k1", "__k2", "d", "p", F.slice("raw", F.col("p") + 1, size).alias("read"), F.inline("uses"))
        met = met.select("*", (F.col("p") - F.col("q")).alias("diagonal"), F.lit(runs).alias("runs"))
        found = met if found is None else found.union(met)
    return found


def find_contaminated(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, min_coverage: float = MIN_COVERAGE, broadcast_windows: int = BROADCAST_WINDOWS,
                      text: str = "text", doc_id: str = "doc_id", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """One row per contaminated document and item: __k1, __k2 (key of the document), doc_id, item_id, n_tokens, covered."""
    items = benchmark.select(F.col(item_id).alias("item"), F.col(item_text).alias("said_by")).withColumn("raw", tokens(F.col("said_by"))).filter(F.size("raw") > 0)
    items = items.select("item", "said_by", F.size("raw").alias("n"), F.xxhash64("raw", tokens(F.col("said_by"), True)).alias("same")).dropDuplicates(["item", "same"])
    met = [_met(docs, items, runs, window, broadcast_windows, text, doc_id) for runs in (False, True)]
    group = ["__k1", "__k2", "d", "item", "n"]
    # A window that repeated rows show more than once counts once; each (item value, document value) is one entry of a set.
    lines = met[0].union(met[1]).groupBy(*group, "runs", "diagonal").agg(F.array_sort(F.collect_set(F.struct("a", "b"))).alias("spans"),
                                                                         F.array_sort(F.array_distinct(F.flatten(F.collect_set(_slots(F.col("said"), F.col("read")))))).alias("slots"))
    lines = lines.filter(_consistent(F.col("slots"))).select(*group, "runs", F.struct((-_covered(F.col("spans"))).alias("less"), "spans", "slots").alias("line"))
    both = lambda s, x: F.array_distinct(F.concat(s["slots"], x["slots"]))
    add = lambda s, x: F.when(_consistent(both(s, x)), F.struct(F.concat(s["spans"], x["spans"]).alias("spans"), both(s, x).alias("slots"))).otherwise(s)
    none = F.struct(F.expr("CAST(array() AS array<struct<a:int,b:int>>)").alias("spans"), F.expr("CAST(array() AS array<struct<said:string,read:string>>)").alias("slots"))
    whole = lines.groupBy(*group).agg(F.array_sort(F.collect_set("line")).alias("lines"), F.max(F.when(~F.col("runs"), -F.col("line.less"))).alias("alone"))
    enough = min_coverage * F.col("n")
    whole = whole.select(*group, F.when(F.col("alone") >= enough, F.col("alone")).otherwise(_covered(F.array_sort(F.aggregate("lines", none, add)["spans"]))).alias("covered"))
    hits = whole.filter(F.col("covered") >= enough)
    return hits.groupBy("__k1", "__k2", F.col("d").alias("doc_id"), F.col("item").alias("item_id")).agg(F.max("n").cast("bigint").alias("n_tokens"), F.max("covered").cast("bigint").alias("covered"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The rows of `docs` that no benchmark item contaminates; all columns stay."""
    hits = find_contaminated(docs, benchmark, **options).select("__k1", "__k2").distinct()
    return docs.select(whole_row(docs), *text_key("doc_id", "text")).join(hits, ["__k1", "__k2"], "left_anti").select(*fields_of(docs.columns))
