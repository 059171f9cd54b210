"""Registered queries: every method, variant, baseline, measure and workload over the given tables, with its SQL."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from gramlens.functions import sql as sql_functions, udfs
from gramlens.functions.grams import barrier_grams, byte_grams, char_grams, collapse_blanks
from gramlens.functions.mappings import IDENTITY, Mapping, log_tf_idf, penalty_table
from gramlens.operators import evaluate as E
from gramlens.operators.identifiers import HashedVector, LengthWeighted, Linear, RankPenalty, SampledBayes, WindowSum
from gramlens.operators.joins import as_of, interval_join, range_join
from gramlens.operators.training import best_of
from gramlens.operators.vectorised import draws_used
from gramlens.plans import oracles as O, settings as S
from gramlens.plans.sweep import best_map, finer, moving_error, sweep, tune_kinds, tuning_gap as gap_rows
from gramlens.sources.corpus import corpus_stats as stats, html_language, html_text, split_corpus, test_strings, to_lines, train_texts, with_ranges, wrap
from gramlens.sources.tables import table
from gramlens.streaming.stream import language_counts, strings_with_time

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None, name: str | None = None):
    def add(f):
        QUERIES[name or f.__name__] = f
        if oracle:
            ORACLES[name or f.__name__] = oracle
        return f
    return add


KEY = ("doc_id", "line_no", "piece_no")
WINDOW, LENGTHS, RANKS, HASHED = WindowSum(), LengthWeighted(), RankPenalty(), HashedVector()
BAYES, DRAWN = SampledBayes(mode="expected"), SampledBayes()
#: The identifiers whose rows SQL can make as well, and all of them.
FAMILY = {"window": WINDOW, "lenweight": LENGTHS, "rank": RANKS, "bayes_expected": BAYES, "hash": HASHED}
FULL_FAMILY = {**FAMILY, "bayes_sampled": DRAWN}
#: Tables that the current query keeps; the next query that starts from a corpus lets go of them.
_HELD: list[DataFrame] = []


def held(df: DataFrame, level: StorageLevel = StorageLevel.MEMORY_AND_DISK_DESER) -> DataFrame:
    _HELD.append(df.persist(level))
    return _HELD[-1]


def r6(c: str) -> F.Column:
    return F.round(c, 6).alias(c)


class Corpus:
    """The parts that most queries start from. A new one releases what the last one kept, so no query uses another's tables."""

    def __init__(self, spark: SparkSession, sf: str, sources: tuple[str, ...] | None = None):
        while _HELD:
            _HELD.pop().unpersist()
        docs = table(spark, sf, "documents")
        self.lines = to_lines(docs.filter(F.col("source").isin(*sources)) if sources else docs)
        # Lines are made, numbered and split once per query; the table is as large as the corpus, so it stays on disk.
        self.split = held(split_corpus(with_ranges(self.lines), S.STRIDE, S.DEV_MIN_BYTES), StorageLevel.DISK_ONLY)

    def part(self, name: str) -> DataFrame:
        return self.split.filter(F.col("split") == name)

    def strings(self, size: tuple[int, int] = S.WIDE, split: str = "test") -> DataFrame:
        """At most MAX_STRINGS per language, so they are kept for the query's several uses of them."""
        return held(test_strings(self.part(split), size[0], size[1], S.MAX_STRINGS, S.MIN_STRINGS))

    def train(self, most: int = S.TRAIN_BYTES, by: tuple[str, ...] = ("language",), charsets: tuple[str, ...] = ("UTF-8",)) -> DataFrame:
        return train_texts(self.part("train"), most, by, charsets)

    def model(self, ident) -> DataFrame:
        """Trained once per query: a model is small, its training text is not."""
        return held(ident.train(self.train(S.BAYES_BYTES if isinstance(ident, SampledBayes) else S.TRAIN_BYTES)))


def named(strings: DataFrame, predictions: DataFrame) -> DataFrame:
    rows = strings.select("string_id", *KEY, F.col("language").alias("truth")).join(predictions, "string_id", "left")
    return rows.select(*KEY, "truth", "language", "model_id", r6("score"), r6("margin"), "status")


# Mapping functions -----------------------------------------------------------------------------------------------

#: Quantities of line items as shares of the largest possible, and how many rows have each.
_XS = "(SELECT l_quantity / 50.0 AS x, count(*) AS n FROM lineitem GROUP BY 1)"


def shares(spark: SparkSession, sf: str) -> DataFrame:
    """(x, n): the shares of _XS. Maps are applied to each share once, not to each row."""
    return table(spark, sf, "lineitem").groupBy((F.col("l_quantity") / 50.0).alias("x")).agg(F.count("*").alias("n"))


def _grid(spark: SparkSession, sf: str, grid: list[Mapping]) -> DataFrame:
    return shares(spark, sf).select("x", "n", F.inline(F.array(*[F.struct(F.lit(m.param).cast("double").alias("param"), F.round(m.column(F.col("x")), 6).alias("y")) for m in grid])))


for _kind, _params in (("gamma", (0.2, 0.27, 0.39, 1.0, 2.2)), ("loglike", (-3.0, 0.0, 1.0, 4.5, 8.0)), ("inverse_loglike", (0.0, 1.0, 4.5))):
    _maps = [Mapping(_kind, p) for p in _params]
    query("\nUNION ALL\n".join(f"SELECT x, n, CAST({m.param} AS DOUBLE) AS param, round({m.sql('x')}, 6) AS y FROM {_XS}" for m in _maps), f"map_{_kind}_grid")(partial(_grid, grid=_maps))


@query(f"SELECT x, n, round(ln(1 + 1000 * x) / ln(1001), 6) AS decade, round(ln(1 + 1000 * x) / ln(1001), 6) AS direct FROM {_XS}")
def map_direct_vs_decade(spark, sf):
    return shares(spark, sf).select("x", "n", F.round(Mapping("loglike", 3.0).column(F.col("x")), 6).alias("decade"), F.round(Mapping("loglike", 1000.0, "direct").column(F.col("x")), 6).alias("direct"))


@query(f"SELECT x, n, round(pow(x, 0.5), 6) AS g, round(ln(1 + 10 * x) / ln(11), 6) AS l, round((exp(x * ln(11)) - 1) / 10, 6) AS i FROM {_XS}")
def map_sql_functions(spark, sf):
    sql_functions.register(spark)
    return shares(spark, sf).selectExpr("x", "n", "round(gamma_map(x, 0.5D), 6) AS g", "round(loglike_map(x, 1D), 6) AS l", "round(inverse_loglike_map(x, 1D), 6) AS i")


@query(O.with_(O.corpus(), O.train(), O.char_model(1, 5, 400), then=""" SELECT CAST(d AS INTEGER) AS distance, CAST(floor(pow(d / 400.0, 2.2) * 400 + 0.5) AS INTEGER) AS penalty, count(*) AS n
FROM (SELECT abs(a.rnk - b.rnk) AS d FROM model a JOIN model b ON a.gram = b.gram AND a.model_id < b.model_id) GROUP BY d"""))
def penalty_lookup_table(spark, sf):
    """The rank distances at which two languages' fingerprints meet, what each costs by the table, and how often."""
    model = Corpus(spark, sf).model(RANKS)
    other = model.select("gram", F.col("model_id").alias("other"), F.col("rank").alias("rank2"))
    met = model.join(other, "gram").filter("model_id < other").groupBy(F.abs(F.col("rank") - F.col("rank2")).alias("distance")).agg(F.count("*").alias("n"))
    return met.join(F.broadcast(penalty_table(spark, 400, Mapping("gamma", 2.2))), "distance").select("distance", "penalty", "n")


# Corpus ------------------------------------------------------------------------------------------------------------

@query(O.with_(O.corpus(), then=" SELECT doc_id, line_no, language, source, text FROM lines"))
def corpus_lines(spark, sf):
    return Corpus(spark, sf).lines


@query(O.with_(O.corpus(), then=" SELECT doc_id, line_no, language, ordinal, split FROM parts"))
def corpus_split(spark, sf):
    return Corpus(spark, sf).split.select("doc_id", "line_no", "language", "ordinal", "split")


@query(O.with_(O.corpus(), then=" SELECT language, split, count(*) AS n_lines, CAST(sum(strlen(text)) AS BIGINT) AS n_bytes FROM parts GROUP BY ALL"))
def corpus_dev_split(spark, sf):
    return Corpus(spark, sf).split.groupBy("language", "split").agg(F.count("*").alias("n_lines"), F.sum(F.octet_length("text")).alias("n_bytes"))


@query(O.with_(O.corpus(), then=""" SELECT doc_id, line_no, language, split FROM parts p WHERE split = 'train'
  OR NOT EXISTS (SELECT 1 FROM parts t WHERE t.split = 'train' AND t.language = p.language AND t.text = p.text)"""))
def corpus_split_without_leaks(spark, sf):
    return split_corpus(Corpus(spark, sf).lines, S.STRIDE, S.DEV_MIN_BYTES, dedup="exact").select("doc_id", "line_no", "language", "split")


@query(O.with_(O.corpus(), O.train(100_000), then=" SELECT model_id, count(*) AS n_lines, CAST(sum(strlen(text)) AS BIGINT) AS n_bytes FROM train GROUP BY model_id"))
def corpus_caps(spark, sf):
    return Corpus(spark, sf).train(100_000).groupBy("model_id").agg(F.count("*").alias("n_lines"), F.sum(F.octet_length("text")).alias("n_bytes"))


@query(O.with_(O.corpus(), then=""", by_language AS (SELECT language, count(DISTINCT doc_id) AS n_docs, count(DISTINCT source) AS n_sources, count(*) AS n_lines, CAST(sum(strlen(text)) AS BIGINT) AS n_bytes FROM lines GROUP BY language)
SELECT *, (SELECT quantile_cont(n_bytes, 0.25) FROM by_language) AS q25, (SELECT quantile_cont(n_bytes, 0.5) FROM by_language) AS q50, (SELECT quantile_cont(n_bytes, 0.75) FROM by_language) AS q75,
  (SELECT count(*) FROM by_language) AS n_languages FROM by_language"""))
def corpus_stats(spark, sf):
    return stats(Corpus(spark, sf).lines)


@query(O.with_(O.corpus(), O.pieces(65), then=" SELECT doc_id, line_no, piece_no, language, text FROM pieces"))
def wrap_strings(spark, sf):
    return wrap(Corpus(spark, sf).part("test"), 65).select(*KEY, "language", "text")


@query(O.with_(O.corpus(), O.pieces(20), then=" SELECT doc_id, line_no, piece_no, language, text FROM pieces"))
def wrap_strings_vectorised(spark, sf):
    return wrap(Corpus(spark, sf).part("test"), 20, "vectorised").select(*KEY, "language", "text")


@query(O.with_(O.corpus(), O.strings(), then=" SELECT doc_id, line_no, piece_no, language, text, CAST(n_bytes AS INTEGER) AS n_bytes FROM strs"))
def test_set(spark, sf):
    return Corpus(spark, sf).strings().drop("string_id")


test_set.__test__ = False


def _gram_sql(grams: str) -> str:
    return O.with_(O.corpus(), O.strings(), then=f" SELECT n, gram, count(*) AS cnt FROM ({grams}) GROUP BY ALL")


@query(_gram_sql(O._char_grams("strs", "sid", 1, 3)))
def grams_char_1_3(spark, sf):
    return char_grams(Corpus(spark, sf).strings(), 1, 3).groupBy("n", F.hex(F.encode("gram", "UTF-8")).alias("gram")).agg(F.count("*").alias("cnt"))


@query(_gram_sql(O._byte_grams("strs", "sid", 3, 6, False)))
def grams_byte_3_6(spark, sf):
    return byte_grams(Corpus(spark, sf).strings(), 3, 6).groupBy("n", F.hex("gram").alias("gram")).agg(F.count("*").alias("cnt"))


@query(_gram_sql(O._byte_grams("strs", "sid", 5, 5, True)))
def grams_window_5(spark, sf):
    return byte_grams(Corpus(spark, sf).strings().withColumn("text", collapse_blanks(F.col("text"))), 5, 5).groupBy("n", F.hex("gram").alias("gram")).agg(F.count("*").alias("cnt"))


@query(O.with_(O.corpus(), O.strings(), then=f" SELECT gram, count(*) AS cnt FROM ({O._barrier('strs', 'sid')}) GROUP BY gram"))
def grams_barrier_6(spark, sf):
    return barrier_grams(Corpus(spark, sf).strings(), 6).groupBy(F.hex("gram").alias("gram")).agg(F.count("*").alias("cnt"))


@query(O.with_(O.corpus(), O.strings(), then=f" SELECT gram, count(*) AS cnt FROM ({O._barrier('strs', 'sid')}) WHERE length(gram) = 12 GROUP BY gram"))
def grams_barrier_6_drop(spark, sf):
    return barrier_grams(Corpus(spark, sf).strings(), 6, "drop").groupBy(F.hex("gram").alias("gram")).agg(F.count("*").alias("cnt"))


@query(O.with_(O.corpus(), O.strings(), O.slots(O._barrier("strs", "sid"), 4096), then=" SELECT gram, slot FROM slots"))
def hash_slots(spark, sf):
    return barrier_grams(Corpus(spark, sf).strings(), 6).select("gram").distinct().select(F.hex("gram").alias("gram"), HASHED.slot().alias("slot"))


@query(O.with_(O.corpus(), O.train(), O.char_model(1, 5, 400), then=" SELECT model_id, n, gram, cnt, CAST(rnk AS INTEGER) AS rank FROM model"))
def rank_fingerprint_400(spark, sf):
    return Corpus(spark, sf).model(RANKS).select("model_id", "n", F.hex("gram").alias("gram"), "cnt", "rank")


@query(O.with_(O.corpus(), O.train(), O.byte_model(3, 6, 3500), then=" SELECT model_id, n, gram, cnt, round(p, 9) AS p, CAST(rnk AS INTEGER) AS rank FROM model"))
def model_length_weighted(spark, sf):
    return Corpus(spark, sf).model(LENGTHS).select("model_id", "n", F.hex("gram").alias("gram"), "cnt", F.round("p", 9).alias("p"), "rank")


# Identifiers ---------------------------------------------------------------------------------------------------------

def _identify(spark, sf, ident, mapping, engine="relational", size=S.WIDE):
    c = Corpus(spark, sf)
    strings = c.strings(size)
    return named(strings, ident.identify(strings, c.model(ident), mapping, engine))


for _name, _ident in FAMILY.items():
    for _label, _m in (("identity", IDENTITY), ("gamma", S.GAMMA), ("loglike", S.LOGLIKE), *((("inverse", S.INVERSE),) if _name == "rank" else ())):
        _key = f"bayes_expected_{_label}" if _name == "bayes_expected" else f"{_name}_identify_{_label}"
        _sql = O.with_(*O.FAMILY[_name]([_m]), then=O.identified(_ident.highest))
        query(_sql, _key)(partial(_identify, ident=_ident, mapping=_m))
        query(_sql, f"{_key}_vectorised")(partial(_identify, ident=_ident, mapping=_m, engine="vectorised"))

def _sampled_sql(mapping: Mapping, then: str) -> str:
    return O.with_(O.corpus(), O.strings(), O.train(S.BAYES_BYTES), O.char_model(1, 3, None), O.sampled_scores(mapping.sql("p")), O.ranked(True), then=then)


for _label, _m in (("identity", IDENTITY), ("gamma", S.GAMMA)):
    query(_sampled_sql(_m, O.identified(True)), f"bayes_sampled_{_label}")(partial(_identify, ident=DRAWN, mapping=_m, engine="vectorised"))

for _label, _options in (("legacy_cap", {"max_penalty": "fixed400"}), ("input_only", {"absent": "input"})):
    _ident = RankPenalty(size=500, **_options)
    query(O.with_(*O.rank([IDENTITY], top=500, **({"most": "400"} if "max_penalty" in _options else {"absent": "input"})), then=O.identified(False)), f"rank_{_label}")(partial(_identify, ident=_ident, mapping=IDENTITY))

for _n in (3, 4, 6, 7):
    query(O.with_(*O.linear("window", [IDENTITY], lo=_n), then=O.identified(True)), f"window_n{_n}")(partial(_identify, ident=WindowSum.of(_n), mapping=IDENTITY))


@query(_sampled_sql(IDENTITY, """, mean AS (SELECT sid, avg(stretch) AS draws FROM (SELECT DISTINCT sid, trial, stretch FROM ended) GROUP BY sid)
SELECT language, round(avg(draws), 6) AS mean_draws FROM mean JOIN strs USING (sid) GROUP BY language"""))
def bayes_draws_used(spark, sf):
    """Mean draws until a trial stops, by true language, over all strings and trials."""
    c = Corpus(spark, sf)
    strings = c.strings()
    ident = SampledBayes()
    return draws_used(ident, strings, c.model(ident), IDENTITY).join(strings.select("string_id", "language"), "string_id").groupBy("language").agg(F.round(F.avg("draws"), 6).alias("mean_draws"))


@query(O.with_(O.corpus(), O.train(), O.byte_model(3, 6, 3500), then="""
SELECT l.model_id, l.n, l.gram, l.cnt FROM model l LEFT JOIN (
  SELECT s.model_id, s.gram, max(g.cnt) AS most FROM model s JOIN model g ON g.model_id = s.model_id AND g.n > s.n
    AND list_contains(list_transform(range(1, CAST(g.n - s.n + 2 AS BIGINT)), lambda i: substring(g.gram, 2 * i - 1, 2 * s.n)), s.gram) GROUP BY ALL) c USING (model_id, gram)
WHERE most IS NULL OR most < 0.9 * l.cnt"""))
def lenweight_filtered(spark, sf):
    from gramlens.operators.training import drop_contained

    return drop_contained(Corpus(spark, sf).model(LENGTHS), 0.9).select("model_id", "n", F.hex("gram").alias("gram"), "cnt")


# Baselines -------------------------------------------------------------------------------------------------------------

def _custom_sql(value: str) -> str:
    return O.with_(O.corpus(), O.strings(), O.train(), O.byte_model(5, 5, 3500, True), then=f""",
bag AS (SELECT sid, n, gram, count(*) AS c FROM ({O._byte_grams('strs', 'sid', 5, 5, True)}) GROUP BY ALL),
valued AS (SELECT model_id, n, gram, {value} AS v FROM model),
scores AS (SELECT 0 AS k, sid, model_id, sum(c * v) AS score FROM bag JOIN valued USING (n, gram) GROUP BY ALL),""" + O.ranked(True) + O.identified(True))


def _custom(spark, sf, values):
    c = Corpus(spark, sf)
    strings, model = c.strings(), c.model(WINDOW)
    bag = WINDOW.occurrences(strings).groupBy("string_id", "n", "gram").agg(F.count("*").alias("c"))
    scores = bag.join(values(model).select("model_id", "n", "gram", "v"), ["n", "gram"]).groupBy("string_id", "model_id").agg(F.sum(F.col("c") * F.col("v")).alias("score"))
    return named(strings, best_of(scores).withColumn("status", F.lit("ok"))).withColumn("status", F.coalesce("status", F.lit("no_evidence")))


@query(_custom_sql("ln(1 + cnt)"))
def logfreq_baseline(spark, sf):
    return _custom(spark, sf, lambda m: m.withColumn("v", F.log1p("cnt")))


@query(_custom_sql("(1 + ln(cnt)) * ln(CAST((SELECT count(DISTINCT model_id) FROM model) AS DOUBLE) / count(*) OVER (PARTITION BY n, gram))"))
def tfidf_baseline(spark, sf):
    return _custom(spark, sf, log_tf_idf)


@query(O.with_(O.corpus(), O.strings(), then=""" SELECT count(*) AS n_strings, count(*) FILTER (language <> said) AS n_errors, round(100.0 * count(*) FILTER (language <> said) / count(*), 6) AS error_pct
FROM strs, (SELECT language AS said FROM parts WHERE split = 'train' GROUP BY language ORDER BY count(*) DESC, language LIMIT 1)"""))
def majority_baseline(spark, sf):
    c = Corpus(spark, sf)
    strings = c.strings()
    return E.error_rate(E.judged(strings, E.majority_baseline(c.part("train"), strings))).select("n_strings", "n_errors", r6("error_pct"))


# Sweeps, tables and curves ------------------------------------------------------------------------------------------

def _sweep(spark, sf, ident, grid, size=S.SHORT, split="test", sources=None):
    c = Corpus(spark, sf, sources)
    return sweep(c.strings(size, split), c.model(ident), ident, grid).select("kind", "param", "n_strings", "n_errors", r6("error_pct"))


_OPEN = "source IN (" + ", ".join(f"'{s}'" for s in S.OPEN_SOURCES) + ")"
#: Grids at the published steps for every identifier.
FULL = {"gamma": S.GAMMAS, "loglike": S.TAUS}
for _name, _ident in FULL_FAMILY.items():
    for _label, _maps in FULL.items():
        for _end, _where, _sources in (("", "TRUE", None), ("_open", _OPEN, S.OPEN_SOURCES)):
            _sql = O.with_(*O.FAMILY[_name](_maps, S.SHORT, "test", _where), then=O.SWEPT) if _name in O.FAMILY else None
            query(_sql, f"sweep_{_label}_{_name}{_end}")(partial(_sweep, ident=_ident, grid=_maps, sources=_sources))


@query(f"SELECT *, round(avg(error_pct) OVER (PARTITION BY kind ORDER BY param ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING), 6) AS smooth_pct FROM ({O.with_(*O.FAMILY['window'](S.TAUS, S.SHORT), then=O.SWEPT)})")
def sweep_loglike_window_smoothed(spark, sf):
    """The curve with a moving mean over neighbouring parameters."""
    return moving_error(_sweep(spark, sf, WINDOW, S.TAUS)).withColumn("smooth_pct", F.round("smooth_pct", 6))


query(O.with_(*O.rank(S.INVERSES, S.SHORT), then=O.SWEPT), "inverse_rank")(partial(_sweep, ident=RANKS, grid=S.INVERSES))


def _table(spark, sf, sources=None, family=FULL_FAMILY, grids=FULL, fine=S.FINE):
    """Rows of the comparison table: maps tuned on dev strings, on the coarse grids and then finer; errors on test strings."""
    c = Corpus(spark, sf, sources)
    dev, test = c.strings(S.SHORT, "dev"), c.strings(S.SHORT)
    out = spark.createDataFrame([], "identifier string, mapping string, n_strings bigint, base_pct double, param double, mapped_pct double, change_pct double")
    for name, ident in ({} if dev.isEmpty() else family).items():
        model = c.model(ident)
        best = tune_kinds(dev, model, ident, {kind: grid[1:] for kind, grid in grids.items()}, fine)
        got = sweep(test, model, ident, [IDENTITY, *best.values()], "vectorised")
        base = got.filter("kind = 'identity'").select(F.lit(name).alias("identifier"), F.col("n_errors").alias("e0"), F.round("error_pct", 6).alias("base_pct"))
        line = base.crossJoin(got.filter("kind <> 'identity'").select(F.col("kind").alias("mapping"), "n_strings", "param", F.col("n_errors").alias("e1"), F.round("error_pct", 6).alias("mapped_pct")))
        out = out.union(line.select("identifier", "mapping", "n_strings", "base_pct", "param", "mapped_pct", F.round(E.relative_change(F.col("e0"), F.col("e1")), 6).alias("change_pct")))
    return out


for _end, _where, _sources in (("large", "TRUE", None), ("open", _OPEN, S.OPEN_SOURCES)):
    query(None, f"table_{_end}")(partial(_table, sources=_sources, family=FULL_FAMILY, grids=FULL, fine=S.FINE))  # all rows in one; the parts have SQL
    for _name, _ident in FULL_FAMILY.items():
        query(O.table_sql(_name, _where) if _name in O.FAMILY else None, f"table_{_end}_{_name}")(partial(_table, sources=_sources, family={_name: _ident}))

_SIZES = (50, 100, 200, 400, 800, 1500, 3000)
_CURVE = [IDENTITY, *[Mapping("gamma", g) for g in (0.5, 0.8, 1.1, 1.7, 2.2, 3.0)]]


@query("\nUNION ALL\n".join(f"SELECT {n} AS size, * FROM ({O.with_(*O.rank(_CURVE, S.SHORT, top=n), then=O.SWEPT)})" for n in _SIZES))
def fig_rank_sizes(spark, sf):
    c = Corpus(spark, sf)
    strings, out = c.strings(S.SHORT), None
    for n in _SIZES:
        ident = RankPenalty(size=n)
        part = sweep(strings, c.model(ident), ident, _CURVE).select(F.lit(n).alias("size"), "kind", "param", "n_strings", "n_errors", r6("error_pct"))
        out = part if out is None else out.union(part)
    return out


_CAPS = (300, 500, 1000)


@query("\nUNION ALL\n".join(f"SELECT {n} AS size, '{cap}' AS max_penalty, * FROM ({O.with_(*O.rank([IDENTITY], S.SHORT, top=n, **({'most': '400'} if cap == 'fixed400' else {})), then=O.SWEPT)})" for n in _CAPS for cap in ("largest", "fixed400")))
def ablation_cap(spark, sf):
    c = Corpus(spark, sf)
    strings, out = c.strings(S.SHORT), None
    for n in _CAPS:
        for cap in ("largest", "fixed400"):
            ident = RankPenalty(size=n, max_penalty=cap)
            right = E.error_rate(E.judged(strings, ident.identify(strings, c.model(ident))))
            part = right.select(F.lit(n).alias("size"), F.lit(cap).alias("max_penalty"), F.lit("identity").alias("kind"), F.lit(None).cast("double").alias("param"), "n_strings", "n_errors", r6("error_pct"))
            out = part if out is None else out.union(part)
    return out


_TUNED = S.GAMMAS[1:] + S.TAUS[1:]


def _gap(spark, sf, name, ident, fine=None):
    """How many more errors on test a map makes that was chosen on dev; with `fine` also on finer points near either choice."""
    c = Corpus(spark, sf)
    model, parts, grid = c.model(ident), (c.strings(S.SHORT, "dev"), c.strings(S.SHORT)), _TUNED
    if fine:
        coarse, grid = [sweep(p, model, ident, _TUNED, "vectorised").collect() for p in parts], []
        for kind, maps in FULL.items():
            near = {m.param: m for m in [*maps[1:], *(m for rows in coarse for m in finer(best_map(rows, maps[1:]), fine[kind]))]}
            grid += [near[p] for p in sorted(near)]
    rows = gap_rows(*(sweep(p, model, ident, grid, "vectorised") for p in parts))
    return rows.select(F.lit(name).alias("identifier"), "kind", "dev_param", "test_param", r6("dev_tuned_pct"), r6("test_tuned_pct"), r6("gap_pct"))


for _name, _ident in FULL_FAMILY.items():
    query(O.gap_sql(_name, _TUNED) if _name in O.FAMILY else None, f"tuning_gap_{_name}")(partial(_gap, name=_name, ident=_ident))
    query(None, f"tuning_gap_{_name}_fine")(partial(_gap, name=_name, ident=_ident, fine=S.FINE))

def _settings(spark, sf, name, values, ident, train_bytes=None):
    """Errors without and with a power map for each value of a setting."""
    c = Corpus(spark, sf)
    strings, out = c.strings(S.SHORT), None
    for n in values:
        one = ident(n)
        model = held(one.train(c.train(n))) if train_bytes else c.model(one)
        part = sweep(strings, model, one, [IDENTITY, S.GAMMA], "vectorised").select(F.lit(n).alias(name), "kind", "param", "n_strings", "n_errors", r6("error_pct"))
        out = part if out is None else out.union(part)
    return out


def _settings_sql(name: str, parts: dict[int, list[str]]) -> str:
    return "\nUNION ALL\n".join(f"SELECT {n} AS {name}, kind, param, n_strings, n_errors, error_pct FROM ({O.with_(*p, then=O.SWEPT)})" for n, p in parts.items())


_TOPS, _BYTES, _NS, _MAPS = (50, 200, 400, 1000, 1500, 3500), (250_000, 1_000_000, 2_500_000), (3, 4, 5, 6, 7), [IDENTITY, S.GAMMA]
query(_settings_sql("size", {n: O.linear("window", _MAPS, S.SHORT, top=n) for n in _TOPS}), "model_sizes")(partial(_settings, name="size", values=_TOPS, ident=lambda n: WindowSum(size=n)))
query(_settings_sql("n", {n: O.linear("window", _MAPS, S.SHORT, lo=n) for n in _NS}), "window_lengths")(partial(_settings, name="n", values=_NS, ident=WindowSum.of))
query(_settings_sql("train_bytes", {n: [O.corpus(), O.strings(S.SHORT), O.train(n), O.byte_model(5, 5, 3500, True), O.maps(_MAPS), O.linear_scores(5, 5, "1.0", True), O.ranked(True)] for n in _BYTES}),
      "train_caps")(partial(_settings, name="train_bytes", values=_BYTES, ident=lambda n: WINDOW, train_bytes=True))


# Measures -------------------------------------------------------------------------------------------------------------

def _rows(spark, sf, size=S.SHORT):
    c = Corpus(spark, sf)
    strings = c.strings(size)
    pred = WINDOW.identify(strings, c.model(WINDOW))
    rows = E.judged(strings, pred)
    source = c.part("test").select("doc_id", "line_no", "source")
    return rows.join(strings.select("string_id", "doc_id", "line_no"), "string_id").join(source, ["doc_id", "line_no"])


_JUDGED = O.with_(*O.linear("window", [IDENTITY], S.SHORT), then=""",
judged AS (SELECT s.doc_id, s.language AS truth, r.said AS language, p.source, r.said IS DISTINCT FROM s.language AS wrong
  FROM strs s JOIN parts p ON p.doc_id = s.doc_id AND p.line_no = s.line_no LEFT JOIN ranked r ON r.sid = s.sid AND r.place = 1)""")
_ERRORS = "count(*) AS n_strings, count(*) FILTER (wrong) AS n_errors, round(100.0 * count(*) FILTER (wrong) / count(*), 6) AS error_pct"


@query(_JUDGED + f" SELECT truth, source, {_ERRORS} FROM judged GROUP BY ROLLUP (truth, source)")
def error_rollup(spark, sf):
    return _rows(spark, sf).rollup("truth", "source").agg(*E._errors()).withColumn("error_pct", F.round("error_pct", 6))


@query(_JUDGED + f" SELECT truth, source, grouping_id(truth, source) AS level, {_ERRORS} FROM judged GROUP BY CUBE (truth, source)")
def error_cube(spark, sf):
    return _rows(spark, sf).cube("truth", "source").agg(F.grouping_id().alias("level"), *E._errors()).withColumn("error_pct", F.round("error_pct", 6))


@query(_JUDGED + " SELECT truth, coalesce(language, 'none') AS language, count(*) AS n FROM judged GROUP BY ALL")
def confusion(spark, sf):
    return E.confusion(_rows(spark, sf))


@query(_JUDGED + " SELECT truth, " + ", ".join(f"count(*) FILTER (language = '{x}') AS {x}" for x in ("de", "en", "es", "fr")) + " FROM judged GROUP BY truth")
def confusion_pivot(spark, sf):
    return E.confusion_pivot(_rows(spark, sf), ["de", "en", "es", "fr"])


@query(_JUDGED + """ SELECT language, n_strings, n_errors, round(100.0 * n_errors / n_strings, 6) AS error_pct, round(CASE WHEN said > 0 THEN 100.0 * good / said ELSE 0 END, 6) AS precision, round(100.0 * good / n_strings, 6) AS recall,
  round(CASE WHEN good > 0 THEN 200.0 * good / (said + n_strings) ELSE 0 END, 6) AS f1
FROM (SELECT truth AS language, count(*) AS n_strings, count(*) FILTER (wrong) AS n_errors, count(*) FILTER (NOT wrong) AS good FROM judged GROUP BY truth)
LEFT JOIN (SELECT language, count(*) AS said FROM judged WHERE language IS NOT NULL GROUP BY language) USING (language)""")
def quality_by_language(spark, sf):
    return E.by_language(_rows(spark, sf)).select("language", "n_strings", "n_errors", *[r6(c) for c in ("error_pct", "precision", "recall", "f1")])


@query(O.with_(O.corpus(), O.train(), O.byte_model(5, 5, 3500, True), then=""" SELECT model_id, CAST(rnk AS INTEGER) AS rank, round(pow(p, 0.27), 6) AS v,
  round(lag(pow(p, 0.27)) OVER (PARTITION BY model_id ORDER BY rnk) - pow(p, 0.27), 6) AS gap FROM model"""))
def spacing_lag(spark, sf):
    return E.spacing(Corpus(spark, sf).model(WINDOW), S.GAMMA).select("model_id", "rank", r6("v"), r6("gap"))


@query(O.with_(O.corpus(), O.train(), O.byte_model(5, 5, 3500, True), then=" SELECT x.model_id AS a, y.model_id AS b, count(*) AS shared FROM model x JOIN model y USING (n, gram) WHERE x.model_id < y.model_id GROUP BY ALL"))
def model_overlap(spark, sf):
    return E.model_overlap(Corpus(spark, sf).model(WINDOW))


# Several models per language, pages, conversations, events -----------------------------------------------------------

_BUCKET = "CASE WHEN source < 'src14' THEN 'a' ELSE 'b' END"
_MULTI = f"language || CAST(dense_rank() OVER (PARTITION BY language ORDER BY {_BUCKET}) AS VARCHAR)"
_NUMBERED = f"numbered_parts AS (SELECT *, {_MULTI} AS model FROM parts WHERE split = 'train')"


_NUMBERED_TRAIN = """
train AS (SELECT * FROM (SELECT *, model AS model_id, sum(strlen(text)) OVER (PARTITION BY model ORDER BY doc_id, line_no) AS upto FROM numbered_parts) WHERE upto <= {most})"""


def _multi_sql(said: str = "regexp_replace(model_id, '[0-9]+$', '')") -> str:
    return O.with_(O.corpus(), O.strings(S.SHORT), _NUMBERED, _NUMBERED_TRAIN.format(most=S.TRAIN_BYTES), O.byte_model(5, 5, 3500, True), O.maps([S.GAMMA]), O.linear_scores(5, 5, "1.0", True), O.ranked(True, said), then=O.identified(True))


def _two_models(c: Corpus, most: int = S.TRAIN_BYTES) -> DataFrame:
    bucket = F.when(F.col("source") < "src14", "a").otherwise("b")
    return train_texts(c.part("train").withColumn("source", bucket), most, ("language", "source"))


def _several(spark, sf, ident):
    c = Corpus(spark, sf)
    strings = c.strings(S.SHORT)
    return named(strings, ident.identify(strings, held(ident.train(_two_models(c))), S.GAMMA))


query(_multi_sql(), "multi_model_strip")(partial(_several, ident=WINDOW))
#: Variants of a language told apart: the models keep their own ids, and the margin is that to any other model.
query(_multi_sql("model_id"), "variants_identify")(partial(_several, ident=WINDOW.variants()))


@query(O.with_(O.corpus(), O.strings(), _NUMBERED, _NUMBERED_TRAIN.format(most=S.BAYES_BYTES), O.char_model(1, 3, None), O.maps([IDENTITY]), O.bayes_scores(1, 3, 5e-6), O.ranked(True), then=O.identified(True)))
def bayes_numbered_models(spark, sf):
    """Bayes with numbered models: one code for each model, digits removed from the prediction."""
    c = Corpus(spark, sf)
    strings = c.strings()
    return named(strings, BAYES.identify(strings, held(BAYES.train(_two_models(c, S.BAYES_BYTES))), IDENTITY, "vectorised"))


@query(O.with_(O.corpus(), then=" SELECT language, charset, count(*) AS n_lines, CAST(sum(CASE charset WHEN 'UTF-8' THEN strlen(text) ELSE length(text) END) AS BIGINT) AS n_bytes FROM parts, (SELECT unnest(['UTF-8', 'ISO-8859-1']) AS charset) WHERE split = 'train' AND (charset = 'UTF-8' OR NOT regexp_matches(text, '[^\\x00-\\xFF]')) GROUP BY ALL"))
def encodings_two_models(spark, sf):
    from gramlens.functions.grams import with_encodings

    return with_encodings(Corpus(spark, sf).part("train")).groupBy("language", "charset").agg(F.count("*").alias("n_lines"), F.sum(F.length("raw")).cast("bigint").alias("n_bytes"))


_BOTH = """both_parts AS (SELECT *, CASE charset WHEN 'UTF-8' THEN language || '2' ELSE language || '1' END AS model_id FROM parts, (SELECT unnest(['UTF-8', 'ISO-8859-1']) AS charset) WHERE split = 'train'),
train AS (SELECT * FROM (SELECT *, sum(strlen(text)) OVER (PARTITION BY model_id ORDER BY doc_id, line_no) AS upto FROM both_parts) WHERE upto <= 2500000),
raw AS (SELECT model_id, CASE charset WHEN 'UTF-8' THEN hex(encode(t)) ELSE array_to_string(list_transform(string_split(t, ''), lambda c: printf('%02X', unicode(c))), '') END AS h
  FROM (SELECT model_id, charset, trim(regexp_replace(text, '[ \\t]+', ' ', 'g'), ' ') AS t FROM train) WHERE charset = 'UTF-8' OR NOT regexp_matches(t, '[^\\x00-\\xFF]')),
counts AS (SELECT model_id, n, gram, count(*) AS cnt FROM (SELECT model_id, 5 AS n, substring(h, 2 * i - 1, 10) AS gram FROM (SELECT *, unnest(range(1, length(h) // 2 - 3)) AS i FROM raw)) GROUP BY ALL),
model AS (SELECT * FROM (SELECT *, cnt / sum(cnt) OVER (PARTITION BY model_id, n) AS p, row_number() OVER (PARTITION BY model_id ORDER BY cnt DESC, gram) AS rnk FROM counts) WHERE rnk <= 3500)"""


@query(O.with_(O.corpus(), O.strings(S.SHORT), _BOTH, O.maps([S.GAMMA]), O.linear_scores(5, 5, "1.0", True), O.ranked(True), then=O.identified(True)))
def encodings_identify(spark, sf):
    """Two models of each language, of its text in two encodings, stripped to one."""
    c = Corpus(spark, sf)
    strings = c.strings(S.SHORT)
    return named(strings, WINDOW.identify(strings, held(WINDOW.train(c.train(charsets=("UTF-8", "ISO-8859-1")))), S.GAMMA))


#: Models of each language; with 20, every source of a language has one of its own.
_PER_LANGUAGE = (1, 2, 4, 20)


def _scaling_sql(k: int) -> str:
    part = f"CAST(CAST(substring(source, 4) AS INTEGER) % {k} AS VARCHAR)"
    numbered = f"numbered_parts AS (SELECT *, language || CAST(dense_rank() OVER (PARTITION BY language ORDER BY {part}) AS VARCHAR) AS model FROM parts WHERE split = 'train')"
    rows = O.with_(O.corpus(), O.strings(S.SHORT), numbered, _NUMBERED_TRAIN.format(most=S.TRAIN_BYTES), O.byte_model(5, 5, 3500, True), O.maps([S.GAMMA]), O.linear_scores(5, 5, "1.0", True), O.ranked(True), then=f"""
SELECT {k} AS models_per_language, (SELECT count(DISTINCT model_id) FROM model) AS n_models, n_strings, n_errors, error_pct FROM ({O.SWEPT})""")
    return f"SELECT * FROM ({rows})"


@query("\nUNION ALL\n".join(map(_scaling_sql, _PER_LANGUAGE)))
def model_scaling(spark, sf):
    """Errors as models grow in number: sources dealt to one, two, four and twenty models of each language."""
    c = Corpus(spark, sf)
    strings, out = c.strings(S.SHORT), None
    for k in _PER_LANGUAGE:
        texts = train_texts(c.part("train").withColumn("source", (F.substring("source", 4, 4).cast("int") % k).cast("string")), S.TRAIN_BYTES, ("language", "source"))
        model = held(WINDOW.train(texts))
        row = E.error_rate(E.judged(strings, WINDOW.identify(strings, model, S.GAMMA, "vectorised")))
        row = row.crossJoin(model.agg(F.count_distinct("model_id").alias("n_models"))).select(F.lit(k).alias("models_per_language"), "n_models", "n_strings", "n_errors", r6("error_pct"))
        out = row if out is None else out.union(row)
    return out


@query(O.with_(O.corpus(), O.strings(), then=""" SELECT count(DISTINCT source) AS n_files, count(DISTINCT (language, source)) AS n_models, count(DISTINCT language) AS n_languages, (SELECT count(*) FROM strs) AS n_strings,
  (SELECT count(DISTINCT language) FROM strs) AS n_test_languages, (SELECT count(DISTINCT language) FROM parts WHERE split = 'dev') AS n_dev_languages FROM lines"""))
def corpus_totals(spark, sf):
    """Files (sources), models (one per language and source), languages and strings, and languages with test and dev sets."""
    c = Corpus(spark, sf)
    n = lambda *cols: F.count_distinct(*cols)
    return (c.lines.agg(n("source").alias("n_files"), n("language", "source").alias("n_models"), n("language").alias("n_languages"))
            .crossJoin(c.strings().agg(F.count("*").alias("n_strings"), n("language").alias("n_test_languages"))).crossJoin(c.part("dev").agg(n("language").alias("n_dev_languages"))))


def _texts_sql(source: str) -> str:
    return O.with_(O.corpus(), f"strs AS (SELECT * FROM ({source}))", O.train(), O.byte_model(5, 5, 3500, True), O.maps([S.GAMMA]), O.linear_scores(5, 5, "1.0", True), O.ranked(True), then="")


_PAGE_TEXT = """trim(regexp_replace(replace(replace(replace(replace(replace(replace(regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g'),
  '&nbsp;', ' '), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', ''''), '&amp;', '&'), '[ \\t\\n\\r]+', ' ', 'g'), ' ')"""


@query(_texts_sql(f"SELECT page_id AS sid, {_PAGE_TEXT} AS text, lower(nullif(regexp_extract(html, '(?i)<html[^>]*\\slang=[\"'']?([a-z]+)', 1), '')) AS truth FROM pages") + " SELECT s.sid AS page_id, s.truth, r.said AS language FROM strs s LEFT JOIN ranked r ON r.sid = s.sid AND r.place = 1")
def pages_identify(spark, sf):
    pages = table(spark, sf, "pages").select(F.col("page_id").alias("string_id"), html_text(F.col("html")).alias("text"), html_language(F.col("html")).alias("truth"))
    found = WINDOW.identify(pages, Corpus(spark, sf).model(WINDOW), S.GAMMA, "vectorised")
    return pages.select("string_id", "truth").join(found, "string_id", "left").select(F.col("string_id").alias("page_id"), "truth", "language")


@query(_texts_sql("SELECT conv_id * 1000 + turn AS sid, conv_id, turn, role, text FROM conversations") + " SELECT s.role, r.said AS language, count(*) AS n FROM strs s LEFT JOIN ranked r ON r.sid = s.sid AND r.place = 1 GROUP BY ALL")
def conversations_identify(spark, sf):
    turns = table(spark, sf, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("string_id"), "role", "text")
    language = udfs.identify_udf(WINDOW, Corpus(spark, sf).model(WINDOW), S.GAMMA)
    return turns.select("role", language(F.col("text")).alias("language")).groupBy("role", "language").agg(F.count("*").alias("n"))


@query(_JUDGED + f" SELECT quality, {_ERRORS} FROM judged LEFT JOIN labels USING (doc_id) GROUP BY quality")
def labels_vs_language(spark, sf):
    labels = table(spark, sf, "labels").select("doc_id", "quality")
    return _rows(spark, sf).join(labels, "doc_id", "left").groupBy("quality").agg(*E._errors()).withColumn("error_pct", F.round("error_pct", 6))


_STREAM = _texts_sql("""SELECT event_id AS sid, ts, user_id, text FROM events JOIN (SELECT row_number() OVER (ORDER BY conv_id) - 1 AS place, count(*) OVER () AS all_of_them, text
  FROM (SELECT conv_id, arg_min(text, turn) AS text FROM conversations WHERE text IS NOT NULL GROUP BY conv_id)) ON event_id % all_of_them = place""")
_SAID = ", said AS (SELECT s.ts, s.user_id, s.sid AS event_id, r.said AS language FROM strs s LEFT JOIN ranked r ON r.sid = s.sid AND r.place = 1)"


def _stream_rows(spark, sf):
    rows = strings_with_time(table(spark, sf, "events"), table(spark, sf, "conversations"))
    found = WINDOW.identify(rows.select(F.col("event_id").alias("string_id"), "text"), Corpus(spark, sf).model(WINDOW), S.GAMMA, "vectorised")
    return rows.join(found.select(F.col("string_id").alias("event_id"), "language"), "event_id").select("event_id", "ts", "user_id", "language")


def _plain_times(df: DataFrame, *names: str) -> DataFrame:
    return df.select(*[F.col(c).cast("timestamp_ntz").alias(c) if c in names else F.col(c) for c in df.columns])


@query(_STREAM + _SAID + """ SELECT time_bucket(INTERVAL '1 hour', ts) AS start, time_bucket(INTERVAL '1 hour', ts) + INTERVAL '1 hour' AS "end", language, count(*) AS n FROM said GROUP BY ALL""")
def events_language_tumbling(spark, sf):
    return _plain_times(language_counts(_stream_rows(spark, sf), "1 hour"), "start", "end")


@query(_STREAM + _SAID + """ SELECT start, start + INTERVAL '2 hours' AS "end", language, count(*) AS n FROM (SELECT time_bucket(INTERVAL '1 hour', ts) - INTERVAL '1 hour' * k AS start, language FROM said, (SELECT unnest([0, 1]) AS k)) GROUP BY ALL""")
def events_language_sliding(spark, sf):
    return _plain_times(language_counts(_stream_rows(spark, sf), "2 hours", "1 hour"), "start", "end")


@query(_STREAM + _SAID + """, marked AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM said WINDOW w AS (PARTITION BY language ORDER BY ts)),
grouped AS (SELECT *, sum(fresh) OVER (PARTITION BY language ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM marked)
SELECT min(ts) AS start, max(ts) + INTERVAL '30 minutes' AS "end", language, count(*) AS n FROM grouped GROUP BY language, g""")
def events_language_session(spark, sf):
    return _plain_times(language_counts(_stream_rows(spark, sf), "", session_gap="30 minutes"), "start", "end")


@query("""WITH versions AS (SELECT ts AS vts, event_type, event_id AS version FROM events WHERE event_id % 50 = 0)
SELECT e.event_id, e.event_type, v.version FROM events e ASOF LEFT JOIN versions v ON e.event_type = v.event_type AND e.ts >= v.vts WHERE e.event_id % 50 <> 0""")
def asof_model_version(spark, sf):
    """The version of a model (every fiftieth event of a type brings one) that is in force at each event."""
    events = table(spark, sf, "events")
    versions = events.filter("event_id % 50 = 0").select("ts", "event_type", F.col("event_id").alias("version"))
    return as_of(events.filter("event_id % 50 <> 0").select("event_id", "event_type", "ts"), versions, "ts", ["event_type"], "version").select("event_id", "event_type", "version")


@query("""SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 300000000""")
def interval_join_events(spark, sf):
    events = table(spark, sf, "events")
    left, right = events.select("user_id", F.col("event_id").alias("a"), "ts"), events.select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("ts2"))
    return interval_join(left, right, "ts", "ts2", "user_id", 300).filter("a < b").select("a", "b")


@query(O.with_(O.corpus(), O.strings(), then=""" SELECT band, count(*) AS n FROM strs JOIN (VALUES ('short', 25, 40), ('middle', 40, 60), ('long', 60, 400)) AS v(band, lo, hi) ON n_bytes >= lo AND n_bytes < hi GROUP BY band"""))
def length_bands(spark, sf):
    bands = spark.createDataFrame([("short", 25, 40), ("middle", 40, 60), ("long", 60, 400)], "band string, lo int, hi int")
    return range_join(Corpus(spark, sf).strings(), "n_bytes", bands, "lo", "hi", 32).groupBy("band").agg(F.count("*").alias("n"))


# Surroundings --------------------------------------------------------------------------------------------------------

@query("""WITH e AS (SELECT vec_id, label, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS i FROM embeddings),
z AS (SELECT vec_id, label, i, (x - avg(x) OVER (PARTITION BY vec_id)) / stddev_pop(x) OVER (PARTITION BY vec_id) AS z FROM (SELECT vec_id, label, CAST(x AS DOUBLE) AS x, i FROM e)),
c AS (SELECT label, i, avg(z) AS c FROM z GROUP BY label, i)
SELECT z.vec_id, z.label, round(sum(z * c), 4) AS dot FROM z JOIN c USING (label, i) GROUP BY ALL""")
def embedding_centroid_dot(spark, sf):
    return centroid_dots(table(spark, sf, "embeddings"))


def centroid_dots(vectors: DataFrame) -> DataFrame:
    """vec_id, label and the product of each standardised vector with its label's centre.

    Mean and deviation are bound by a lambda each: as columns, the optimizer would put them inside the loop over the
    numbers and make them anew for each of these. Centres are one row for each label and are broadcast.
    """
    once = lambda value, body: F.element_at(F.transform(F.array(value), body), 1)
    total = lambda values: F.aggregate(values, F.lit(0.0), lambda a, b: a + b)
    mean = lambda values: total(values) / F.size(values)
    deviation = lambda x, m: F.sqrt(mean(F.transform(x, lambda v: (v - m) * (v - m))))
    standard = lambda x: once(mean(x), lambda m: once(deviation(x, m), lambda s: F.transform(x, lambda v: (v - m) / s)))
    z = vectors.select("vec_id", "label", once(F.transform("embedding", lambda v: v.cast("double")), standard).alias("z"))
    centres = z.select("label", F.posexplode("z").alias("i", "v")).groupBy("label", "i").agg(F.avg("v").alias("c")).groupBy("label").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "c"))), lambda p: p["c"]).alias("c"))
    return z.join(F.broadcast(centres), "label").select("vec_id", "label", F.round(F.aggregate(F.zip_with("z", "c", lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b), 4).alias("dot"))


@query("""SELECT r_name, n_name, c_mktsegment, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue, count(DISTINCT o_orderkey) AS n_orders
FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE o_orderdate >= TIMESTAMP '1995-01-01' GROUP BY ALL""")
def star_join_revenue(spark, sf):
    t = partial(table, spark, sf)
    rows = (t("lineitem").join(t("orders").filter("o_orderdate >= timestamp'1995-01-01'"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
            .join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey")))
    return rows.groupBy("r_name", "n_name", "c_mktsegment").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"), F.count_distinct("o_orderkey").alias("n_orders"))


def _vocabulary(language: str) -> str:
    return f"SELECT gram FROM model WHERE model_id = '{language}'"


@query(O.with_(O.corpus(), O.train(), O.byte_model(5, 5, 3500, True), then=f""" SELECT 'both' AS part, gram FROM (({_vocabulary('de')}) INTERSECT ({_vocabulary('en')}))
UNION ALL SELECT 'only de', gram FROM (({_vocabulary('de')}) EXCEPT ({_vocabulary('en')}))"""))
def union_except_vocab(spark, sf):
    model = Corpus(spark, sf).model(WINDOW).select("model_id", F.hex("gram").alias("gram"))
    de, en = (model.filter(F.col("model_id") == x).select("gram") for x in ("de", "en"))
    return de.intersect(en).select(F.lit("both").alias("part"), "gram").union(de.subtract(en).select(F.lit("only de"), "gram"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def topk_orders(spark, sf):
    return table(spark, sf, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25)


@query("SELECT event_type, CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n, CAST(sum(CAST(round(value * 1000000) AS BIGINT)) AS BIGINT) AS micros, CAST(sum(CAST(round(value * 1000000) AS BIGINT)) AS DOUBLE) / count(*) / 1000000 AS mean FROM events GROUP BY ALL")
def json_props(spark, sf):
    """Values are summed as whole millionths: a sum of doubles depends on its order, and so would a mean rounded from it."""
    micros = F.sum(F.round(F.col("value") * 1000000).cast("bigint"))
    rows = table(spark, sf, "events").select("event_type", F.from_json("props", "k bigint").getField("k").alias("k"), "value").groupBy("event_type", "k")
    return rows.agg(F.count("*").alias("n"), micros.alias("micros")).withColumn("mean", F.col("micros").cast("double") / F.col("n") / 1000000)


@query(O.with_(O.corpus(), then=""" SELECT doc_id, line_no, language, EXISTS (SELECT 1 FROM parts t WHERE t.split = 'train' AND t.language = p.language AND t.text = p.text) AS leaked FROM parts p WHERE split = 'test'"""))
def semi_anti_leak(spark, sf):
    c = Corpus(spark, sf)
    held, known = c.part("test"), c.part("train").select("language", "text")
    mark = lambda how, v: held.join(known, ["language", "text"], how).select("doc_id", "line_no", "language", F.lit(v).alias("leaked"))
    return mark("left_semi", True).union(mark("left_anti", False))


@query("""SELECT event_type, event_id, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS d, round(percent_rank() OVER w, 6) AS p, CAST(ntile(4) OVER w AS INTEGER) AS q,
  round(avg(value) OVER (PARTITION BY event_type ORDER BY value, event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS smooth FROM events WINDOW w AS (PARTITION BY event_type ORDER BY value, event_id)""")
def window_ranks(spark, sf):
    w = Window.partitionBy("event_type").orderBy("value", "event_id")
    return table(spark, sf, "events").select("event_type", "event_id", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), F.round(F.percent_rank().over(w), 6).alias("p"), F.ntile(4).over(w).alias("q"),
                                             F.round(F.avg("value").over(w.rowsBetween(-2, 2)), 6).alias("smooth"))


@query("""SELECT n, gram, count(*) AS c FROM (SELECT n, substring(text, i, n) AS gram FROM (SELECT n, text, unnest(range(1, length(text) - n + 2)) AS i FROM documents, (SELECT CAST(unnest([1, 2]) AS INTEGER) AS n) ns)) GROUP BY n, gram""")
def grams_table_function_whole(spark, sf):
    """The SQL table function over the whole texts of all documents."""
    udfs.register(spark)
    table(spark, sf, "documents").createOrReplaceTempView("documents_for_grams")
    return spark.sql("SELECT g.n, g.gram, count(*) AS c FROM documents_for_grams d, LATERAL grams(d.text, 1, 2) g GROUP BY g.n, g.gram")


@query(None)
def gram_sketch_top(spark, sf):
    """Approximate commonest 5-grams per language from a sketch of fixed size."""
    grams = byte_grams(Corpus(spark, sf).train(), 5, 5).select("model_id", F.hex("gram").alias("gram"))
    return grams.groupBy("model_id").agg(F.expr("approx_top_k(gram, 20, 10000)").alias("top")).select("model_id", F.inline("top"))


@query("SELECT lang, count(*) AS n FROM documents WHERE CAST('0x' || substring(md5(CAST(doc_id AS VARCHAR)), 1, 4) AS INTEGER) % 10 < 3 GROUP BY lang")
def hash_sample(spark, sf):
    """A sample by a hash of the id (a sampling operator: the same rows at any partitioning)."""
    pick = F.conv(F.substring(F.md5(F.col("doc_id").cast("string")), 1, 4), 16, 10).cast("int") % 10 < 3
    return table(spark, sf, "documents").filter(pick).groupBy("lang").agg(F.count("*").alias("n"))


# Operators around the methods ------------------------------------------------------------------------------------------

@query(O.with_(O.corpus(), O.train(), O.char_model(1, 5, 400), then=""" SELECT gram, a.rnk IS NULL AS only_en, b.rnk IS NULL AS only_de, CAST(coalesce(abs(a.rnk - b.rnk), 400) AS INTEGER) AS penalty
FROM (SELECT gram, rnk FROM model WHERE model_id = 'de') a FULL JOIN (SELECT gram, rnk FROM model WHERE model_id = 'en') b USING (gram)"""))
def full_outer_fingerprints(spark, sf):
    """What each gram of two fingerprints costs: the rank difference, or the maximum where only one has it."""
    model = Corpus(spark, sf).model(RANKS)
    de, en = (model.filter(F.col("model_id") == x).select(F.hex("gram").alias("gram"), F.col("rank").alias(x)) for x in ("de", "en"))
    return de.join(en, "gram", "full_outer").select("gram", F.col("de").isNull().alias("only_en"), F.col("en").isNull().alias("only_de"), F.coalesce(F.abs(F.col("de") - F.col("en")), F.lit(400)).alias("penalty"))


def _shared_grams(how: str):
    def run(spark, sf):
        model = Corpus(spark, sf).model(WINDOW).select("model_id", F.hex("gram").alias("gram"), "cnt")
        left, right = model.filter("model_id = 'de'").select("gram", F.col("cnt").alias("de")), model.filter("model_id = 'en'").select("gram", F.col("cnt").alias("en"))
        return left.join(right.hint(how), "gram")
    return run


for _how in ("broadcast", "merge", "shuffle_hash"):
    query(O.with_(O.corpus(), O.train(), O.byte_model(5, 5, 3500, True), then=" SELECT gram, a.cnt AS de, b.cnt AS en FROM (SELECT gram, cnt FROM model WHERE model_id = 'de') a JOIN (SELECT gram, cnt FROM model WHERE model_id = 'en') b USING (gram)"),
          f"join_{_how}")(_shared_grams(_how))


@query("SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def theta_join_nations(spark, sf):
    """Pairs of a group by an inequality beside the equality (25 rows on either side)."""
    n = table(spark, sf, "nation")
    a, b = n.select(F.col("n_name").alias("a"), F.col("n_nationkey").alias("ka"), "n_regionkey"), n.select(F.col("n_name").alias("b"), F.col("n_nationkey").alias("kb"), "n_regionkey")
    return a.join(F.broadcast(b), "n_regionkey").filter("ka < kb").select("a", "b")


@query(O.with_(O.corpus(), O.train(), O.byte_model(5, 5, 3500, True), then=" SELECT model_id, count(DISTINCT gram) AS n_grams FROM model GROUP BY model_id"))
def distinct_grams(spark, sf):
    return Corpus(spark, sf).model(WINDOW).groupBy("model_id").agg(F.count_distinct("gram").alias("n_grams"))


@query(None)
def approx_distinct_grams(spark, sf):
    """Distinct 5-grams of each language's training text, from sketches of fixed size."""
    grams = byte_grams(Corpus(spark, sf).train(), 5, 5)
    return grams.groupBy("model_id").agg(F.approx_count_distinct("gram", 0.02).alias("n_grams"))


@query(_JUDGED + f" SELECT truth, source, CAST(grouping(truth, source) AS BIGINT) AS level, {_ERRORS} FROM judged GROUP BY GROUPING SETS ((truth), (source), ())")
def error_grouping_sets(spark, sf):
    _rows(spark, sf).createOrReplaceTempView("judged_strings")
    return spark.sql("""SELECT truth, source, grouping_id(truth, source) AS level, count(*) AS n_strings, count_if(wrong) AS n_errors, round(100 * count_if(wrong) / count(*), 6) AS error_pct
        FROM judged_strings GROUP BY truth, source GROUPING SETS ((truth), (source), ())""")


@query(_JUDGED + " SELECT truth, name, CAST(n AS BIGINT) AS n FROM (SELECT truth, count(*) AS n_strings, count(*) FILTER (wrong) AS n_errors FROM judged GROUP BY truth) UNPIVOT (n FOR name IN (n_strings, n_errors))")
def error_unpivot(spark, sf):
    return E.by_language(_rows(spark, sf)).select(F.col("language").alias("truth"), "n_strings", "n_errors").unpivot("truth", ["n_strings", "n_errors"], "name", "n")


@query("""SELECT event_id, first_value(event_id) OVER w AS first_id, last_value(event_id) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last_id,
  lead(event_id) OVER w AS next_id, lag(event_id, 2) OVER w AS before_id, nth_value(event_id, 2) OVER w AS second_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)""")
def window_analytic(spark, sf):
    """Neighbours of an event among those of its user."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, sf, "events").select("event_id", F.first("event_id").over(w).alias("first_id"), F.last("event_id").over(whole).alias("last_id"), F.lead("event_id").over(w).alias("next_id"),
                                             F.lag("event_id", 2).over(w).alias("before_id"), F.nth_value("event_id", 2).over(w).alias("second_id"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY s RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS day_before FROM (SELECT *, epoch_us(ts) // 1000000 AS s FROM events)")
def window_range_frame(spark, sf):
    """Events of the same user in the day up to each event: a frame of values, not of rows."""
    rows = table(spark, sf, "events").withColumn("s", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000))
    return rows.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-86400, Window.currentRow)).alias("day_before"))


_LABELS = "SELECT role AS x FROM conversations WHERE turn {}"


@query(f"""SELECT 'union' AS op, x, count(*) AS n FROM (({_LABELS.format('< 2')}) UNION ALL ({_LABELS.format('>= 1')})) GROUP BY x UNION ALL
SELECT 'intersect', x, count(*) FROM (({_LABELS.format('< 2')}) INTERSECT ALL ({_LABELS.format('>= 1')})) GROUP BY x UNION ALL
SELECT 'except', x, count(*) FROM (({_LABELS.format('>= 0')}) EXCEPT ALL ({_LABELS.format('>= 1')})) GROUP BY x""")
def set_ops_all(spark, sf):
    """Set operations that keep repeats."""
    rows = table(spark, sf, "conversations")
    part = lambda condition: rows.filter(f"turn {condition}").select(F.col("role").alias("x"))
    count = lambda op, df: df.groupBy("x").agg(F.count("*").alias("n")).select(F.lit(op).alias("op"), "x", "n")
    return (count("union", part("< 2").union(part(">= 1"))).union(count("intersect", part("< 2").intersectAll(part(">= 1")))).union(count("except", part(">= 0").exceptAll(part(">= 1")))))


@query("""SELECT a.n_name AS a, b.n_name AS b, CAST(levenshtein(a.n_name, b.n_name) AS INTEGER) AS edits, translate(a.n_name, 'AEIOU', '12345') AS digits, CAST(instr(a.n_name, '_') AS INTEGER) AS place, lpad(a.n_name, 12, '.') AS padded, reverse(a.n_name) AS backwards
FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey""")
def string_functions(spark, sf):
    pairs = theta_join_nations(spark, sf)
    return pairs.select("a", "b", F.levenshtein("a", "b").alias("edits"), F.translate("a", "AEIOU", "12345").alias("digits"), F.instr("a", "_").alias("place"), F.lpad("a", 12, ".").alias("padded"), F.reverse("a").alias("backwards"))


@query(None)
def bernoulli_sample(spark, sf):
    """A tenth of all documents, each drawn by itself (a sampling operator)."""
    return table(spark, sf, "documents").sample(0.1, 7).groupBy("lang").agg(F.count("*").alias("n"))


@query(None)
def stratified_sample(spark, sf):
    """Documents drawn with a share for each language (a sampling operator)."""
    return table(spark, sf, "documents").sampleBy("lang", {"de": 0.5, "en": 0.1, "es": 0.5, "fr": 0.5}, 7).groupBy("lang").agg(F.count("*").alias("n"))


@query("SELECT event_type, count(*) AS n, CAST(round(avg(floor(value)), 6) AS DOUBLE) AS mean FROM events GROUP BY event_type")
def udaf_mean(spark, sf):
    """A grouped aggregate in Python, called from SQL."""
    udfs.register(spark)
    table(spark, sf, "events").createOrReplaceTempView("events_for_mean")
    return spark.sql("SELECT event_type, count(value) AS n, round(m, 6) AS mean FROM (SELECT event_type, value, m FROM events_for_mean JOIN (SELECT event_type, posterior_mean(floor(value)) AS m FROM events_for_mean GROUP BY event_type) USING (event_type)) GROUP BY event_type, m")
