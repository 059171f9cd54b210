"""Sweeps over mapping parameters: one pass over the data for many maps, tuning, tables and curves.

For the linear identifiers, for rank penalties and for the expected form of Bayes, all maps of a pass share the scan,
the grams and the join with the model; each map is one more column of the aggregation. Hashed vectors and sampled Bayes
are swept on the vectorised engine, where all maps share the slot counts of a string, or its draws.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from gramlens.functions.mappings import IDENTITY, Mapping, penalty_table
from gramlens.operators.evaluate import error_rate, judged
from gramlens.operators.identifiers import HashedVector, Linear, RankPenalty, SampledBayes
from gramlens.operators.vectorised import winners

#: Maps of one pass; more would make the generated aggregation too large to compile.
PER_PASS = 32


def gammas(lo: float = 0.1, hi: float = 3.0, step: float = 0.1) -> list[Mapping]:
    return [Mapping("gamma", round(lo + k * step, 6)) for k in range(round((hi - lo) / step) + 1)]


def taus(lo: float = -2.0, hi: float = 10.0, step: float = 1.0, kind: str = "loglike") -> list[Mapping]:
    return [Mapping(kind, round(lo + k * step, 6)) for k in range(round((hi - lo) / step) + 1)]


def wide_scores(ident, strings: DataFrame, model: DataFrame, maps: list[Mapping]) -> DataFrame:
    """(string_id, model_id, s0, s1, ...): the scores under every map, from one pass."""
    k = range(len(maps))
    if isinstance(ident, Linear):
        values = model.select("model_id", "n", "gram", *[(ident.factor() * m.column(F.col("p"))).alias(f"v{i}") for i, m in enumerate(maps)])
        bag = ident.occurrences(strings).groupBy("string_id", "n", "gram").agg(F.count("*").alias("c"))
        return bag.join(values, ["n", "gram"]).groupBy("string_id", "model_id").agg(*[F.sum(F.col("c") * F.col(f"v{i}")).alias(f"s{i}") for i in k])
    if isinstance(ident, RankPenalty):
        most, own = ident.largest(model), ident.fingerprints(strings)
        table = model.sparkSession.range(most + 1).select(F.col("id").cast("int").alias("distance"))
        for i, m in enumerate(maps):
            table = table.join(F.broadcast(penalty_table(model.sparkSession, most, m).withColumnRenamed("penalty", f"v{i}")), "distance")
        met = own.join(model.select("model_id", "gram", F.col("rank").alias("mrank")), "gram").select("string_id", "model_id", F.least(F.abs(F.col("rank") - F.col("mrank")), F.lit(most)).alias("distance"))
        paid = met.join(F.broadcast(table), "distance").groupBy("string_id", "model_id").agg(F.count("*").alias("common"), *[F.sum(f"v{i}").alias(f"p{i}") for i in k])
        sizes = own.groupBy("string_id").agg(F.count("*").alias("mine")).crossJoin(F.broadcast(model.groupBy("model_id").agg(F.count("*").alias("theirs"))))
        both = sizes.join(paid, ["string_id", "model_id"], "left").withColumn("c", F.coalesce("common", F.lit(0)))
        alone = F.lit(most) * (F.col("mine") - F.col("c") + (F.col("theirs") - F.col("c") if ident.absent == "either" else F.lit(0)))
        return both.select("string_id", "model_id", *[(F.coalesce(f"p{i}", F.lit(0)) + alone).cast("double").alias(f"s{i}") for i in k])
    if isinstance(ident, SampledBayes) and ident.mode == "expected":
        from gramlens.functions.grams import char_grams

        bag = char_grams(strings.select("string_id", "text"), ident.lo, ident.hi).groupBy("string_id", F.encode("gram", "UTF-8").alias("gram")).agg(F.count("*").alias("c"))
        values = model.select("model_id", "gram", *[F.ln(m.column(F.col("p")) + F.lit(ident.offset_mean)).alias(f"v{i}") for i, m in enumerate(maps)])
        met = bag.join(values, "gram").groupBy("string_id", "model_id").agg(F.sum("c").alias("n"), *[F.sum(F.col("c") * F.col(f"v{i}")).alias(f"p{i}") for i in k])
        pairs = bag.groupBy("string_id").agg(F.sum("c").alias("all")).crossJoin(F.broadcast(model.select("model_id").distinct())).join(met, ["string_id", "model_id"], "left")
        rest = (F.col("all") - F.coalesce("n", F.lit(0))) * F.ln(F.lit(ident.offset_mean))
        return pairs.select("string_id", "model_id", *[(F.coalesce(f"p{i}", F.lit(0.0)) + rest).alias(f"s{i}") for i in k])
    out = None  # an identifier of one's own: map by map
    for i, m in enumerate(maps):
        one = ident.scores(strings, model, m).withColumnRenamed("score", f"s{i}")
        out = one if out is None else out.join(one, ["string_id", "model_id"])
    return out


def _best(wide: DataFrame, n: int, highest: bool) -> DataFrame:
    """(string_id, l0, l1, ...): the winning language under every map."""
    language = F.regexp_replace("model_id", "[0-9]+$", "")
    key = lambda i: F.struct((F.round(f"s{i}", 9) * (-1 if highest else 1)).alias("k"), language.alias("l"), F.col("model_id").alias("m"))
    found = wide.groupBy("string_id").agg(*[F.min(key(i)).alias(f"b{i}") for i in range(n)])
    return found.select("string_id", *[F.col(f"b{i}.l").alias(f"l{i}") for i in range(n)])


def _param(m: Mapping) -> Column:
    return F.lit(None if m.param is None else float(m.param)).cast("double")


def _rows(strings: DataFrame, best: DataFrame, maps: list[Mapping]) -> DataFrame:
    truth = strings.select("string_id", F.col("language").alias("truth")).join(best, "string_id", "left")
    wrong = lambda i: F.count_if(~F.coalesce(F.col(f"l{i}") == F.col("truth"), F.lit(False)))
    one = truth.agg(F.count("*").alias("n_strings"), F.array(*[F.struct(F.lit(m.kind).alias("kind"), _param(m).alias("param"), wrong(i).alias("n_errors")) for i, m in enumerate(maps)]).alias("all"))
    return one.select("n_strings", F.inline("all")).select("kind", "param", "n_strings", "n_errors", (100 * F.col("n_errors") / F.col("n_strings")).alias("error_pct"))


def sweep(strings: DataFrame, model: DataFrame, ident, maps: list[Mapping], engine: str = "relational") -> DataFrame:
    """One row per map: kind, param, n_strings, n_errors, error_pct.

    engine="vectorised" scores on Arrow batches against a broadcast model of checked size, whatever the identifier.
    """
    out = None
    for lo in range(0, len(maps), PER_PASS):
        some = maps[lo:lo + PER_PASS]
        if engine == "vectorised" or isinstance(ident, HashedVector) or isinstance(ident, SampledBayes) and ident.mode == "sampled":
            part = _rows(strings, winners(ident, strings, model, some), some)
        else:
            part = _rows(strings, _best(wide_scores(ident, strings, model, some), len(some), ident.highest), some)
        out = part if out is None else out.union(part)
    return out


def distance_from_identity(m: Mapping) -> float:
    """How far a map's parameter is from no map: |g - 1|, or t itself, which tends to the identity as it falls."""
    return abs(m.param - 1) if m.kind == "gamma" else m.param if m.param is not None else float("-inf")


def best_map(rows: list, maps: list[Mapping]) -> Mapping:
    """Fewest errors; of equal ones the map nearest to the identity."""
    errors = {(r.kind, r.param): r.n_errors for r in rows}
    return min(maps, key=lambda m: (errors[m.kind, m.param], distance_from_identity(m)))


def finer(m: Mapping, step: float) -> list[Mapping]:
    """Nine points on either side of a map's parameter, and itself."""
    near = [round(m.param + k * step, 6) for k in range(-9, 10)]
    return [Mapping(m.kind, p, m.scale) for p in near if m.kind != "gamma" or p > 0]


def tune(dev: DataFrame, model: DataFrame, ident, coarse: list[Mapping], fine_step: float | None = None) -> Mapping:
    """The best map on development strings, from a coarse grid and a finer one of ten points on either side."""
    first = best_map(sweep(dev, model, ident, coarse).collect(), coarse)
    if fine_step is None or first.param is None:
        return first
    near = finer(first, fine_step)
    return best_map(sweep(dev, model, ident, near).collect(), near)


def tune_kinds(dev: DataFrame, model: DataFrame, ident, grids: dict[str, list[Mapping]], fine: dict[str, float] | None = None, engine: str = "vectorised") -> dict[str, Mapping]:
    """As `tune`, for several kinds of map at once: one sweep over all coarse grids and one over all finer points."""
    every = [m for grid in grids.values() for m in grid]
    rows = sweep(dev, model, ident, every, engine).collect()
    best = {kind: best_map(rows, grid) for kind, grid in grids.items()}
    if not fine:
        return best
    near = {kind: finer(m, fine[kind]) for kind, m in best.items()}
    rows = sweep(dev, model, ident, [m for grid in near.values() for m in grid], engine).collect()
    return {kind: best_map(rows, grid) for kind, grid in near.items()}


def tuning_gap(dev_rows: DataFrame, test_rows: DataFrame) -> DataFrame:
    """Per kind: parameter chosen on dev and on test, and how many more errors the former makes on test."""
    def chosen(rows: DataFrame, name: str) -> DataFrame:
        near = F.when(F.col("kind") == "gamma", F.abs(F.col("param") - 1)).otherwise(F.col("param"))
        return rows.groupBy("kind").agg(F.min(F.struct("n_errors", near.alias("far"), "param")).alias("b")).select("kind", F.col("b.param").alias(name))
    both = chosen(dev_rows, "dev_param").join(chosen(test_rows, "test_param"), "kind")
    at = lambda c, name: test_rows.select("kind", F.col("param").alias(c), F.col("error_pct").alias(name))
    return both.join(at("dev_param", "dev_tuned_pct"), ["kind", "dev_param"]).join(at("test_param", "test_tuned_pct"), ["kind", "test_param"]).withColumn("gap_pct", F.col("dev_tuned_pct") - F.col("test_tuned_pct")).select(
        "kind", "dev_param", "test_param", "dev_tuned_pct", "test_tuned_pct", "gap_pct")


def moving_error(rows: DataFrame, reach: int = 1) -> DataFrame:
    """The curve with a moving mean over neighbouring parameters."""
    w = Window.partitionBy("kind").orderBy("param").rowsBetween(-reach, reach)
    return rows.withColumn("smooth_pct", F.avg("error_pct").over(w))
