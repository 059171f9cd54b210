"""Five n-gram language identifiers, each trained, scored and mapped in its own way.

Every identifier has train(texts) -> model table, scores(strings, model, mapping) -> (string_id, model_id, score), built
from joins and aggregations, and identify(...), which picks the best. identify(engine="vectorised") broadcasts the model
in packed form (after a check of its size) and scores Arrow batches without a shuffle: the path for large inputs.

Strings without any evidence (too short, or no known gram) get a null language and a status that says so.
"""

from __future__ import annotations

from copy import copy
from dataclasses import dataclass
from typing import ClassVar

from pyspark.sql import Column, DataFrame, Window, functions as F

from gramlens.functions.grams import barrier_grams, byte_grams, char_grams, collapse_blanks
from gramlens.functions.mappings import IDENTITY, Mapping, penalty_table
from gramlens.operators.training import best_of, count_grams, drop_contained, probabilities, top_grams

#: Model entries up to which a packed model is broadcast: at about 20 bytes each, 160 MB.
BROADCAST_ENTRIES = 8_000_000


def _finish(strings: DataFrame, best: DataFrame, evidence: DataFrame | None, short: Column) -> DataFrame:
    out = strings.select("string_id", short.alias("__short")).join(best, "string_id", "left")
    seen = F.col("score").isNotNull()
    if evidence is not None:
        out = out.join(evidence.withColumn("__seen", F.lit(True)), "string_id", "left")
        seen = F.coalesce(F.col("__seen"), F.lit(False))
    status = F.when(F.col("__short"), "too_short").when(seen, "ok").otherwise("no_evidence")
    null = lambda c: F.when(seen & ~F.col("__short"), F.col(c)).alias(c)
    return out.select("string_id", *[null(c) for c in ("language", "model_id", "score", "margin")], status.alias("status"))


class Identifier:
    """What all identifiers share.

    An identifier of one's own needs least() (bytes of the shortest string it takes), train(texts) -> a table with
    model_id, and scores(strings, model, mapping) -> (string_id, model_id, score); `highest` says which end wins.
    Everything in operators.evaluate and plans.sweep then works with it.

    granularity tells what a prediction names: "language" (model ids without their closing digits, so that the models
    of a language don't compete) or "model" (regional and other variants keep their own id).
    """

    highest: ClassVar[bool] = True
    granularity: ClassVar[str] = "language"

    def variants(self) -> Identifier:
        """The same identifier, telling models of one language apart."""
        out = copy(self)
        object.__setattr__(out, "granularity", "model")
        return out

    def identify(self, strings: DataFrame, model: DataFrame, mapping: Mapping = IDENTITY, engine: str = "relational") -> DataFrame:
        """One row per string: language, model_id, score, margin to the runner-up language, status."""
        if engine == "vectorised":
            from gramlens.operators.vectorised import identify

            return identify(self, strings, model, mapping)
        scores = self.scores(strings, model, mapping)
        return _finish(strings, best_of(scores, self.highest, granularity=self.granularity), None, self.too_short())

    def too_short(self) -> Column:
        return F.coalesce(F.octet_length("text"), F.lit(0)) < self.least()

    def collected(self, model: DataFrame):
        """The model as an Arrow table; refused, not cut, beyond the bound for a broadcast."""
        table = model.limit(BROADCAST_ENTRIES + 1).toArrow()
        if table.num_rows > BROADCAST_ENTRIES:
            raise ValueError(f"more than {BROADCAST_ENTRIES} model entries are too many to broadcast; use the relational engine")
        return table


@dataclass(frozen=True)
class Linear(Identifier):
    """Sum over gram occurrences of weight(length) * f(probability): an inner product of text and model."""

    lo: int = 3
    hi: int = 6
    size: int | None = 3500
    weight: str = "linear"
    affix_ratio: float | None = None
    blanks: bool = False

    def least(self) -> int:
        return self.lo

    def train(self, texts: DataFrame) -> DataFrame:
        counts = probabilities(count_grams(texts, self.lo, self.hi, blanks=self.blanks))
        if self.affix_ratio is not None:
            counts = drop_contained(counts, self.affix_ratio)
        return top_grams(counts, self.size).select("model_id", "n", "gram", "cnt", "p", "rank")

    def factor(self) -> Column:
        n = F.col("n").cast("double")
        return {"linear": n, "constant": F.lit(1.0), "square": n * n}[self.weight]

    def weighted(self, model: DataFrame, mapping: Mapping, p: str = "p") -> DataFrame:
        """The map is applied once per model entry, never per lookup; values mapped when the model was read (v) are used as they are."""
        if "v" in model.columns:
            if mapping.kind != "identity":
                raise ValueError("the model was read with a map applied; a second one would be applied on top")
            return model.select("model_id", "n", "gram", (self.factor() * F.col("v")).alias("v"))
        return model.select("model_id", "n", "gram", (self.factor() * mapping.column(F.col(p))).alias("v"))

    def occurrences(self, strings: DataFrame) -> DataFrame:
        text = collapse_blanks(F.col("text")) if self.blanks else F.col("text")
        return byte_grams(strings.select("string_id", text.alias("text")), self.lo, self.hi).select("string_id", "n", "gram")

    def scores(self, strings: DataFrame, model: DataFrame, mapping: Mapping = IDENTITY) -> DataFrame:
        bag = self.occurrences(strings).groupBy("string_id", "n", "gram").agg(F.count("*").alias("c"))
        return bag.join(self.weighted(model, mapping), ["n", "gram"]).groupBy("string_id", "model_id").agg(F.sum(F.col("c") * F.col("v")).alias("score"))


class LengthWeighted(Linear):
    """Byte 3- to 6-grams, each occurrence weighted by its length."""


@dataclass(frozen=True)
class WindowSum(Linear):
    """Bytes n-grams of one length in a sliding window over lines with collapsed blanks; plain sums."""

    lo: int = 5
    hi: int = 5
    weight: str = "constant"
    blanks: bool = True

    @staticmethod
    def of(n: int, size: int | None = 3500) -> WindowSum:
        return WindowSum(lo=n, hi=n, size=size)


@dataclass(frozen=True)
class RankPenalty(Identifier):
    """Rank fingerprints of character 1- to 5-grams; the model with the lowest sum of rank differences wins.

    A gram that only one side has costs the maximum: the largest fingerprint of the models ("largest") or always 400
    ("fixed400", kept to show what that does). absent="either" charges one-sided grams of both sides, "input" those of
    the string only. Penalties may be mapped as shares of the maximum; a table of all of them is made once.
    """

    highest: ClassVar[bool] = False
    lo: int = 1
    hi: int = 5
    size: int = 400
    max_penalty: str = "largest"
    absent: str = "either"

    def __post_init__(self):
        if self.max_penalty not in ("largest", "fixed400") or self.absent not in ("either", "input"):
            raise ValueError("max_penalty is largest or fixed400, absent is either or input")

    def least(self) -> int:
        return 1

    def train(self, texts: DataFrame) -> DataFrame:
        return top_grams(count_grams(texts, self.lo, self.hi, "char"), self.size).select("model_id", "n", "gram", "cnt", F.lit(None).cast("double").alias("p"), "rank")

    def fingerprints(self, strings: DataFrame) -> DataFrame:
        """(string_id, gram, rank): the string's own ranked grams."""
        counts = char_grams(strings.select("string_id", "text"), self.lo, self.hi).groupBy("string_id", F.encode("gram", "UTF-8").alias("gram")).agg(F.count("*").alias("cnt"))
        return counts.withColumn("rank", F.row_number().over(Window.partitionBy("string_id").orderBy(F.desc("cnt"), "gram"))).filter(F.col("rank") <= self.size).select("string_id", "gram", "rank")

    def largest(self, model: DataFrame) -> int:
        """The most that one gram may cost: one small number for all models."""
        if self.max_penalty == "fixed400":
            return 400
        return int(model.groupBy("model_id").count().agg(F.coalesce(F.max("count"), F.lit(0))).first()[0])

    def scores(self, strings: DataFrame, model: DataFrame, mapping: Mapping = IDENTITY) -> DataFrame:
        most = self.largest(model)
        own = self.fingerprints(strings)
        met = own.join(model.select("model_id", "gram", F.col("rank").alias("mrank")), "gram").select("string_id", "model_id", F.abs(F.col("rank") - F.col("mrank")).alias("distance"))
        if mapping.kind == "identity":
            met = met.withColumn("penalty", F.col("distance"))
        else:
            table = penalty_table(model.sparkSession, most, mapping)
            met = met.withColumn("distance", F.least("distance", F.lit(most))).join(F.broadcast(table), "distance")
        common = met.groupBy("string_id", "model_id").agg(F.sum("penalty").alias("paid"), F.count("*").alias("common"))
        # One-sided grams are counted, not joined: sizes of both sides less twice what they share.
        sizes = own.groupBy("string_id").agg(F.count("*").alias("mine")).crossJoin(F.broadcast(model.groupBy("model_id").agg(F.count("*").alias("theirs"))))
        alone = F.col("mine") - F.col("c") + (F.col("theirs") - F.col("c") if self.absent == "either" else F.lit(0))
        return (sizes.join(common, ["string_id", "model_id"], "left").withColumn("c", F.coalesce("common", F.lit(0)))
                .select("string_id", "model_id", (F.coalesce("paid", F.lit(0)) + F.lit(most) * alone).cast("double").alias("score")))


@dataclass(frozen=True)
class HashedVector(Identifier):
    """Byte 6-grams, cut at barriers, counted in CRC-32 slots; standardised tables compared by their inner product.

    Counts are mapped as shares of their sum and scaled back, on both sides, before standardising. Only slots that are
    not empty are stored: with mean m and deviation s over all N slots, z . z' = (sum x x' - N m m') / (s s').
    """

    n: int = 6
    slots: int = 4096
    top: int | None = 1500
    boundary: str = "truncate"

    def least(self) -> int:
        return 1

    def slot(self, gram: str = "gram") -> Column:
        return (F.crc32(F.col(gram)) % self.slots).cast("int")

    def train(self, texts: DataFrame) -> DataFrame:
        grams = barrier_grams(texts.select("model_id", "text"), self.n, self.boundary).groupBy("model_id", "gram").agg(F.count("*").alias("cnt"))
        kept = top_grams(grams, self.top)
        return kept.groupBy("model_id", self.slot().alias("slot")).agg(F.sum("cnt").alias("cnt"))

    def string_slots(self, strings: DataFrame) -> DataFrame:
        return barrier_grams(strings.select("string_id", "text"), self.n, self.boundary).groupBy("string_id", self.slot().alias("slot")).agg(F.count("*").alias("cnt"))

    def standard(self, counts: DataFrame, key: str, mapping: Mapping) -> DataFrame:
        """The counts with x (mapped) and, per table, mean m and deviation s over all slots."""
        total = counts.groupBy(key).agg(F.sum("cnt").alias("__t"))
        x = F.col("__t") * mapping.column(F.col("cnt") / F.col("__t"))
        rows = counts.join(total, key).withColumn("x", x)
        mean = rows.groupBy(key).agg((F.sum("x") / self.slots).alias("m"), F.sum(F.col("x") * F.col("x")).alias("__xx"))
        return rows.join(mean.withColumn("s", F.sqrt(F.greatest(F.col("__xx") / self.slots - F.col("m") * F.col("m"), F.lit(0.0)))), key).select(key, "slot", "x", "m", "s")

    def scores(self, strings: DataFrame, model: DataFrame, mapping: Mapping = IDENTITY) -> DataFrame:
        a = self.standard(self.string_slots(strings), "string_id", mapping)
        b = self.standard(model, "model_id", mapping).select("model_id", "slot", F.col("x").alias("y"))
        products = a.select("string_id", "slot", "x").join(b, "slot").groupBy("string_id", "model_id").agg(F.sum(F.col("x") * F.col("y")).alias("xy"))
        one = a.select("string_id", "m", "s").dropDuplicates(["string_id"])
        two = self.standard(model, "model_id", mapping).groupBy("model_id").agg(F.first("m").alias("mm"), F.first("s").alias("ms"))
        pairs = one.crossJoin(F.broadcast(two)).join(products, ["string_id", "model_id"], "left").filter((F.col("s") > 0) & (F.col("ms") > 0))
        return pairs.select("string_id", "model_id", ((F.coalesce("xy", F.lit(0.0)) - self.slots * F.col("m") * F.col("mm")) / (F.col("s") * F.col("ms"))).alias("score"))


@dataclass(frozen=True)
class SampledBayes(Identifier):
    """Naive Bayes over character 1- to 3-grams.

    mode="expected": the sum over all occurrences of ln(f(p) + offset). mode="sampled": several trials draw grams at
    random with replacement, each with an offset of its own; every renorm_every draws the products are normalised and a
    trial ends once one model holds stop_mass or after max_draws; the trials' distributions are averaged. Draws and
    offsets are hashes of (seed, string, trial, draw), so neither partitions nor retries change a result.
    """

    lo: int = 1
    hi: int = 3
    trials: int = 7
    max_draws: int = 1000
    offset_mean: float = 5e-6
    offset_sd: float = 5e-7
    renorm_every: int = 5
    stop_mass: float = 0.99999
    seed: int = 0
    mode: str = "sampled"
    denominator: str = "per_length"

    def least(self) -> int:
        return 1

    def train(self, texts: DataFrame) -> DataFrame:
        counts = probabilities(count_grams(texts, self.lo, self.hi, "char"), self.denominator)
        return counts.withColumn("rank", F.lit(None).cast("int")).select("model_id", "n", "gram", "cnt", "p", "rank")

    def bag(self, strings: DataFrame) -> DataFrame:
        """Occurrences in order: string_id, k (from 0), gram."""
        grams = char_grams(strings.select("string_id", "text"), self.lo, self.hi).select("string_id", "n", "pos", F.encode("gram", "UTF-8").alias("gram"))
        return grams.withColumn("k", F.row_number().over(Window.partitionBy("string_id").orderBy("n", "pos")) - 1).select("string_id", "k", "gram")

    def scores(self, strings: DataFrame, model: DataFrame, mapping: Mapping = IDENTITY) -> DataFrame:
        return self.expected(strings, model, mapping) if self.mode == "expected" else self.sampled(strings, model, mapping).select("string_id", "model_id", "score")

    def expected(self, strings: DataFrame, model: DataFrame, mapping: Mapping) -> DataFrame:
        bag = char_grams(strings.select("string_id", "text"), self.lo, self.hi).groupBy("string_id", F.encode("gram", "UTF-8").alias("gram")).agg(F.count("*").alias("c"))
        total = bag.groupBy("string_id").agg(F.sum("c").alias("all"))
        v = model.select("model_id", "gram", F.ln(mapping.column(F.col("p")) + F.lit(self.offset_mean)).alias("v"))
        met = bag.join(v, "gram").groupBy("string_id", "model_id").agg(F.sum(F.col("c") * F.col("v")).alias("known"), F.sum("c").alias("n"))
        pairs = total.crossJoin(F.broadcast(model.select("model_id").distinct())).join(met, ["string_id", "model_id"], "left")
        rest = (F.col("all") - F.coalesce("n", F.lit(0))) * F.ln(F.lit(self.offset_mean))
        return pairs.select("string_id", "model_id", (F.coalesce("known", F.lit(0.0)) + rest).alias("score"))

    def uniform(self, *parts: Column) -> Column:
        """A number in (0, 1) that the parts decide."""
        text = F.concat_ws(":", F.lit(str(self.seed)), *[p.cast("string") for p in parts])
        return (F.conv(F.substring(F.md5(text.cast("binary")), 1, 12), 16, 10).cast("double") + 0.5) / F.lit(float(1 << 48))

    def sampled(self, strings: DataFrame, model: DataFrame, mapping: Mapping) -> DataFrame:
        """(string_id, model_id, score, draws): mean posterior over the trials and mean draws used."""
        bag = self.bag(strings)
        sizes = bag.groupBy("string_id").agg(F.count("*").alias("size"))
        trials = sizes.withColumn("trial", F.explode(F.sequence(F.lit(1), F.lit(self.trials))))
        gauss = F.sqrt(-2 * F.ln(self.uniform(F.col("string_id"), F.col("trial"), F.lit("a")))) * F.cos(2 * F.lit(3.141592653589793) * self.uniform(F.col("string_id"), F.col("trial"), F.lit("b")))
        trials = trials.withColumn("offset", F.greatest(F.lit(self.offset_mean) + F.lit(self.offset_sd) * gauss, F.lit(1e-12)))
        draws = trials.withColumn("draw", F.explode(F.sequence(F.lit(1), F.lit(self.max_draws))))
        draws = draws.withColumn("k", F.floor(self.uniform(F.col("string_id"), F.col("trial"), F.col("draw")) * F.col("size")).cast("int")).join(bag, ["string_id", "k"])
        v = model.select("model_id", "gram", mapping.column(F.col("p")).alias("v"))
        pairs = draws.crossJoin(F.broadcast(model.select("model_id").distinct())).join(v, ["model_id", "gram"], "left")
        # Sums of logarithms within one stretch between renormalisations, then running sums over the stretches.
        at = F.least(F.ceil(F.col("draw") / self.renorm_every) * self.renorm_every, F.lit(self.max_draws)).alias("at")
        stretch = pairs.groupBy("string_id", "trial", "model_id", at).agg(F.sum(F.ln(F.coalesce("v", F.lit(0.0)) + F.col("offset"))).alias("l"))
        run = Window.partitionBy("string_id", "trial", "model_id").orderBy("at").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        logs = stretch.withColumn("l", F.sum("l").over(run))
        point = Window.partitionBy("string_id", "trial", "at")
        post = logs.withColumn("e", F.exp(F.col("l") - F.max("l").over(point))).withColumn("p", F.col("e") / F.sum("e").over(point)).withColumn("top", F.max("p").over(point))
        ends = post.groupBy("string_id", "trial").agg(F.min(F.when((F.col("top") > self.stop_mass) | (F.col("at") == self.max_draws), F.col("at"))).alias("at"))
        return post.join(ends, ["string_id", "trial", "at"]).groupBy("string_id", "model_id").agg(F.avg("p").alias("score"), F.avg("at").alias("draws"))


IDENTIFIERS = {"sampled_bayes": SampledBayes, "rank_penalty": RankPenalty, "hashed_vector": HashedVector, "length_weighted": LengthWeighted, "window_sum": WindowSum}
