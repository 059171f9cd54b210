"""Joins, measures, functions, readers and the entry module."""

import math

import pytest
from pyspark.sql import Window, functions as F

from gramlens.functions import udfs
from gramlens.functions.grams import barrier_grams, byte_grams, char_grams, collapse_blanks
from gramlens.functions.mappings import Mapping, register_mapping
from gramlens.operators import evaluate as E
from gramlens.operators.identifiers import Identifier, WindowSum
from gramlens.operators.joins import as_of, interval_join, range_join
from gramlens.operators.training import rank_of_count, top_grams
from gramlens.plans import queries as Q
from gramlens.plans.sweep import sweep
from gramlens.sources.tables import load_model, read_documents, read_lines, read_raw, save_bucketed, save_model, save_predictions


def test_grams(spark):
    df = spark.createDataFrame([(1, "éab"), (2, ""), (3, None)], "id long, text string")
    assert sorted((r.n, r.gram) for r in char_grams(df, 2, 3).collect()) == [(2, "ab"), (2, "éa"), (3, "éab")]
    assert sorted(bytes(r.gram) for r in byte_grams(df, 3, 3).collect()) == sorted([b"\xc3\xa9a", b"\xa9ab"])
    assert [bytes(r.gram) for r in byte_grams(df, 3, 3, "ISO-8859-1").collect()] == [b"\xe9ab"]
    cut = spark.createDataFrame([("abc  d\x01e f",)], "text string")
    assert sorted(bytes(r.gram) for r in barrier_grams(cut, 2, "drop").collect()) == [b" f", b"ab", b"bc", b"e "]
    assert len(barrier_grams(cut, 2).collect()) == 3 + 1 + 3
    assert cut.select(collapse_blanks(F.lit("\t a \t b  "))).first()[0] == "a b"


def test_joins(spark):
    left = spark.createDataFrame([(1, "a", 10), (2, "a", 20), (3, "b", 5), (4, "a", 9)], "id long, k string, t long")
    right = spark.createDataFrame([("a", 10, "x"), ("a", 15, "y"), ("b", 6, "z")], "k string, t long, v string")
    assert {r.id: r.v for r in as_of(left, right, "t", ["k"], "v").collect()} == {1: "x", 2: "y", 3: None, 4: None}
    e = spark.createDataFrame([(i, 1, i * 100) for i in range(12)], "id long, u long, s long").withColumn("ts", F.timestamp_seconds("s"))
    pairs = interval_join(e.select("u", F.col("id").alias("a"), "ts"), e.select("u", F.col("id").alias("b"), F.col("ts").alias("t2")), "ts", "t2", "u", 250).filter("a < b").collect()
    assert sorted((r.a, r.b) for r in pairs) == sorted((a, b) for a in range(12) for b in range(a + 1, 12) if (b - a) * 100 <= 250)
    bands = spark.createDataFrame([("lo", 0, 10), ("hi", 10, 35)], "name string, a long, b long")
    assert sorted((r.id, r.name) for r in range_join(left, "t", bands, "a", "b", 8).collect()) == [(1, "hi"), (2, "hi"), (3, "lo"), (4, "lo")]


def test_measures(spark):
    rows = spark.createDataFrame([("en", "en", False), ("en", "de", True), ("de", "de", False), ("de", None, True)], "truth string, language string, wrong boolean")
    assert tuple(E.error_rate(rows).first()) == (4, 2, 50.0)
    assert {(r.language, r.precision, r.recall) for r in E.by_language(rows).collect()} == {("en", 100.0, 50.0), ("de", 50.0, 50.0)}
    assert {tuple(r) for r in E.confusion(rows).collect()} == {("en", "en", 1), ("en", "de", 1), ("de", "de", 1), ("de", "none", 1)}
    changed = spark.range(1).select(E.relative_change(F.lit(10.0), F.lit(4.0)), E.relative_change(F.lit(0.0), F.lit(4.0))).first()
    assert tuple(changed) == (-60.0, None)


def test_low_values_are_spread(spark):
    texts = spark.createDataFrame([("m", "the dog and the cat and the tree and the street then the other")], "model_id string, text string")
    model = WindowSum.of(3).train(texts)
    gaps = lambda m: [r.gap for r in E.spacing(model, m).orderBy("rank").collect() if r.gap]
    flat, spread = gaps(Mapping()), gaps(Mapping("gamma", 0.3))
    assert spread[-1] / spread[0] > flat[-1] / flat[0]


def test_window_limit_is_pushed(spark):
    df = spark.createDataFrame([("m", 3, bytearray(b"abc"), 1)], "model_id string, n int, gram binary, cnt long")
    spark.conf.set("spark.sql.optimizer.windowGroupLimitThreshold", "10000")
    try:
        assert "WindowGroupLimit" in top_grams(df, 3500)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.optimizer.windowGroupLimitThreshold")


def test_readers(spark, tmp_path):
    model = WindowSum.of(3).train(spark.createDataFrame([("en", "the dog")], "model_id string, text string"))
    save_model(model, f"{tmp_path}/model")
    back = load_model(spark, f"{tmp_path}/model", Mapping("gamma", 0.5)).collect()
    assert len(back) == model.count() and all(math.isclose(r.v, math.sqrt(r.p)) for r in back)
    (tmp_path / "a.txt").write_bytes("één\ntwee".encode("latin-1"))
    assert read_raw(spark, f"{tmp_path}/a.txt", "ISO-8859-1").first().text == "één\ntwee"
    (tmp_path / "b.txt").write_text("one\ntwo")
    assert read_lines(spark, f"{tmp_path}/b.txt", "en", "s").first().text == "one\ntwo"
    docs = spark.createDataFrame([(1, 'a "b"\nc', "en", "s", 7)], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    for kind in ("parquet", "json"):
        save_predictions(docs, f"{tmp_path}/{kind}", kind)
        assert read_documents(spark, f"{tmp_path}/{kind}", kind).collect() == docs.collect()
    docs.write.option("header", True).option("escape", '"').csv(f"{tmp_path}/csv")
    assert read_documents(spark, f"{tmp_path}/csv", "csv").collect() == docs.collect()


def test_functions(spark):
    texts = spark.createDataFrame([("en", "the dog and the cat"), ("fr", "le chien et le chat")], "model_id string, text string")
    said = udfs.identify_udf(WindowSum(size=None), WindowSum(size=None).train(texts))
    assert [r[0] for r in spark.createDataFrame([("the cat",), ("le chat",), (None,)], "t string").coalesce(1).select(said("t")).collect()] == ["en", "fr", None]
    udfs.register(spark)
    assert spark.sql("SELECT * FROM grams('abc', 2, 3)").count() == 3
    assert spark.createDataFrame([(1, 0.25), (1, 0.75)], "k int, v double").groupBy("k").agg(udfs.posterior_mean("v")).first()[1] == 0.5


def test_entry(spark):
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    rows = entry.entry(spark).collect()
    assert rows and rows[0].n_strings > 0


@pytest.mark.parametrize("missing", [True, False])
def test_stands_alone(missing, tmp_path):
    """Without the text operators and the pipeline, the entry module still imports."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parent.parent
    shutil.copytree(root / "gramlens", tmp_path / "gramlens")
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    if missing:
        shutil.rmtree(tmp_path / "gramlens" / "llm", ignore_errors=True)
    elif (root / "corpus_pipeline.py").exists():
        shutil.copy(root / "corpus_pipeline.py", tmp_path)
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(sorted(e.queries())[:3], len(e.queries()))"], cwd=tmp_path, capture_output=True, text=True, env={"PATH": "/usr/bin", "PYTHONPATH": str(tmp_path)})
    assert said.returncode == 0, said.stderr


def test_choice_of_grams_needs_no_setting(spark):
    """At Spark's own settings, the first choice is made in parts of a model, so no task sorts a whole vocabulary."""
    df = spark.range(20_000).selectExpr("concat('m', id % 2) as model_id", "4 as n", "cast(concat('g', id div 2) as binary) as gram", "cast(1 + (id * 7919) % 50 as long) as cnt")
    got = top_grams(df, 3500)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Window [row_number") >= 2 and "pmod(xxhash64(gram" in plan
    rows = {m: [(r.gram, r["rank"]) for r in got.filter(F.col("model_id") == m).orderBy("rank").collect()] for m in ("m0", "m1")}
    for m, some in rows.items():
        want = [r.gram for r in df.filter(F.col("model_id") == m).orderBy(F.desc("cnt"), "gram").limit(3500).collect()]
        assert [g for g, _ in some] == want and [k for _, k in some] == list(range(1, 3501))


def test_rank_of_count(spark):
    df = spark.createDataFrame([("m", bytearray(b"a"), 3), ("m", bytearray(b"c"), 5), ("m", bytearray(b"b"), 3)], "model_id string, gram binary, cnt long")
    assert {bytes(r.gram): r["rank"] for r in rank_of_count(df).collect()} == {b"c": 1, b"a": 2, b"b": 3}


def test_long_texts_and_chunk_edges(spark):
    text = "".join(chr(97 + (i * i) % 26) if i % 7 else "é" for i in range(1000))
    df = spark.createDataFrame([(1, text, 9), (2, "ab", 9), (3, "", 9), (4, None, 9)], "id long, text string, n int").drop("n")
    assert sorted((r.id, r.pos, r.gram) for r in char_grams(df, 1, 5).collect()) == sorted((k, i + 1, t[i:i + n]) for k, t in ((1, text), (2, "ab")) for n in range(1, 6) for i in range(len(t) - n + 1))
    raw = text.encode()
    assert sorted(bytes(r.gram) for r in byte_grams(df.filter("id = 1"), 3, 4).collect()) == sorted(raw[i:i + n] for n in (3, 4) for i in range(len(raw) - n + 1))


def test_a_mapped_model_is_used_as_it_is(spark, tmp_path):
    """The map applied when the model is read gives what the map applied at scoring gives, on both engines."""
    ident, gamma = WindowSum.of(3), Mapping("gamma", 0.4)
    model = ident.train(spark.createDataFrame([("en", "the dog and the cat"), ("fr", "le chien et le chat")], "model_id string, text string"))
    strings = spark.createDataFrame([(1, "the cat"), (2, "le chat"), (3, "zz")], "string_id long, text string")
    save_model(model, f"{tmp_path}/m")
    read = load_model(spark, f"{tmp_path}/m", gamma)
    for engine in ("relational", "vectorised"):
        want, got = ({r.string_id: (r.language, r.score and round(r.score, 9)) for r in df.collect()} for df in (ident.identify(strings, model, gamma, engine), ident.identify(strings, read, engine=engine)))
        assert want == got and want[1][0] == "en"
    with pytest.raises(ValueError):
        ident.identify(strings, read, gamma)


def test_bucketed_models_join_without_a_shuffle(spark):
    model = WindowSum.of(3).train(spark.createDataFrame([("en", "the dog and the cat"), ("fr", "le chien et le chat")], "model_id string, text string"))
    for name in ("model_a", "model_b"):
        save_bucketed(model, name, 4)
    try:
        joined = spark.table("model_a").join(spark.table("model_b").hint("merge"), "gram")
        assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString() and joined.count() > 0
    finally:
        for name in ("model_a", "model_b"):
            spark.sql(f"DROP TABLE {name}")


def test_variants_keep_their_ids(spark):
    texts = spark.createDataFrame([("pt1", "o comboio e o autocarro"), ("pt2", "o trem e o onibus"), ("es", "el tren y el autobus")], "model_id string, text string")
    strings = spark.createDataFrame([(1, "o trem e o"), (2, "o comboio e o")], "string_id long, text string")
    ident = WindowSum.of(3)
    model = ident.train(texts)
    for engine in ("relational", "vectorised"):
        assert {r.string_id: r.language for r in ident.identify(strings, model, engine=engine).collect()} == {1: "pt", 2: "pt"}
        told = {r.string_id: (r.language, r.margin) for r in ident.variants().identify(strings, model, engine=engine).collect()}
        assert {k: v[0] for k, v in told.items()} == {1: "pt2", 2: "pt1"} and all(v[1] is not None for v in told.values())
    assert ident.granularity == "language"


class Overlap(Identifier):
    """An identifier of one's own: shared distinct words."""

    def least(self):
        return 1

    def train(self, texts):
        return texts.select("model_id", F.explode(F.split("text", " ")).alias("w")).groupBy("model_id", "w").agg(F.count("*").alias("cnt")).withColumn("p", F.col("cnt") / F.sum("cnt").over(Window.partitionBy("model_id")))

    def scores(self, strings, model, mapping=Mapping()):
        words = strings.select("string_id", F.explode(F.split("text", " ")).alias("w"))
        return words.join(model.select("model_id", "w", mapping.column(F.col("p")).alias("v")), "w").groupBy("string_id", "model_id").agg(F.sum("v").alias("score"))


def test_ones_own_identifier_and_mapping(spark):
    """Both take part in identification, sweeps and tuning like those that come along."""
    register_mapping("square_root", lambda x, k: F.sqrt(x) * k, lambda x, k: x ** 0.5 * k)
    texts = spark.createDataFrame([("en", "the dog and the cat"), ("fr", "le chien et le chat")], "model_id string, text string")
    strings = spark.createDataFrame([(1, "the cat", "en"), (2, "et le", "fr"), (3, "dog le le", "fr")], "string_id long, text string, language string")
    ident, maps = Overlap(), [Mapping(), Mapping("square_root", 2.0), Mapping("gamma", 0.5)]
    model = ident.train(texts)
    assert [r.language for r in ident.identify(strings, model, maps[1]).orderBy("string_id").collect()] == ["en", "fr", "fr"]
    rows = {(r.kind, r.param): r.n_errors for r in sweep(strings, model, ident, maps).collect()}
    assert rows == {("identity", None): 0, ("square_root", 2.0): 0, ("gamma", 0.5): 0}
    linear = WindowSum.of(3)
    one = linear.train(texts)
    for engine in ("relational", "vectorised"):
        assert linear.identify(strings, one, Mapping("square_root", 1.0), engine).select("string_id", "language").collect() == linear.identify(strings, one, Mapping("gamma", 0.5), engine).select("string_id", "language").collect()


def test_approximate_counts_are_near(spark, sf):
    """Sketches against exact counts."""
    grams = byte_grams(Q.Corpus(spark, sf).train(), 5, 5).groupBy("model_id", F.hex("gram").alias("gram")).agg(F.count("*").alias("c")).collect()
    exact = {}
    for r in grams:
        exact.setdefault(r.model_id, {})[r.gram] = r.c
    for r in Q.QUERIES["approx_distinct_grams"](spark, sf).collect():
        assert abs(r.n_grams - len(exact[r.model_id])) < 0.1 * len(exact[r.model_id])
    top = Q.QUERIES["gram_sketch_top"](spark, sf).collect()
    for m, counts in exact.items():
        said = {r.item: r["count"] for r in top if r.model_id == m}
        least = sorted(counts.values(), reverse=True)[:20][-1]
        assert all(c >= least - 0.01 * sum(counts.values()) for c in (counts[g] for g in said)) and all(abs(c - counts[g]) <= 0.01 * sum(counts.values()) for g, c in said.items())


def test_samples(spark, sf):
    n = {r.lang: r["count"] for r in spark.read.parquet(f"{sf}/documents.parquet").groupBy("lang").count().collect()}
    few = {r.lang: r.n for r in Q.QUERIES["stratified_sample"](spark, sf).collect()}
    assert all(few[x] <= n[x] for x in few) and 0 < sum(r.n for r in Q.QUERIES["bernoulli_sample"](spark, sf).collect()) < sum(n.values()) / 3


def test_centroid_dots_equal_plain_loops(spark):
    """Also the plan: no mean or deviation is made inside the loop over the numbers of a vector."""
    import numpy as np

    from gramlens.plans.queries import centroid_dots

    x = np.random.default_rng(5).normal(size=(30, 8))
    vectors = spark.createDataFrame([(k, k % 3, v.tolist()) for k, v in enumerate(x)], "vec_id long, label int, embedding array<float>")
    z = x.astype(np.float32).astype(float)
    z = (z - z.mean(1, keepdims=True)) / z.std(1, keepdims=True)
    centre = {c: z[np.arange(30) % 3 == c].mean(0) for c in range(3)}
    rows = centroid_dots(vectors)
    got = {r.vec_id: r.dot for r in rows.collect()}
    assert all(abs(got[k] - z[k] @ centre[k % 3]) < 1e-4 for k in range(30)) and len(got) == 30
    assert "strategy=broadcast" in rows._jdf.queryExecution().optimizedPlan().toString()
