"""Each stage against brute force on what its predecessor kept; odd tables."""

import re

import corpus_pipeline
from gramlens.llm.common import Workspace


def shingles(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", t.lower())
    return {tuple(w[i:i + 5]) for i in range(len(w) - 4)} if len(w) > 4 else {tuple(w)} - {()}


def test_stages(spark):
    sf = "/root/testdata/sf0.01"
    space, docs = Workspace(spark, "test"), spark.read.parquet(f"{sf}/documents.parquet")
    kept = {}
    before = docs
    for name, stage in corpus_pipeline.STAGES:
        after = space.keep(stage(spark, before, sf), name)
        if name != "bpe":
            assert after.columns == docs.columns
        kept[name] = {r.doc_id: r for r in after.collect()}
        before = after
    first = {r.doc_id: r for r in docs.collect()}
    toxic = {r.doc_id for r in spark.read.parquet(f"{sf}/labels.parquet").filter("toxic = 1").collect()}
    gone = set(first) - set(kept["toxicity"])
    assert len(toxic & gone) > 0.6 * len(toxic) and len(gone) < 0.3 * len(first)
    assert set(kept["line_dedup"]) == set(kept["toxicity"])
    sets = {i: shingles(r.text) for i, r in kept["line_dedup"].items()}
    alive = {i: sets[i] for i in kept["near_dedup"]}
    index = {}
    for i, s in sets.items():
        for x in s:
            index.setdefault(x, set()).add(i)
    near = lambda a, b: 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])
    for i, s in sets.items():
        links = {j for x in s for j in index[x] if j != i and near(i, j)}
        if i not in alive:
            assert links
        elif s:
            assert not links & set(alive)
    items = [r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    for i, r in kept["near_dedup"].items():
        assert (i not in kept["decontamination"]) == any(t in r.text for t in items)
    assert set(kept["bpe"]) == set(kept["decontamination"])


def test_empty_table(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, "/root/testdata/sf0.001").count() == 0


def test_odd_rows_and_names(spark, tmp_path):
    """Null and very long texts, repeated rows and columns whose names clash pass every stage whole."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    docs.sparkSession.read.parquet("/root/testdata/sf0.001/labels.parquet").write.parquet(f"{tmp_path}/labels.parquet")
    spark.read.parquet("/root/testdata/sf0.001/benchmark.parquet").write.parquet(f"{tmp_path}/benchmark.parquet")
    long = " ".join(f"word{i}" for i in range(120_000))
    odd = spark.createDataFrame([(9001, None, "en", "s", 0), (9002, "", "en", None, 0), (9003, long, "en", "s", len(long)), (9004, "a plain short text of its own", None, "s", 29), (9004, "a plain short text of its own", None, "s", 29), (None, "a text without an id", "en", "s", 20)], docs.schema)
    names = {"a.b": "dotted", "__k1": "k", "__r": "r", "__d": "d", "__gone": "g", "toxicity": "t", "score": "s", "__h": "h"}
    rows = docs.union(odd).selectExpr("*", *[f"'{v}' as `{k}`" for k, v in names.items()])
    for name, stage in corpus_pipeline.STAGES:
        after = stage(spark, rows, str(tmp_path))
        after.write.parquet(f"{tmp_path}/{name}")
        after = spark.read.parquet(f"{tmp_path}/{name}")
        ids = {r[0] for r in after.select("doc_id").collect()}
        assert {9001, 9002, 9003, 9004, None} <= ids, name
        if name != "bpe":
            assert after.columns == rows.columns, name
            got = after.filter("doc_id = 9004").select(*[f"`{k}`" for k in names]).first()
            assert list(got) == list(names.values()), name
        rows = after
    counts = {r.doc_id: r.n_tokens for r in rows.collect()}
    assert counts[9001] == counts[9002] == 0 and counts[9003] >= 120_000
