"""Held-out accuracy, features against plain loops, odd rows."""

import numpy as np
import pyarrow as pa

from gramlens.llm.common import slices
from gramlens.llm.native import bounded_sample
from gramlens.llm.toxicity import Model, compact, features, fit, score, score_slice, train, train_from, training_labels, training_rows


def test_features_are_those_of_single_texts():
    texts = ["Ab cd, ef", "", None, "ab", "é x y z", "ab cd ef"]
    batch = pa.RecordBatch.from_arrays([pa.array(texts)], names=["text"])
    (lo, hi, data, offsets), = slices(batch, "text")
    row, slot = features(data, offsets)
    alone = {}
    for k, t in enumerate(texts):
        one = pa.RecordBatch.from_arrays([pa.array([t or ""])], names=["text"])
        alone[k] = sorted(s for *_, d, o in slices(one, "text") for s in features(d, o)[1])
    assert {k: sorted(slot[row == k]) for k in range(len(texts))} == alone
    assert alone[0] == alone[5] and len(alone[4]) == 4 + 3 + 2 and alone[1] == []


def test_held_out_accuracy(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    model = train(training_rows(docs, labels))
    held = score(docs, model).join(labels, "doc_id").filter("crc32(cast(doc_id as string)) % 3 = 1").select("score", "toxic").toPandas()
    hit = (held.score >= 0.7) == (held.toxic == 1)
    recall = (held.score[held.toxic == 1] >= 0.7).mean()
    precision = held.toxic[held.score >= 0.7].mean()
    print("accuracy", hit.mean(), "recall", recall, "precision", precision, "weights", len(model.slots))
    assert hit.mean() > 0.95 and recall > 0.85 and precision > 0.9


def test_rows(spark):
    docs = spark.createDataFrame([(1, None, 2), (2, "", 2), (2, "", 2), (None, "x " * 40_000, 2)], "doc_id long, text string, score int")
    empty = Model(np.zeros(0, np.int64), np.zeros(0, np.float32), 0.0)
    assert [r.score for r in score(docs, empty).collect()] == [0.5] * 4
    none = training_rows(docs, spark.createDataFrame([], "doc_id long, toxic int"))
    model = train(none)
    assert len(model.slots) == 0 and score(docs.limit(0), model).count() == 0


def test_fit_equals_plain_ftrl():
    """The vectorised update against the published one, coordinate by coordinate."""
    rng = np.random.default_rng(2)
    rows = [np.unique(rng.integers(0, 40, rng.integers(1, 9))) for _ in range(120)]
    labels = np.array([float(3 in r or 17 in r) for r in rows])
    alpha, beta, l1, l2, epochs, seed = 0.5, 1.0, 0.3, 0.2, 3, 7
    slots, weights, bias = fit(rows, labels, alpha, beta, l1, l2, epochs, seed)
    z, n = {}, {}

    def weight(i, lasso):
        zi, ni = z.get(i, 0.0), n.get(i, 0.0)
        return 0.0 if abs(zi) <= lasso else -(zi - np.sign(zi) * lasso) / ((beta + ni ** 0.5) / alpha + l2)

    order = np.random.default_rng(seed)
    for _ in range(epochs):
        for k in order.permutation(len(rows)):
            w = {**{int(i): weight(int(i), l1) for i in rows[k]}, "bias": weight("bias", 0.0)}
            g = 1 / (1 + np.exp(-sum(w.values()))) - labels[k]
            for i, wi in w.items():
                old = n.get(i, 0.0)
                z[i] = z.get(i, 0.0) + g - ((old + g * g) ** 0.5 - old ** 0.5) / alpha * wi
                n[i] = old + g * g
    want = {i: weight(i, l1) for i in z if i != "bias" and abs(z[i]) > l1}
    assert dict(zip(slots.tolist(), np.round(weights, 5).tolist())).keys() == want.keys() and len(want) > 2
    assert np.allclose([want[i] for i in slots.tolist()], weights, atol=1e-5) and abs(bias - weight("bias", 0.0)) < 1e-9


def test_scores_equal_plain_sums():
    texts = ["ab cd ef", "", "cd", "é ab ab", "ab " * 3000]
    batch = pa.RecordBatch.from_arrays([pa.array(texts)], names=["text"])
    (_, _, data, offsets), = slices(batch, "text")
    row, slot = features(data, offsets)
    rng = np.random.default_rng(1)
    weight = {int(s): float(np.float32(rng.normal())) for s in np.unique(slot)[::2]}
    model = Model(np.array(list(weight)), np.array(list(weight.values()), np.float32), -0.25)
    want = [1 / (1 + np.exp(0.25 - sum(weight.get(s, 0.0) for s in set(slot[row == k].tolist())))) for k in range(len(texts))]
    assert np.allclose(score_slice(data, offsets, model.dense(), -0.25), want, atol=1e-6)


def test_bounded_sample(spark):
    """Never more than the bound, the same rows at any partitioning; repeated rows once, null ids not at all."""
    rows = spark.range(20_000).selectExpr("id div 2 as id", "concat('t', id div 4) as text", "1 as label").union(spark.createDataFrame([(None, "x", 1)] * 3, "id long, text string, label int"))
    few = bounded_sample(rows, "id", "text", 500)
    a, b = ({(r.id, r.text) for r in few.repartition(k).collect()} for k in (1, 7))
    assert a == b and len(a) == 500 and few.count() == 500
    assert bounded_sample(rows, "id", "text", 50_000).count() == 10_000


def test_training_reads_texts_where_they_are(spark):
    """The same model as from joined rows, also with several labels and repeated rows."""
    rows = [(k, f"w{k % 7} bad{k % 3} common words {k}", 4) for k in range(300)] + [(5, "w5 bad2 common words 5", 4), (7, "another text", 4), (None, "bad0", 4)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n int")
    labels = spark.createDataFrame([(k, int(k % 3 == 0)) for k in range(250)] + [(4, 1), (None, 1), (9, None), (9000, 1)], "doc_id long, toxic int")
    for most in (60, 16_000):
        a, b = train(training_rows(docs, labels), most), train(docs.selectExpr("doc_id as id", "text"), most, labels=training_labels(labels))
        assert a.slots.tolist() == b.slots.tolist() and a.weights.tolist() == b.weights.tolist() and a.bias == b.bias and len(a.slots)
    c = train_from(docs, labels)
    assert c.slots.tolist() == b.slots.tolist()
    dense = b.dense()
    got = {r.doc_id: r.s for r in score(docs.limit(20), b, name="s").collect()}
    for k, t, _ in rows[:20]:
        batch = pa.RecordBatch.from_arrays([pa.array([t])], names=["text"])
        (_, _, data, offsets), = slices(batch, "text")
        assert got[k] == score_slice(data, offsets, dense, b.bias)[0]


def test_state_of_training_is_that_of_the_slots_that_occur():
    rng = np.random.default_rng(3)
    rows = [np.unique(rng.integers(0, 1 << 24, 9)).astype(np.int32) for _ in range(80)]
    rows = [np.unique(np.append(r, 77)) if k % 2 else r for k, r in enumerate(rows)]
    labels = np.arange(80) % 2.0
    want = fit(rows, labels, 0.5, 1.0, 0.3, 0.2, 3, 7)
    few = list(rows)
    slots = compact(few)
    got = fit(few, labels, 0.5, 1.0, 0.3, 0.2, 3, 7, len(slots))
    assert max(map(max, few)) < len(slots) == len(np.unique(np.concatenate(rows)))
    assert slots[got[0]].tolist() == want[0].tolist() and got[1].tolist() == want[1].tolist() and got[2] == want[2]


def test_batches_of_texts_are_small(spark):
    import corpus_pipeline

    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    try:
        for said, want in (("10000", "1000"), ("77", "77")):
            spark.conf.set(name, said)
            corpus_pipeline.bpe(spark, spark.createDataFrame([(1, "a")], "doc_id long, text string"), "")
            assert spark.conf.get(name) == want
    finally:
        spark.conf.set(name, before)
