"""The sampled identifier with all its trials and draws, against plain loops."""

import hashlib
import math

import pytest

from gramlens.functions.mappings import IDENTITY, Mapping
from gramlens.operators.identifiers import SampledBayes
from gramlens.operators.vectorised import draws_used
from gramlens.plans import queries as Q
from gramlens.plans.sweep import sweep

TEXTS = [("de", 0, "der hund und die katze laufen"), ("en", 0, "the dog and the cat run"), ("fr", 0, "le chien et le chat courent")]
STRINGS = ["the cat and the dog", "le chat", "hund und katze", "x", "qq zz", "the le die"]


def uniform(*parts):
    return (int(hashlib.md5(":".join(map(str, (0, *parts))).encode()).hexdigest()[:12], 16) + 0.5) / 2 ** 48


def loops(model, f, who, text):
    """Mean distribution over seven trials of at most 1000 draws, and mean draws."""
    grams = [text[i:i + n] for n in (1, 2, 3) for i in range(len(text) - n + 1)]
    names, total, used = sorted(model), {m: 0.0 for m in model}, 0
    for trial in range(1, 8):
        gauss = math.sqrt(-2 * math.log(uniform(who, trial, "a"))) * math.cos(2 * math.pi * uniform(who, trial, "b"))
        offset, logs = max(5e-6 + 5e-7 * gauss, 1e-12), {m: 0.0 for m in names}
        for draw in range(1, 1001):
            g = grams[int(uniform(who, trial, draw) * len(grams))]
            for m in names:
                logs[m] += math.log((f(model[m][g]) if g in model[m] else 0.0) + offset)
            if draw % 5 == 0:
                top = max(logs.values())
                e = {m: math.exp(v - top) for m, v in logs.items()}
                p = {m: v / sum(e.values()) for m, v in e.items()}
                if max(p.values()) > 0.99999:
                    break
        used += draw
        for m in names:
            total[m] += p[m] / 7
    return total, used / 7


@pytest.mark.parametrize("mapping,f", [(IDENTITY, lambda p: p), (Mapping("gamma", 0.27), lambda p: p ** 0.27)], ids=str)
def test_full_trials_and_draws(spark, mapping, f):
    ident = Q.DRAWN
    model = ident.train(spark.createDataFrame(TEXTS, "model_id string, line_no long, text string")).cache()
    plain = {}
    for r in model.collect():
        plain.setdefault(r.model_id, {})[bytes(r.gram).decode()] = r.p
    strings = spark.createDataFrame(list(enumerate(STRINGS)), "string_id long, text string")
    said = {r.string_id: r.score for r in ident.identify(strings, model, mapping, "vectorised").collect()}
    used = {r.string_id: r.draws for r in draws_used(SampledBayes(), strings, model, mapping).collect()}
    for k, text in enumerate(STRINGS):
        want, draws = loops(plain, f, k, text)
        assert said[k] == pytest.approx(max(want.values()), abs=1e-9) and used[k] == draws
    assert max(used.values()) > 40


def test_draws_of_all_strings(spark, sf):
    c = Q.Corpus(spark, sf)
    strings, model, ident = c.strings().select("string_id", "text", "language").collect(), {}, SampledBayes()
    for r in c.model(ident).collect():
        model.setdefault(r.model_id, {})[bytes(r.gram).decode()] = r.p
    sums = {}
    for r in strings:
        sums.setdefault(r.language, []).append(loops(model, lambda p: p, r.string_id, r.text)[1])
    got = {r.language: r.mean_draws for r in Q.bayes_draws_used(spark, sf).collect()}
    assert got == {k: pytest.approx(sum(v) / len(v), abs=1e-6) for k, v in sums.items()}


def test_sweep_draws(spark):
    texts = spark.createDataFrame(TEXTS, "model_id string, line_no long, text string")
    model, plain = Q.DRAWN.train(texts).cache(), {}
    for r in model.collect():
        plain.setdefault(r.model_id, {})[bytes(r.gram).decode()] = r.p
    truth = ["en", "de", "de", "en", "fr", "fr"]
    strings = spark.createDataFrame([(k, t, x) for k, (t, x) in enumerate(zip(STRINGS, truth))], "string_id long, text string, language string")
    maps = [IDENTITY, Mapping("gamma", 0.27)]
    for row, f in zip(sweep(strings, model, Q.QUERIES["sweep_gamma_bayes_sampled"].keywords["ident"], maps).collect(), (lambda p: p, lambda p: p ** 0.27)):
        said = [min((-round(v, 9), m) for m, v in loops(plain, f, k, t)[0].items())[1] for k, t in enumerate(STRINGS)]
        assert (row.n_strings, row.n_errors) == (len(STRINGS), sum(a != b for a, b in zip(said, truth)))
    for name in ("sweep_loglike_bayes_sampled", "table_large_bayes_sampled", "table_open_bayes_sampled"):
        assert name in Q.QUERIES and name not in Q.ORACLES
