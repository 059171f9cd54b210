"""Base counts against plain loops, held-out accuracy, odd rows."""

import math
import random
import re

import numpy as np

from gramlens.llm.quality import FEATURES, DecisionList, _cover, judge, labelled_rows, learn

WORD = r"[^\x20\x09-\x0D]+"


def plain(text):
    text = text or ""
    w = re.findall(WORD, text)
    windows = [tuple(w[i:i + 5]) for i in range(len(w) - 4)]
    covered = {i + k for i, x in enumerate(windows) if windows.count(x) > 1 for k in range(5)} if len(windows) < 3000 else None
    lines = [x for x in text.split("\n") if re.search(WORD, x)]
    return len(w), sum(map(len, w)), sum(text.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), None if covered is None else len(covered)


def test_base_counts(spark, sf):
    rng = random.Random(2)
    texts = [None, "", " \n\t", "a b c d e", "é" * 10, "a " * 40, "\x1c\x85\xa0 x\x0bq"] + ["".join(rng.choice(["a ", "b ", "c ", "\n", "#", "$x", "É", "\t", "d e f g h "]) for _ in range(rng.randrange(60))) for _ in range(300)]
    texts += [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    docs = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, n_words int")
    for r in judge(docs, DecisionList()).collect():
        want = plain(texts[r.doc_id])
        got = (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words)
        assert got[:4] == want[:4] and (want[4] is None or got[4] == want[4]), (texts[r.doc_id], got, want)
        assert r.base_failed == (r.n_words < 10 or 100 * r.n_repeat_words > 20 * r.n_words) and r.kept == (not r.base_failed)


def test_long_repeats(spark):
    docs = spark.createDataFrame([(1, "a b c d e f " * 8000), (1, "x " * 50_000)], "doc_id long, text string")
    assert sorted(r.n_repeat_words for r in judge(docs, DecisionList()).collect()) == [48_000, 50_000]
    assert judge(docs.limit(0), DecisionList()).count() == 0


def test_learned_list(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    rules = learn(labelled_rows(docs, labels))
    print(rules)
    seen = judge(docs, rules).join(labels, "doc_id").select("kept", "base_failed", "quality").toPandas()
    good, bad = seen[seen.quality == 1], seen[seen.quality == 0]
    print("good kept", good.kept.mean(), "bad rejected", 1 - bad.kept.mean(), "base only", bad.base_failed.mean(), len(good), len(bad))
    assert rules.rules and good.kept.mean() > 0.97 and bad.kept.mean() < 0.2


def test_no_labels(spark):
    docs = spark.createDataFrame([(1, "a b c")], "doc_id long, text string")
    assert learn(labelled_rows(docs, spark.createDataFrame([], "doc_id long, quality int"))) == DecisionList()


def test_held_out_accuracy(spark):
    """Learnt on two thirds of the labelled rows, judged on the rest."""
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    fold = "crc32(cast(doc_id as string)) % 3 = 1"
    rules = learn(labelled_rows(docs, labels.filter(f"not {fold}")))
    held = judge(docs, rules).join(labels.filter(fold), "doc_id").select("kept", "quality").toPandas()
    good, bad = held[held.quality == 1], held[held.quality == 0]
    print("good kept", good.kept.mean(), "bad rejected", 1 - bad.kept.mean(), len(good), len(bad))
    assert len(bad) > 50 and good.kept.mean() > 0.95 and bad.kept.mean() < 0.25


def test_cover_against_plain_loops(spark):
    """Grown conditions have the largest gain of all thresholds, pruning the best worth, on rows that plain loops count."""
    rng = np.random.default_rng(5)
    n = 600
    value = {f: np.round(rng.random(n), 2) for f in FEATURES}
    bad = ((value["symbol_share"] > 0.7) & (value["mean_word_chars"] <= 0.5)) | (value["digit_share"] > 0.9)
    held = rng.random(n) < 0.33
    rows = spark.createDataFrame([(*(float(value[f][i]) for f in FEATURES), bool(bad[i]), bool(held[i])) for i in range(n)], ", ".join(f"{f} double" for f in FEATURES) + ", bad boolean, held boolean")
    options = dict(bins=24, max_rules=4, max_conditions=3, min_precision=0.85, min_covered=4)
    got = _cover(rows, **options)
    edges = {}
    for f in FEATURES:
        cuts = rows.selectExpr(f"percentile_approx({f}, array({', '.join(f'{i / 24}D' for i in range(24))}), 10000) a", f"percentile_approx(case when bad then {f} end, array({', '.join(f'{i / 24}D' for i in range(24))}), 10000) b").first()
        edges[f] = sorted({*cuts.a, *cuts.b})
    holds = lambda c: value[c[0]] > c[2] if c[1] else value[c[0]] <= c[2]
    left, rules = np.ones(n, bool), []
    while len(rules) < 4:
        rule, inside = [], left & ~held
        while len(rule) < 3:
            p0, n0 = (inside & bad).sum(), (inside & ~bad).sum()
            if not p0 or not n0:
                break
            best = (1e-9, None)
            for f in FEATURES:
                for e in edges[f]:
                    for above in (False, True):
                        c = inside & holds((f, above, e))
                        a, b = (c & bad).sum(), (c & ~bad).sum()
                        if a >= 4 and (g := a * (math.log2(a / (a + b)) - math.log2(p0 / (p0 + n0)))) > best[0] + 1e-12:
                            best = (g, (f, above, e))
            if best[1] is None:
                break
            rule.append(best[1])
            inside = inside & holds(best[1])
        if not rule:
            break
        covers = [left & np.logical_and.reduce([holds(c) for c in rule[:k]]) for k in range(1, len(rule) + 1)]
        worth = [((c & held & bad).sum() - (c & held & ~bad).sum()) / max(1, (c & held).sum()) for c in covers]
        k = max(range(len(rule)), key=lambda i: (worth[i], -i))
        if (covers[k] & bad).sum() < 4 or (covers[k] & bad).sum() < 0.85 * covers[k].sum():
            break
        rules.append(tuple(rule[:k + 1]))
        left = left & ~covers[k]
    assert [[(c.feature, c.above, c.threshold) for c in r] for r in got.rules] == [list(r) for r in rules] and len(rules) >= 2
