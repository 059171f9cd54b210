"""Components against brute force over all pairs; odd rows."""

import random
import re
from collections import Counter

import numpy as np

from gramlens.llm.common import Workspace
from gramlens.llm.components import components
from gramlens.llm.neardup import BLOCK, NearDuplicates, drop_near_duplicates, near_duplicates


def shingles(text, size):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m.group().lower(), text or ""))
    return {tuple(w[i:i + size]) for i in range(len(w) - size + 1)} if len(w) >= size else ({tuple(w)} if w else set())


def brute(rows, size, num):
    sets = [shingles(t, size) for _, t in rows]
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i
    where = {}
    for i, s in enumerate(sets):
        for x in s:
            where.setdefault(x, []).append(i)
    for i, s in enumerate(sets):
        for j, n in Counter(j for x in s for j in where[x] if j > i).items():
            if 100 * n >= num * (len(s) + len(sets[j]) - n):
                root[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(least.get(find(i), d), d)
    return sorted(((str(d), len(s), str(least.get(find(i)) if s else d)) for i, ((d, _), s) in enumerate(zip(rows, sets))))


def got(df):
    return sorted((str(r.doc_id), r.n_shingles, str(r.component_id)) for r in df.collect())


def test_table(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    for size, num in ((3, 85), (5, 80)):
        assert got(near_duplicates(docs, size, num)) == brute(rows, size, num)


def test_chains_of_edits(spark):
    rng = random.Random(6)
    base = [f"w{rng.randrange(4000)}" for _ in range(120)]
    rows, now = [], base
    for i in range(900):
        now = list(rng.choice([base, now]))
        for _ in range(rng.randrange(1, 7)):
            now[rng.randrange(len(now))] = f"w{rng.randrange(4000)}"
        rows.append((1000 - i, " ".join(now)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute(rows, 3, 85)
    assert len({c for *_, c in want}) > 20
    assert got(near_duplicates(docs, 3, 85)) == want


def test_odd_rows(spark):
    long = " ".join(f"x{i}" for i in range(60_000))
    rows = [(1, None), (2, ""), (3, " \n"), (4, "a"), (5, "A"), (6, "a b"), (7, "b a"), (8, "\xa0"), (9, long), (10, long + " y"), (10, "other words here"), (11, "a"), (11, "a"), (None, "a"), (None, "q r s"), (None, "t u v")]
    docs = spark.createDataFrame([(*r, 5) for r in rows], "doc_id long, text string, component_id int")
    assert got(near_duplicates(docs, 3, 85)) == brute(rows, 3, 85)
    stay = drop_near_duplicates(docs, 3, 85)
    assert stay.columns == docs.columns
    assert sorted(str(r.doc_id) for r in stay.collect()) == sorted(["1", "2", "3", "4", "6", "7", "8", "9", "10", "None", "None"])
    assert near_duplicates(docs.limit(0)).count() == 0


def test_components(spark):
    rng = np.random.default_rng(3)
    pairs = [(int(a), int(b)) for a, b in rng.integers(0, 900, (700, 2))] + [(2000 + i, 2001 + i) for i in range(200)] + [(5, 5)]
    got_ = {r.node: r.root for r in components(spark.createDataFrame(pairs, "u long, v long"), Workspace(spark, "test")).collect()}
    root = {}

    def find(i):
        while root.setdefault(i, i) != i:
            i = root[i]
        return i
    for a, b in pairs:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    assert got_ == {i: find(i) for i in root if i in got_} and {i for p in pairs for i in p if p[0] != p[1]} == set(got_)
    assert components(spark.createDataFrame([], "u long, v long"), Workspace(spark, "test")).count() == 0


def test_few_strays_cost_no_more_than_the_bucket(spark):
    """One large component and a few strays in a bucket: rows dealt to blocks stay in proportion to the bucket."""
    from pyspark.sql import functions as F

    done = NearDuplicates(spark.createDataFrame([], "doc_id long, text string"))
    n = 100_000
    members = spark.range(n).select(F.lit(7).cast("bigint").alias("band"), F.col("id").alias("node"))
    roots = spark.range(20, n).select(F.col("id").alias("node"), F.lit(20).cast("bigint").alias("root"))
    dealt = done._dealt(members, roots)
    assert dealt.count() < 1.2 * n
    met = dealt.groupBy("band", "i", "j").agg(F.count_if(F.col("node") < 20).alias("strays"), F.count_if(F.col("node") >= 20).alias("rest")).collect()
    assert sum(r.rest for r in met) == n - 20 and all(r.strays == 20 for r in met) and max(r.rest for r in met) < 2 * BLOCK
