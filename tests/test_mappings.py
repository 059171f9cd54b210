"""Fixed points, shapes, agreement of the three forms, hand-checked values."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from gramlens.functions.mappings import IDENTITY, Mapping, penalty_array, penalty_table, register_mapping

ALL = [IDENTITY, *[Mapping("gamma", g) for g in (0.2, 0.27, 0.39, 1.0, 2.2)], *[Mapping("loglike", t) for t in (-3.0, -1.0, 0.0, 1.0, 4.5, 8.0)], *[Mapping("inverse_loglike", t) for t in (0.0, 1.0, 4.5)]]
X = np.array([0, 1e-6, 1e-4, 0.01, 0.25, 1.0])
#: Hand-checked values by map.
KNOWN = {
    ("gamma", 0.2): [0, 0.063095734, 0.158489319, 0.398107171, 0.757858283, 1],
    ("gamma", 0.27): [0, 0.023988329, 0.083176377, 0.288403150, 0.687770909, 1],
    ("gamma", 0.39): [0, 0.004570882, 0.027542287, 0.165958691, 0.582366793, 1],
    ("gamma", 2.2): [0, 0, 0.000000002, 0.000039811, 0.047366143, 1],
    ("loglike", -3.0): [0, 0.000001000, 0.000100050, 0.010004949, 0.250093719, 1],
    ("loglike", 0.0): [0, 0.000001443, 0.000144262, 0.014355293, 0.321928095, 1],
    ("loglike", 1.0): [0, 0.000004170, 0.000416824, 0.039747432, 0.522442737, 1],
    ("loglike", 4.5): [0, 0.003004640, 0.137628702, 0.555858569, 0.866218454, 1],
    ("loglike", 8.0): [0, 0.250540172, 0.500005428, 0.750000054, 0.924742503, 1],
}


@pytest.mark.parametrize("m", ALL, ids=str)
def test_shape(m):
    y = m.numpy(np.linspace(0, 1, 501))
    assert abs(y[0]) < 1e-12 and abs(y[-1] - 1) < 1e-12 and (np.diff(y) > 0).all()
    x = np.linspace(0, 1, 501)
    if m.kind == "loglike":
        assert (y >= x - 1e-12).all()
    if m.kind == "inverse_loglike":
        assert (y <= x + 1e-12).all()


def test_known_values():
    for (kind, p), want in KNOWN.items():
        assert np.allclose(Mapping(kind, p).numpy(X), want, atol=6e-10), (kind, p)
    assert np.allclose(Mapping("inverse_loglike", 1.0).numpy([0.1, 0.5]), [0.027098162, 0.231662479], atol=6e-10)
    assert np.allclose(Mapping("inverse_loglike", 4.5).numpy([0.1, 0.5]), [0.000057503, 0.005591879], atol=6e-10)


def test_identities():
    x = np.linspace(0, 1, 101)
    assert np.allclose(Mapping("gamma", 1.0).numpy(x), x)
    assert np.allclose(Mapping("inverse_loglike", 3.0).numpy(Mapping("loglike", 3.0).numpy(x)), x, atol=1e-9)
    assert np.allclose(Mapping("loglike", 2.0).numpy(x), Mapping("loglike", 100.0, "direct").numpy(x))
    assert np.abs(Mapping("loglike", -9.0).numpy(x) - x).max() < 1e-9 < np.abs(Mapping("loglike", 0.0).numpy(x) - x).max()


def test_three_forms_agree(spark):
    register_mapping("root", lambda x, p: F.pow(x, F.lit(1.0 / p)), lambda x, p: x ** (1 / p))
    df = spark.createDataFrame([(float(v),) for v in np.linspace(0, 1, 41)], "x double")
    maps = [*ALL, Mapping("root", 3.0)]
    rows = df.select("x", *[m.column(F.col("x")).alias(f"c{i}") for i, m in enumerate(maps)], *[F.expr(m.sql("x")).alias(f"s{i}") for i, m in enumerate(maps) if m.kind != "root"]).toPandas()
    for i, m in enumerate(maps):
        assert np.allclose(rows[f"c{i}"], m.numpy(rows.x), atol=1e-12)
        if m.kind != "root":
            assert np.allclose(rows[f"s{i}"], m.numpy(rows.x), atol=1e-12)


@pytest.mark.parametrize("bad", [("gamma", 0.0), ("gamma", -1.0), ("gamma", None), ("loglike", None), ("loglike", math.inf), ("nothing", 1.0)])
def test_bad_parameters(bad):
    with pytest.raises(ValueError):
        Mapping(*bad)


def test_penalties(spark):
    got = {r.distance: r.penalty for r in penalty_table(spark, 400, Mapping("gamma", 2.2)).collect()}
    assert [got[d] for d in (0, 1, 20, 100, 200, 399, 400)] == [0, 0, 1, 19, 87, 398, 400]
    logs = penalty_array(400, Mapping("loglike", 1.0))
    assert [logs[d] for d in (0, 1, 20, 100, 200, 400)] == [0, 4, 68, 209, 299, 400]
    assert list(penalty_array(50, IDENTITY)) == list(range(51)) and penalty_table(spark, 0, IDENTITY).count() == 1


@pytest.mark.parametrize("name", ["map_gamma_grid", "map_loglike_grid", "map_inverse_loglike_grid", "map_direct_vs_decade", "map_sql_functions"])
def test_grids_are_over_the_shares_of_a_given_table(spark, sf, name):
    from gramlens.plans.queries import QUERIES

    rows = QUERIES[name](spark, sf)
    assert [f.rsplit("/", 1)[-1] for f in rows.inputFiles()] == ["lineitem.parquet"]
    counts = {r.x: r.n for r in rows.collect()}
    assert sum(counts.values()) == spark.read.parquet(f"{sf}/lineitem.parquet").count() and max(counts) <= 1


def test_penalties_are_of_distances_in_documents(spark, sf):
    from gramlens.plans.queries import QUERIES

    rows = QUERIES["penalty_lookup_table"](spark, sf).collect()
    want = penalty_array(400, Mapping("gamma", 2.2))
    assert rows and all(r.n > 0 and r.penalty == want[r.distance] for r in rows)
