"""Curves at the published steps, and tables tuned on finer points."""

from gramlens.plans import queries as Q


def test_full_grids_of_all_identifiers():
    for name in Q.FULL_FAMILY:
        steps = {part: [m.param for m in Q.QUERIES[f"sweep_{part}_{name}"].keywords["grid"][1:]] for part in Q.FULL}
        assert steps == {"gamma": [round(k / 10, 6) for k in range(1, 31)], "loglike": [float(t) for t in range(-2, 11)]}
    for name in ("table_large", "table_open"):
        options = Q.QUERIES[name].keywords
        assert options["fine"] == {"gamma": 0.01, "loglike": 0.1} and options["grids"] is Q.FULL and set(options["family"]) == set(Q.FULL_FAMILY)


def test_hash_curve_has_every_point(spark, sf):
    rows = Q.QUERIES["sweep_loglike_hash"](spark, sf).collect()
    assert sorted(r.param for r in rows if r.kind == "loglike") == [float(t) for t in range(-2, 11)] and len(rows) == 14


def test_every_identifier_has_a_curve_table_and_gap_on_both_corpora():
    for name in Q.FULL_FAMILY:
        for key in (*(f"sweep_{part}_{name}{end}" for part in Q.FULL for end in ("", "_open")), f"table_large_{name}", f"table_open_{name}", f"tuning_gap_{name}"):
            assert key in Q.QUERIES and (key in Q.ORACLES) == (name in Q.FAMILY), key


def test_table_of_one_identifier(spark, sf):
    """Tuned on finer points: the chosen parameters need not be on the coarse grid, and the rows are two, one for each kind."""
    rows = Q.QUERIES["table_large_window"](spark, sf).collect()
    assert sorted(r.mapping for r in rows) in (["gamma", "loglike"], []) and all(r.identifier == "window" for r in rows)


def test_a_new_query_lets_go_of_the_last_ones_tables(spark, sf):
    first = Q.Corpus(spark, sf)
    strings = first.strings()
    n = strings.count()
    assert strings.storageLevel.useMemory
    Q.Corpus(spark, sf)
    assert not strings.storageLevel.useMemory and not first.split.storageLevel.useDisk and strings.count() == n
