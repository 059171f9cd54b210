"""Removed lines against plain loops; sketches near and far from the threshold; odd rows."""

import random

from gramlens.llm.lines import remove_boilerplate

BLANKS = " \t\n\x0b\x0c\r"


def plain(rows, least):
    sites, first = {}, {}
    for i, t, s in rows:
        for x in (t or "").split("\n"):
            if x := x.strip(BLANKS):
                sites.setdefault(x, set()).add(s or "")
                if i is not None:
                    first[x] = min(first.get(x, i), i)
    out = []
    for i, t, s in rows:
        seen, kept, gone, n = set(), [], 0, 0
        for raw in [] if t is None else t.split("\n"):
            x = raw.strip(BLANKS)
            n += bool(x)
            stays = first.get(x) is None or first[x] == i
            if x and len(sites[x]) >= least and not (stays and x not in seen):
                gone += 1
            else:
                kept.append(raw)
            seen.add(x)
        out.append((str(i), s, None if t is None else "\n".join(kept), n, gone))
    return sorted(out, key=str)


def run(spark, rows, least):
    docs = spark.createDataFrame([(*r, 7) for r in rows], "doc_id long, text string, source string, sites int")
    done = remove_boilerplate(docs, least)
    assert done.columns[:4] == docs.columns
    return sorted(((str(r.doc_id), r.source, r.text, r["__n_lines"], r["__n_removed"]) for r in done.collect()), key=str)


def test_against_loops(spark):
    rng = random.Random(8)
    lines = ["", "  ", "menu", " menu ", "footer é", "a", "b", "c d"]
    rows = [(i, "\n".join(rng.choice([*lines, f"own {i}"]) for _ in range(rng.randrange(7))), rng.choice(["s1", "s2", "s3", "s4", "s5", "s6", None])) for i in range(120)]
    rows += [(7, None, "s1"), (500, "", "s2"), (None, "menu\nmenu\nx", "s3"), (501, "menu\nq", "s9"), (501, "menu\nq", "s9"), (502, "menu\n" * 30_000, "s1")]
    for least in (2, 5):
        assert run(spark, rows, least) == plain(rows, least)
    assert run(spark, rows[:0], 2) == []


def test_many_sites(spark):
    rows = [(i, "everywhere\nown" + str(i) + ("\nnear" if i < 299 else "") + ("\njust" if i < 300 else ""), f"site{i}") for i in range(2000)]
    assert run(spark, rows, 300) == plain(rows, 300)
