"""Base places against a word-by-word search; edits; odd rows."""

import random
import re

from gramlens.llm.notices import BASE, NOTICES, find_notices, scan

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def plain(text):
    words = re.findall(WORD, re.sub("[A-Z]", lambda m: m.group().lower(), text))
    places = [(label, i) for phrase, label in BASE for i in range(len(words)) if words[i:i + len(phrase.split())] == phrase.split()]
    return len(words), sorted(places, key=lambda x: x[1])


def test_base_equals_word_search():
    rng = random.Random(3)
    for _ in range(4000):
        text = "".join(rng.choice(["CC", "by", "-", " ", "General", " public license", "all rights", "\nReserved", "é", "É", "x", "\x00", "{", "İ", " cc by cc by "]) for _ in range(rng.randrange(14)))
        n, base, _ = scan(text.encode())
        assert (n, sorted(base, key=lambda x: x[1])) == plain(text), text


def test_edits_within_the_bound_are_found():
    rng = random.Random(4)
    for phrase, label, errors in NOTICES:
        for _ in range(60):
            letters = list(phrase)
            for _ in range(errors):
                i = rng.randrange(1, len(letters) - 1)
                letters[i:i + 1] = rng.choice([[], [rng.choice("qz")], [letters[i], "q"]])
            found = scan(f"Some words here. {''.join(letters)} and more words there".encode())[2]
            assert label in {x[0] for x in found}, "".join(letters)
    assert scan(b"an ordinary sentence about nothing in particular that was written today")[2] == []


def test_rows(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (3, "x All Rights Reserved!"), (3, "x All Rights Reserved!"), (None, "é" * 50_000)], "doc_id long, text string")
    rows = {(r.doc_id, r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels, r.labels, r.score) for r in find_notices(docs).collect()}
    assert rows == {(1, 0, 0, None, None, "", "", 0.0), (2, 0, 0, None, None, "", "", 0.0), (3, 4, 1, 1, 1, "reserved", "reserved", 1.0), (None, 1, 0, None, None, "", "", 0.0)}
    assert find_notices(docs.limit(0)).count() == 0


def test_spans_stand_on_word_edges():
    for text in (b"small rights reserved", b"recall rights reserved now", b"overall rights reservedly", b"xgnu general public licensee y"):
        assert scan(text)[2] == [] or all(s < 1 for *_, s in scan(text)[2]), text
    assert scan(b"small rights reserved")[2] == [] and scan(b"recall rights reserved now")[2] == []
    assert [x[:3] for x in scan(b"here: all rights reserved, and GNU General Public License too")[2]] == [("reserved", 1, 3), ("gpl", 5, 8)]


def test_very_long_texts_take_linear_time():
    import time

    began = time.time()
    n, base, near = scan(b"cc by all rights reserved " * 200_000 + b"mozilla pubic license " * 100_000)
    assert n == 1_300_000 and len(base) == 400_000 and len(near) == 300_000 and near[-1][1:3] == (1_299_997, 1_299_999)
    assert time.time() - began < 120
