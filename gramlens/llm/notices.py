"""License and rights notices in whole texts, exact and with a few edits.

A text is lower-cased (A-Z only) and cut into words of letters, digits and non-ASCII characters. The base finds
places where the words of a fixed phrase stand consecutively. The fuzzy search allows `errors` edits in a short
notice: the notice is split into errors + 1 seeds, of which one must occur unharmed (pigeonhole), all seeds are
found in one Aho-Corasick pass, and the regex library's bounded-error matching verifies the surroundings of each
seed and reports the span. A span begins and ends where words do ("small rights reserved" holds no notice); the edits
may be anywhere inside. Reading a text is linear in its length: word numbers come from a search in the word starts.

A null text is an empty text: no words, no labels, score 0 and null first and last word. Rows are independent;
other columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, functions as F

#: The base phrases and their labels.
BASE = (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved"))
#: Short notices searched with edits, their labels and the edits allowed.
NOTICES = (
    ("creative commons attribution", "cc-by", 2),
    ("gnu general public license", "gpl", 2),
    ("all rights reserved", "reserved", 1),
    ("gnu lesser general public license", "lgpl", 2),
    ("licensed under the mit license", "mit", 2),
    ("permission is hereby granted free of charge to any person obtaining a copy", "mit", 5),
    ("licensed under the apache license", "apache", 2),
    ("redistribution and use in source and binary forms", "bsd", 4),
    ("mozilla public license", "mpl", 1),
    ("spdx license identifier", "spdx", 1),
    ("released into the public domain", "public-domain", 2),
)

_TABLE = bytes(b if b >= 0x80 or chr(b) in "0123456789abcdefghijklmnopqrstuvwxyz" else b + 32 if 65 <= b <= 90 else 32 for b in range(256))


def seeds(phrase: str, errors: int) -> list[tuple[int, str]]:
    """The phrase in errors + 1 parts of about equal length, each with its offset."""
    edges = [round(i * len(phrase) / (errors + 1)) for i in range(errors + 2)]
    return [(a, phrase[a:b]) for a, b in zip(edges, edges[1:])]


_SEARCH = None


def _search():
    global _SEARCH
    if _SEARCH is None:
        by_seed: dict[str, list] = {}
        for k, (phrase, _, errors) in enumerate(NOTICES):
            for off, seed in seeds(phrase, errors):
                by_seed.setdefault(seed, []).append((k, off))
        a = ahocorasick.Automaton()
        for seed, uses in by_seed.items():
            a.add_word(seed, (len(seed), uses))
        a.make_automaton()
        _SEARCH = a, [regex.compile(rf"(?b)(?<= )(?:{regex.escape(p, literal_spaces=True)}){{e<={e}}}(?= )") for p, _, e in NOTICES]
    return _SEARCH


def scan(text: bytes) -> tuple[int, list[tuple[str, int]], list[tuple[str, int, int, float]]]:
    """Number of words, base places (label, word) and verified notices (label, first word, last word, similarity)."""
    words = text.translate(_TABLE).split()
    line = b" " + b" ".join(words) + b" "
    gaps = None

    def word_at(place: int) -> int:
        """The number of the word that starts behind the blank at `place`."""
        nonlocal gaps
        if gaps is None:
            gaps = np.flatnonzero(np.frombuffer(line, np.uint8) == 32)
        return int(np.searchsorted(gaps, place))

    base = []
    for phrase, label in BASE:
        sought, at = f" {phrase} ".encode(), -1
        while (at := line.find(sought, at + 1)) >= 0:
            base.append((label, word_at(at)))
    automaton, patterns = _search()
    near: list[tuple[str, int, int, float]] = []
    ends = [0] * len(NOTICES)
    said = line.decode("latin-1")
    for last, (size, uses) in automaton.iter(said):
        for k, off in uses:
            phrase, label, errors = NOTICES[k]
            lo = max(last - size + 1 - off - errors, ends[k])
            hi = min(last + 1 + len(phrase) - off - size + errors, len(said) - 1)
            if lo < hi and last >= ends[k] and (m := patterns[k].search(said, lo, hi + 1)):
                ends[k] = m.end()
                inner = m.group().strip()
                first = word_at(m.start() + len(m.group()) - len(m.group().lstrip()) - 1)
                near.append((label, first, first + inner.count(" "), 1 - sum(m.fuzzy_counts) / len(phrase)))
    return len(words), base, near


SCHEMA = ("doc_id bigint, n_words bigint, n_base bigint, first_word bigint, last_word bigint, base_labels string, "
          "labels string, score double, spans string")


def _scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows: list[list] = [[] for _ in range(8)]
        for text in batch.column("text").to_pylist():
            n, base, near = scan(text or b"")
            places = [w for _, w in base]
            labels = {label for label, _ in base}
            score = max([1.0 if base else 0.0, *(s for *_, s in near)])
            for col, v in zip(rows, (n, len(base), min(places, default=None), max(places, default=None), ",".join(sorted(labels)),
                                     ",".join(sorted(labels | {x[0] for x in near})), score, ",".join(f"{k}:{a}:{b}" for k, a, b, _ in sorted(near, key=lambda x: x[1:3])))):
                col.append(v)
        kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64(), pa.string()]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, k) for c, k in zip(rows, kinds))],
                                         names=[f.split()[0] for f in SCHEMA.split(", ")])


def find_notices(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row per document: words, base places, labels, score and the spans of fuzzy notices in words. No shuffle."""
    return docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).cast("string").cast("binary").alias("text")).mapInArrow(_scan, SCHEMA)
