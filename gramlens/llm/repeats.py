"""Byte strings of a given length that start in two places or more: a depth-limited radix sort of suffixes.

Suffixes are put into groups by digits, most significant digit first, through `depth` bytes and no further; a group
with one member leaves the sort after each pass, and groups that are equal through the last digit are exactly the
repeated windows. Only the partition into equal groups is of use here, so a digit is dealt to tasks by its hash and
groups are told apart by 128 bits at least; no order between groups is made.

A record for every suffix would be some 24 bytes for each byte of text in every pass. So one record stands for many
suffixes as long as their digits are shared:

* Pre-filter. Every window of `depth` bytes is assigned to one anchor inside it, the leftmost of its K-byte strings with
  the smallest order value. The assignment depends on the window's bytes alone, so equal windows have equal anchors at
  equal offsets, and neighbouring windows share theirs: one record, a run, stands for all windows of an anchor.
* Digit 1: the K bytes at the anchor. A key that occurs once ends there, with all its windows. A key all of whose runs
  are equal from end to end is done: all its windows repeat.
* Digit 2, for the other keys: the bytes of the whole run. Runs that occur twice or more are done.
* Digit 3, for runs that are alone although their key is not: cells of CELL neighbouring windows by the bytes that all
  windows of a cell hold (the core). Cells that are equal as a whole are done.
* Digits 4 and 5, for single windows of what is left: the bytes before the core, then the bytes behind it. What is in
  a group of two or more behind the last digit repeats.

Counting combines on the map side, and groups that hold a large share of all rows never meet in one task (hot_join).
All passes write to shared storage, so a lost executor costs no more than its tasks.

A null text is an empty text; texts shorter than `depth` have no windows and stay whole. Rows are told apart by id
and text; a row that is repeated counts as two places. Matches never cross documents. Other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from gramlens.llm.common import Workspace, slices
from gramlens.llm.native import hot_join

#: Bytes of an anchor's key and windows of a cell.
K, CELL = 48, 32
_SLICE = 1 << 18
_MULT = np.uint32(0x9E3779B1)


def _order(data: np.ndarray) -> np.ndarray:
    """An order value for the K bytes at every position (the last K - 1 positions are left out)."""
    h, step, parts = (data.astype(np.uint32) + np.uint32(1)) * np.uint32(0x85EBCA6B), 1, {}
    parts[1] = h
    power = _MULT
    while step * 2 <= K:
        h = h[:-step] * power + h[step:]
        power = np.uint32(int(power) * int(power) & 0xFFFFFFFF)
        step *= 2
        parts[step] = h
    done = step
    while done < K:
        part = max(s for s in parts if s <= K - done)
        n = len(h) - part
        h = h[:n] * np.uint32(pow(int(_MULT), part, 1 << 32)) + parts[part][done:done + n]
        done += part
    h ^= h >> np.uint32(15)
    h *= np.uint32(0x2C1B3C6D)
    h ^= h >> np.uint32(12)
    return h


def anchors(data: np.ndarray, offsets: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of windows with one anchor: row, first window start, number of windows, anchor position (in the slice)."""
    none = np.zeros(0, np.int64)
    if len(data) < depth:
        return none, none, none, none
    value = _order(data)
    best = value.astype(np.uint64) << np.uint64(32) | np.arange(len(value), dtype=np.uint64)
    width, have = depth - K + 1, 1
    while have * 2 <= width:
        best = np.minimum(best[:-have], best[have:])
        have *= 2
    if have < width:
        best = np.minimum(best[:have - width], best[width - have:])
    at = (best & np.uint64(0xFFFFFFFF)).astype(np.int64)
    row = np.searchsorted(offsets, np.arange(len(at)), side="right") - 1
    inside = np.arange(len(at)) + depth <= offsets[row + 1]
    start = np.flatnonzero(inside)
    if not len(start):
        return none, none, none, none
    own, rows = at[start], row[start]
    new = np.ones(len(start), bool)
    new[1:] = (own[1:] != own[:-1]) | (rows[1:] != rows[:-1])
    first = np.flatnonzero(new)
    return rows[first], start[first], np.diff(np.append(first, len(start))), own[first]


def _keys(data: np.ndarray, first, count, anchor, depth: int) -> tuple[list[int], list[int]]:
    view, key, span = memoryview(data), [], []
    for s, n, p in zip(first.tolist(), count.tolist(), anchor.tolist()):
        key.append(xxhash.xxh3_64_intdigest(view[p:p + K]))
        span.append(xxhash.xxh3_64_intdigest(view[s:s + n - 1 + depth], seed=p - s + 1))
    return key, span


def _signed(values: list[int]) -> pa.Array:
    return pa.array(np.array(values, np.uint64).view(np.int64))


def _list_anchors(depth: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, _, data, offsets in slices(batch, "text", _SLICE):
                data = np.ascontiguousarray(data)
                row, first, count, anchor = anchors(data, offsets, depth)
                if len(row):
                    key, span = _keys(data, first, count, anchor, depth)
                    who = pa.array(row + lo)
                    yield pa.RecordBatch.from_arrays(
                        [batch.column("doc_id").take(who), batch.column("k").take(who), _signed(key), _signed(span), pa.array((first - offsets[row]).astype(np.int32)),
                         pa.array(count.astype(np.int32)), pa.array((anchor - first).astype(np.int32))], names=["doc_id", "k", "key", "span", "s", "n", "o"])
    return run


def _cells(depth: int):
    """Cells of the given anchors of every text: hash of the core, the bytes around it and the owned windows."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                text = batch.column("text")[i].as_py()
                c1, c2, left, right, lo, hi, base = [], [], [], [], [], [], []
                for e in batch.column("spans")[i].as_py():
                    anchor = e["s"] + e["o"]
                    for cell in range((anchor - (e["s"] + e["n"] - 1)) // CELL, e["o"] // CELL + 1):
                        # Windows of the cell start at top - CELL + 1 .. top; the core is what all of them hold.
                        top = anchor - cell * CELL
                        low = top - CELL + 1
                        core = xxhash.xxh3_128_intdigest(text[top:low + depth], seed=cell)
                        c1.append(core >> 64)
                        c2.append(core & 0xFFFFFFFFFFFFFFFF)
                        left.append(text[max(0, low):top])
                        right.append(text[low + depth:top + depth])
                        lo.append(max(low, e["s"]) - low)
                        hi.append(min(top, e["s"] + e["n"] - 1) - low)
                        base.append(low)
                if c1:
                    n = len(c1)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([batch.column("doc_id")[i].as_py()] * n, pa.int64()), pa.array([batch.column("k")[i].as_py()] * n, pa.int64()), _signed(c1), _signed(c2),
                         pa.array(left, pa.binary()), pa.array(right, pa.binary()), *(pa.array(x, pa.int32()) for x in (lo, hi, base))],
                        names=["doc_id", "k", "c1", "c2", "before", "after", "lo", "hi", "low"])
    return run


CELLS = "doc_id bigint, k bigint, c1 bigint, c2 bigint, before binary, after binary, lo int, hi int, low int"


def covered(n: int, runs, depth: int) -> np.ndarray:
    """Bytes of a text of n bytes that windows of the given runs (first start, number) cover."""
    edge = np.zeros(n + 1, np.int64)
    if len(runs):
        first, count = np.array(runs, np.int64).T
        np.add.at(edge, first, 1)
        np.add.at(edge, first + count - 1 + depth, -1)
    return np.cumsum(edge[:-1]) > 0


RESULT = "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string, kept binary"


def _cut(depth: int, with_bytes: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                rows: list[list] = [[] for _ in range(5)]
                for text, runs in zip(part.column("text").to_pylist(), part.column("runs").to_pylist()):
                    body, removed, spans = text, 0, 0
                    if runs:
                        gone = covered(len(text), [(r["s"], r["n"]) for r in runs], depth)
                        body = np.frombuffer(text, np.uint8)[~gone].tobytes()
                        removed = len(text) - len(body)
                        spans = int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum())
                    for col, v in zip(rows, (len(text), removed, spans, hashlib.sha256(body).hexdigest(), body if with_bytes else None)):
                        col.append(v)
                kinds = [pa.int64()] * 3 + [pa.string(), pa.binary()]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *(pa.array(c, t) for c, t in zip(rows, kinds))], names=[f.split()[0] for f in RESULT.split(", ")])
    return run


def _through(rows: DataFrame, space: Workspace, name: str, digit: str) -> DataFrame:
    """One pass: rows (g1, g2, ...) whose group and digit another row has too, with the new group in g1 and g2."""
    rows = rows.select(*[c for c in rows.columns if c not in ("g1", "g2", digit)], F.xxhash64("g1", "g2", digit).alias("g1"), F.xxhash64(F.lit(1), "g2", "g1", digit).alias("g2"))
    rows = space.keep(rows, f"{name}-rows")
    groups = space.keep(rows.groupBy("g1", "g2").agg(F.count("*").alias("c")).filter("c > 1"), f"{name}-groups")
    return hot_join(rows, groups, ["g1", "g2"], "c", rows.count())


def repeated_windows(docs: DataFrame, space: Workspace, depth: int) -> DataFrame:
    """(doc_id, k, s, n): runs of n windows from start s that occur elsewhere as well. docs has doc_id, k and text (bytes)."""
    keep, place = space.keep, ["doc_id", "k", "s", "n"]
    found = keep(docs.mapInArrow(_list_anchors(depth), "doc_id bigint, k bigint, key bigint, span bigint, s int, n int, o int"), "anchors")
    total = found.count()
    one = F.min("span") == F.max("span")
    keys = keep(found.groupBy("key").agg(F.count("*").alias("c"), one.alias("even")).filter("c > 1"), "keys")
    again = keep(hot_join(found, keys, ["key"], "c", total, "inner").drop("c"), "again")
    space.drop("anchors", "keys")
    even, uneven = again.filter("even").select(*place), again.filter("not even").drop("even")
    spans = keep(uneven.groupBy("key", "span").agg(F.count("*").alias("c"), F.min(F.struct("doc_id", "k", "s", "n", "o")).alias("one")), "spans")
    settled = hot_join(uneven, spans.filter("c > 1").drop("one"), ["key", "span"], "c", total).select(*place)
    # A key whose runs are not all settled is taken on: each of its spans by one of its places.
    mixed = keep(spans.groupBy("key").agg(F.count("*").alias("m"), F.min("c").alias("least")).filter("least = 1"), "mixed")
    on = hot_join(spans, mixed, ["key"], "m", total).select("one.*")
    by_text = on.groupBy("doc_id", "k").agg(F.collect_list(F.struct("s", "n", "o")).alias("spans"))
    same = lambda a, b: a["doc_id"].eqNullSafe(b["doc_id"]) & (a["k"] == b["k"])
    texts = docs.join(by_text.hint("shuffle_hash"), same(docs, by_text)).select(docs["doc_id"], docs["k"], docs["text"], "spans")
    cells = keep(texts.mapInArrow(_cells(depth), CELLS).distinct(), "cells")  # rows that are repeated say the same
    space.drop("mixed")
    core, sides, n_cells = ["c1", "c2"], ["before", "after"], cells.count()
    kinds = keep(cells.groupBy(*core, *sides).agg(F.count("*").alias("c"), F.min(F.struct("doc_id", "k", "low", "lo", "hi")).alias("one")), "kinds")
    # Cells that are equal as a whole settle all their windows; what is left goes on window by window, one cell of a kind.
    whole = hot_join(cells, kinds.filter("c > 1").drop("one"), [*core, *sides], "c", n_cells).select("doc_id", "k", (F.col("low") + F.col("lo")).alias("s"), (F.col("hi") - F.col("lo") + 1).alias("n"))
    torn = keep(kinds.groupBy(*core).agg(F.count("*").alias("m"), F.min("c").alias("least")).filter("m > 1 and least = 1"), "torn")
    each = hot_join(kinds, torn, core, "m", n_cells).select("one.*", *core, *sides)
    each = each.select("doc_id", "k", "low", *core, *sides, F.explode(F.sequence("lo", "hi")).alias("j"))
    # Window j of a cell holds the last CELL - 1 - j bytes before the core and the first j bytes after it.
    lead = F.expr(f"substring(before, length(before) - ({CELL - 1} - j) + 1, {CELL - 1} - j)")
    each = each.select("doc_id", "k", (F.col("low") + F.col("j")).alias("s"), F.col("c1").alias("g1"), F.col("c2").alias("g2"), F.concat(F.col("j").cast("string").cast("binary"), F.lit(" ").cast("binary"), lead).alias("lead"),
                       F.expr("substring(after, 1, j)").alias("tail"))
    last = _through(_through(each, space, "lead", "lead"), space, "tail", "tail").select("doc_id", "k", "s", F.lit(1).alias("n"))
    return even.union(settled).union(whole).union(last)


def remove_repeats(docs: DataFrame, depth: int = 200, with_bytes: bool = True, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row per document: its bytes, those removed, the removed runs, a digest of what is kept and the kept bytes."""
    space = Workspace(docs.sparkSession, "repeats")
    plain = F.coalesce(F.col(text).cast("string"), F.lit(""))
    rows = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.xxhash64(plain).alias("k"), plain.cast("binary").alias("text"))
    runs = repeated_windows(rows, space, depth).groupBy("doc_id", "k").agg(F.collect_list(F.struct("s", "n")).alias("runs"))
    runs = space.keep(runs.select(F.col("doc_id").alias("d"), F.col("k").alias("dk"), "runs"), "runs")
    space.drop("again", "spans", "cells", "kinds", "torn", *(f"{a}-{b}" for a in ("lead", "tail") for b in ("rows", "groups")))
    joined = rows.join(runs.hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("k") == F.col("dk")), "left")
    return joined.select("doc_id", "text", "runs").mapInArrow(_cut(depth, with_bytes), RESULT)
