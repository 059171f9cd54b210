"""Scoring Arrow batches against a packed model: one broadcast, no shuffle, no Python step per gram.

A packed model holds its grams as sorted 64-bit keys and, per gram, the models that know it and their mapped values, in
flat arrays (about 20 bytes an entry). Its size is checked before it is collected and broadcast. The grams of a whole
batch are cut, keyed, looked up and summed as arrays; several maps share all steps but the last. Results equal those of
the relational engine.

Byte grams of up to 7 bytes are their own keys. Character grams have exact keys of two 64-bit parts, up to GRAM_CHARS
characters; their lookup key is a 64-bit mix of both, so a gram meets the entry of another with a chance of one in 2**64
for each entry.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from gramlens.functions.mappings import Mapping, penalty_array

SCHEMA = "string_id bigint, language string, model_id string, score double, margin double, status string"
_BATCH = 512
#: Characters of a gram that the exact keys have room for.
GRAM_CHARS = 6


def model_order(ids) -> list[str]:
    """Models by language and id, so that the first of equal scores is the one the tie rule wants."""
    return sorted(set(ids), key=lambda m: (re.sub("[0-9]+$", "", m), m))


def _mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads all bits."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _byte_keys(data: np.ndarray, at: np.ndarray, n: int) -> np.ndarray:
    """Keys of the n bytes from each place: the bytes and their number, or a mix of them beyond 7."""
    key = np.full(len(at), n, np.uint64)
    if n <= 7:
        key <<= np.uint64(56)
        for k in range(n):
            key |= data[at + k].astype(np.uint64) << np.uint64(8 * k)
    else:
        for k in range(n):
            key = _mix(key * np.uint64(0x9E3779B97F4A7C15) + data[at + k])
    return key


def _char_keys(points: np.ndarray, at: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Two parts of 3 characters each that order grams as their UTF-8 bytes do."""
    parts = [np.zeros(len(at), np.uint64), np.zeros(len(at), np.uint64)]
    for k in range(n):
        parts[k // 3] |= (points[at + k].astype(np.uint64) + np.uint64(1)) << np.uint64(21 * (2 - k % 3))
    return parts[0], parts[1]


def _one_key(high: np.ndarray, low: np.ndarray) -> np.ndarray:
    return _mix(_mix(high) + low * np.uint64(0x9E3779B97F4A7C15))


def _windows(lengths: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Start and row of every window of n in rows of these lengths that stand one behind the other."""
    count = np.maximum(lengths - n + 1, 0)
    row = np.repeat(np.arange(len(lengths)), count)
    starts = np.cumsum(lengths) - lengths
    return np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count) + starts[row], row


def _joined(texts: list[str], unit: str) -> tuple[np.ndarray, np.ndarray]:
    """The bytes or code points of all texts in one array, and how many each has."""
    if unit == "char":
        return np.frombuffer("".join(texts).encode("utf-32-le"), np.uint32), np.array([len(t) for t in texts], np.int64)
    raw = [t.encode() for t in texts]
    return np.frombuffer(b"".join(raw), np.uint8), np.array([len(r) for r in raw], np.int64)


def _gram_keys(grams: pa.ChunkedArray, unit: str) -> np.ndarray:
    """Lookup keys of a model's grams (binary)."""
    out = np.zeros(len(grams), np.uint64)
    if unit == "char":
        data, sizes = _joined([g.decode() for g in grams.to_pylist()], "char")
    else:
        raw = grams.to_pylist()
        data, sizes = np.frombuffer(b"".join(raw), np.uint8), np.array([len(g) for g in raw], np.int64)
    starts = np.cumsum(sizes) - sizes
    for n in np.unique(sizes):
        who = np.flatnonzero(sizes == n)
        out[who] = _byte_keys(data, starts[who], int(n)) if unit == "byte" else _one_key(*_char_keys(data, starts[who], int(n)))
    return out


class _Postings:
    """gram -> (model index, value under every map) in flat arrays."""

    def __init__(self, keys: np.ndarray, model: np.ndarray, values: np.ndarray):
        order = np.argsort(keys, kind="stable")
        self.keys, self.start = np.unique(keys[order], return_index=True)
        self.start = np.append(self.start, len(keys))
        self.model, self.values = model[order].astype(np.int32), values[:, order]

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which of the keys are known, and their numbers."""
        if not len(self.keys):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        hit = np.flatnonzero(self.keys[at] == keys)
        return hit, at[hit]

    def expand(self, grams: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For known gram numbers: the posting of every model, and which of the grams it belongs to."""
        n = self.start[grams + 1] - self.start[grams]
        which = np.repeat(np.arange(len(grams)), n)
        return np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(self.start[grams], n), which


def _numbers(model: pa.Table, names: list[str]) -> np.ndarray:
    number = {m: i for i, m in enumerate(names)}
    return np.array([number[m] for m in model["model_id"].to_pylist()], np.int64)


class LinearScorer:
    def __init__(self, ident, model: pa.Table, names: list[str], maps: list[Mapping]):
        n, p = model["n"].to_numpy().astype(float), model["p"].to_numpy().astype(float)
        if "v" in model.column_names:  # mapped when the model was read
            if any(m.kind != "identity" for m in maps):
                raise ValueError("the model was read with a map applied; a second one would be applied on top")
            p = model["v"].to_numpy().astype(float)
        weight = {"linear": lambda n: n, "constant": lambda n: n * 0 + 1, "square": lambda n: n * n}[ident.weight](n)
        self.ident, self.m = ident, len(names)
        self.p = _Postings(_gram_keys(model["gram"], "byte"), _numbers(model, names), np.array([weight * m.numpy(p) for m in maps]))

    def scores(self, texts: list[str], ids: list[int]) -> tuple[list[np.ndarray], np.ndarray]:
        data, sizes = _joined([re.sub("[ \t]+", " ", t).strip(" ") if self.ident.blanks else t for t in texts], "byte")
        cells, postings = [], []
        for n in range(self.ident.lo, self.ident.hi + 1):
            at, row = _windows(sizes, n)
            hit, gram = self.p.find(_byte_keys(data, at, n))
            posting, which = self.p.expand(gram)
            cells.append(row[hit][which] * self.m + self.p.model[posting])
            postings.append(posting)
        cell, posting, shape = np.concatenate(cells), np.concatenate(postings), (len(texts), self.m)
        seen = np.bincount(cell, minlength=shape[0] * shape[1]).reshape(shape) > 0
        return [np.bincount(cell, v[posting], shape[0] * shape[1]).reshape(shape) for v in self.p.values], seen


class RankScorer:
    def __init__(self, ident, model: pa.Table, names: list[str], maps: list[Mapping]):
        self.ident, self.m = ident, len(names)
        numbers = _numbers(model, names)
        self.sizes = np.bincount(numbers, minlength=len(names)).astype(float)
        self.most = 400 if ident.max_penalty == "fixed400" else int(self.sizes.max(initial=0))
        self.tables = [None if m.kind == "identity" else penalty_array(self.most, m) for m in maps]
        self.p = _Postings(_gram_keys(model["gram"], "char"), numbers, model["rank"].to_numpy().astype(np.int64)[None, :])

    def ranked(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Row, rank and lookup key of the `size` commonest grams of every text."""
        points, sizes = _joined(texts, "char")
        parts = []
        for n in range(self.ident.lo, self.ident.hi + 1):
            at, row = _windows(sizes, n)
            parts.append((row, *_char_keys(points, at, n)))
        row, high, low = (np.concatenate(p) for p in zip(*parts))
        order = np.lexsort((low, high, row))
        row, high, low = row[order], high[order], low[order]
        new = np.ones(len(row), bool)
        new[1:] = (row[1:] != row[:-1]) | (high[1:] != high[:-1]) | (low[1:] != low[:-1])
        first = np.flatnonzero(new)
        count = np.diff(np.append(first, len(row)))
        row, high, low = row[first], high[first], low[first]
        order = np.lexsort((low, high, -count, row))
        row, high, low = row[order], high[order], low[order]
        rank = np.arange(len(row)) - np.searchsorted(row, row) + 1
        keep = rank <= self.ident.size
        return row[keep], rank[keep], _one_key(high[keep], low[keep])

    def scores(self, texts: list[str], ids: list[int]) -> tuple[list[np.ndarray], np.ndarray]:
        row, rank, key = self.ranked(texts)
        shape = (len(texts), self.m)
        mine = np.bincount(row, minlength=len(texts))[:, None]
        hit, gram = self.p.find(key)
        posting, which = self.p.expand(gram)
        cell = row[hit][which] * self.m + self.p.model[posting]
        distance = np.abs(rank[hit][which] - self.p.values[0][posting])
        common = np.bincount(cell, minlength=shape[0] * shape[1]).reshape(shape)
        alone = mine - common + (self.sizes - common if self.ident.absent == "either" else 0)
        paid = [distance if t is None else t[np.minimum(distance, self.most)] for t in self.tables]
        return [np.bincount(cell, p, shape[0] * shape[1]).reshape(shape) + self.most * alone for p in paid], np.broadcast_to(mine > 0, shape)


def _crc_table() -> np.ndarray:
    """Remainders of all bytes by the reversed polynomial of CRC-32."""
    out = np.arange(256, dtype=np.uint32)
    for _ in range(8):
        out = np.where(out & 1, (out >> 1) ^ np.uint32(0xEDB88320), out >> 1).astype(np.uint32)
    return out


_CRC = _crc_table()


def _crc32(data: np.ndarray, at: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """CRC-32 of the `sizes` bytes from each place."""
    crc = np.full(len(at), 0xFFFFFFFF, np.uint32)
    for k in range(int(sizes.max(initial=0))):
        live = sizes > k
        crc[live] = _CRC[(crc[live] ^ data[at[live] + k]) & np.uint32(255)] ^ (crc[live] >> np.uint32(8))
    return crc ^ np.uint32(0xFFFFFFFF)


class HashedScorer:
    def __init__(self, ident, model: pa.Table, names: list[str], maps: list[Mapping]):
        self.ident, self.maps = ident, maps
        table = np.zeros((len(names), ident.slots))
        np.add.at(table, (_numbers(model, names), model["slot"].to_numpy().astype(int)), model["cnt"].to_numpy().astype(float))
        self.models = [self.standard(table, m) for m in maps]

    def standard(self, table: np.ndarray, mapping: Mapping) -> tuple[np.ndarray, np.ndarray]:
        total = table.sum(axis=1, keepdims=True)
        x = total * mapping.numpy(table / np.maximum(total, 1))
        m = x.mean(axis=1, keepdims=True)
        s = np.sqrt(np.maximum((x * x).mean(axis=1, keepdims=True) - m * m, 0))
        return (x - m) / np.where(s > 0, s, 1), s[:, 0] > 0

    def scores(self, texts: list[str], ids: list[int]) -> tuple[list[np.ndarray], np.ndarray]:
        n, slots, parts, owner = self.ident.n, self.ident.slots, [], []
        for r, t in enumerate(texts):
            some = re.split("[\x00-\x1f\x7f]+| {2,}", t)
            parts += some
            owner += [r] * len(some)
        data, sizes = _joined(parts, "byte")
        at, part = _windows(sizes, 1 if self.ident.boundary == "truncate" else n)
        long = np.minimum(n, (np.cumsum(sizes))[part] - at)
        cell = np.array(owner, np.int64)[part] * slots + _crc32(data, at, long) % slots
        table = np.bincount(cell, minlength=len(texts) * slots).reshape(len(texts), slots).astype(float)
        out, seen = [], None
        for m, (z, ok) in zip(self.maps, self.models):
            own, mine = self.standard(table, m)
            out.append(own @ z.T)
            seen = mine[:, None] & ok[None, :] if seen is None else seen
        return out, seen


class BayesScorer:
    def __init__(self, ident, model: pa.Table, names: list[str], maps: list[Mapping]):
        self.ident, self.m, self.maps = ident, len(names), maps
        p = model["p"].to_numpy().astype(float)
        self.p = _Postings(_gram_keys(model["gram"], "char"), _numbers(model, names), np.array([m.numpy(p) for m in maps]))
        self.logs = np.log(self.p.values + ident.offset_mean) - math.log(ident.offset_mean) if ident.mode == "expected" else None

    def _grams(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Row and lookup key of every gram occurrence, by row, length and place."""
        points, sizes = _joined(texts, "char")
        rows, keys = [], []
        for n in range(self.ident.lo, self.ident.hi + 1):
            at, row = _windows(sizes, n)
            rows.append(row)
            keys.append(_one_key(*_char_keys(points, at, n)))
        row, key = np.concatenate(rows), np.concatenate(keys)
        order = np.argsort(row, kind="stable")
        return row[order], key[order]

    def _uniform(self, *parts) -> float:
        text = ":".join(map(str, (self.ident.seed, *parts)))
        return (int(hashlib.md5(text.encode()).hexdigest()[:12], 16) + 0.5) / (1 << 48)

    def posterior(self, who: int, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Mean distribution over the trials and mean draws used, under every map; all trials and maps draw side by side."""
        i, size = self.ident, len(keys)
        known = np.zeros((len(self.maps), size, self.m))
        hit, gram = self.p.find(keys)
        posting, which = self.p.expand(gram)
        known[:, hit[which], self.p.model[posting]] = self.p.values[:, posting]
        gauss = [math.sqrt(-2 * math.log(self._uniform(who, t, "a"))) * math.cos(2 * math.pi * self._uniform(who, t, "b")) for t in range(1, i.trials + 1)]
        offset = np.array([max(i.offset_mean + i.offset_sd * g, 1e-12) for g in gauss])
        logs, final = np.zeros((len(self.maps), i.trials, self.m)), np.zeros((len(self.maps), i.trials, self.m))
        used, live = np.zeros((len(self.maps), i.trials)), np.ones((len(self.maps), i.trials), bool)
        draw = 0
        while draw < i.max_draws and live.any():
            more = range(draw + 1, min(draw + i.renorm_every, i.max_draws) + 1)
            draw = more[-1]
            trials = np.flatnonzero(live.any(axis=0))
            picks = np.array([[int(self._uniform(who, int(t) + 1, d) * size) for d in more] for t in trials])
            logs[:, trials] += np.log(known[:, picks] + offset[None, trials, None, None]).sum(axis=2)
            e = np.exp(logs - logs.max(axis=2, keepdims=True))
            p = e / e.sum(axis=2, keepdims=True)
            done = live & ((p.max(axis=2) > i.stop_mass) | (draw >= i.max_draws))
            final[done], used[done] = p[done], draw
            live &= ~done
        return final.mean(axis=1), used.mean(axis=1)

    def draws(self, ids: list[int], texts: list[str]) -> list[float | None]:
        """Mean draws until a trial stops, under the first map; none without grams or models."""
        row, key = self._grams(texts)
        edge = np.searchsorted(row, np.arange(len(texts) + 1))
        return [float(self.posterior(who, key[a:b])[1][0]) if b > a and self.m else None for who, a, b in zip(ids, edge, edge[1:])]

    def scores(self, texts: list[str], ids: list[int]) -> tuple[list[np.ndarray], np.ndarray]:
        row, key = self._grams(texts)
        shape, mine = (len(texts), self.m), np.bincount(row, minlength=len(texts))
        seen = np.broadcast_to((mine > 0)[:, None], shape)
        if self.logs is not None:
            hit, gram = self.p.find(key)
            posting, which = self.p.expand(gram)
            cell = row[hit][which] * self.m + self.p.model[posting]
            rest = mine[:, None] * math.log(self.ident.offset_mean)
            return [np.bincount(cell, v[posting], shape[0] * shape[1]).reshape(shape) + rest for v in self.logs], seen
        edge, out = np.searchsorted(row, np.arange(len(texts) + 1)), np.zeros((len(self.maps), *shape))
        for r in np.flatnonzero(mine):
            out[:, r] = self.posterior(ids[r], key[edge[r]:edge[r + 1]])[0]
        return list(out), seen


def scorer(ident, model: pa.Table, names: list[str], maps: list[Mapping]):
    from gramlens.operators import identifiers as I

    if isinstance(ident, (I.RankPenalty, I.SampledBayes)) and ident.hi > GRAM_CHARS:
        raise ValueError(f"grams of more than {GRAM_CHARS} characters need the relational engine")
    kinds = ((I.Linear, LinearScorer), (I.RankPenalty, RankScorer), (I.HashedVector, HashedScorer), (I.SampledBayes, BayesScorer))
    return next(s for k, s in kinds if isinstance(ident, k))(ident, model, names, maps)


def pick(scores: np.ndarray, seen: np.ndarray, languages: np.ndarray, highest: bool):
    """Index of the best model, its score and its margin to the best of another language (NaN if there is none)."""
    key = np.where(seen, np.round(scores, 9) * (-1 if highest else 1), np.inf)
    best = key.argmin(axis=1)
    rows = np.arange(len(key))
    other = np.where(languages[None, :] == languages[best][:, None], np.inf, key).min(axis=1, initial=np.inf)
    margin = np.full(len(key), np.nan)
    both = np.isfinite(other) & np.isfinite(key[rows, best])
    margin[both] = other[both] - key[rows, best][both]
    return best, scores[rows, best], margin, np.isfinite(key[rows, best])


def packed(ident, model: DataFrame, maps: Mapping | list[Mapping]):
    """The scorer and the model ids, ready to be broadcast."""
    table = ident.collected(model)
    names = model_order(table["model_id"].to_pylist())
    return scorer(ident, table, names, maps if isinstance(maps, list) else [maps]), names


def _languages(names: list[str], granularity: str) -> np.ndarray:
    return np.array([m if granularity == "model" else re.sub("[0-9]+$", "", m) for m in names])


def label(ident, packed_model, ids: list[int], texts: list[str | None]) -> dict[str, list]:
    """Predictions of one batch, by column of SCHEMA."""
    engine, names = packed_model
    languages = _languages(names, ident.granularity)
    out: dict[str, list] = {f.split()[0]: [] for f in SCHEMA.split(", ")}
    for lo in range(0, len(ids), _BATCH):
        some, who = [t or "" for t in texts[lo:lo + _BATCH]], ids[lo:lo + _BATCH]
        short = [len(t.encode()) < ident.least() for t in some]
        if names:
            found_scores, seen = engine.scores(some, who)
            best, score, margin, found = pick(found_scores[0], seen, languages, ident.highest)
        else:
            best, score, margin, found = np.zeros(len(some), int), np.zeros(len(some)), np.zeros(len(some)), np.zeros(len(some), bool)
        for k in range(len(some)):
            ok = bool(found[k]) and not short[k]
            for name, v in (("string_id", who[k]), ("language", str(languages[best[k]]) if ok else None), ("model_id", names[best[k]] if ok else None), ("score", float(score[k]) if ok else None),
                            ("margin", float(margin[k]) if ok and not math.isnan(margin[k]) else None), ("status", "too_short" if short[k] else "ok" if ok else "no_evidence")):
                out[name].append(v)
    return out


def identify(ident, strings: DataFrame, model: DataFrame, mapping: Mapping) -> DataFrame:
    """Predictions for every string, batch or stream; strings needs string_id and text."""
    shared = strings.sparkSession.sparkContext.broadcast(packed(ident, model, mapping))
    kinds = [pa.int64(), pa.string(), pa.string(), pa.float64(), pa.float64(), pa.string()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = label(ident, shared.value, batch.column("string_id").to_pylist(), batch.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(found.values(), kinds)], names=list(found))
    return strings.select("string_id", "text").mapInArrow(run, SCHEMA)


def winners(ident, strings: DataFrame, model: DataFrame, maps: list[Mapping]) -> DataFrame:
    """(string_id, l0, l1, ...): the winning language under every map, from one pass; null for strings without evidence."""
    shared = strings.sparkSession.sparkContext.broadcast(packed(ident, model, list(maps)))
    columns = [f"l{i}" for i in range(len(maps))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        engine, names = shared.value
        languages = _languages(names, ident.granularity)
        for batch in batches:
            for lo in range(0, batch.num_rows, _BATCH):
                part = batch.slice(lo, _BATCH)
                texts, said = [t or "" for t in part.column("text").to_pylist()], [[None] * part.num_rows] * len(maps)
                if names:
                    short = np.array([len(t.encode()) < ident.least() for t in texts])
                    found, seen = engine.scores(texts, part.column("string_id").to_pylist())
                    said = []
                    for s in found:
                        best, _, _, ok = pick(s, seen, languages, ident.highest)
                        said.append([str(languages[b]) if k else None for b, k in zip(best, ok & ~short)])
                yield pa.RecordBatch.from_arrays([part.column("string_id"), *(pa.array(s, pa.string()) for s in said)], names=["string_id", *columns])
    return strings.select("string_id", "text").mapInArrow(run, ", ".join(["string_id bigint", *(f"{c} string" for c in columns)]))


def draws_used(ident, strings: DataFrame, model: DataFrame, mapping: Mapping) -> DataFrame:
    """(string_id, draws): mean draws until a trial of the sampled identifier stops; null without grams or models."""
    shared = strings.sparkSession.sparkContext.broadcast(packed(ident, model, mapping)[0])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("string_id")
            used = shared.value.draws(ids.to_pylist(), [t or "" for t in batch.column("text").to_pylist()])
            yield pa.RecordBatch.from_arrays([ids, pa.array(used, pa.float64())], names=["string_id", "draws"])
    return strings.select("string_id", "text").mapInArrow(run, "string_id bigint, draws double")
