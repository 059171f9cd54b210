"""Near duplicates by MinHash: minima of random permutations, banding, signature and set verification, components.

A document's set holds the distinct shingles of its words (A-Z lower-cased); a text with fewer words than a shingle
has its whole sequence as one. Documents with equal sets form a class, and only one document of each class goes on.
Signatures have BANDS * ROWS minima under odd multiply-add functions, which permute the 32-bit values; classes that agree on a band share a bucket.

Links are found without listing the pairs of a bucket. First every member of a bucket is compared with two of its
members (smallest and largest), which joins nearly all of a large group. Then buckets that still hold several
components are searched in full for pairs across components: the members outside the bucket's largest component (the
strays) are compared with each other and with all of that component, block against block. A member of the largest
component goes once to every block of strays and a stray once to every block, so a bucket with few strays costs no
more than its size. That step compares signatures and moves no text; only members that may have a link in a block get
their texts, and the pairs are confirmed on the full sets inside the task. Alternating large-star and small-star gives
the components.

A pair at the threshold t misses all bands with a chance of (1 - t**ROWS)**BANDS: about 1e-7 at 0.85, 1.5e-5 at 0.8,
the default; a document in a group of several is lost only if all its pairs are. A pair fails the signature check,
which allows 5.5 standard deviations, with less than 1e-7.

A null text, an empty text or one without words has an empty set, is linked with nothing and is its own component.
Rows with equal ids and different texts are different documents; a component's id is the smallest of its ids, null
only if all are. Repeated rows share a class. Other columns of the input are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from gramlens.llm.common import Workspace, mix64, slices, word_hashes
from gramlens.llm.components import components
from gramlens.llm.native import fields_of, whole_row

BANDS, ROWS = 28, 5
HASHES = BANDS * ROWS
#: Rows of a block in the full search of a bucket.
BLOCK = 512
_rng = np.random.default_rng(20240229)
_A = (_rng.integers(0, 1 << 31, HASHES, dtype=np.uint64) * 2 + 1).astype(np.uint32)
_B = _rng.integers(0, 1 << 32, HASHES, dtype=np.uint64).astype(np.uint32)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, size: int) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of every row of a slice."""
    words, first = word_hashes(data, offsets)
    n = len(words) - size + 1
    if n > 0:
        whole = words[:n].copy()
        for k in range(1, size):
            whole = mix64(whole * np.uint64(0x9FB21C651E98DF25)) + words[k:k + n]
        whole = mix64(whole)
    out = []
    for a, b in zip(first.tolist(), first[1:].tolist()):
        if b - a >= size:
            out.append(np.unique(whole[a:b - size + 1]))
        elif b > a:
            acc = words[a:a + 1].copy()
            for k in range(a + 1, b):
                acc = mix64(acc * np.uint64(0x9FB21C651E98DF25)) + words[k:k + 1]
            out.append(mix64(acc + np.uint64((b - a) * 0xD6E8FEB86659FD93 & 0xFFFFFFFFFFFFFFFF)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def signature(shingles: np.ndarray) -> np.ndarray:
    """Minima of HASHES multiply-add functions over the 32 high bits of the shingle hashes."""
    x = (shingles >> np.uint64(32)).astype(np.uint32)
    low = np.full(HASHES, 0xFFFFFFFF, np.uint32)
    for k in range(0, len(x), 4096):
        low = np.minimum(low, (x[k:k + 4096, None] * _A + _B).min(axis=0))
    return low


def band_keys(signatures: np.ndarray) -> np.ndarray:
    """One 64-bit key per band and signature; equal minima of different bands give different keys."""
    parts = signatures.reshape(-1, BANDS, ROWS).astype(np.uint64)
    acc = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64), parts.shape[:2]).copy()
    for k in range(ROWS):
        acc = mix64(acc * np.uint64(0x9FB21C651E98DF25) + parts[:, :, k])
    return acc.view(np.int64)


def _sign(size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts, nodes, signs = [], [], []
            for _, _, data, offsets in slices(batch, "text"):
                for s in shingle_sets(data, offsets, size):
                    counts.append(len(s))
                    nodes.append(int(np.int64(np.uint64(xxhash.xxh3_64_intdigest(s.tobytes())))) if len(s) else None)
                    signs.append(signature(s).tobytes() if len(s) else None)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("k"), pa.array(counts, pa.int64()), pa.array(nodes, pa.int64()), pa.array(signs, pa.binary())],
                                             names=["doc_id", "k", "n_shingles", "node", "sig"])
    return run


def _spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        if batch.num_rows:
            keys = band_keys(np.frombuffer(b"".join(batch.column("sig").to_pylist()), np.uint32))
            yield pa.RecordBatch.from_arrays([pa.array(keys.ravel()), pa.array(np.repeat(batch.column("node").to_numpy(), BANDS))], names=["band", "node"])


def _matrix(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint32).reshape(-1, HASHES)


def _agree(cut: float, share: float):
    """Pairs of (a, b) whose signatures agree on `cut` of the minima and whose set sizes allow `share`."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                same = (_matrix(batch.column("sig_a")) == _matrix(batch.column("sig_b"))).mean(axis=1)
                na, nb = batch.column("n_a").to_numpy(), batch.column("n_b").to_numpy()
                ok = (same >= cut) & (np.minimum(na, nb) >= share * np.maximum(na, nb))
                yield batch.filter(pa.array(ok)).select(["a", "b"])
    return run


def _shared(one: np.ndarray, many: list[np.ndarray]) -> np.ndarray:
    """How many elements each of the sorted arrays shares with the sorted array `one`."""
    flat = np.concatenate(many)
    hit = one[np.minimum(np.searchsorted(one, flat), len(one) - 1)] == flat
    return np.add.reduceat(hit, np.cumsum([0, *(len(m) for m in many[:-1])]), dtype=np.int64)


def _may_link(table: pa.Table, cut: float, share: float) -> list[tuple[int, np.ndarray]]:
    """Pairs across components of a block pair (side 0 against 1, or all of one block: side 2) that signatures allow: row, rows."""
    root, count, side = (table[c].to_numpy() for c in ("root", "n", "side"))
    sig, band = _matrix(table["sig"].combine_chunks()), table["band"][0].as_py()
    left, right = np.flatnonzero(side != 1), np.flatnonzero(side != 0)
    bands = band_keys(sig)
    mine = int(np.flatnonzero(bands[0] == band)[0])
    maybe = []
    for i in left:
        js = right if side[i] == 0 else right[right > i]
        js = js[(root[js] != root[i]) & (np.minimum(count[js], count[i]) >= share * np.maximum(count[js], count[i]))]
        if len(js):
            js = js[(sig[js] == sig[i]).mean(axis=1) >= cut]
            js = js[(bands[js, :mine] != bands[i, :mine]).all(axis=1)]  # a pair is looked at in its first common band only
            if len(js):
                maybe.append((int(i), js))
    return maybe


def _candidates(table: pa.Table, cut: float, share: float) -> pa.Table:
    """The members of a block pair that may have a link in it."""
    maybe = _may_link(table, cut, share)
    need = sorted({i for i, _ in maybe} | {int(j) for _, js in maybe for j in js})
    return table.take(pa.array(need, pa.int64()))


def _search_group(table: pa.Table, size: int, num: int, den: int, cut: float, share: float) -> pa.Table:
    """Links (u, v) across components of a block pair, confirmed on the sets.

    Components that a link joins count as one from then on, so that a group gives a forest of links, not all of them.
    """
    node, root, count = (table[c].to_numpy() for c in ("node", "root", "n"))
    maybe, found = _may_link(table, cut, share), []
    need = sorted({i for i, _ in maybe} | {int(j) for _, js in maybe for j in js})
    sets: dict[int, np.ndarray] = {}
    if need:
        part = table.select(["text"]).take(pa.array(need)).combine_chunks().to_batches()[0]
        at = iter(need)
        for *_, data, offsets in slices(part, "text"):
            for s in shingle_sets(data, offsets, size):
                sets[next(at)] = s
    root = root.copy()
    for i, js in maybe:
        js = js[root[js] != root[i]]
        if len(js):
            both = _shared(sets[i], [sets[int(j)] for j in js])
            for j in js[den * both >= num * (count[js] + count[i] - both)]:
                if root[j] != root[i]:
                    root[root == root[j]] = root[i]
                    found.append((node[i], node[j]))
    return pa.table([pa.array([p[k] for p in found], pa.int64()) for k in (0, 1)], names=["u", "v"])


def _by_group(work):
    """Hand each group of rows with equal (band, i, j), which stand together, to `work` as one table."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        last = None

        def close():
            done = work(pa.Table.from_batches(held).combine_chunks())
            held.clear()
            return done.to_batches()

        for batch in batches:
            keys = list(zip(*(batch.column(c).to_pylist() for c in ("band", "i", "j"))))
            start = 0
            for at in range(1, len(keys) + 1):
                if at == len(keys) or keys[at] != keys[start]:
                    if held and keys[start] != last:
                        yield from close()
                    held.append(batch.slice(start, at - start))
                    last, start = keys[start], at
        if held:
            yield from close()
    return run


def _confirm(size: int, num: int, den: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[int, np.ndarray] = {}

        def sets(batch, which):
            nodes, need = batch.column(which).to_pylist(), {}
            for i, n in enumerate(nodes):
                if n not in known:
                    need.setdefault(n, i)
            if need:
                part = batch.take(pa.array(list(need.values())))
                at = iter(need)
                for *_, data, offsets in slices(part, f"text_{which}"):
                    for s in shingle_sets(data, offsets, size):
                        known[next(at)] = s
            return [known[n] for n in nodes]

        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                ok = []
                for x, y in zip(sets(part, "a"), sets(part, "b")):
                    both = len(np.intersect1d(x, y, assume_unique=True))
                    ok.append(den * both >= num * (len(x) + len(y) - both))
                yield part.filter(pa.array(ok)).select(["a", "b"]).rename_columns(["u", "v"])
                if len(known) > 1024:
                    known.clear()
    return run


class NearDuplicates:
    """The steps over one table of documents; `num` / `den` is the least similarity of a link."""

    def __init__(self, docs: DataFrame, size: int = 5, num: int = 80, den: int = 100, text: str = "text", doc_id: str = "doc_id"):
        self.spark, self.size, self.num, self.den = docs.sparkSession, size, num, den
        self.share = num / den - 1e-9
        self.cut = self.share - 5.5 * math.sqrt(self.share * (1 - self.share) / HASHES)
        self.space = Workspace(self.spark, "neardup")
        plain = F.coalesce(F.col(text).cast("string"), F.lit(""))
        self.docs = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.xxhash64(plain).alias("k"), plain.alias("text"))

    def _texts(self, nodes: DataFrame, name: str) -> DataFrame:
        """(node, text): a text of each of the classes."""
        chosen = self.classes.join(nodes.distinct(), "node", "left_semi").select("node", F.col("min_id").alias("d"), F.col("min_k").alias("mk"))
        found = self.docs.join(chosen, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("k") == F.col("mk"))).select("node", "text")
        return self.space.keep(found.dropDuplicates(["node"]), name)

    def _confirmed(self, pairs: DataFrame) -> DataFrame:
        texts = self._texts(pairs.select(F.col("a").alias("node")).union(pairs.select(F.col("b").alias("node"))), "star-texts")
        side = lambda c: texts.select(F.col("node").alias(c), F.col("text").alias(f"text_{c}"))
        both = pairs.join(side("b"), "b").join(side("a"), "a").select("a", "b", "text_a", "text_b")
        return self.space.keep(both.mapInArrow(_confirm(self.size, self.num, self.den), "u bigint, v bigint"), "star-links")

    def _dealt(self, members: DataFrame, roots: DataFrame) -> DataFrame:
        """(band, i, j, side, node, root): the members of buckets with several components, dealt to pairs of blocks.

        Blocks of strays come first, then those of the largest component, whose members meet strays only.
        """
        rooted = self.space.keep(members.select("band", "node").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node")), "rooted")
        parts = rooted.groupBy("band", "root").agg(F.count("*").alias("c")).groupBy("band").agg(F.max(F.struct("c", "root")).alias("top"), F.sum("c").alias("all"))
        blocks = lambda n: F.ceil(n / BLOCK).cast("int")
        open_ = parts.filter("top.c < all").select("band", F.col("top.root").alias("most"), blocks(F.col("all") - F.col("top.c")).alias("strays"), blocks(F.col("top.c")).alias("rest"))
        rows = rooted.join(open_, "band").withColumn("stray", F.col("root") != F.col("most"))
        own = F.when(F.col("stray"), F.pmod(F.xxhash64("node"), "strays")).otherwise(F.col("strays") + F.pmod(F.xxhash64("node"), "rest")).cast("int")
        last = F.when(F.col("stray"), F.col("strays") + F.col("rest")).otherwise(F.col("strays")) - 1
        rows = rows.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), last)))
        rows = rows.select("band", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"),
                           F.when(F.col("own") == F.col("other"), 2).when(F.col("own") < F.col("other"), 0).otherwise(1).alias("side"), "node", "root")
        return self.space.keep(rows, "dealt")

    def run(self) -> DataFrame:
        """doc_id, k (hash of the text), n_shingles, component_id, kept and links (those of the row's class in the star steps and the forest, not all
        confirmable ones)."""
        keep = self.space.keep
        signed = keep(self.docs.mapInArrow(_sign(self.size), "doc_id bigint, k bigint, n_shingles bigint, node bigint, sig binary"), "signed")
        first = F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "k"))
        self.classes = keep(signed.filter("node is not null").groupBy("node").agg(first.alias("f"), F.first("n_shingles").alias("n"), F.first("sig").alias("sig"))
                            .select("node", F.col("f.doc_id").alias("min_id"), F.col("f.k").alias("min_k"), "n", "sig"), "classes")
        bands = self.classes.select("node", "sig").mapInArrow(_spread, "band bigint, node bigint")
        shared = bands.groupBy("band").agg(F.min("node").alias("low"), F.max("node").alias("high"), F.count("*").alias("size")).filter("low < high")
        members = keep(bands.join(shared, "band"), "members")
        star = (members.filter("node <> low").select(F.col("low").alias("a"), F.col("node").alias("b"))
                .union(members.filter("node <> high and node <> low").select(F.col("node").alias("a"), F.col("high").alias("b"))).distinct())
        side = lambda c: self.classes.select(F.col("node").alias(c), F.col("n").alias(f"n_{c}"), F.col("sig").alias(f"sig_{c}"))
        alike = keep(star.join(side("a"), "a").join(side("b"), "b").mapInArrow(_agree(self.cut, self.share), "a bigint, b bigint"), "alike")
        links = self._confirmed(alike)
        roots = components(links, self.space, "first")
        dealt = self._dealt(members, roots)
        group = lambda df: df.repartition("band", "i", "j").sortWithinPartitions("band", "i", "j")
        named = ["band", "i", "j", "side", "node", "root", "n", "sig"]
        signs = self.classes.select("node", "n", "sig")
        size, num, den, cut, share = self.size, self.num, self.den, self.cut, self.share
        fields = "band bigint, i int, j int, side int, node bigint, root bigint, n bigint, sig binary"
        maybe = group(dealt.join(signs, "node").select(*named)).mapInArrow(_by_group(lambda t: _candidates(t, cut, share)), fields)
        maybe = keep(maybe, "maybe")
        texts = self._texts(maybe.select("node"), "open-texts")
        search = _by_group(lambda t: _search_group(t, size, num, den, cut, share))
        across = keep(group(maybe.join(texts, "node").select(*named, "text")).mapInArrow(search, "u bigint, v bigint"), "across")
        self.space.drop("members", "alike", "dealt", "maybe", "open-texts", "star-texts")
        links = links.union(across)
        roots = components(links, self.space, "all")
        whole = self.classes.select("node", "min_id").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
        ids = whole.groupBy("root").agg(F.min("min_id").alias("component_id"))
        degree = links.select(F.col("u").alias("node")).union(links.select(F.col("v").alias("node"))).groupBy("node").agg(F.count("*").alias("links"))
        labels = keep(whole.join(ids, "root").join(degree, "node", "left").select("node", "component_id", F.coalesce("links", F.lit(0)).alias("links")), "labels")
        self.space.drop("classes", "rooted", "star-links", "across", *(f"{a}-{k}" for a in ("first", "all") for k in range(32)))
        done = signed.select("doc_id", "k", "n_shingles", "node").join(labels, "node", "left")
        component = F.when(F.col("node").isNull(), F.col("doc_id")).otherwise(F.col("component_id"))
        return done.select("doc_id", "k", "n_shingles", component.alias("component_id"), component.eqNullSafe(F.col("doc_id")).alias("kept"), F.coalesce("links", F.lit(0)).alias("links"))


def near_duplicates(docs: DataFrame, size: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept and the links of its class from the star steps and the forest."""
    return NearDuplicates(docs, size, num, den).run().drop("k")


def drop_near_duplicates(docs: DataFrame, size: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """The rows of `docs` without those whose component has a smaller id; all columns stay."""
    done = NearDuplicates(docs, size, num, den)
    gone = done.space.keep(done.run().filter(~F.col("kept")).select(F.col("doc_id").alias("__d"), F.col("k").alias("__k")).distinct(), "gone")
    done.space.drop("signed", "labels")
    rows = docs.select(whole_row(docs), F.col("doc_id").cast("bigint").alias("__id"), F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit(""))).alias("__h"))
    return rows.join(gone, F.col("__id").eqNullSafe(F.col("__d")) & (F.col("__h") == F.col("__k")), "left_anti").select(*fields_of(docs.columns))
