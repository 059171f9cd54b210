"""What the operators of this subpackage share: shared storage, Arrow slices and word scanning."""

from __future__ import annotations

import atexit
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: Bytes of text that one vectorised step works on; bounds the arrays a worker holds at once.
SLICE_BYTES = 2 << 20
#: Rows of an Arrow batch: of texts of some kB, a few MB.
BATCH_ROWS = 1000
_ROWS_SETTING = "spark.sql.execution.arrow.maxRecordsPerBatch"
#: The runtime setting that lets Spark delete the shuffle files of a query as soon as the query has ended.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir; a temporary one where that is unset and all runs on this machine (tests)."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="gramlens-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def small_batches(spark: SparkSession) -> None:
    """Let Arrow batches have BATCH_ROWS rows of whole texts where the session has Spark's default.

    A batch stands several times in the memory of executor and worker, written and read, and so for each task.
    """
    if spark.conf.get(_ROWS_SETTING) == "10000":
        spark.conf.set(_ROWS_SETTING, str(BATCH_ROWS))


def _path(spark: SparkSession, where: str):
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(where)
    return path, path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def remove(spark: SparkSession, where: str) -> None:
    """Delete a folder of the shared storage; one that is gone already is fine."""
    try:
        path, fs = _path(spark, where)
        fs.delete(path, True)
    except Exception:  # the session may have ended; the folder then stays for its owner to clear
        pass


class Workspace:
    """Tables that one run writes to shared storage, so that a lost executor costs no lineage."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.root = spark, f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
        atexit.register(remove, spark, self.root)

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        """Write a table and read it again; the shuffle files behind it go as soon as it is written."""
        where, conf = f"{self.root}/{name}", self.spark.conf
        before = conf.get(CLEANUP, None)
        conf.set(CLEANUP, "true")
        try:
            df.write.mode("overwrite").option("compression", "zstd").parquet(where)
        finally:
            conf.unset(CLEANUP) if before is None else conf.set(CLEANUP, before)
        return self.spark.read.schema(df.schema).parquet(where)

    def drop(self, *names: str) -> None:
        for name in names:
            remove(self.spark, f"{self.root}/{name}")

    def close(self) -> None:
        """Delete all tables; for runs whose result no longer needs them."""
        remove(self.spark, self.root)


def texts_of(batch: pa.RecordBatch, column: str) -> list[str]:
    """The texts of a batch, null read as empty."""
    return ["" if t is None else t for t in batch.column(column).to_pylist()]


def slices(batch: pa.RecordBatch, column: str, most: int = SLICE_BYTES):
    """Cut a batch into runs of whole rows with about `most` bytes of text each (a longer text stands alone).

    Yields (first row, last row + 1, bytes as uint8 array, row offsets as int64 array).
    """
    texts = batch.column(column)
    if texts.null_count:
        texts = texts.fill_null("" if not pa.types.is_binary(texts.type) else b"")
    n = len(texts)
    width = np.int64 if pa.types.is_large_string(texts.type) or pa.types.is_large_binary(texts.type) else np.int32
    _, offsets, data = texts.buffers()
    offs = np.frombuffer(offsets, dtype=width, count=texts.offset + n + 1)[texts.offset:].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offs, offs[lo] + most, side="right")) - 1)
        hi = min(hi, n)
        yield lo, hi, raw[offs[lo]:offs[hi]], offs[lo:hi + 1] - offs[lo]
        lo = hi


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on unsigned 64-bit values."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    return x


_BASE = 0x9E3779B97F4A7C15 | 1
_BLANK = np.zeros(256, bool)
_BLANK[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_POWERS = np.ones(1, np.uint64)


def _powers(n: int) -> np.ndarray:
    global _POWERS
    if len(_POWERS) < n:
        size = max(n, 2 * len(_POWERS), 1 << 12)
        out = np.full(size, _BASE, np.uint64)
        out[0] = 1
        _POWERS = np.multiply.accumulate(out)
    return _POWERS


def word_hashes(data: np.ndarray, offsets: np.ndarray, blank: np.ndarray = _BLANK, stems: tuple[int, ...] = ()):
    """64-bit hashes of the words of each row, A-Z lower-cased, and the index of each row's first word.

    A word is a run of bytes that `blank` doesn't mark; words never cross rows. The second array has one entry more
    than there are rows. With `stems` comes a third result: for each length, the words that are longer, and the
    hashes of their first bytes.
    """
    rows = len(offsets) - 1
    inside = ~blank[data]
    starts = inside.copy()
    starts[1:] &= ~inside[:-1]
    edges = offsets[1:-1]
    edges = edges[edges < len(data)]
    starts[edges] |= inside[edges]
    first = np.flatnonzero(starts)
    if not len(first):
        none = np.zeros(0, np.uint64), np.zeros(rows + 1, np.int64)
        return (*none, [(np.zeros(0, np.int64), none[0])] * len(stems)) if stems else none
    at = np.flatnonzero(inside)
    which = np.cumsum(starts[at]) - 1
    place = at - first[which]
    value = (_LOWER[data[at]].astype(np.uint64) + np.uint64(1)) * _powers(int(place.max()) + 1)[place]
    heads = np.searchsorted(at, first)
    sums = np.add.reduceat(value, heads)
    lengths = np.diff(np.append(heads, len(at)))
    salt = 0xA24BAED4963EE407
    hashes = mix64(sums + lengths.astype(np.uint64) * np.uint64(salt))
    bounds = np.searchsorted(first, offsets).astype(np.int64)
    if not stems:
        return hashes, bounds
    upto = np.cumsum(value)
    more = []
    for size in stems:
        long = np.flatnonzero(lengths > size)
        head = heads[long]
        more.append((long, mix64(upto[head + size - 1] - upto[head] + value[head] + np.uint64((size + 1000) * salt & 0xFFFFFFFFFFFFFFFF))))
    return hashes, bounds, more
