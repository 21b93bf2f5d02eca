"""What the operators of this package share: scratch tables, worker shipping, word hashing."""

from __future__ import annotations

import re
import sys
import tempfile
import uuid
from contextlib import contextmanager

import numpy as np
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

_MASK = (1 << 64) - 1
#: An odd base, so that it has an inverse modulo 2**64.
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)


def ship(module: str) -> None:
    """Send the functions of a module to executors by value: they need no copy of this package."""
    cloudpickle.register_pickle_by_value(sys.modules[module])


ship(__name__)


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir; unset, a folder of our own in local mode only."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        if found.isDefined():
            root = found.get()
        elif re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            root = "file://" + tempfile.mkdtemp(prefix="revidx-")
            spark.sparkContext.setCheckpointDir(root)
        else:
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return root.rstrip("/")


@contextmanager
def small_batches(spark: SparkSession, most_rows: int = 2_000):
    """Within it, at most so many rows at a time are on their way to Python workers."""
    batch, conf = "spark.sql.execution.arrow.maxRecordsPerBatch", spark.conf
    before = conf.get(batch)
    conf.set(batch, str(most_rows))
    try:
        yield
    finally:
        conf.set(batch, before)


class Shelf:
    """Scratch tables of one run, as Parquet in the shared folder: they cut lineage and outlive executors."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.root = spark, f"{shared_root(spark)}/revidx/{name}-{uuid.uuid4().hex}"

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        """Write the table, in small batches to and from Python workers, and read it."""
        with small_batches(self.spark):
            df.write.mode("overwrite").parquet(self.path(name))
        return self.read(name, df)

    def read(self, name: str, like: DataFrame) -> DataFrame:
        return self.spark.read.schema(like.schema).parquet(self.path(name))

    def drop(self, *names: str) -> None:
        """Delete tables that no later plan reads; without names, all of them."""
        jvm = self.spark._jvm
        for at in [self.path(x) for x in names] or [self.root]:
            path = jvm.org.apache.hadoop.fs.Path(at)
            path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


def exists(spark: SparkSession, path: str) -> bool:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at)


#: Most bytes of a side that is broadcast, as row_bytes counts them.
MOST_BROADCAST = 4 << 20


def row_bytes(df: DataFrame) -> Column:
    """About how many bytes a row takes in a broadcast table."""
    total = F.lit(24).cast("bigint")
    for field in df.schema.fields:
        if isinstance(field.dataType, (T.StringType, T.BinaryType)):
            total = total + F.coalesce(F.octet_length(field.name), F.lit(0))
        elif isinstance(field.dataType, T.ArrayType) and isinstance(field.dataType.elementType, T.StringType):
            total = total + F.coalesce(F.aggregate(field.name, F.lit(0), lambda s, x: s + 16 + F.coalesce(F.octet_length(x), F.lit(0))), F.lit(0))
        elif isinstance(field.dataType, T.ArrayType):
            total = total + 8 * F.greatest(F.size(field.name), F.lit(0))
        else:
            total = total + 8
    return total


def small(df: DataFrame, most_bytes: int = MOST_BROADCAST) -> DataFrame:
    """The side with a broadcast hint if a sum over its rows shows that it has at most so many bytes; else for Spark to
    shuffle. Only the sum comes to the driver."""
    return F.broadcast(df) if (df.agg(F.sum(row_bytes(df))).first()[0] or 0) <= most_bytes else df


def spread_join(rows: DataFrame, own: DataFrame, key: str, by: Column, how: str = "inner", shares: int = 20_000, least: int = 200) -> DataFrame:
    """rows joined to own (a row or more per key), with hot keys salted.

    A key is hot if it has more than least rows, and more than 1 / shares of all: there are fewer than `shares` of them,
    which is what is broadcast. A hot key's rows are dealt by a hash of `by`, its rows of own are copied to each salt.
    """
    limit = max(least, rows.count() // shares)
    hot = F.broadcast(rows.groupBy(key).agg(F.count("*").alias("_n")).where((F.col("_n") > limit) & F.col(key).isNotNull()).select(key, F.ceil(F.col("_n") / limit).cast("int").alias("_parts")))
    parts = F.coalesce("_parts", F.lit(1))
    spread = F.when(F.col(key).isNull(), F.lit(4096)).otherwise(parts)  # rows without a key match nothing anywhere
    left = rows.join(hot, key, "left").withColumn("_salt", F.pmod(F.xxhash64(by), spread).cast("int")).drop("_parts")
    right = own.join(hot, key, "left").withColumn("_salt", F.explode(F.sequence(F.lit(0), parts - 1))).drop("_parts")
    return left.join(right, [key, "_salt"], how).drop("_salt")


def kept_in_process(name: str, make):
    """What make() gives, kept for this Python worker's later tasks: shipped functions lose their globals between tasks."""
    import types

    store = sys.modules.setdefault("_revidx_kept", types.ModuleType("_revidx_kept"))
    if not hasattr(store, name):
        setattr(store, name, make())
    return getattr(store, name)


def drop_kept(*but: str) -> None:
    """Let go of what an operator before this one kept in this Python worker."""
    store = sys.modules.get("_revidx_kept")
    for name in [x for x in vars(store) if not x.startswith("__") and x not in but] if store else ():
        delattr(store, name)
    give_back()


def give_back() -> None:
    """Return memory that allocators hold but nobody uses: Python workers live on between tasks."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser over unsigned 64-bit integers."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def _power(kind: str, base: int, n: int) -> np.ndarray:
    """base ** i modulo 2**64 for i < n, kept for the next call unless it is long."""
    powers = kept_in_process("powers", dict)
    have = powers.get(kind)
    if have is None or len(have) < n:
        have = np.full(max(n, 1 << 16), base, np.uint64)
        have[0] = 1
        have = np.multiply.accumulate(have)
        if n <= 1 << 18:
            powers[kind] = have
    return have[:n]


def slice_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each byte slice [start, end): a polynomial over the bytes, taken from prefix sums, then mixed."""
    if not len(start):
        return np.zeros(0, np.uint64)
    prefix = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * _power("up", _BASE, len(data)), out=prefix[1:])
    return mix64((prefix[end] - prefix[start]) * _power("down", _INVERSE, len(data) + 1)[start])


def text_blocks(batch, column: str, most_bytes: int = 2_000_000):
    """Cuts of an Arrow record batch whose texts have about so many bytes each; a long text may be alone in its cut."""
    import pyarrow as pa
    import pyarrow.compute as pc

    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0)
    ends = np.cumsum(sizes.to_numpy(zero_copy_only=False)) if len(sizes) else np.zeros(0)
    at = 0
    while at < batch.num_rows:
        before = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, before + most_bytes, side="right")))
        yield pa.Table.from_batches([batch.slice(at, to - at)]).combine_chunks()
        at = to
    give_back()


def words_of(texts):
    """ASCII white-space words of each text: (row offsets as numpy, flat Arrow array without empty words)."""
    import pyarrow as pa
    import pyarrow.compute as pc

    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    texts = pc.fill_null(texts.cast(pa.large_string()), "")
    lists = pc.ascii_split_whitespace(texts)
    flat = lists.flatten()
    full = pc.greater(pc.binary_length(flat), 0)
    kept = np.zeros(len(flat) + 1, np.int64)
    np.cumsum(full.to_numpy(zero_copy_only=False), out=kept[1:])
    offsets = lists.offsets.to_numpy().astype(np.int64)
    return kept[offsets - offsets[0]], flat.filter(full)


def word_hashes(words) -> np.ndarray:
    """64-bit hashes of the words of a flat Arrow string array."""
    import pyarrow as pa

    words = words.cast(pa.large_string())
    if isinstance(words, pa.ChunkedArray):
        words = words.combine_chunks()
    if not len(words):
        return np.zeros(0, np.uint64)
    buffers = words.buffers()
    offsets = np.frombuffer(buffers[1], np.int64)[words.offset : words.offset + len(words) + 1]
    data = np.frombuffer(buffers[2], np.uint8) if buffers[2] is not None else np.zeros(0, np.uint8)
    out, at = np.empty(len(words), np.uint64), 0
    while at < len(words):  # a part at a time, that its arrays stay in the processor's cache
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + 250_000, side="right")) - 1)
        begin, end = offsets[at], offsets[to]
        out[at:to] = slice_hashes(data[begin:end], offsets[at:to] - begin, offsets[at + 1 : to + 1] - begin)
        at = to
    return out
