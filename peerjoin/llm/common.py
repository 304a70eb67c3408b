"""Helpers that the training-data operators share: inputs, written intermediates, Arrow batches."""

from __future__ import annotations

import ctypes
import hashlib
import uuid
from collections.abc import Iterable, Iterator
from functools import wraps

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  pa.compute
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SPACE = (32, 9, 10, 11, 12, 13)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir; where it is unset, a local master gets one of its own."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        import re
        import tempfile

        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir: executors need a folder that all of them share")

        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="peerjoin-"))
        found = spark.sparkContext.getCheckpointDir()
    return found.rstrip("/")


def shared_path(spark: SparkSession, label: str) -> str:
    """A fresh path in the shared folder; Hadoop deletes it when the driver ends."""
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    hadoop = jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(hadoop)
    return path


def written(df: DataFrame, label: str) -> DataFrame:
    """Writes df as Parquet into the shared folder and reads it back, which cuts its lineage at files that outlive executors."""
    path = shared_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def forget(df: DataFrame) -> None:
    """Deletes the files of a table made by written() that nothing reads any more."""
    spark = df.sparkSession
    for f in {x.rpartition("/")[0] for x in df.inputFiles()}:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def doc_text(docs: DataFrame, *more: str) -> DataFrame:
    """doc_id and text alone (a null text reads as empty), so that other columns can't clash."""
    return docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text"), *more)


def unit_hash(*cols: Column) -> Column:
    """A number in [0, 1) that depends on the columns' values alone."""
    return F.shiftrightunsigned(F.xxhash64(*cols), 11) / F.lit(float(1 << 53))


def mod_crc(col: Column, n: int) -> Column:
    return F.crc32(F.coalesce(col.cast("string"), F.lit("")).cast("binary")) % n


def text_slices(batches: Iterable[pa.RecordBatch], most_bytes: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Cuts Arrow batches by rows so that each slice has most_bytes of text at most, or a single row."""
    for batch in batches:
        if not batch.num_rows:
            continue
        text = batch.column(batch.schema.get_field_index("text"))
        sizes = pa.compute.binary_length(text).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        ends = np.cumsum(sizes)
        at, n = 0, batch.num_rows
        while at < n:
            base = ends[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(ends, base + most_bytes, side="right")))
            yield batch.slice(at, to - at)
            at = to


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All texts of a column as one byte array, and the offsets at which each begins and ends."""
    column = column.cast(pa.large_string())
    n = len(column)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + n + 1]
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def word_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Begin and end (exclusive) of each word `[^\\x20\\x09-\\x0D]+`, and the row that it belongs to."""
    n = len(data)
    inside = np.zeros(n + 1, bool)
    np.logical_not((data == 32) | ((data >= 9) & (data <= 13)), out=inside[:-1])
    before = np.zeros(n + 1, bool)
    before[1:] = inside[:-1]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    begins = np.flatnonzero(inside & (~before | edge))
    ends = np.flatnonzero(before & (~inside | edge))
    rows = np.repeat(np.arange(len(offsets) - 1), np.diff(np.searchsorted(begins, offsets)))
    return begins, ends, rows


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64-bit integers."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(33)
    return x


#: Spans of more 8-byte chunks than this go through a cryptographic hash one by one.
MOST_CHUNKS = 8


def span_hashes(data: np.ndarray, begins: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each byte span: its length and its 8-byte chunks, each mixed in by a non-linear step; BLAKE2 for long spans."""
    n = len(begins)
    if not n:
        return np.zeros(0, np.uint64)
    sizes = ends - begins
    padded = np.zeros(len(data) + 8, np.uint8)
    padded[: len(data)] = data
    chunks = np.ndarray((len(data) + 1,), "<u8", padded, strides=(1,))
    out = mix64(sizes.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15))
    live, at, left = slice(None), begins, sizes
    for _ in range(MOST_CHUNKS):
        word = chunks[at] & _MASKS[np.minimum(left, 8)]
        out[live] = mix64((out[live] ^ word) * np.uint64(0xD6E8FEB86659FD93) + (word >> np.uint64(29)))
        more = np.flatnonzero(left > 8)
        if not len(more):
            break
        live = more if isinstance(live, slice) else live[more]
        at, left = at[more] + 8, left[more] - 8
    long_ = np.flatnonzero(sizes > 8 * MOST_CHUNKS)
    for i, a, b in zip(long_.tolist(), begins[long_].tolist(), ends[long_].tolist()):
        out[i] = int.from_bytes(hashlib.blake2b(data[a:b], digest_size=8).digest(), "little")
    return out


_MASKS = np.array([(1 << (8 * k)) - 1 for k in range(9)], np.uint64)


def lower_ascii(data: np.ndarray) -> np.ndarray:
    out = data.copy()
    out[(data >= 65) & (data <= 90)] += 32
    return out


def spare_name(docs: DataFrame, *names: str) -> list[str]:
    """A column name for each of names that docs has not, whatever the case."""
    taken = {c.lower() for c in docs.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def _trim() -> None:
    """Gives freed memory back to the system: workers are reused and keep it otherwise."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not glibc
        pass


def lean(run):
    """A function for mapInArrow that gives back freed memory when its task ends."""

    @wraps(run)
    def lean_run(batches):
        try:
            yield from run(batches)
        finally:
            _trim()

    return lean_run


class Kept:
    """A table of found values that starts anew beyond `most` bytes (of its keys and values as their owner counts them)."""

    def __init__(self, most: int):
        self.most, self.bytes = most, 0
        self.found: dict = {}

    def make_room(self, size: int) -> bool:
        """Counts size more bytes; True if the table had to be emptied first."""
        full = bool(self.found) and self.bytes + size > self.most
        if full:
            self.found, self.bytes = {}, 0
        self.bytes += size
        return full
