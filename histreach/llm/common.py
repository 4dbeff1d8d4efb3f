"""What the corpus operators share: shared storage, text batches, vectorised word and byte hashing."""

from __future__ import annotations

import ctypes
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: White space between words (space, tab, line feed, vertical tab, form feed, carriage return).
WHITE_SPACE = (32, 9, 10, 11, 12, 13)
#: Most bytes of text that one vectorised step holds; a longer text makes a step of its own.
STEP_BYTES = 1 << 20

_IS_SPACE = np.zeros(256, dtype=bool)
_IS_SPACE[list(WHITE_SPACE)] = True
_IS_ALNUM = np.array([chr(c).isalnum() and c < 128 for c in range(256)])
_IS_MARK = np.array([32 < c < 127 and not chr(c).isalnum() for c in range(256)])
_RNG = np.random.Generator(np.random.PCG64(20240229))
#: A random odd multiplier, its inverse mod 2**64, and a random value for each byte.
BASE = np.uint64(int(_RNG.integers(1 << 62, 1 << 63)) * 2 + 1)
INVERSE = np.uint64(pow(int(BASE), -1, 1 << 64))
BYTE_VALUE = _RNG.integers(1, (1 << 64) - 1, 256, dtype=np.uint64)
_POWERS: dict[int, np.ndarray] = {}


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of this machine only for a local session that names none."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        import tempfile

        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")

        root = f"file://{tempfile.gettempdir()}/checkpoints"
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder, removed when the driver ends."""
    import atexit

    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex[:12]}"
    atexit.register(discard, spark, path)
    return path


def discard(spark: SparkSession, path: str) -> None:
    try:
        target = spark._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)
    except Exception:  # noqa: BLE001 - the session may be gone; the folder's owner cleans it then
        return


def written(df: DataFrame, name: str) -> DataFrame:
    """Cuts the lineage: a Parquet copy in the shared folder that any executor can read again."""
    path = shared_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def parts(spark: SparkSession) -> int:
    """Partitions of a shuffle: the session's setting, which follows the size of the input."""
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def powers(base: np.uint64, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) mod 2**64, kept and grown by doubling."""
    have = _POWERS.get(int(base))
    if have is None or len(have) < n:
        size = max(1 << 16, 1 << int(n - 1).bit_length())
        have = np.full(size, base, dtype=np.uint64)
        have[0] = 1
        np.multiply.accumulate(have, out=have)
        _POWERS[int(base)] = have
    return have[:n]


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values whose bits all depend on one another (splitmix64's finaliser)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


class Prefix:
    """Hashes of any ranges of a sequence of 64-bit values, from one prefix sum."""

    def __init__(self, values: np.ndarray):
        n = len(values)
        self.sum = np.zeros(n + 1, dtype=np.uint64)
        np.multiply(values, powers(BASE, n), out=self.sum[1:])
        np.add.accumulate(self.sum, out=self.sum)

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        back = powers(INVERSE, len(self.sum))
        return (self.sum[end] - self.sum[start]) * back[start]

    def rolling(self, width: int) -> np.ndarray:
        """Of each window of this width."""
        n = len(self.sum) - width
        if n <= 0:
            return np.zeros(0, dtype=np.uint64)
        return (self.sum[width:] - self.sum[:n]) * powers(INVERSE, n)


class Texts:
    """Some rows' texts as one array of UTF-8 bytes: row r has data[at[r]:at[r + 1]]."""

    def __init__(self, data: np.ndarray, at: np.ndarray):
        self.data, self.at = data, at

    def words(self, lower: bool = False, cut_marks: bool = False) -> "Words":
        return Words(self, lower, cut_marks)


class Words:
    """Word ranges, their hashes and rows; first[r]:first[r + 1] are row r's words."""

    def __init__(self, texts: Texts, lower: bool = False, cut_marks: bool = False):
        """lower: A-Z as a-z. cut_marks: a word also ends between an ASCII letter or digit and an ASCII mark."""
        data, at = texts.data, texts.at
        if lower:
            data = np.where((data >= 65) & (data <= 90), data + np.uint8(32), data)
        n = len(data)
        inside = ~_IS_SPACE[data]
        edge = np.zeros(n + 1, dtype=bool)  # a word's start, or the end of the one before
        edge[at] = True
        if cut_marks and n:
            edge[1:n] |= _IS_ALNUM[data[:-1]] & _IS_MARK[data[1:]]
        starts = inside.copy()
        starts[1:] &= ~inside[:-1] | edge[1:n]
        ends = inside.copy()
        ends[:-1] &= ~inside[1:] | edge[1:n]
        self.start, self.end = np.flatnonzero(starts), np.flatnonzero(ends) + 1
        self.bytes = Prefix(BYTE_VALUE[data])
        self.inside = inside
        self.hash = mixed(self.bytes.of(self.start, self.end))
        self.first = np.searchsorted(self.start, at)
        self.row = np.repeat(np.arange(len(at) - 1), np.diff(self.first))


def texts_of(batch: pa.RecordBatch | pa.Table, column: str = "text", step: int = STEP_BYTES) -> Iterator[tuple[int, int, Texts]]:
    """The batch's rows lo..hi with their bytes, in steps of bounded size; null is empty."""
    array = batch.column(column)
    if isinstance(array, pa.ChunkedArray):
        array = array.combine_chunks()
    if isinstance(array, pa.ChunkedArray):
        array = pa.concat_arrays(array.chunks)
    array = array.cast(pa.large_binary()).fill_null(b"")
    if not len(array):
        return
    _, offsets, data = array.buffers()
    at = np.frombuffer(offsets, dtype=np.int64)[array.offset : array.offset + len(array) + 1]
    whole = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, dtype=np.uint8)
    lo = 0
    while lo < len(array):
        hi = int(np.searchsorted(at, at[lo] + step, side="right")) - 1
        hi = min(len(array), max(lo + 1, hi))
        yield lo, hi, Texts(whole[at[lo] : at[hi]], at[lo : hi + 1] - at[lo])
        lo = hi


def release() -> None:
    """Gives freed memory back to the system, as a worker process that is used again would keep it."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def lean(f):
    """f, with its memory given back after each call."""

    def one(table: pa.Table) -> pa.Table:
        out = f(table)
        release()
        return out

    def two(left: pa.Table, right: pa.Table) -> pa.Table:
        out = f(left, right)
        release()
        return out

    return one if f.__code__.co_argcount == 1 else two


def group_sum(rows: DataFrame, kind: str = "<f8") -> DataFrame:
    """(slice, n, body): the sums of n and of the float arrays in body for each slice of a vector."""

    def add(table: pa.Table) -> pa.Table:
        total = None
        for body in table.column("body"):
            part = np.frombuffer(body.as_py(), kind)
            total = part.copy() if total is None else np.add(total, part, out=total)
        return pa.table([table.column("slice").slice(0, 1), pa.array([sum(table.column("n").to_pylist())]), pa.array([total.tobytes()])], names=["slice", "n", "body"])

    return rows.groupBy("slice").applyInArrow(lean(add), "slice long, n long, body binary")


def sums(flags: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Sum of flags over each range at[r]:at[r + 1]."""
    total = np.zeros(len(flags) + 1, dtype=np.int64)
    np.cumsum(flags, out=total[1:])
    return total[at[1:]] - total[at[:-1]]
