"""Exact questions between text partitions: which of my keys occur elsewhere?

A partition sends each distinct key once, sorted and cut into buckets by its leading bits, as one compact binary row
a bucket. A bucket answers with a few bits for each key it got, in the order it got them, and the partition, which can
work out the same sorted keys again, reads the answers by place. A key that a third of all texts have costs one entry
a partition, and no positions, ids or texts travel.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import parts

#: A row for a bucket, or an answer: kind tells which question it belongs to.
MESSAGE = "bucket int, pid int, kind int, n long, body binary"
_NAMES = ["bucket", "pid", "kind", "n", "body"]
_LOW = 44  # bits of a key that are multiplied by the number of buckets


def planes(values: np.ndarray, width: int) -> bytes:
    """The low bytes of each value, all first bytes, then all second ones: sorted keys compress well so."""
    return np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T).tobytes()


def from_planes(body: bytes, n: int, width: int, at: int = 0) -> np.ndarray:
    out = np.zeros((n, 8), dtype=np.uint8)
    out[:, :width] = np.frombuffer(body, dtype=np.uint8, count=n * width, offset=at).reshape(width, n).T
    return out.view("<u8").reshape(-1)


def bits(flags: np.ndarray) -> bytes:
    return np.packbits(flags).tobytes()


def from_bits(body: bytes, n: int, at: int = 0) -> np.ndarray:
    return np.unpackbits(np.frombuffer(body, dtype=np.uint8, offset=at), count=n).astype(bool)


def bit_bytes(n: int) -> int:
    return -(-n // 8)


def dealt(keys: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For sorted keys: the buckets met, the bounds of each one's keys, and 32 bits of each key within its bucket."""
    scaled = (keys >> np.uint64(64 - _LOW)) * np.uint64(buckets)
    bucket = (scaled >> np.uint64(_LOW)).astype(np.int64)
    short = (scaled >> np.uint64(_LOW - 32)) & np.uint64(0xFFFFFFFF)
    met, first = np.unique(bucket, return_index=True)
    return met, np.append(first, len(keys)), short


def message(rows: list[tuple]) -> pa.Table:
    columns = list(zip(*rows)) if rows else [[]] * 5
    kinds = [pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.binary()]
    return pa.table([pa.array(list(c), k) for c, k in zip(columns, kinds)], names=_NAMES)


def rows_of(table: pa.Table) -> Iterator[tuple]:
    columns = [table.column(c).to_pylist() for c in _NAMES]
    return zip(*columns)


def answers(table: pa.Table, kind: int) -> dict[int, tuple[int, bytes]]:
    return {bucket: (n, body) for bucket, _, k, n, body in rows_of(table) if k == kind}


def partitioned(docs: DataFrame, piece: int | None = None) -> tuple[DataFrame, int]:
    """doc_id, text and pid: an even deal of the documents by a hash of the id; and the number of buckets.

    There are twice as many partitions as shuffle partitions, and half as many buckets. With piece there are no more than
    one for so many bytes of text, since messages number one for each pair: a session of many shuffle partitions then
    does not cut a small table into dust. Rows without an id are dealt by their text, so that they do not meet in one
    partition.
    """
    n = 2 * parts(docs.sparkSession)
    rows = docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text")
    if piece is not None:
        n = min(n, -(-(rows.agg(F.sum(F.octet_length("text"))).first()[0] or 1) // piece))
    return rows.withColumn("pid", F.pmod(F.xxhash64(F.coalesce("doc_id", F.xxhash64("text"))), F.lit(n)).cast("int")), -(-n // 2)


def group_starts(sorted_keys: np.ndarray) -> np.ndarray:
    """Whether each of the sorted keys is the first of its kind."""
    new = np.ones(len(sorted_keys), dtype=bool)
    np.not_equal(sorted_keys[1:], sorted_keys[:-1], out=new[1:])
    return new


def per_group(new: np.ndarray, values: np.ndarray, how: np.ufunc) -> np.ndarray:
    """how over each group's values, spread back to all its members."""
    if not len(new):
        return values
    return how.reduceat(values, np.flatnonzero(new))[np.cumsum(new) - 1]
