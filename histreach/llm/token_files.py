"""Token counts by separator scan over flat token files without an index.

A flat file is nothing but ids of fixed width, documents divided by an end-of-document id. Files are cut into blocks of
equal size, each read and searched on its own; the ids before a block's first separator belong to a document that began
in an earlier block, so blocks report their ends and a prefix scan over the blocks of a file stitches documents together.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import release, shared_path, texts_of, written
from .tokens import encoder, tokenizer_path, vocabulary_end, with_end

FILES = "path string, n_tokens long, first_doc long, n_docs long"
ENDS = "path string, block long, n_ends long, first_end long, last_end long, n_ids long, body binary"
BLOCK_IDS = 1 << 20


def opened(path: str) -> tuple[fs.FileSystem, str]:
    """A file system for an executor's own reads and writes: local, HDFS, S3 or GCS by the path's scheme."""
    return fs.FileSystem.from_uri(path if "://" in path else "file://" + path.removeprefix("file:"))


def write_flat(docs: DataFrame, folder: str, end_id: int, tokenizer: str | None = None, dtype: str = "<u2") -> DataFrame:
    """Token files in a shared folder, one for each task, and a list of them. A null text is an empty document.

    end_id must be an id that no text gives (separator() names one). A task that runs again writes under a new name; only the files that the list names count.
    """
    tokenizer = tokenizer or tokenizer_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = opened(folder)
        store.create_dir(root, recursive=True)
        name = f"{uuid.uuid4().hex}.bin"
        n_tokens = n_docs = 0
        ids: list = []
        with store.open_output_stream(f"{root}/{name}") as out:
            for batch in batches:
                for lo, hi, texts in texts_of(batch, step=2 << 20):
                    flat, _ = with_end(*encoder(tokenizer).encode(texts), end_id)
                    out.write(np.ascontiguousarray(flat, dtype=dtype).tobytes())
                    n_tokens += len(flat)
                    n_docs += hi - lo
                    ids.append(batch.column("doc_id").slice(lo, hi - lo))
                    release()
        if n_docs:
            rows = pa.concat_arrays(ids)
            path = f"{folder}/{name}"
            yield pa.RecordBatch.from_arrays([pa.array([path] * n_docs), pa.array(np.arange(n_docs)), rows, pa.array([n_tokens] * n_docs)], names=["path", "ordinal", "doc_id", "n_tokens"])
        else:
            store.delete_file(f"{root}/{name}")

    return docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text").mapInArrow(run, "path string, ordinal long, doc_id long, n_tokens long")


def blocks_of(spark: SparkSession, files: DataFrame, width: int, block_ids: int = BLOCK_IDS) -> DataFrame:
    """(path, block, n_ids): the blocks of each file (path, n_bytes), dealt out evenly."""
    per = block_ids * width
    count = F.expr(f"cast(ceil(n_bytes / {per}) as long)")
    rows = files.where("n_bytes > 0").select("path", "n_bytes", F.explode(F.sequence(F.lit(0).cast("long"), count - 1)).alias("block"))
    return rows.select("path", "block", F.least(F.lit(block_ids).cast("long"), F.expr(f"(n_bytes div {width}) - block * {block_ids}")).alias("n_ids"))


def scan(blocks: DataFrame, end_id: int, dtype: str = "<u2", block_ids: int = BLOCK_IDS) -> DataFrame:
    """Each block read by itself and searched for the separator, all at once in numpy.

    body holds the lengths of the documents that lie between two separators of the block; what stands before the
    first and behind the last one is left to the stitching.
    """
    width = np.dtype(dtype).itemsize

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, block, n_ids in zip(*(batch.column(c).to_pylist() for c in ("path", "block", "n_ids"))):
                store, name = opened(path)
                with store.open_input_file(name) as f:
                    ids = np.frombuffer(f.read_at(n_ids * width, block * block_ids * width), dtype=dtype)
                at = np.flatnonzero(ids == end_id)
                first, last = (int(at[0]), int(at[-1])) if len(at) else (-1, -1)
                inner = np.diff(at).astype("<u4").tobytes()
                yield pa.RecordBatch.from_arrays([pa.array([path]), *(pa.array([x], pa.int64()) for x in (block, len(at), first, last, len(ids))), pa.array([inner], pa.binary())], names=[x.split()[0] for x in ENDS.split(", ")])

    return blocks.repartition(max(1, blocks.sparkSession.sparkContext.defaultParallelism * 4)).mapInArrow(run, ENDS)


def stitch(ends: DataFrame) -> DataFrame:
    """(path, ordinal, start, n_tokens) of each document, its separator counted; a file may end without one.

    A prefix scan over a file's blocks, one row each: where the document that is open at a block's start began, and
    how many documents ended before.
    """
    order = Window.partitionBy("path").orderBy("block")
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    base = F.sum("n_ids").over(before)
    rows = ends.withColumn("base", F.coalesce(base, F.lit(0)))
    rows = rows.withColumn("open_at", F.coalesce(F.max(F.when(F.col("n_ends") > 0, F.col("base") + F.col("last_end") + 1)).over(before), F.lit(0)))
    rows = rows.withColumn("ordinal", F.coalesce(F.sum("n_ends").over(before), F.lit(0)))
    rows = rows.withColumn("is_last", F.lead("block").over(order).isNull())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                end = r["base"] + r["n_ids"]
                if r["n_ends"]:
                    inner = np.frombuffer(r["body"], "<u4").astype(np.int64)
                    first = r["base"] + r["first_end"] + 1
                    size = np.concatenate([[first - r["open_at"]], inner])
                    start = np.concatenate([[r["open_at"]], first + np.cumsum(np.concatenate([[0], inner]))[:-1]]) if len(inner) else np.array([r["open_at"]])
                    tail = r["base"] + r["last_end"] + 1
                else:
                    size, start, tail = np.zeros(0, np.int64), np.zeros(0, np.int64), r["open_at"]
                if r["is_last"] and tail < end:
                    size, start = np.append(size, end - tail), np.append(start, tail)
                n = len(size)
                if n:
                    yield pa.RecordBatch.from_arrays([pa.array([r["path"]] * n), pa.array(r["ordinal"] + np.arange(n)), pa.array(start.astype(np.int64)), pa.array(size.astype(np.int64))], names=["path", "ordinal", "start", "n_tokens"])

    return rows.mapInArrow(run, "path string, ordinal long, start long, n_tokens long")


def listed(spark: SparkSession, folder: str) -> DataFrame:
    """(path, n_bytes) of the token files in a folder, as Spark lists them."""
    return spark.read.format("binaryFile").load(folder).select("path", F.col("length").alias("n_bytes"))


def separator(tokenizer: str | None, dtype: str, end_id: int | None = None) -> int:
    """An id that no text can give: the first one behind the vocabulary, special tokens counted, unless end_id names one.

    The text of a special token is encoded as that token, so an id of the vocabulary would end a document early; such an
    id, or one that dtype cannot hold, is refused.
    """
    ids = vocabulary_end(tokenizer or tokenizer_path())
    end_id = ids if end_id is None else end_id
    if end_id < ids or end_id > np.iinfo(dtype).max:
        raise ValueError(f"{end_id} cannot divide documents: texts have ids below {ids}, and {dtype} ends at {np.iinfo(dtype).max}")
    return end_id


def counts(docs: DataFrame, end_id: int | None = None, tokenizer: str | None = None, dtype: str = "<u2", block_ids: int = BLOCK_IDS) -> DataFrame:
    """doc_id, n_tokens (the separator counted) and start of each document, read back from flat files by scan.

    The separator lies outside the vocabulary, so texts that hold a special token's text count it like any other. A null or empty text is a separator alone; repeated rows are documents of their own; a null id stays null; other
    columns are not read; an empty table gives an empty result; a document may be longer than many blocks.
    """
    spark = docs.sparkSession
    end_id = separator(tokenizer, dtype, end_id)
    kept = written(write_flat(docs, shared_path(spark, "tokens"), end_id, tokenizer, dtype), "token-files")
    width = np.dtype(dtype).itemsize
    files = kept.groupBy("path").agg((F.max("n_tokens") * width).alias("n_bytes"))
    found = stitch(scan(blocks_of(spark, files, width, block_ids), end_id, dtype, block_ids))
    # merged: the list compresses so well that its size on disk would pass for a small one
    return kept.select("path", "ordinal", "doc_id").hint("merge").join(found, ["path", "ordinal"]).select("doc_id", "n_tokens", "start")
