"""Packing by shortest pack first over the histogram of lengths.

Only the histogram comes to the driver: as many entries as a sequence has tokens. Lengths are placed longest first;
each goes to the packs that are shortest so far, whole groups of equal packs at a time. What is left of the plan is a
list of segments: documents of one length and a range of ranks, and the range of sequences that they fill. When as many
packs are open as all tokens need, the last pieces are cut to fill them.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import release, texts_of, written
from .tokens import encoder, tokenizer_path, with_end

PIECES = "uid long, doc_id long, start long, length long, ids_crc32 long, doc_tokens long, ids binary"
RANKED = ["uid", "doc_id", "start", "length", "ids_crc32", "doc_tokens"]
PLACED = "uid long, doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, cut long"
RESULT = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]


def pieces(docs: DataFrame, size: int = 2048, end_id: int = 1, path: str | None = None) -> DataFrame:
    """Each document's ids with the end id, cut into pieces of at most size; a map without a shuffle.

    uid tells pieces apart once the rows are written; ids holds a piece's ids, for those that are cut once more.
    """
    path = path or tokenizer_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = encoder(path)
        uid = (TaskContext.get().partitionId() if TaskContext.get() else 0) << 40
        for batch in batches:
            for lo, hi, texts in texts_of(batch, step=2 << 20):
                ids, at = with_end(*words.encode(texts), end_id)
                total = np.diff(at)
                many = -(-total // size)
                row = np.repeat(np.arange(hi - lo), many)
                start = (np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many)) * size
                length = np.minimum(size, total[row] - start)
                data = memoryview(np.ascontiguousarray(ids, dtype="<u4")).cast("B")
                begin = at[:-1][row] + start
                crc = [zlib.crc32(data[4 * a : 4 * (a + n)]) for a, n in zip(begin.tolist(), length.tolist())]
                kind = words.ids.dtype.newbyteorder("<")
                bounds = np.append(begin, len(ids)) * kind.itemsize  # pieces follow one another without a gap
                body = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(row), [None, pa.py_buffer(bounds.astype("<i8")), pa.py_buffer(ids.astype(kind))]).cast(pa.binary())
                columns = [pa.array(uid + np.arange(len(row))), batch.column("doc_id").slice(lo, hi - lo).take(pa.array(row)), pa.array(start), pa.array(length), pa.array(crc, pa.int64()), pa.array(total[row]), body]
                uid += len(row)
                release()
                yield pa.RecordBatch.from_arrays(columns, names=[x.split()[0] for x in PIECES.split(", ")])

    return docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text").mapInArrow(run, PIECES)


#: A plan's columns: of pieces of one whole length the count from first rank on, the part of each that is placed, how many go
#: one after another into a sequence, the first sequence, and the offset in it.
_WHOLE, _RANK, _COUNT, _START, _LENGTH, _PER, _FIRST, _OFFSET = range(8)


def plan(histogram: dict[int, int], size: int) -> np.ndarray:
    """Where all pieces go, as groups of equal pieces in groups of equal packs.

    Longest first, each piece goes to the pack that is shortest so far; if it does not fit there, a new pack is opened, as
    long as there are fewer than all tokens need. When all are open, what fits nowhere whole is cut at the shortest
    pack's end and its rest is placed among the pieces of its length. So no more than one pack's room is left in all.
    """
    most = -(-sum(length * many for length, many in histogram.items()) // size)
    room: list[int] = []  # as a heap: the most room, the shortest packs, come first
    packs: dict[int, list[tuple[int, int]]] = {}  # by room: first sequence and count
    todo = {length: [(length, 0, many, 0)] for length, many in histogram.items() if many}
    order = [-length for length in todo]
    heapq.heapify(order)
    out, opened = [], 0

    def put(space: int, first: int, count: int) -> None:
        if space and count:
            if space not in packs:
                packs[space] = []
                heapq.heappush(room, -space)
            packs[space].append((first, count))

    def take() -> tuple[int, int, int, int]:
        """The shortest packs' room, and one group of them; the room of the next group."""
        space = -room[0]
        first, count = packs[space].pop()
        if not packs[space]:
            del packs[space]
            heapq.heappop(room)
        return space, first, count, -room[0] if room else 0

    while order:
        length = -heapq.heappop(order)
        for whole, rank, left, start in todo.pop(length):
            while left:
                if room and -room[0] >= length:
                    space, first, count, after = take()
                    rounds = min((space - after) // length + 1, space // length)  # so long these stay the shortest
                    each, more = (rounds, 0) if left >= count * rounds else divmod(left, count)
                    for packs_now, per, begin in ((more, each + 1, first), (count - more, each, first + more)):
                        if packs_now and per:
                            out.append((whole, rank, packs_now * per, start, length, per, begin, size - space))
                            rank, left = rank + packs_now * per, left - packs_now * per
                        put(space - per * length, begin, packs_now)
                elif opened < most:
                    per = size // length
                    full = min(most - opened, left // per)
                    for packs_now, per in ((full, per), (full < most - opened and left < (full + 1) * per, left - full * per)):
                        if packs_now and per:
                            out.append((whole, rank, packs_now * per, start, length, per, opened, 0))
                            rank, left = rank + packs_now * per, left - packs_now * per
                            put(size - per * length, opened, int(packs_now))
                            opened += int(packs_now)
                else:
                    space, first, count, _ = take()
                    now = min(left, count)
                    out.append((whole, rank, now, start, space, 1, first, size - space))
                    put(space, first + now, count - now)
                    rest = length - space
                    if rest not in todo:
                        todo[rest] = []
                        heapq.heappush(order, -rest)
                    todo[rest].append((whole, rank, now, start + space))
                    rank, left = rank + now, left - now
    return np.array(out, dtype=np.int64).reshape(-1, 8)


def by_rank(segments: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For lookups by (whole length, rank): the keys at which a new stretch of ranks begins, and each one's segments."""
    keys, first, chosen = [], [0], []
    segments = segments[np.lexsort((segments[:, _START], segments[:, _RANK], segments[:, _WHOLE]))]
    number = np.arange(len(segments))
    edges = np.flatnonzero(np.diff(segments[:, _WHOLE], prepend=-1))
    for lo, hi in zip(edges, [*edges[1:], len(segments)]):
        group = segments[lo:hi]
        marks = np.unique(group[:, _RANK])
        if len(marks) == hi - lo:  # no piece of this length is cut
            keys.append((group[0, _WHOLE] << 44) + group[:, _RANK])
            chosen.append(number[lo:hi])
            first.extend(range(first[-1] + 1, first[-1] + 1 + hi - lo))
            continue
        a, b = np.searchsorted(marks, group[:, _RANK]), np.searchsorted(marks, group[:, _RANK] + group[:, _COUNT])
        many = b - a
        stretch = np.repeat(a - (np.cumsum(many) - many), many) + np.arange(many.sum())
        which = np.repeat(number[lo:hi], many)
        order = np.lexsort((segments[which, _START], stretch))
        keys.append((group[0, _WHOLE] << 44) + marks)
        chosen.append(which[order])
        first.extend((first[-1] + np.cumsum(np.bincount(stretch, minlength=len(marks)))).tolist())
    join = lambda x: np.concatenate([*x, np.zeros(0, np.int64)])
    return join(keys), np.array(first, dtype=np.int64), segments[join(chosen).astype(np.int64)]


def ranked(rows: DataFrame, salts: int) -> DataFrame:
    """A rank within each length, without a window over all pieces of one length: lengths are split by a hash."""
    rows = rows.withColumn("salt", F.pmod(F.xxhash64("doc_id", "start"), F.lit(salts)))
    many = rows.groupBy("length", "salt").agg(F.count("*").alias("many"))
    before = Window.partitionBy("length").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    ahead = many.select("length", "salt", F.coalesce(F.sum("many").over(before), F.lit(0)).alias("ahead"))
    inner = F.row_number().over(Window.partitionBy("length", "salt").orderBy("doc_id", "start"))
    return rows.withColumn("inner", inner).join(ahead, ["length", "salt"]).withColumn("rank", F.col("ahead") + F.col("inner") - 1)


def pack(docs: DataFrame, size: int = 2048, end_id: int = 1, path: str | None = None) -> DataFrame:
    """Every piece of every document with its sequence and its offset there.

    A null or empty text is the end id alone; repeated rows are packed each; null ids stay null; other columns are
    not read; an empty table gives an empty result; a long text gives as many pieces as it needs. All sequences but one
    are full or hold all that is left: together they have less padding than one sequence.
    """
    spark = docs.sparkSession
    rows = written(pieces(docs, size, end_id, path), "pieces")
    histogram = {r.length: r.many for r in rows.groupBy("length").agg(F.count("*").alias("many")).collect()}  # at most size rows
    keys, first, segments = by_rank(plan(histogram, size))
    salts = min(4096, max(16, 1 << (max(sum(histogram.values()) // 200_000, 1) - 1).bit_length()))
    shared = spark.sparkContext.broadcast((keys, first, segments))  # at most size lengths by the groups of packs that they meet

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, first, segments = shared.value
        for batch in batches:
            if not batch.num_rows:
                continue
            rank, length = batch.column("rank").to_numpy(), batch.column("length").to_numpy()
            stretch = np.searchsorted(keys, (length << 44) + rank, side="right") - 1
            many = first[stretch + 1] - first[stretch]
            row = np.repeat(np.arange(len(rank)), many)
            seg = segments[np.repeat(first[stretch] - (np.cumsum(many) - many), many) + np.arange(len(row))]
            k = rank[row] - seg[:, _RANK]
            one = lambda name: batch.column(name).take(pa.array(row))
            more = [seg[:, _FIRST] + k // seg[:, _PER], seg[:, _OFFSET] + k % seg[:, _PER] * seg[:, _LENGTH], np.where(seg[:, _LENGTH] < length[row], seg[:, _START], -1)]
            start = batch.column("start").to_numpy()[row] + seg[:, _START]
            yield pa.RecordBatch.from_arrays([one("uid"), one("doc_id"), pa.array(start), pa.array(seg[:, _LENGTH]), one("ids_crc32"), one("doc_tokens"), *map(pa.array, more)], names=[x.split()[0] for x in PLACED.split(", ")])

    placed = ranked(rows.select(*RANKED), salts).mapInArrow(place, PLACED)
    if not len(segments) or (segments[:, _LENGTH] == segments[:, _WHOLE]).all():
        return placed.select(*RESULT)

    def again(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The checksum of a part, from its piece's ids."""
        for batch in batches:
            crc = []
            for body, whole, at, n in zip(*(batch.column(c).to_pylist() for c in ("ids", "piece", "cut", "length"))):
                ids = np.frombuffer(body, dtype="<u2" if len(body) == 2 * whole else "<u4")[at : at + n]
                crc.append(zlib.crc32(ids.astype("<u4").tobytes()))
            yield pa.RecordBatch.from_arrays([pa.array(crc, pa.int64()) if c == "ids_crc32" else batch.column(c) for c in RESULT], names=RESULT)

    placed = written(placed, "placed")
    cut = placed.where("cut >= 0").join(rows.select("uid", "ids", F.col("length").alias("piece")), "uid")
    return placed.where("cut < 0").select(*RESULT).unionByName(cut.mapInArrow(again, placed.select(*RESULT).schema))


def padding(placed: DataFrame, size: int = 2048) -> DataFrame:
    """n_sequences, n_tokens and the share of padding, where a sequence is padded to size but for those at a power of two."""
    filled = placed.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    power = F.bit_count("n") == 1
    row = filled.agg(F.count("*").alias("n_sequences"), F.sum("n").alias("n_tokens"), F.sum(F.when(power, 0).otherwise(size - F.col("n"))).alias("pad"))
    return row.select("n_sequences", "n_tokens", (F.col("pad") / (F.col("pad") + F.col("n_tokens"))).alias("padding"))
