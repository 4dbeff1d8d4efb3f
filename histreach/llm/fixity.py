"""Fixity of web archives by hash trees over records and ordered offset ranges.

Each record of an archive is hashed; ranges of records in order of offset are hashed together, level by level, to one
root an archive. Two replicas compare roots first; only below ranges that differ are children compared, and the records
of the last ranges that differ are aligned to tell which are damaged, missing or extra.

A range begins at a record whose own identity says so, not at every so many records, and is hashed with offsets counted
from its own start. So a record that is lost or longer in one replica changes the ranges it lies in and no others.
"""

from __future__ import annotations

import gzip
import hashlib
import zlib
from collections import defaultdict
from collections.abc import Iterator
from difflib import SequenceMatcher
from itertools import chain

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import shared_path, written
from .token_files import opened

FAN = 16  # children of a range, on average
RECORDS = "archive string, replica string, seq long, record_id string, page_id long, offset long, length long, digest binary"
FOUND = "archive string, seq long, page_id long, offset long, length long, state string"
_DATE = "2024-01-01T00:00:00Z"


def record(page_id: int | None, url: str | None, body: bytes) -> bytes:
    """A WARC resource record."""
    head = f"WARC/1.0\r\nWARC-Type: resource\r\nWARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>\r\nWARC-Date: {_DATE}\r\nWARC-Target-URI: {url or ''}\r\nContent-Type: text/html\r\nContent-Length: {len(body)}\r\n\r\n"
    return head.encode() + body + b"\r\n\r\n"


def write_archives(pages: DataFrame, folder: str, replicas: tuple[str, ...] = ("a", "b"), per_archive: int = 500, damage: int = 0, loss: int = 0) -> DataFrame:
    """WARC files, each record a gzip member, with the same records in each replica: (archive, replica, path, n_bytes).

    A task cuts its pages into archives of per_archive and names each by its content, so that a repeated task writes
    the same file. For a drill, in the last replica, damage spoils one byte of each page whose id leaves 1 divided by it, and
    loss leaves out the records of pages whose id leaves 2.
    """

    def archive(rows: list[tuple]) -> Iterator[tuple]:
        whole = [record(p, u, (t or "").encode()) for p, u, t in rows]
        name = hashlib.sha256(b"".join(hashlib.sha256(x).digest() for x in whole)).hexdigest()[:24]
        for replica in replicas:
            path = f"{folder}/{replica}/{name}.warc.gz"
            store, target = opened(path)
            store.create_dir(target.rpartition("/")[0], recursive=True)
            members = []
            for (page_id, url, text), plain in zip(rows, whole):
                body, spoil = (text or "").encode(), replica == replicas[-1] and page_id is not None
                if loss and spoil and page_id % loss == 2:
                    continue
                if damage and spoil and page_id % damage == 1 and body:
                    middle = len(body) // 2
                    plain = record(page_id, url, body[:middle] + bytes([body[middle] ^ 1]) + body[middle + 1 :])
                members.append(gzip.compress(plain, 1, mtime=0))
            with store.open_output_stream(target, compression=None) as f:
                f.write(b"".join(members))
            yield name, replica, path, sum(map(len, members))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        for batch in chain(batches, [None]):
            if batch is not None:
                held += zip(*(batch.column(c).to_pylist() for c in ("page_id", "url", "html")))
            while held and (batch is None or len(held) >= per_archive):
                now, held = held[:per_archive], held[per_archive:]
                out = list(archive(now))
                yield pa.RecordBatch.from_arrays([pa.array(list(c)) for c in zip(*out)], names=["archive", "replica", "path", "n_bytes"])

    rows = pages.selectExpr("cast(page_id as long) page_id", "cast(url as string) url", "cast(html as string) html")
    return rows.mapInArrow(run, "archive string, replica string, path string, n_bytes long")


def _begins(held: bytes, at: int) -> bool:
    """Whether a record begins here: the member's first bytes unpack to a record's head."""
    try:
        return zlib.decompressobj(31).decompress(held[at : at + 64], 5).startswith(b"WARC/")
    except zlib.error:
        return False


def _members(f) -> Iterator[tuple[bytes, bytes]]:
    """Each gzip member's bytes and the start of its text, read in pieces.

    A member that cannot be unpacked reaches to where the next record begins, however far that is.
    """
    held, more = b"", True
    while True:
        if len(held) < 1 << 16 and more:
            piece = f.read(1 << 20)
            held, more = held + piece, bool(piece)
            if more and len(held) < 1 << 16:
                continue
        if not held:
            return
        unpack, head, at = zlib.decompressobj(31), b"", 0
        try:
            while not unpack.eof:
                if at == len(held):
                    piece = f.read(1 << 20) if more else b""
                    held, more = held + piece, bool(piece)
                    if not more:
                        break
                piece = held[at : at + (1 << 16)]
                text = unpack.decompress(piece)
                head = head if len(head) > 400 else head + text[:800]
                at += len(piece)
            used = at - len(unpack.unused_data)
        except zlib.error:
            used = 0
            mark = 1
            while not used:
                mark = held.find(b"\x1f\x8b\x08", mark)
                if 0 <= mark and (mark + 64 <= len(held) or not more):
                    used = mark if _begins(held, mark) else 0
                    mark += 1
                elif more:
                    mark = max(1, len(held) - 64) if mark < 0 else mark
                    piece = f.read(1 << 20)
                    held, more = held + piece, bool(piece)
                else:
                    used = len(held)
        yield held[:used], head
        held = held[used:]


def records(archives: DataFrame) -> DataFrame:
    """Every record of every archive: its id, its place in the file and the hash of its bytes, read member by member.

    A record whose head cannot be read has no id; its bytes are hashed as they are.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for archive, replica, path in zip(*(batch.column(c).to_pylist() for c in ("archive", "replica", "path"))):
                store, name = opened(path)
                out, offset = [], 0
                with store.open_input_stream(name, compression=None) as f:
                    for member, head in _members(f):
                        mark = head.find(b"WARC-Record-ID:")
                        record_id = head[mark + 15 : head.find(b"\r\n", mark)].strip().decode("utf-8", "replace") if mark >= 0 else None
                        digits = record_id[10:-1] if record_id and record_id.startswith("<urn:page:") else ""
                        out.append((archive, replica, len(out), record_id, int(digits) if digits.lstrip("-").isdecimal() else None, offset, len(member), hashlib.sha256(member).digest()))
                        offset += len(member)
                for i in range(0, len(out), 4096):
                    columns = list(zip(*out[i : i + 4096]))
                    kinds = [pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
                    yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(columns, kinds)], names=[x.split()[0] for x in RECORDS.split(", ")])

    return archives.select("archive", "replica", "path").repartition(max(1, archives.sparkSession.sparkContext.defaultParallelism * 4)).mapInArrow(run, RECORDS)


def ranged(leaves: DataFrame, levels: int, fan: int = FAN) -> DataFrame:
    """Each record with the key of its range at every level, k1 the lowest: the record at which the range begins.

    A record begins a range of level h if its identity's hash is divisible by fan**h, so a range of a level begins at a
    range of the level below. The first range of an archive has an empty key. A window holds one archive's records.
    """
    same = Window.partitionBy("archive", "replica", "record_id").orderBy("offset")
    rows = leaves.withColumn("name", F.concat_ws("#", F.coalesce("record_id", F.lit("")), F.row_number().over(same).cast("string")))
    rows = rows.withColumn("mark", F.pmod(F.xxhash64("name"), F.lit(fan**levels)))
    order = Window.partitionBy("archive", "replica").orderBy("offset").rowsBetween(Window.unboundedPreceding, 0)
    for h in range(1, levels + 1):
        starts = F.when((F.col("mark") % fan**h == 0) & F.col("record_id").isNotNull(), F.col("name"))
        rows = rows.withColumn(f"k{h}", F.coalesce(F.last(starts, True).over(order), F.lit("")))
    return rows


def tree(leaves: DataFrame, fan: int = FAN) -> list[DataFrame]:
    """Levels of (archive, replica, key, above, digest), from the lowest ranges up to one root an archive; natively in SQL.

    A range's hash covers its children's hashes and the offsets at which they begin, counted from its own start, in order.
    """
    most = leaves.groupBy("archive", "replica").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 1
    levels = 1
    while fan ** (levels + 1) < most:
        levels += 1
    rows = written(ranged(leaves, levels, fan), "ranged")
    out, level = [rows], rows.select("archive", "replica", "digest", F.col("offset").alias("lo"), (F.col("offset") + F.col("length")).alias("hi"), *(f"k{h}" for h in range(1, levels + 1)))
    for h in range(1, levels + 2):
        keys = [f"k{i}" for i in range(h, levels + 1)]
        parts = F.sort_array(F.collect_list(F.struct("lo", "digest")))
        grown = level.groupBy("archive", "replica", *keys).agg(parts.alias("parts"), F.min("lo").alias("lo"), F.max("hi").alias("hi"))
        inside = F.transform("parts", lambda p: F.concat_ws(":", (p["lo"] - F.col("lo")).cast("string"), F.hex(p["digest"])))
        text = F.concat_ws(";", (F.col("hi") - F.col("lo")).cast("string"), F.concat_ws(",", inside))
        level = written(grown.select("archive", "replica", F.unhex(F.sha2(text, 256)).alias("digest"), "lo", "hi", *keys), "level")
        names = [F.col(c) for c in keys[:2]] + [F.lit("")] * (2 - len(keys))
        out.append(level.select("archive", "replica", names[0].alias("key"), names[1].alias("above"), "digest"))
    return out


def audit(archives: DataFrame, a: str = "a", b: str = "b", fan: int = FAN) -> DataFrame:
    """(archive, seq, page_id, offset, length, state): records in which two replicas differ, placed as in a, extra ones as in b.

    state: damaged (other bytes), missing or extra (in one replica only). Descends from the roots and reads only below
    what differs; both replicas of a level lie side by side, so a level takes one grouped pass. A lost record is one
    missing row and changes nothing else. Archives that one replica lacks differ at the root.
    """
    rows, *levels = tree(written(records(archives), "records"), fan)
    odd = None
    for level in reversed(levels):
        if odd is not None:
            level = level.join(odd.select("archive", F.col("key").alias("above")), ["archive", "above"], "left_semi")
        one = lambda r: F.max(F.when(F.col("replica") == r, F.col("digest")))
        odd = written(level.groupBy("archive", "key").agg(one(a).alias("x"), one(b).alias("y")).where("not (x <=> y)").select("archive", "key"), "odd")
    differ = rows.where(F.col("replica").isin(a, b)).join(odd.withColumnRenamed("key", "k1"), ["archive", "k1"], "left_semi")

    def align(table: pa.Table) -> pa.Table:
        found = aligned(*([x for x in table.sort_by("seq").to_pylist() if x["replica"] == r] for r in (a, b)))
        columns = list(zip(*found)) if found else [[]] * 6
        kinds = [pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string()]
        return pa.table([pa.array(list(c), k) for c, k in zip(columns, kinds)], names=[x.split()[0] for x in FOUND.split(", ")])

    # a group holds the records of an archive's ranges that differ, at most those of one file
    return differ.select("archive", "replica", "seq", "record_id", "page_id", "offset", "length", "digest").groupBy("archive").applyInArrow(align, FOUND)


def aligned(mine: list[dict], other: list[dict]) -> list[tuple]:
    """What differs between the records of two replicas, in order: equal ones pair first, then those with one id, then
    those at one place between pairs."""
    matched = SequenceMatcher(None, [(x["record_id"], x["digest"]) for x in mine], [(x["record_id"], x["digest"]) for x in other], autojunk=False)
    row = lambda x, state: (x["archive"], x["seq"], x["page_id"], x["offset"], x["length"], state)
    out, left, right = [], [], []  # what stands in no common order
    for tag, i, j, k, m in matched.get_opcodes():
        if tag == "equal":
            continue
        gap_a, gap_b = mine[i:j], other[k:m]
        by_id = defaultdict(list)
        for x in gap_b:
            by_id[x["record_id"]].append(x)
        rest_a = []
        for x in gap_a:
            twin = by_id[x["record_id"]].pop(0) if x["record_id"] is not None and by_id[x["record_id"]] else None
            if twin is None:
                rest_a.append(x)
            else:
                gap_b = [y for y in gap_b if y is not twin]
                out.append(row(x, "damaged"))
        unread = [y for y in gap_b if y["record_id"] is None]
        for x in rest_a:  # a record whose head cannot be read stands where it stood
            if unread:
                gap_b = [y for y in gap_b if y is not unread[0]]
                unread.pop(0)
                out.append(row(x, "damaged"))
            else:
                left.append(x)
        right += gap_b
    return out + [row(x, "missing") for x in left] + [row(x, "extra") for x in right]


def drill(pages: DataFrame, damage: int = 97, per_archive: int = 500, loss: int = 193) -> DataFrame:
    """Two replicas of an archive of all pages, the second with spoiled and lost records, and what the audit finds.

    Null html is an empty body; a null id is written as none; repeated pages are records of their own; other columns are
    not read; an empty table gives an empty result.
    """
    archives = written(write_archives(pages, shared_path(pages.sparkSession, "warc"), per_archive=per_archive, damage=damage, loss=loss), "archives")
    return audit(archives)
