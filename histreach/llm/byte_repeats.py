"""Repeated byte strings, by prefix-free parsing.

A rolling hash chooses triggers: the least hash in each stretch of window starts, so that equal strings have their
triggers at equal places. Triggers cut a text into phrases; each phrase with what follows it up to the length of a
string is one word of the parse. Words that occur once are settled, words that occur again as a whole are settled too.
What remains are the phrases at which repeats begin and end: these go, with their bytes, to the bucket of their
trigger, where the suffix arrays of the phrases' dictionary and of their parse combine into the order of all suffixes,
and neighbours in that order tell which strings occur twice.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import BYTE_VALUE, Prefix, lean, mixed, sums, texts_of
from .exchange import MESSAGE, answers, bits, dealt, from_bits, from_planes, group_starts, message, partitioned, per_group, planes, rows_of

RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary"
GRAM = 16  # bytes under the rolling hash
_END = b"\xff" * 8  # stands behind a string's last phrase; no byte of UTF-8 equals it


def sliding(values: np.ndarray, width: int, how: np.ufunc) -> np.ndarray:
    """how over each stretch of width values, by doubling."""
    step = 1
    while step * 2 <= width:
        values = how(values[:-step], values[step:])
        step *= 2
    rest = width - step
    return how(values[:-rest], values[rest:]) if rest else values


class Runs:
    """A partition's window starts in runs that share a trigger: the first and last start, the trigger, two hashes."""

    def __init__(self, table: pa.Table, length: int):
        self.length, self.stretch = length, min(64, (length - GRAM) // 2)
        pieces = [self._of(texts) + (lo,) for lo, _, texts in texts_of(table)]
        join = lambda k, kind: np.concatenate([*(p[k] for p in pieces), np.zeros(0, kind)])
        self.anchor, self.whole = join(0, np.uint64), join(1, np.uint64)
        self.lo, self.hi = join(2, np.int64), join(3, np.int64)  # from the text's first byte
        self.row = np.concatenate([*(p[4] + p[5] for p in pieces), np.zeros(0, np.int64)])

    def _of(self, texts) -> tuple:
        n, length = len(texts.data), self.length
        none = (np.zeros(0, np.uint64), np.zeros(0, np.uint64), *(np.zeros(0, np.int64) for _ in range(3)))
        if n < length:
            return none
        prefix = Prefix(BYTE_VALUE[texts.data])
        gram = (mixed(prefix.rolling(GRAM)) >> np.uint64(32)).astype(np.uint32)
        least = sliding(gram, self.stretch, np.minimum)
        fits = np.zeros(n + 1, dtype=np.int32)
        rows = np.flatnonzero(np.diff(texts.at) >= length)
        fits[texts.at[rows]] += 1
        fits[texts.at[rows + 1] - length + 1] -= 1
        start = np.flatnonzero(np.cumsum(fits)[: n - length + 1])
        if not len(start):
            return none
        begins = np.ones(len(start), dtype=bool)  # a new run: another text, another least, or the least has left
        before = start[1:] - 1
        begins[1:] = (start[:-1] != before) | (least[start[1:]] != least[before]) | (gram[before] == least[before])
        begins[np.searchsorted(start, texts.at[rows])] = True
        lo, hi = start[begins], start[np.append(np.flatnonzero(begins)[1:] - 1, len(start) - 1)]
        trigger, value, open_ = hi.copy(), least[hi], np.arange(len(hi))
        while len(open_):
            open_ = open_[gram[trigger[open_]] != value[open_]]
            trigger[open_] += 1
        anchor = mixed(prefix.of(trigger, trigger + length - self.stretch + 1))
        whole = mixed(prefix.of(lo, hi + length) ^ mixed((trigger - lo).astype(np.uint64) + np.uint64(1)))
        row = np.searchsorted(texts.at, lo, side="right") - 1
        return anchor, whole, lo - texts.at[row], hi - texts.at[row], row

    def distinct(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Order of the runs by their hashes, the first of each kind there, and whether there are more of it."""
        order = np.lexsort((self.whole, self.anchor))
        new = group_starts(self.anchor[order]) | group_starts(self.whole[order])
        first = np.flatnonzero(new)
        return order, first, np.diff(np.append(first, len(order))) > 1

    def told(self, said: dict, buckets: int) -> tuple[np.ndarray, np.ndarray]:
        """For each kind in order: whether it recurs as a whole, and whether its bytes are asked for."""
        order, first, _ = self.distinct()
        met, bounds, _ = dealt(self.anchor[order[first]], buckets)
        again, wanted = np.zeros(len(first), bool), np.zeros(len(first), bool)
        for k, a, b in zip(met.tolist(), bounds, bounds[1:]):
            if k in said:
                n, body = said[k]
                again[a:b] = from_bits(body, n)
                wanted[a:b] = from_bits(body, n, -(-n // 8))
        return again, wanted


def twice(strings: list[bytes], starts: np.ndarray, length: int) -> list[np.ndarray]:
    """For the first starts[i] positions of each string: whether length bytes from there occur at another such position.

    Prefix-free parsing of the strings, the suffix arrays of dictionary and parse, and their combination.
    """
    data = np.frombuffer(b"".join(s + _END for s in strings), dtype=np.uint8)
    size = np.array([len(s) + len(_END) for s in strings])
    at = np.concatenate([[0], np.cumsum(size)])
    width = len(_END)
    prefix = Prefix(BYTE_VALUE[data])
    roll = mixed(prefix.rolling(width))
    cut = np.zeros(len(data) + 1, dtype=bool)  # where phrases begin; each overlaps the next by the trigger's width
    cut[:-width][(roll & np.uint64(15)) == 0] = True
    owner = np.repeat(np.arange(len(strings)), size)
    last = at[1:] - width
    cut[:-1] &= np.arange(len(data)) < last[owner]  # no trigger in the end mark
    cut[at[:-1]] = True
    phrase = np.flatnonzero(cut[:-1])
    begin_next = np.append(phrase[1:], len(data))
    is_last = np.append(owner[phrase[1:]] != owner[phrase[:-1]], True) if len(phrase) else np.zeros(0, bool)
    end = np.where(is_last, begin_next, begin_next + width)
    raw = data.tobytes()
    # The dictionary: distinct phrases in order of their bytes.
    key = prefix.of(phrase, end) + (end - phrase).astype(np.uint64)
    _, one, code = np.unique(key, return_index=True, return_inverse=True)
    texts = [raw[a:b] for a, b in zip(phrase[one].tolist(), end[one].tolist())]
    by_text = sorted(range(len(texts)), key=texts.__getitem__)
    rank_of = np.empty(len(texts), dtype=np.int64)
    rank_of[by_text] = np.arange(len(texts))
    # The suffix array of the parse, as ranks, by doubling until the length is covered.
    parse = rank_of[code] + 1
    rank, reach = np.unique(parse, return_inverse=True)[1] + 1, 1
    n = len(rank)
    to_end = np.flatnonzero(is_last)[np.searchsorted(np.flatnonzero(is_last), np.arange(n))] - np.arange(n) + 1
    while reach < length and len(rank) and rank.max() < n:
        ahead = np.zeros(n, dtype=np.int64)
        on = np.flatnonzero(to_end > reach)
        ahead[on] = rank[on + reach]
        rank = np.unique(rank * (n + 2) + ahead, return_inverse=True)[1] + 1
        reach *= 2
    # Suffixes of phrases in order, then the rank of the parse behind them: the order of the wanted positions.
    many = starts.astype(np.int64)
    where = np.repeat(at[:-1] - (np.cumsum(many) - many), many) + np.arange(many.sum())
    inside = np.searchsorted(phrase, where, side="right") - 1
    tail = prefix.of(where, end[inside]) + (end[inside] - where).astype(np.uint64)
    _, one, code = np.unique(tail, return_index=True, return_inverse=True)
    tails = [raw[a:b] for a, b in zip(where[one].tolist(), end[inside[one]].tolist())]
    tail_rank = np.empty(len(tails), dtype=np.int64)
    tail_rank[sorted(range(len(tails)), key=tails.__getitem__)] = np.arange(len(tails))
    behind = np.where(is_last[inside], 0, rank[np.minimum(inside + 1, n - 1)])
    order = np.lexsort((behind, tail_rank[code]))
    same = ~group_starts(prefix.of(where[order], where[order] + length))  # neighbours that agree over the length
    mark = np.zeros(len(where), dtype=bool)
    mark[order] = same | np.append(same[1:], False)
    return np.split(mark, np.cumsum(many)[:-1])


def find_and_remove(docs: DataFrame, length: int = 200) -> DataFrame:
    """Removes every byte that a string of length bytes covers which also starts at another place of the corpus.

    A null or empty text has no bytes; strings never reach from one row into another; rows that repeat lose all that
    they share, ids do not matter; an empty table gives an empty result; other columns are not read; kept bytes may
    cut a character, so they are binary.
    """
    rows, buckets = partitioned(docs)

    def ask(table: pa.Table) -> pa.Table:
        pid, runs = table.column("pid")[0].as_py(), Runs(table, length)
        order, first, more = runs.distinct()
        met, bounds, short = dealt(runs.anchor[order[first]], buckets)
        whole = runs.whole[order[first]]
        return message([(k, pid, 1, int(b - a), planes(short[a:b], 4) + planes(whole[a:b], 6) + bits(more[a:b])) for k, a, b in zip(met.tolist(), bounds, bounds[1:])])

    def match(table: pa.Table) -> pa.Table:
        got = list(rows_of(table))
        anchor = np.concatenate([from_planes(body, n, 4) for *_, n, body in got])
        whole = np.concatenate([from_planes(body, n, 6, 4 * n) for *_, n, body in got])
        many = np.concatenate([from_bits(body, n, 10 * n) for *_, n, body in got]).astype(np.int64) + 1
        order = np.lexsort((whole, anchor))
        by_anchor = group_starts(anchor[order])
        by_whole = by_anchor | group_starts(whole[order])
        count = per_group(by_whole, many[order], np.add)
        unclear = (count == 1) & (per_group(by_anchor, many[order], np.add) > 1)
        mixed_group = per_group(by_anchor, unclear, np.logical_or)
        again, wanted = np.zeros(len(anchor), bool), np.zeros(len(anchor), bool)
        again[order], wanted[order] = count > 1, mixed_group & by_whole
        ends = np.cumsum([x[3] for x in got])
        return message([(bucket, pid, 1, n, bits(again[e - n : e]) + bits(wanted[e - n : e])) for (bucket, pid, _, n, _), e in zip(got, ends)])

    def send(table: pa.Table, said: pa.Table) -> pa.Table:
        pid, runs = table.column("pid")[0].as_py(), Runs(table, length)
        order, first, _ = runs.distinct()
        _, wanted = runs.told(answers(said, 1), buckets)
        chosen = order[first[wanted]]
        met, bounds, _ = dealt(runs.anchor[chosen], buckets)
        texts = table.column("text").cast(pa.large_binary()).combine_chunks()
        out = []
        for k, a, b in zip(met.tolist(), bounds, bounds[1:]):
            mine = chosen[a:b]
            strings = [texts[int(r)].as_buffer()[int(lo) : int(hi) + length].to_pybytes() for r, lo, hi in zip(runs.row[mine], runs.lo[mine], runs.hi[mine])]
            out.append((k, pid, 2, int(b - a), planes((runs.hi - runs.lo + 1)[mine].astype(np.uint64), 2) + b"".join(strings)))
        return message(out + list(rows_of(said)))

    def order_suffixes(table: pa.Table) -> pa.Table:
        everything = list(rows_of(table))
        rest = [x for x in everything if x[2] == 1]
        got = [x for x in everything if x[2] == 2]
        strings, starts = [], []
        for *_, n, body in got:
            many = from_planes(body, n, 2).astype(np.int64)
            ends = 2 * n + np.cumsum(many + length - 1)
            strings += [body[e - m - length + 1 : e] for e, m in zip(ends.tolist(), many.tolist())]
            starts.append(many)
        if not strings:
            return message(rest)
        marks, out, at = twice(strings, np.concatenate(starts), length), [], 0
        for (bucket, pid, _, n, _), many in zip(got, starts):
            out.append((bucket, pid, 2, int(many.sum()), bits(np.concatenate(marks[at : at + n]))))
            at += n
        return message(out + rest)

    def remove(table: pa.Table, said: pa.Table) -> pa.Table:
        runs = Runs(table, length)
        order, first, _ = runs.distinct()
        again, wanted = runs.told(answers(said, 1), buckets)
        kind = np.empty(len(order), dtype=np.int64)
        kind[order] = np.cumsum(np.isin(np.arange(len(order)), first)) - 1
        texts = table.column("text").cast(pa.large_binary()).fill_null(b"").combine_chunks()
        _, offsets, data = texts.buffers() if len(texts) else (None, None, None)
        at = np.frombuffer(offsets, dtype=np.int64)[texts.offset : texts.offset + len(texts) + 1]
        step = np.zeros(at[-1] - at[0] + 1, dtype=np.int32)
        begin = at[:-1] - at[0]
        whole = np.flatnonzero(again[kind]) if len(kind) else kind
        np.add.at(step, begin[runs.row[whole]] + runs.lo[whole], 1)
        np.add.at(step, begin[runs.row[whole]] + runs.hi[whole] + length, -1)
        second, chosen = answers(said, 2), order[first[wanted]]
        met, bounds, _ = dealt(runs.anchor[chosen], buckets)
        for k, a, b in zip(met.tolist(), bounds, bounds[1:]):
            mine = chosen[a:b]
            many = (runs.hi - runs.lo + 1)[mine]
            hit = np.flatnonzero(from_bits(second[k][1], int(many.sum())))
            where = np.repeat(begin[runs.row[mine]] + runs.lo[mine] - (np.cumsum(many) - many), many)[hit] + hit
            np.add.at(step, where, 1)
            np.add.at(step, where + length, -1)
        gone = np.cumsum(step)[:-1] > 0
        bytes_ = np.frombuffer(data, dtype=np.uint8)[at[0] : at[-1]] if data is not None else np.zeros(0, np.uint8)
        edge = gone.copy()
        edge[1:] &= ~gone[:-1]
        edge[begin[np.diff(at) > 0]] |= gone[begin[np.diff(at) > 0]]
        n_removed = sums(gone, at - at[0])
        kept_at = np.concatenate([[0], np.cumsum(np.diff(at) - n_removed)])
        kept = pa.Array.from_buffers(pa.large_binary(), len(texts), [None, pa.py_buffer(kept_at.astype(np.int64)), pa.py_buffer(np.ascontiguousarray(bytes_[~gone]))])
        return pa.table([table.column("doc_id"), pa.array(np.diff(at)), pa.array(n_removed), pa.array(sums(edge, at - at[0])), kept.cast(pa.binary())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept"])

    first = rows.groupBy("pid").applyInArrow(lean(ask), MESSAGE).groupBy("bucket").applyInArrow(lean(match), MESSAGE)
    second = rows.groupBy("pid").cogroup(first.groupBy("pid")).applyInArrow(lean(send), MESSAGE).groupBy("bucket").applyInArrow(lean(order_suffixes), MESSAGE)
    return rows.groupBy("pid").cogroup(second.groupBy("pid")).applyInArrow(lean(remove), RESULT)
