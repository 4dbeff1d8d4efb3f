"""Repeated passages of words, found by fixed-block anchors.

Each text's non-overlapping blocks of words are the index; every rolling window of a block's length probes it. Twice a
block's length is at most the length of a passage and one word, so every shared passage holds a block of either text.
Hits are extended: all passages around a hit are compared whole, which makes the maximal exact repeats.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import Prefix, lean, mixed, texts_of
from .exchange import MESSAGE, answers, bit_bytes, bits, dealt, from_bits, from_planes, group_starts, message, partitioned, per_group, planes, rows_of

RESULT = "doc_id long, n_words long, n_removed long, kept_text string"
_NEVER = np.uint64((1 << 64) - 1)  # a null id comes after all others
#: Bytes of text for which a partition is worth its messages.
PIECE = 2 << 20


def word_hashes(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of all the partition's words, each row's first word, and each row's id in an order-keeping form."""
    hashes, first = [], [np.zeros(1, dtype=np.int64)]
    for _, _, texts in texts_of(table):
        words = texts.words()
        hashes.append(words.hash)
        first.append(words.first[1:] + first[-1][-1])
    ids = table.column("doc_id").combine_chunks() if table.num_rows else pa.array([], pa.int64())
    ids = pa.concat_arrays(ids.chunks) if isinstance(ids, pa.ChunkedArray) else ids
    keys = ids.fill_null(0).to_numpy().astype(np.int64).view(np.uint64) ^ np.uint64(1 << 63)
    return np.concatenate([*hashes, np.zeros(0, np.uint64)]), np.concatenate(first), np.where(ids.is_null().to_numpy(zero_copy_only=False), _NEVER, keys)


class Partition:
    """One partition's windows, worked out the same way in every pass."""

    def __init__(self, table: pa.Table, window: int, block: int):
        self.window, self.block = window, block
        self.words, self.first, self.ids = word_hashes(table)
        self.row = np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))
        self.prefix = Prefix(self.words)

    def within(self, width: int) -> np.ndarray:
        """Starts of windows that one text holds whole."""
        n = len(self.words) - width + 1
        if n <= 0:
            return np.zeros(0, dtype=np.int64)
        return np.flatnonzero(self.row[:n] == self.row[width - 1 :])

    def probes(self) -> tuple[np.ndarray, np.ndarray]:
        """Every rolling window: its start, and its hash, whose last bit tells a block from the rest."""
        at = self.within(self.block)
        key = mixed(self.prefix.rolling(self.block)[at])
        is_block = (at - self.first[self.row[at]]) % self.block == 0
        return at, (key & ~np.uint64(1)) | is_block.astype(np.uint64)

    def asked(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Distinct probes in order, whether each is here twice, and whether a block is among them."""
        keys = np.sort(self.probes()[1])
        new = group_starts(keys >> np.uint64(1))
        first = np.flatnonzero(new)
        last = np.append(first[1:], len(keys)) - 1
        return keys[first] & ~np.uint64(1), last > first, (keys[last[: len(first)]] & np.uint64(1)).astype(bool)

    def hits(self, said: dict, buckets: int) -> np.ndarray:
        """Starts of passages around a probe that hit a block elsewhere."""
        keys, _, _ = self.asked()
        met, bounds, _ = dealt(keys, buckets)
        found = [keys[a:b][from_bits(said[k][1], b - a)] for k, a, b in zip(met.tolist(), bounds, bounds[1:]) if k in said]
        found = np.concatenate([*found, np.zeros(0, np.uint64)])
        if not len(found):
            return np.zeros(0, dtype=np.int64)
        at, probe = self.probes()
        probe &= ~np.uint64(1)
        place = np.minimum(np.searchsorted(found, probe), len(found) - 1)
        near = np.zeros(len(self.words) + 1, dtype=np.int64)
        hit = at[found[place] == probe]
        np.add.at(near, np.maximum(hit - (self.window - self.block), 0), 1)
        np.add.at(near, hit + 1, -1)
        near = np.cumsum(near)[:-1] > 0
        starts = self.within(self.window)
        return starts[near[starts]]

    def passages(self, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Each start's passage, the distinct passages in order, and the smallest id that has each here."""
        key = mixed(self.prefix.rolling(self.window)[starts] if len(starts) else np.zeros(0, np.uint64))
        order = np.argsort(key, kind="stable")
        new = group_starts(key[order])
        return key, key[order][new], np.minimum.reduceat(self.ids[self.row[starts]][order], np.flatnonzero(new)) if len(order) else np.zeros(0, np.uint64)


def find_and_remove(docs: DataFrame, window: int = 50, block: int = 25) -> DataFrame:
    """Removes each word that a passage of window words covers which also starts in a text with a smaller id.

    A null or empty text has no words and an empty kept text; a null id counts as larger than any other; rows that
    share an id never take words from one another; an empty table gives an empty result; other columns are not read;
    a text of any length is one row of one partition. Passages are compared by hashes of 64 bits and more.
    """
    if 2 * block > window + 1:
        raise ValueError("a passage must hold a whole block wherever it starts")
    rows, buckets = partitioned(docs, PIECE)

    def ask(table: pa.Table) -> pa.Table:
        pid = table.column("pid")[0].as_py()
        keys, twice, is_block = Partition(table, window, block).asked()
        met, bounds, short = dealt(keys, buckets)
        return message([(k, pid, 1, int(b - a), planes(short[a:b], 4) + bits(twice[a:b]) + bits(is_block[a:b])) for k, a, b in zip(met.tolist(), bounds, bounds[1:])])

    def match(table: pa.Table) -> pa.Table:
        got = list(rows_of(table))
        keys = np.concatenate([from_planes(body, n, 4) for *_, n, body in got])
        many = np.concatenate([from_bits(body, n, 4 * n) for *_, n, body in got]).astype(np.int64) + 1
        blocks = np.concatenate([from_bits(body, n, 4 * n + bit_bytes(n)) for *_, n, body in got])
        order = np.argsort(keys, kind="stable")
        new = group_starts(keys[order])
        hit = np.zeros(len(keys), dtype=bool)
        hit[order] = (per_group(new, many[order], np.add) > 1) & per_group(new, blocks[order], np.logical_or)
        return _answers(got, hit, 1)

    def extend(table: pa.Table, said: pa.Table) -> pa.Table:
        pid = table.column("pid")[0].as_py()
        part = Partition(table, window, block)
        _, keys, least = part.passages(part.hits(answers(said, 1), buckets))
        met, bounds, _ = dealt(keys, buckets)
        out = [(k, pid, 2, int(b - a), planes(keys[a:b], 8) + planes(least[a:b], 8)) for k, a, b in zip(met.tolist(), bounds, bounds[1:])]
        return message(out + list(rows_of(said)))  # the first answers are needed once more

    def decide(table: pa.Table) -> pa.Table:
        everything = list(rows_of(table))
        got = [x for x in everything if x[2] == 2]
        rest = [x for x in everything if x[2] == 1]
        if not got:
            return message(rest)
        keys = np.concatenate([from_planes(body, n, 8) for *_, n, body in got])
        least = np.concatenate([from_planes(body, n, 8, 8 * n) for *_, n, body in got])
        order = np.argsort(keys, kind="stable")
        new = group_starts(keys[order])
        earlier = np.zeros(len(keys), dtype=bool)
        earlier[order] = per_group(new, least[order], np.minimum) < least[order]
        return pa.concat_tables([_answers(got, earlier, 2), message(rest)])

    def remove(table: pa.Table, said: pa.Table) -> pa.Table:
        part = Partition(table, window, block)
        starts = part.hits(answers(said, 1), buckets)
        key, keys, least = part.passages(starts)
        met, bounds, _ = dealt(keys, buckets)
        second = answers(said, 2)
        earlier = np.concatenate([*(from_bits(second[k][1], b - a) for k, a, b in zip(met.tolist(), bounds, bounds[1:])), np.zeros(0, bool)])
        place = np.searchsorted(keys, key)
        gone = starts[earlier[place] | (part.ids[part.row[starts]] > least[place])] if len(starts) else starts
        step = np.zeros(len(part.words) + 1, dtype=np.int64)
        np.add.at(step, gone, 1)
        np.add.at(step, gone + window, -1)
        covered = np.cumsum(step)[:-1] > 0
        n_words, n_removed = np.diff(part.first), np.bincount(part.row[covered], minlength=table.num_rows)
        kept = []
        for r, text in enumerate(table.column("text").cast(pa.large_binary())):
            words = (text.as_py() or b"").split()
            if n_removed[r]:
                words = [w for w, c in zip(words, covered[part.first[r] : part.first[r + 1]].tolist()) if not c]
            kept.append(b" ".join(words))
        kept = pa.array(kept, pa.binary()).cast(pa.string())
        return pa.table([table.column("doc_id"), pa.array(n_words), pa.array(n_removed), kept], names=["doc_id", "n_words", "n_removed", "kept_text"])

    first = rows.groupBy("pid").applyInArrow(lean(ask), MESSAGE).groupBy("bucket").applyInArrow(lean(match), MESSAGE)
    second = rows.groupBy("pid").cogroup(first.groupBy("pid")).applyInArrow(lean(extend), MESSAGE).groupBy("bucket").applyInArrow(lean(decide), MESSAGE)
    return rows.groupBy("pid").cogroup(second.groupBy("pid")).applyInArrow(lean(remove), RESULT)


def _answers(got: list[tuple], flags: np.ndarray, kind: int) -> pa.Table:
    ends = np.cumsum([x[3] for x in got])
    return message([(bucket, pid, kind, n, bits(flags[e - n : e])) for (bucket, pid, _, n, _), e in zip(got, ends)])
