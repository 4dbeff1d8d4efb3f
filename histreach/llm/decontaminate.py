"""Benchmark decontamination by latent semantic retrieval.

Passages are TF-IDF vectors over hashed words. A randomised SVD, run as a distributed product over all passages of the
documents and the benchmark's own, gives a latent space; every passage of every document is projected into it and
compared by cosine with every benchmark passage. Beside these candidates an exact search for each item's rarest words
gives every passage at which the longest common subsequence can be long enough, so none depends on the cosine.
Candidates are confirmed by that subsequence and by a check of the item's answer, its last words unless a column names
it.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Texts, group_sum, release, texts_of, written

BITS = 15
WORDS = 1 << BITS  # hashed vocabulary
HALF = 16  # words of half a passage; passages overlap by half
RANK, EXTRA = 96, 16  # of the latent space, and more directions while it is sought
#: Words of the shortest item that is compared by shares; a shorter one must stand whole, word after word.
SHORT = 5
BLOCK = 4000  # benchmark items that are compared at a time, in the one space
#: Of an item's rarest words, how many must stand near each other; items that the word search takes at a time.
FEW, GROUP = 3, 256
FOUND = "doc_id long, item_id long, cosine double, lcs int, n_item_words int, answer_share double, at_word long"
_SLICE = 1024


def plain_words(texts: Texts) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words without case and without marks at their ends, and where each row's begin."""
    data = texts.data
    if len(data) and (data == 0xC3).any():  # capital Latin letters with accents: two bytes, 32 below the small ones
        high = np.flatnonzero((data[:-1] == 0xC3) & (data[1:] >= 0x80) & (data[1:] <= 0x9E) & (data[1:] != 0x97)) + 1
        data = data.copy()
        data[high] += 32
        texts = Texts(data, texts.at)
    words = texts.words(lower=True, cut_marks=True)
    first = texts.data[words.start] if len(words.start) else np.zeros(0, np.uint8)
    keep = (first >= 128) | ((first >= 48) & (first <= 57)) | ((first | 32) >= 97) & ((first | 32) <= 122)
    total = np.concatenate([[0], np.cumsum(keep)])
    return words.hash[keep], total[words.first]


def halves(first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts of half passages, none reaching over a row's end, and each one's row."""
    count = -(-np.diff(first) // HALF)
    row = np.repeat(np.arange(len(count)), count)
    start = first[:-1][row] + (np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)) * HALF
    return start, row


def _bucket(hashes: np.ndarray) -> np.ndarray:
    return (hashes >> np.uint64(64 - BITS)).astype(np.int64)


def surveyed(texts: DataFrame) -> tuple[np.ndarray, int, DataFrame]:
    """One pass over all texts: in how many half passages each hashed word occurs, how many there are, and the texts' words.

    The words come as rows (n, body): n - 1 texts, where each one's words begin, and all hashed words, 2 bytes each.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, n = np.zeros(WORDS, dtype=np.int64), 0
        for batch in batches:
            for _, _, texts in texts_of(batch):
                hashes, first = plain_words(texts)
                start, _ = halves(first)
                if not len(start):
                    continue
                part, bucket = np.repeat(np.arange(len(start)), np.diff(np.append(start, len(hashes)))), _bucket(hashes)
                key = np.sort((part << BITS) + bucket)
                key = key[np.append(True, key[1:] != key[:-1])]
                seen += np.bincount(key & (WORDS - 1), minlength=WORDS)
                n += len(start)
                yield _row(-1, len(first), first.astype("<i8").tobytes() + bucket.astype("<u2").tobytes())
        for i in range(0, WORDS, _SLICE):
            yield _row(i, n if i == 0 else 0, seen[i : i + _SLICE].astype("<f8").tobytes())

    rows = written(texts.selectExpr("cast(text as string) text").mapInArrow(count, "slice long, n long, body binary"), "survey")
    out, n = np.zeros(WORDS), 0
    for r in group_sum(rows.where("slice >= 0")).collect():  # WORDS / _SLICE rows
        out[r.slice : r.slice + _SLICE] = np.frombuffer(r.body, "<f8")
        n += r.n
    return out, n, rows.where("slice < 0").select("n", "body")


def _row(slice_: int, n: int, body: bytes) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([slice_], pa.int64()), pa.array([n], pa.int64()), pa.array([body], pa.binary())], names=["slice", "n", "body"])


def _norms(bucket: np.ndarray, part: np.ndarray, row: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Squared lengths of the TF-IDF vectors of all passages; part: the half passage of each word."""
    back = np.append(False, row[1:] == row[:-1])[part]  # the passage before goes on into this half
    key = np.sort(np.concatenate([part << BITS | bucket, part[back] - 1 << BITS | bucket[back]]))
    at = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
    tf = np.diff(np.append(at, len(key)))
    return np.bincount(key[at] >> BITS, (tf * weight[key[at] & (WORDS - 1)]) ** 2, len(row))


def _half_sums(space: np.ndarray, bucket: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Of each half passage the sum of its words' rows of space."""
    size = np.diff(np.append(start, len(bucket)))
    half = np.zeros((len(start), space.shape[1]), np.float32)
    for a in range(0, len(start), _SLICE // 2):  # few at a time, word by word: the sums stay in the cache
        part, at, most = half[a : a + _SLICE // 2], start[a : a + _SLICE // 2], size[a : a + _SLICE // 2]
        for k in range(HALF):
            if (most > k).all():
                part += space.take(bucket[at + k], axis=0)
            else:
                has = np.flatnonzero(most > k)
                part[has] += space.take(bucket[at[has] + k], axis=0)
    return half


def _add_product(out: np.ndarray, bucket: np.ndarray, first: np.ndarray, q: np.ndarray, weight: np.ndarray, scale: float) -> None:
    """Adds scale A'A q for these texts to out, A their passages' unit vectors; q has the words' weights, out has not yet."""
    start, row = halves(first)
    if not len(start):
        return
    part = np.repeat(np.arange(len(start)), np.diff(np.append(start, len(bucket))))
    half = _half_sums(q, bucket, start)
    go_on = np.flatnonzero(row[1:] == row[:-1])
    both = half.copy()
    both[go_on] += half[go_on + 1]
    norms = _norms(bucket, part, row, weight)
    both *= (scale / np.where(norms > 0, norms, 1))[:, None].astype(np.float32)
    half[:] = both
    half[go_on + 1] += both[go_on]  # a word is in its half's passage and in the one before
    order = np.argsort(bucket.astype(np.uint16), kind="stable")
    word, part = bucket[order], part[order]
    for a in range(0, len(word), 2 * _SLICE):  # few at a time, which stay in the cache
        some = word[a : a + 2 * _SLICE]
        at = np.flatnonzero(np.append(True, some[1:] != some[:-1]))
        out[some[at]] += np.add.reduceat(half.take(part[a : a + 2 * _SLICE], axis=0), at, axis=0)


def latent(texts: DataFrame, idf: np.ndarray, rank: int = RANK, extra: int = EXTRA) -> np.ndarray:
    """The right singular vectors of the TF-IDF rows of all passages, with the weights of words in them.

    texts: rows (n, body) of surveyed, and the scale with which their passages count. Randomised: one pass gives the product of A'A with a random matrix, summed over
    partitions, a slice of the vocabulary at a time; from both the best matrix of that rank (after Nystroem) has its
    eigenvectors worked out on the driver, to which only arrays of the vocabulary's fixed size by the rank come. Directions
    that the passages do not fill are zero.
    """
    wide = rank + extra
    basis = np.random.Generator(np.random.PCG64(5)).standard_normal((WORDS, wide)).astype(np.float32)
    weight = idf.astype(np.float32)
    shared = texts.sparkSession.sparkContext.broadcast((basis * weight[:, None], idf))

    def product(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        q, weight = shared.value
        out = np.zeros((WORDS, wide), dtype=np.float32)
        for batch in batches:
            for n, body, scale in zip(batch.column("n").to_pylist(), batch.column("body"), batch.column("scale").to_pylist()):
                body = body.as_buffer()
                _add_product(out, np.frombuffer(body, "<u2", offset=8 * n).astype(np.int64), np.frombuffer(body, "<i8", n), q, weight, scale)
            release()
        for i in range(0, WORDS, _SLICE):
            yield _row(i, 0, out[i : i + _SLICE].astype("<f4").tobytes())

    # tasks follow the cores, so what they send does not grow with the texts
    dealt = texts.coalesce(2 * texts.sparkSession.sparkContext.defaultParallelism)
    summed = np.zeros((WORDS, wide))
    for r in group_sum(dealt.mapInArrow(product, "slice long, n long, body binary"), "<f4").toLocalIterator():
        summed[r.slice : r.slice + _SLICE] = np.frombuffer(r.body, "<f4").reshape(_SLICE, wide)
    shared.destroy()
    summed *= idf[:, None]
    shift = float(np.finfo(np.float32).eps * np.linalg.norm(summed))  # keeps what follows positive in spite of rounding
    held = summed.any(axis=1)
    summed += shift * basis
    core = basis.T @ summed
    value, turn = np.linalg.eigh((core + core.T) / 2)
    use = value > 0
    root = summed @ (turn[:, use] / np.sqrt(value[use]))  # root root' is A'A, as far as that rank goes
    value, turn = np.linalg.eigh(root.T @ root)
    best = np.argsort(value)[::-1][:rank]
    best = best[value[best] > 10 * shift]
    space = np.zeros((WORDS, rank), np.float32)
    space[:, : len(best)] = root @ (turn[:, best] / np.sqrt(value[best])) * idf[:, None]
    space[~held] = 0
    return space


def project(space: np.ndarray, hashes: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Unit vectors of all passages, each passage's first word, and its row."""
    start, row = halves(first)
    if not len(start):
        return np.zeros((0, space.shape[1]), np.float32), start, row
    half = _half_sums(space, _bucket(hashes), start)
    go_on = np.flatnonzero(row[1:] == row[:-1])
    both = half.copy()
    both[go_on] += half[go_on + 1]
    both /= np.maximum(np.sqrt(np.einsum("ij,ij->i", both, both)), 1e-9)[:, None]
    return both, start, row


class Item:
    """A benchmark item's words as bit masks, for the longest common subsequence by bit-parallel rows."""

    def __init__(self, words: np.ndarray):
        self.size = len(words)
        self.masks: dict[int, int] = {}
        for i, w in enumerate(words.tolist()):
            self.masks[w] = self.masks.get(w, 0) | 1 << i

    def rows(self, words: list[int]) -> list[int]:
        """Of each word its places in the item, 0 if it has none."""
        return list(map(self.masks.get, words, repeat(0)))

    def lcs(self, rows: list[int]) -> int:
        full = (1 << self.size) - 1
        s = full
        for m in rows:
            if m:
                u = s & m
                s = ((s + u) | (s - u)) & full
        return self.size - s.bit_count()


def needed(size: int, share: float) -> int:
    """Words of an item of this size that a stretch must have in order."""
    return size if size < SHORT else math.ceil(size * share)


def stretch(size: int) -> int:
    """Words of a text that are compared with an item of this size at once."""
    return size if size < SHORT else -(-3 * size // 2)


class Rarest:
    """The rarest words of some items, by which every passage is found that could be confirmed.

    A common subsequence of need of an item's m words leaves out m - need at most. So of its m - need + FEW rarest at
    least FEW are there, each at a place of its own, within one stretch. Which words are taken as rare matters for
    speed only.
    """

    def __init__(self, items: list[np.ndarray], ids: range, seen: np.ndarray, share: float):
        words, owner = [], []
        size = np.array([len(items[j]) for j in ids], dtype=np.int64)
        need = np.array([needed(m, share) for m in size.tolist()], dtype=np.int64)
        few = np.clip(need, 1, FEW)
        for k, j in enumerate(ids):
            w = items[j]
            rare = np.unique(w[np.lexsort((w, seen[_bucket(w)]))[: size[k] - need[k] + few[k]]])
            words.append(rare)
            owner.append(np.full(len(rare), k))
        words, owner = np.concatenate(words), np.concatenate(owner)
        order = np.argsort(words, kind="stable")
        self.owner, self.first_id, self.size, self.few = owner[order], ids.start, size, few
        self.width = np.array([stretch(m) for m in size.tolist()], dtype=np.int64)
        self.words, self.first, self.count = np.unique(words[order], return_index=True, return_counts=True)
        self.seen = np.zeros(1 << 20, dtype=bool)
        self.seen[self.words >> np.uint64(44)] = True

    def passages(self, hashes: np.ndarray, first: np.ndarray, start: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(passage, item) of all passages in whose region such words stand."""
        place = np.flatnonzero(self.seen[hashes >> np.uint64(44)])
        at = np.minimum(np.searchsorted(self.words, hashes[place]), len(self.words) - 1)
        hit = self.words[at] == hashes[place]
        place, at = place[hit], at[hit]
        many = self.count[at]
        item = self.owner[np.repeat(self.first[at] - (np.cumsum(many) - many), many) + np.arange(many.sum())]
        place = np.repeat(place, many)
        order = np.lexsort((place, item))
        item, place = item[order], place[order]
        i = np.arange(len(item))
        last = i + self.few[item] - 1
        i, last = i[last < len(item)], last[last < len(item)]
        inside = np.searchsorted(first, place, side="right") - 1
        near = (item[i] == item[last]) & (inside[i] == inside[last]) & (place[last] - place[i] < self.width[item[i]])
        i, last = i[near], last[near]
        item, r, m = item[i], inside[i], self.size[item[i]]
        # the region of a passage at p is p - m .. p + 2 * HALF + m, and passages begin at each HALF of a row
        lo = np.maximum(0, -(-(place[last] - first[r] - 2 * HALF - m + 1) // HALF))
        hi = np.minimum((place[i] - first[r] + m) // HALF, -(-(first[r + 1] - first[r]) // HALF) - 1)
        many = np.maximum(0, hi - lo + 1)
        k = np.searchsorted(row, r) + lo
        passage = np.repeat(k - (np.cumsum(many) - many), many) + np.arange(many.sum())
        return passage, np.repeat(item, many) + self.first_id


def confirm(item: Item, answer: Item, words: np.ndarray, at: int, share: float) -> tuple[int, float] | None:
    """LCS with the best stretch of one and a half item lengths around a passage, and how much of the answer is there."""
    m = item.size
    lo, hi = max(0, at - m), min(len(words), at + 2 * HALF + m)
    region = words[lo:hi].tolist()
    rows = item.rows(region)
    need = needed(m, share)
    if len(rows) - rows.count(0) < need or item.lcs(rows) < need:
        return None
    width, step = stretch(m), max(1, m // 4)
    best, where = max((item.lcs(rows[i : i + width]), -i) for i in range(0, max(1, len(rows) - width + step), step))
    if best < need:
        return None
    near = region[-where : -where + width + answer.size]
    return best, (answer.lcs(answer.rows(near)) / answer.size if answer.size else 1.0)


def find(docs: DataFrame, benchmark: DataFrame, cosine: float = 0.6, share: float = 0.7, answer_share: float = 0.5, id_col: str = "item_id", answer_col: str | None = None) -> DataFrame:
    """(doc_id, item_id) of documents that hold a benchmark item, with the measures; one row a pair, the best passage.

    A passage is a candidate from this cosine on, or by the item's rarest words, which miss none; it is confirmed if the
    LCS has this share of the item's words and the answer this share of its own, or if the LCS has 0.9 of the item. All
    items are compared in one space, BLOCK at a time, so what an item finds does not depend on the others of its block. An item of fewer than 5 words is confirmed
    where all of them follow one another. Null or empty texts and items match nothing;
    null ids stay null; documents and items that repeat are matched each; other columns are not read; empty tables
    give an empty result; texts are searched whole.
    """
    answer = F.col(answer_col) if answer_col else F.lit(None)
    items = benchmark.select(F.col(id_col).cast("long").alias("item_id"), F.col("text").cast("string").alias("text"), answer.cast("string").alias("answer"))
    seen, n, texts = surveyed(docs)
    idf = np.log((n + 1) / (seen + 1))
    idf *= idf / max(idf.max(), 1e-9)  # rare words tell passages apart
    _, n_own, own = surveyed(items)
    # all passages of both; those of the benchmark, which are few, weigh as much in sum, as it is they that are told apart
    space = latent(texts.withColumn("scale", F.lit(1.0)).unionByName(own.withColumn("scale", F.lit(max(n, 1) / max(n_own, 1)))), idf)
    out, block, done = None, [], False
    source = items.toLocalIterator()
    while not done:
        block = []
        for r in source:
            block.append((r.item_id, r.text, r.answer))
            if len(block) == BLOCK:
                break
        done = len(block) < BLOCK
        if block or out is None:
            found = _against(docs, block, space, seen, cosine, share, answer_share)
            out = found if out is None else out.union(found)
    best = F.max(F.struct("lcs", "cosine", F.col("at_word"), "n_item_words", "answer_share")).alias("b")
    return out.groupBy("doc_id", "item_id").agg(best).selectExpr("doc_id", "item_id", "b.cosine", "b.lcs", "b.n_item_words", "b.answer_share", "b.at_word")


def _words_of(text: str | None) -> np.ndarray:
    data = np.frombuffer((text or "").encode(), dtype=np.uint8)
    return plain_words(Texts(data, np.array([0, len(data)])))[0]


def _against(docs: DataFrame, block: list[tuple], space: np.ndarray, seen: np.ndarray, cosine: float, share: float, answer_share: float) -> DataFrame:
    words = [_words_of(t) for _, t, _ in block]
    kept = [i for i, w in enumerate(words) if len(w)]
    words, ids = [words[i] for i in kept], [block[i][0] for i in kept]
    answers = [_words_of(block[i][2]) if block[i][2] else w[-5:] for i, w in zip(kept, words)]
    first = np.concatenate([[0], np.cumsum([len(w) for w in words])]).astype(np.int64)
    vectors, _, owner = project(space, np.concatenate([*words, np.zeros(0, np.uint64)]), first)
    # the last half passage of a long item is mostly covered by the one before
    start, row = halves(first)
    use = (start == first[row]) | (first[row + 1] - start > HALF)
    rarest = [Rarest(words, range(i, min(len(words), i + GROUP)), seen, share) for i in range(0, len(words), GROUP)]
    owner = owner[use]
    begin = np.searchsorted(owner, np.arange(len(words) + 1))
    shared = docs.sparkSession.sparkContext.broadcast((space, vectors[use], owner, begin, rarest, [Item(w) for w in words], [Item(w) for w in answers], ids))

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        space, vectors, owner, begin, rarest, words, answers, ids = shared.value
        for batch in batches:
            for lo, hi, texts in texts_of(batch, step=1 << 20):
                hashes, first = plain_words(texts)
                mine, start, row = project(space, hashes, first)
                pairs = [np.zeros(0, np.int64)]  # item and passage in one number
                for a in range(0, len(mine), 4096):
                    p, q = np.nonzero(mine[a : a + 4096] @ vectors.T >= cosine)
                    pairs.append(owner[q] * len(start) + a + p)
                for group in rarest:
                    p, j = group.passages(hashes, first, start, row)
                    pairs.append(j * len(start) + p)
                rows = []
                for pair in np.unique(np.concatenate(pairs)).tolist():
                    j, i = divmod(pair, len(start))
                    r = row[i]
                    said = confirm(words[j], answers[j], hashes[first[r] : first[r + 1]], int(start[i] - first[r]), share)
                    if said and (said[1] >= answer_share or said[0] >= 0.9 * words[j].size):
                        c = float((vectors[begin[j] : begin[j + 1]] @ mine[i]).max())
                        rows.append((lo + r, ids[j], c, said[0], words[j].size, said[1], int(start[i] - first[r])))
                if rows:
                    where, *rest = zip(*rows)
                    kinds = [pa.int64(), pa.float64(), pa.int32(), pa.int32(), pa.float64(), pa.int64()]
                    yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(pa.array(where, pa.int64())), *(pa.array(list(x), k) for x, k in zip(rest, kinds))], names=[x.split()[0] for x in FOUND.split(", ")])
            release()

    return docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text").mapInArrow(search, FOUND)
