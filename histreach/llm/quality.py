"""Quality rules by repetition coverage: rolling hashes of several n-gram lengths, vectorised in numpy."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import Texts, mixed, release, sums, texts_of

SCHEMA = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, dup_line_chars long, dup_ngram_chars long, top_ngram_chars long"
_SYMBOLS = np.zeros(256, dtype=bool)
_SYMBOLS[list(b"#*$%&|<>")] = True


@dataclass(frozen=True)
class Limits:
    """The largest shares that a kept text may have.

    duplicated: characters inside n-grams that the text has more than once, by length; most_common: characters
    of the one n-gram that covers most; lines: characters of lines equal to an earlier one; symbols: marks a word.
    """

    least_words: int = 50
    repeat_words: float = 0.5
    duplicated: dict[int, float] = field(default_factory=lambda: {5: 0.40, 6: 0.38, 7: 0.36, 8: 0.34, 9: 0.32, 10: 0.30})
    most_common: dict[int, float] = field(default_factory=lambda: {2: 0.30, 3: 0.28, 4: 0.26})
    lines: float = 0.40
    symbols: float = 0.50


def measures(texts: Texts, limits: Limits = Limits()) -> dict[str, np.ndarray]:
    """Counts and verdicts, one for each row of texts."""
    rows = len(texts.at) - 1
    words = texts.words()
    n_words = np.diff(words.first)
    lead = (texts.data & 0xC0) != 0x80  # one for each code point
    chars_before = np.zeros(len(texts.data) + 1, dtype=np.int64)
    np.cumsum(lead & words.inside, out=chars_before[1:])
    word_chars = chars_before[texts.at[1:]] - chars_before[texts.at[:-1]]
    length = chars_before[words.end] - chars_before[words.start]
    out = {"n_words": n_words, "word_chars": word_chars, "n_symbols": sums(_SYMBOLS[texts.data], texts.at)}

    cuts = np.union1d(np.flatnonzero(texts.data == 10) + 1, texts.at)  # starts of lines
    line_start, line_end = cuts[:-1], cuts[1:].copy()
    if len(line_start):
        line_end -= texts.data[line_end - 1] == 10
    line_row = np.searchsorted(texts.at, line_start, side="right") - 1
    has_word = np.searchsorted(words.start, line_end) > np.searchsorted(words.start, line_start)
    line_start, line_end, line_row = line_start[has_word], line_end[has_word], line_row[has_word]
    by_row = mixed(np.arange(rows + 1, dtype=np.uint64) + np.uint64(77))
    line_key = mixed(words.bytes.of(line_start, line_end) ^ by_row[line_row])
    again = pd.Series(line_key).duplicated(keep="first").to_numpy()
    out["n_dup_lines"] = np.bincount(line_row[again], minlength=rows)
    out["dup_line_chars"] = np.bincount(line_row, weights=again * (chars_before[line_end] - chars_before[line_start]), minlength=rows).astype(np.int64)

    bad = np.zeros(rows, dtype=bool)
    share = word_chars.astype(float)
    bad |= out["dup_line_chars"] > limits.lines * share
    bad |= out["n_symbols"] > limits.symbols * n_words
    worst_dup, worst_top = np.zeros(rows, dtype=np.int64), np.zeros(rows, dtype=np.int64)
    repeat_words = np.zeros(rows, dtype=np.int64)
    n = len(words.hash)
    rolling = words.hash.copy()
    char_sum = np.zeros(n + 1, dtype=np.int64)
    np.cumsum(length, out=char_sum[1:])
    for width in range(2, max([3, *limits.duplicated, *limits.most_common]) + 1):
        if n < width:
            break
        rolling = rolling[:-1] * np.uint64(0x9E3779B97F4A7C15) + words.hash[width - 1 :]  # one word longer
        fits = words.row[: n - width + 1] == words.row[width - 1 :]
        if width != 3 and width not in limits.duplicated and width not in limits.most_common:
            continue
        at = np.flatnonzero(fits)
        key = mixed(rolling[at] ^ by_row[words.row[at]])
        twice = pd.Series(key).duplicated(keep=False).to_numpy()
        hit, hit_key = at[twice], key[twice]
        if width == 3 or width in limits.duplicated:
            step = np.zeros(n + 1, dtype=np.int64)
            np.add.at(step, hit, 1)
            np.add.at(step, hit + width, -1)
            covered = np.cumsum(step[:n]) > 0
            if width == 3:
                repeat_words = np.bincount(words.row[covered], minlength=rows)
            if width in limits.duplicated:
                chars = np.bincount(words.row[covered], weights=length[covered], minlength=rows).astype(np.int64)
                worst_dup = np.maximum(worst_dup, chars)
                bad |= chars > limits.duplicated[width] * share
        if width in limits.most_common and len(hit):
            codes, _ = pd.factorize(hit_key)
            chars = np.bincount(codes, weights=char_sum[hit + width] - char_sum[hit])
            owner = np.zeros(len(chars), dtype=np.int64)
            owner[codes] = words.row[hit]
            top = np.zeros(rows, dtype=np.int64)
            np.maximum.at(top, owner, chars.astype(np.int64))
            worst_top = np.maximum(worst_top, top)
            bad |= top > limits.most_common[width] * share
    out["n_repeat_words"], out["dup_ngram_chars"], out["top_ngram_chars"] = repeat_words, worst_dup, worst_top
    out["base_failed"] = (n_words < limits.least_words) | (repeat_words > limits.repeat_words * n_words)
    out["kept"] = ~out["base_failed"] & ~bad
    return out


def score(docs: DataFrame, limits: Limits = Limits(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of measures and a verdict for each document; a map over the rows, without a shuffle.

    A null or empty text has no words and fails; null ids stay null; rows that repeat are judged each by itself;
    other columns are not read; an empty table gives an empty result; a long text is measured whole.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in SCHEMA.split(", ")]
        for batch in batches:
            for lo, hi, texts in texts_of(batch):
                out = measures(texts, limits) | {"doc_id": batch.column("doc_id").slice(lo, hi - lo)}
                yield pa.RecordBatch.from_arrays([x if isinstance(x := out[c], pa.Array) else pa.array(x) for c in names], names=names)
            release()

    return docs.selectExpr(f"cast(`{id_col}` as long) doc_id", f"cast(`{text_col}` as string) text").mapInArrow(run, SCHEMA)


def good(docs: DataFrame, limits: Limits = Limits()) -> DataFrame:
    """The rows of docs, all columns, whose text the rules keep."""
    columns = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, texts in texts_of(batch):
                yield batch.slice(lo, hi - lo).filter(pa.array(measures(texts, limits)["kept"]))
            release()

    return docs.mapInArrow(run, docs.schema).select(*columns)
