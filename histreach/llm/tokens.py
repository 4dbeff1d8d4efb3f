"""Token ids of many texts: each distinct word is encoded once, then ids are gathered in numpy.

Sound for tokenizers that drop white space, so that no merge and no normalisation reaches over it.
"""

from __future__ import annotations

import os
from itertools import chain, repeat

import numpy as np
import pandas as pd

from .common import Texts

#: Most words whose ids are kept; beyond it the store starts anew.
STORE_WORDS = 800_000
_OPEN: dict[str, "WordEncoder"] = {}


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from histreach import _tokenizer_assets

    return _tokenizer_assets.path(name)


class WordEncoder:
    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.clear()

    def clear(self) -> None:
        self.place: dict[int, int] = {}
        self.ids = np.zeros(1 << 16, dtype=np.uint16 if self.tokenizer.get_vocab_size() <= 1 << 16 else np.uint32)
        self.used = 0
        self.begin = np.zeros(1, dtype=np.int64)

    def encode(self, texts: Texts) -> tuple[np.ndarray, np.ndarray]:
        """All ids, and where each row's begin (one more entry than rows)."""
        data = texts.data.tobytes()
        plain = b"<|" not in data  # no special token's text, which keeps its case and its marks
        words = texts.words(lower=plain, cut_marks=plain)
        rows = len(texts.at) - 1
        if not len(words.hash):
            return np.zeros(0, dtype=np.uint32), np.zeros(rows + 1, dtype=np.int64)
        if len(self.begin) > STORE_WORDS:
            self.clear()
        codes, distinct = pd.factorize(words.hash)
        keys = distinct.tolist()
        at = np.fromiter(map(self.place.get, keys, repeat(-1)), dtype=np.int64, count=len(keys))
        new = np.flatnonzero(at < 0)
        if len(new):
            first = np.zeros(len(distinct), dtype=np.int64)
            first[codes[::-1]] = np.arange(len(codes) - 1, -1, -1)
            spots = first[new]
            strings = [data[a:b].decode("utf-8", "replace") for a, b in zip(words.start[spots].tolist(), words.end[spots].tolist())]
            found = [e.ids for e in self.tokenizer.encode_batch(strings, add_special_tokens=False)]
            flat = np.array(list(chain.from_iterable(found)), dtype=self.ids.dtype)
            while self.used + len(flat) > len(self.ids):
                self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
            self.ids[self.used : self.used + len(flat)] = flat
            at[new] = np.arange(len(new)) + len(self.begin) - 1
            self.place.update(zip(distinct[new].tolist(), at[new].tolist()))
            ends = self.used + np.cumsum(np.fromiter(map(len, found), dtype=np.int64, count=len(found)))
            self.begin = np.concatenate([self.begin, ends])
            self.used = int(ends[-1])
        begin = self.begin
        start, size = begin[at][codes], (begin[at + 1] - begin[at])[codes]
        ends = np.cumsum(size)
        ids = self.ids[np.repeat(start - (ends - size), size) + np.arange(ends[-1])].astype(np.uint32)
        total = np.concatenate([[0], ends])
        return ids, total[words.first]


def vocabulary_end(path: str) -> int:
    """One more than the largest id, special tokens counted."""
    from tokenizers import Tokenizer

    return max(Tokenizer.from_file(path).get_vocab(with_added_tokens=True).values()) + 1


def encoder(path: str) -> WordEncoder:
    if path not in _OPEN:
        _OPEN[path] = WordEncoder(path)
    return _OPEN[path]


def with_end(ids: np.ndarray, at: np.ndarray, end_id: int) -> tuple[np.ndarray, np.ndarray]:
    """Each row's ids with the end id behind them."""
    rows = len(at) - 1
    out = np.full(len(ids) + rows, end_id, dtype=np.uint32)
    out[np.arange(len(ids)) + np.repeat(np.arange(rows), np.diff(at))] = ids
    return out, at + np.arange(rows + 1)
