"""Personal data: a semi-Markov conditional random field over whole candidate spans, beside exact base patterns.

The base patterns fix what must be found. The field scores whole spans (their shape, digits, checksum, what stands
before them) and a dynamic programme over segments of bounded length chooses boundaries and kinds together; it adds
spans that the base patterns miss: secrets, telephone numbers without a country code, masked addresses.
"""

from __future__ import annotations

import hashlib
import math
import random
import re
from collections import defaultdict
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import release, texts_of

# The base patterns and the order of their kinds.
BASE_KINDS = ("email", "ip", "card", "phone")
KINDS = (*BASE_KINDS, "secret")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL_RUN = re.compile(r"[A-Za-z0-9._%+-]+@")
_DOTTED = re.compile(r"[0-9]+(?:\.[0-9]+)*")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9]){12,}")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")

#: Longest entity, in tokens, and in characters where it has more than one token; other tokens stand alone.
MOST_TOKENS, MOST_CHARS = 16, 120
_TOKEN = re.compile(r"[^\W_]+|[^\s\w]|_")
_RUN = re.compile(r"\S+")
_DIGIT_OR_AT = re.compile(r"[0-9@]")
_MASKED_AT = re.compile(r"[(\[]at[)\]]")
_HEX = re.compile(r"[0-9a-f]+|[0-9A-F]+")
_KEY_HEAD = re.compile(r"(?i)(token|secret|password|passwd|api_?key|access_?key|bearer|key)[\"']?\s*[:=]?\s*[\"']?$")
_CALL_HEAD = re.compile(r"(?i)(tel|phone|call|mobile|fax|telefon|tél)\W*$")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        n = ord(c) - 48
        if i % 2:
            n = n * 2 - 9 * (n > 4)
        total += n
    return total % 10 == 0


def _only_digits(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Leftmost non-overlapping matches of each kind, in time linear in the text."""
    out = []
    done, at = 0, text.find("@")
    while at >= 0:
        lo = at
        while lo > done and text[lo - 1] in _LOCAL:
            lo -= 1
        host = _DOMAIN.match(text, at + 1) if lo < at else None
        if host:
            out.append(("email", lo, host.end()))
            done = host.end()
        else:
            done = max(done, at + 1)
        at = text.find("@", done)
    for m in _DOTTED.finditer(text):
        numbers = m.group().split(".")
        place = m.start()
        for i in range(0, len(numbers) - len(numbers) % 4, 4):
            four = numbers[i : i + 4]
            end = place + sum(map(len, four)) + 3
            if all(len(x := part.lstrip("0")) <= 3 and int(x or 0) <= 255 for part in four):
                out.append(("ip", place, end))
            place = end + 1
    for m in _CARD.finditer(text):
        digits = _only_digits(m.group())
        if len(digits) <= 19 and luhn(digits):
            out.append(("card", m.start(), m.end()))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 9 <= len(_only_digits(m.group())) <= 15:
                out.append(("phone", m.start(), m.end()))
    return out


# ---- the field -------------------------------------------------------------------------------------------------


def _shape(span: str) -> str:
    """Digits, letters and marks in runs, each run once."""
    out = []
    for c in span:
        s = "9" if c.isdigit() else "a" if c.isalpha() else "_" if c.isspace() else c
        if not out or out[-1] != s or s not in "9a":
            out.append(s)
    return "".join(out)[:24]


def features(text: str, lo: int, hi: int, tokens: int) -> list[str] | None:
    """Of the whole span; None where no entity can be."""
    if tokens > 1 and hi - lo > MOST_CHARS:
        return None
    span = text[lo:hi]
    digits = _only_digits(span)
    if not (digits or "@" in span or "at)" in span or "at]" in span):
        return None
    first, last = span[0], span[-1]
    if not (first.isalnum() or first in "+(") or not last.isalnum():
        return None
    before, after = text[max(0, lo - 24) : lo], text[hi : hi + 1]
    letters = sum(c.isalpha() for c in span)
    n = len(digits)
    out = [
        f"shape={_shape(span)}",
        f"digits={n if n < 6 else '6-8' if n < 9 else '9-12' if n < 13 else '13-19' if n < 20 else '20+'},letters={bool(letters)}",
        f"cut={bool(before) and before[-1].isalnum()},{after.isalnum()}",
        f"quoted={before[-1:] in ('"', "'")},{after in ('"', "'")}",
        f"tokens={min(tokens, 10)}",
    ]
    if letters == 0 and 13 <= n <= 19:
        out.append(f"luhn={luhn(digits)}")
    if "@" in span or re.search(r"[(\[]at[)\]]", span):
        out.append(f"mailish={bool(re.search(r'\.[A-Za-z]{2,}$', span))},{span.count('@')},{' ' in span}")
    if letters == 0 and span.count(".") == 3 and n:
        out.append(f"quad={all(x.isascii() and x.isdigit() and int(x[-9:]) < 256 for x in span.split('.'))}")
    if span.isalnum() and len(span) >= 16:
        out.append(f"key={bool(_HEX.fullmatch(span))},{min(len(span) // 8, 6)},{bool(letters and n)}")
    if _KEY_HEAD.search(before):
        out.append("after=key")
    if _CALL_HEAD.search(before):
        out.append("after=call")
    return out


class Lattice:
    """Segments of a stretch of text: single tokens outside, and spans of up to MOST_TOKENS that may be entities."""

    def __init__(self, text: str, lo: int, hi: int):
        self.tokens = [(m.start() + lo, m.end() + lo) for m in _TOKEN.finditer(text[lo:hi])]
        self.into: list[list[tuple[int, list[str]]]] = [[] for _ in range(len(self.tokens) + 1)]
        for i in range(len(self.tokens)):
            for j in range(i + 1, min(len(self.tokens), i + MOST_TOKENS) + 1):
                found = features(text, self.tokens[i][0], self.tokens[j - 1][1], j - i)
                if found is not None:
                    self.into[j].append((i, found))

    def score(self, weights: dict, kind: str, found: list[str]) -> float:
        return weights.get((kind, "bias"), -1.0) + sum(weights.get((kind, f), 0.0) for f in found)

    def best(self, weights: dict) -> list[tuple[str, int, int]]:
        n = len(self.tokens)
        value, back = [0.0] * (n + 1), [(0, "")] * (n + 1)
        for j in range(1, n + 1):
            value[j], back[j] = value[j - 1], (j - 1, "")
            for i, found in self.into[j]:
                for kind in KINDS:
                    v = value[i] + self.score(weights, kind, found)
                    if v > value[j]:
                        value[j], back[j] = v, (i, kind)
        out, j = [], n
        while j:
            i, kind = back[j]
            if kind:
                out.append((kind, self.tokens[i][0], self.tokens[j - 1][1]))
            j = i
        return out[::-1]

    def expected(self, weights: dict) -> tuple[float, dict]:
        """Log of the partition sum, and each segment's probability by (start, end, kind)."""
        n = len(self.tokens)
        scored = [[(i, k, self.score(weights, k, f)) for i, f in self.into[j] for k in KINDS] for j in range(n + 1)]
        ahead = [0.0] + [-math.inf] * n
        for j in range(1, n + 1):
            ahead[j] = _log_sum([ahead[j - 1], *(ahead[i] + s for i, _, s in scored[j])])
        behind = [-math.inf] * n + [0.0]
        for j in range(n, 0, -1):
            behind[j - 1] = _log_sum([behind[j - 1], behind[j]])
            for i, _, s in scored[j]:
                behind[i] = _log_sum([behind[i], behind[j] + s])
        return ahead[n], {(i, j, k): math.exp(ahead[i] + s + behind[j] - ahead[n]) for j in range(n + 1) for i, k, s in scored[j]}


def _log_sum(x: list[float]) -> float:
    top = max(x)
    return top if top == -math.inf else top + math.log(sum(math.exp(v - top) for v in x))


def examples(n: int, seed: int = 11) -> list[tuple[str, list[tuple[str, int, int]]]]:
    """Made-up sentences with labelled spans, and with numbers that are no personal data."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice("aeioubcdlmnrst") for _ in range(r.randint(2, 9)))
    number = lambda k: "".join(r.choice("0123456789") for _ in range(k))

    def card(valid: bool) -> str:
        while True:
            x = number(16)
            if luhn(x) == valid:
                return x

    def make() -> tuple[str, str, str]:
        """What stands before, the span, its kind or none."""
        host = f"{word()}{r.choice(['', number(1)])}.{word()}.{r.choice(['com', 'org', 'net'])}"
        c, fails = card(True), card(False)
        return r.choice(
            [
                ("", f"{word()}.{number(2)}@{host}", "email"), ("", f"{word()}_{word()}@{host}", "email"), ("", f"{word()} [at] {host}", "email"), ("", f"{word()} (at) {host}", "email"),
                ("", ".".join(str(r.randint(1, 255)) for _ in range(4)), "ip"), ("", ".".join(str(r.randint(1, 255)) for _ in range(4)), "ip"),
                ("", c, "card"), ("", "-".join(c[i : i + 4] for i in (0, 4, 8, 12)), "card"), ("", ".".join(c[i : i + 4] for i in (0, 4, 8, 12)), "card"),
                ("", f"+1 ({number(3)}) 555-{number(4)}", "phone"), ("", f"+{number(2)} {number(3)} {number(4)} {number(3)}", "phone"), ("", f"({number(3)}) 555-{number(4)}", "phone"), ("tel ", f"{number(3)}-{number(3)}-{number(4)}", "phone"), ("phone: ", number(10), "phone"),
                (r.choice(['token = "', 'api_key: "', "secret='", 'TOKEN = "']), r.choice([str, str.upper])("".join(r.choice("0123456789abcdef") for _ in range(40))), "secret"), ("password = ", f"{word()}{number(4)}{word().upper()}", "secret"), ("Bearer ", "".join(r.choice("0123456789abcdefghijkABCDEFG") for _ in range(32)), "secret"),
                ("", fails, ""), ("", fails, ""), ("", number(r.randint(1, 8)), ""), ("", f"{r.randint(1, 9)}.{r.randint(0, 9)}", ""), ("version ", f"{r.randint(1, 9)}.{r.randint(0, 9)}.{r.randint(0, 20)}", ""), ("", f"20{number(2)}-{number(2)}-{number(2)}", ""), ("", f"{number(2)}:{number(2)}", ""), ("", f"{number(3)},{number(3)}.{number(2)}", ""), ("page ", number(2), ""), ("", f"{word()}{number(2)}", ""), ("", f"{number(3)}-{number(3)}", ""), ("", f"{number(3)}.{number(3)}.{number(4)}.{number(3)}", ""), ("", f"@{word()}", ""), ("", number(10), ""), ("", f"{word()}-{number(4)}", ""), ("", f"{number(4)} {number(2)} {number(3)}", ""),
            ]
        )

    out = []
    for _ in range(n):
        text, spans = " ".join(word() for _ in range(r.randint(0, 4))), []
        for _ in range(r.randint(1, 2)):
            head, span, kind = make()
            text += " " * bool(text) + head
            if kind:
                spans.append((kind, len(text), len(text) + len(span)))
            text += span + ('"' if head.endswith('"') else "'" if head.endswith("'") else "") + r.choice(["", "", ".", ",", "!!", "%%%", "***"])
            text += " " + " ".join(word() for _ in range(r.randint(1, 3)))
        out.append((text, spans))
    return out


@lru_cache(2)
def trained(n: int = 360, rounds: int = 8, seed: int = 11) -> dict:
    """Weights that raise the likelihood of the labelled spans; n bounds the made-up sample."""
    data = [(Lattice(t, 0, len(t)), set(s)) for t, s in examples(n, seed)]
    weights: dict = defaultdict(float, {(k, "bias"): -1.0 for k in KINDS})
    squared: dict = defaultdict(lambda: 1e-2)
    for _ in range(rounds):
        for lattice, gold in data:
            _, chance = lattice.expected(weights)
            step: dict = defaultdict(float)
            for j, arcs in enumerate(lattice.into):
                for i, found in arcs:
                    lo, hi = lattice.tokens[i][0], lattice.tokens[j - 1][1]
                    for k in KINDS:
                        g = ((k, lo, hi) in gold) - chance[i, j, k]
                        if abs(g) > 1e-3:
                            for f in ("bias", *found):
                                step[k, f] += g
            for f, g in step.items():
                squared[f] += g * g
                weights[f] += 0.5 * g / math.sqrt(squared[f])
    return dict(weights)


def active(text: str) -> Iterator[tuple[int, int]]:
    """Runs without white space that hold a digit or an at sign, and masked at signs elsewhere; linear in the text."""
    for run in _RUN.finditer(text):
        if _DIGIT_OR_AT.search(text, *run.span()):
            yield run.span()
        else:
            yield from (m.span() for m in _MASKED_AT.finditer(text, *run.span()))


def field_spans(text: str, weights: dict) -> list[tuple[str, int, int]]:
    """The best segmentation around everything that holds a digit or an at sign."""
    out, stretches = [], []
    for lo, hi in active(text):
        for _ in range(2):  # two words on either side
            lo = text.rfind(" ", max(0, lo - 40), max(0, lo - 1)) + 1 or max(0, lo - 40)
            hi = k if (k := text.find(" ", hi + 1, hi + 40)) > 0 else min(len(text), hi + 40)
        if stretches and lo <= stretches[-1][1]:
            stretches[-1][1] = max(hi, stretches[-1][1])
        else:
            stretches.append([lo, hi])
    for lo, hi in stretches:
        out += Lattice(text, lo, hi).best(weights)
    return out


def spans_of(text: str, weights: dict) -> tuple[list, list]:
    """Base spans, and those that the field adds where no base span is; by kind, then start."""
    base = base_spans(text)
    order = lambda s: (KINDS.index(s[0]), s[1])
    taken = sorted((lo, hi) for _, lo, hi in base)
    more = []
    for s in field_spans(text, weights):
        if all(hi <= s[1] or lo >= s[2] for lo, hi in taken):
            more.append(s)
    return sorted(base, key=order), sorted(more, key=order)


def _rows_to_read(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Which rows hold a digit or a mark of mail."""
    hit = np.flatnonzero(((data >= 48) & (data <= 57)) | (data == 64) | (data == 40) | (data == 91))
    return np.unique(np.searchsorted(at, hit, side="right") - 1)


SCHEMA = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long"


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", weights: dict | None = None) -> DataFrame:
    """Counts and spans of each document; a map without a shuffle.

    A null text is empty and has no span; null ids stay null; repeated rows are searched each by itself; other
    columns are not read; an empty table gives an empty result; offsets are code points of the whole text. Base spans
    have any length; a span that the field adds is one token of any length, or up to 16 tokens and 120 characters.
    """
    weights = trained() if weights is None else weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        nothing = hashlib.sha256(b"").hexdigest()
        for batch in batches:
            for lo, hi, texts in texts_of(batch):
                n = hi - lo
                counts = np.zeros((len(BASE_KINDS), n), dtype=np.int64)
                digest, listed, added = [nothing] * n, [""] * n, np.zeros(n, dtype=np.int64)
                for r in _rows_to_read(texts.data, texts.at):
                    text = texts.data[texts.at[r] : texts.at[r + 1]].tobytes().decode("utf-8", "replace")
                    base, more = spans_of(text, weights)
                    for kind, *_ in base:
                        counts[BASE_KINDS.index(kind), r] += 1
                    line = lambda spans: ",".join(f"{k}:{a}:{b}" for k, a, b in spans)
                    digest[r] = hashlib.sha256(line(base).encode()).hexdigest()
                    listed[r] = line(sorted(base + more, key=lambda s: (KINDS.index(s[0]), s[1])))
                    added[r] = len(more)
                names = [x.split()[0] for x in SCHEMA.split(", ")]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(lo, n), *map(pa.array, counts), pa.array(digest, pa.string()), pa.array(listed, pa.string()), pa.array(added)], names=names)
            release()

    return docs.selectExpr(f"cast(`{id_col}` as long) doc_id", f"cast(`{text_col}` as string) text").mapInArrow(run, SCHEMA)


def redacted_text(text: str, weights: dict) -> str:
    base, more = spans_of(text, weights)
    merged: list[list] = []
    for kind, lo, hi in sorted(base + more, key=lambda s: (s[1], -s[2])):
        if merged and lo < merged[-1][2]:
            merged[-1][2] = max(hi, merged[-1][2])
        else:
            merged.append([kind, lo, hi])
    out, at = [], 0
    for kind, lo, hi in merged:
        out += [text[at:lo], f"[{kind.upper()}]"]
        at = hi
    return "".join([*out, text[at:]])


def redact(docs: DataFrame, text_col: str = "text", weights: dict | None = None) -> DataFrame:
    """docs with each span replaced by its kind in brackets; overlapping spans become one.

    A null text stays null, an empty one empty; repeated rows are read each by itself; other columns, whatever their names,
    pass unchanged; an empty table gives an empty one.
    """
    weights = trained() if weights is None else weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column(text_col)
            index = batch.schema.get_field_index(text_col)
            for lo, hi, texts in texts_of(batch, text_col):
                read = set(_rows_to_read(texts.data, texts.at).tolist())
                if not read:
                    yield batch.slice(lo, hi - lo)
                    continue
                new = [redacted_text(v, weights) if r in read and (v := column[lo + r].as_py()) is not None else column[lo + r].as_py() for r in range(hi - lo)]
                yield batch.slice(lo, hi - lo).set_column(index, batch.schema.field(index), pa.array(new, column.type))
            release()

    return docs.mapInArrow(run, docs.schema)
