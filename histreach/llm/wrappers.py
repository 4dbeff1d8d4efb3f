"""Main text of web pages by union-free wrappers, inferred for each host.

A few pages of a host are read as streams of tags and text slots. Neighbouring equal groups within a stream fold into
repeated groups; two streams are aligned, and what only one of them has becomes an optional group, what differs in the
text becomes a slot. What the wrapper takes for constant are only candidates: all pages of the host decide which of these
texts they share, which element holds the text that varies, and which texts in it are the host's own. Groups and slots
select no text: within the main element, tags and class words tell what stands beside the text.
"""

from __future__ import annotations

import html
import json
import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written

RESULT = "page_id long, url string, text string"
#: Pages of a host that a wrapper is inferred from, at most; it gives candidates, and all pages decide.
SAMPLE = 8
#: Largest table of wrappers that is sent to every executor; a larger one is joined.
BROADCAST_BYTES = 8 << 20

# How elements take part in a page.
_RAW = {"script", "style", "noscript", "template", "textarea", "title", "iframe", "svg", "math", "object", "canvas", "select", "button"}
_ASIDE = {"nav", "header", "footer", "aside", "form", "menu", "dialog", "head"} | _RAW
_BLOCK = {"p", "div", "h1", "h2", "h3", "h4", "h5", "h6", "li", "ul", "ol", "dl", "dt", "dd", "tr", "table", "thead", "tbody", "tfoot", "caption", "blockquote", "pre", "section", "article", "main", "figure", "figcaption", "hr", "address", "details", "summary", "body", "html", "fieldset"} | _ASIDE
_KEPT = {"p", "h1", "h2", "h3", "h4", "h5", "h6"}  # never taken for the host's own text
_VOID = {"br", "hr", "img", "input", "meta", "link", "source", "area", "base", "col", "embed", "param", "track", "wbr"}
_ASIDE_WORDS = re.compile(r"(?i)(?:^|[\s_-])(ad|ads|adv|advert|adverts|advertisement|advertising|banner|sponsor|sponsored|promo|promoted|nav|navbar|navigation|menu|breadcrumb|breadcrumbs|sidebar|side-bar|widget|footer|header|masthead|cookie|cookies|consent|gdpr|notice|notices|alert|popup|modal|newsletter|subscribe|subscription|signup|login|share|sharing|social|related|recommended|comment|comments|commentlist|disqus|respond|reply|replies|discussion|pagination|pager|toolbar|skip)(?:$|[\s_-])|comment|cookie|advert|sidebar|newsletter|disqus|sponsor|breadcrumb|paywall")
_MAIN_WORDS = re.compile(r"(?i)(?:^|[\s_-])(article|content|main|post|entry|story|body|text)(?:$|[\s_-])")
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([A-Za-z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>", re.S)
_NAMED = re.compile(r"(?i)\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))")
_RAW_END = {name: re.compile(rf"</{name}\s*>", re.I) for name in _RAW}


def tokens(page: str) -> list[tuple[str, str, str]]:
    """(kind, name or text, attributes): kind is 'open', 'close' or 'text'. Comments go, scripts count as one element."""
    out, at = [], 0
    while True:
        m = _TOKEN.search(page, at)
        stop = m.start() if m else len(page)
        if stop > at:
            out.append(("text", page[at:stop], ""))
        if not m:
            return out
        at = m.end()
        name = (m.group(2) or "").lower()
        if not name:
            continue
        if m.group(1):
            out.append(("close", name, ""))
            continue
        out.append(("open", name, m.group(3)))
        if name in _RAW_END and not m.group(3).endswith("/"):
            end = _RAW_END[name].search(page, at)
            at = end.end() if end else len(page)
            out.append(("close", name, ""))


def key_of(name: str, attributes: str) -> str:
    """An element with its class and id: what tells a template's parts apart."""
    if not attributes or "=" not in attributes:
        return name
    named = sorted((m.group(1).lower(), " ".join(sorted((m.group(2) or m.group(3) or m.group(4) or "").split()))) for m in _NAMED.finditer(attributes))
    return name + "".join(f"[{k}={v}]" for k, v in named if v)


def beside(name: str, key: str) -> bool:
    """Whether an element is no part of a text: by its kind, or by what its class, id or role says."""
    if name in _ASIDE:
        return True
    if "[" not in key:
        return False
    said = " ".join(re.findall(r"=([^\]]*)\]", key))
    return bool(_ASIDE_WORDS.search(said)) and not (name in {"article", "main", "body"} or _MAIN_WORDS.search(said) and not re.search(r"(?i)comment|sidebar|footer|related|promo|cookie|newsletter|advert|(?:^|[\s_-])ads?(?:$|[\s_-])", said))


# ---- inference -------------------------------------------------------------------------------------------------
# A wrapper is a list of nodes: ["tag", key], ["text", constant or None, length], ["rep", nodes], ["opt", nodes].


def stream(page: str) -> list[list]:
    out = []
    for kind, name, more in tokens(page):
        if kind == "text":
            text = " ".join(html.unescape(name).split())
            if text:
                out.append(["text", text, float(len(text))])
        else:
            out.append(["tag", f"<{key_of(name, more)}>" if kind == "open" else f"</{name}>"])
    return out


def _same(a: list, b: list) -> bool:
    if a[0] != b[0]:
        return False
    if a[0] == "tag":
        return a[1] == b[1]
    if a[0] == "text":
        return True
    return len(a[1]) == len(b[1]) and all(map(_same, a[1], b[1]))


def _shape(node: list) -> str | int | tuple:
    """Equal for nodes that are the same."""
    return node[1] if node[0] == "tag" else 0 if node[0] == "text" else (node[0], *map(_shape, node[1]))


def fold(nodes: list[list], longest: int = 24) -> list[list]:
    """Neighbouring equal groups that begin with a tag become one repeated group; short groups first."""
    for width in range(1, longest + 1):
        out, i = [], 0
        while i < len(nodes):
            group = nodes[i : i + width]
            j = i + width
            if len(group) == width and group[0][0] == "tag" and group[0][1][1] != "/":
                while j + width <= len(nodes) and all(map(_same, group, nodes[j : j + width])):
                    for mine, other in zip(group, nodes[j : j + width]):
                        merge(mine, other)
                    j += width
            if j > i + width:
                out.append(["rep", group])
                i = j
            else:
                out.append(nodes[i])
                i += 1
        nodes = out
    return nodes


def merge(a: list, b: list) -> None:
    """a takes b in: texts that differ become a slot."""
    if a[0] == "text":
        if a[1] != b[1]:
            a[1] = None
        a[2] = (a[2] + b[2]) / 2
    elif a[0] in {"rep", "opt"}:
        for x, y in zip(a[1], b[1]):
            merge(x, y)


def align(a: list[list], b: list[list]) -> list[list]:
    """One wrapper for both: the longest common sequence of nodes, and between its nodes optional groups."""
    kinds: dict = {}
    fa, fb = (np.array([-1 if x[0] == "opt" else kinds.setdefault(_shape(x), len(kinds)) for x in nodes], dtype=np.int64) for nodes in (a, b))
    n, m = len(a), len(b)
    # one row of lengths at a time; of each pair of places a bit says whether leaving out a's node loses nothing
    below, go = np.zeros(m + 1, dtype=np.int32), [b""] * n
    for i in range(n - 1, -1, -1):
        row = below.copy()
        if fa[i] >= 0:
            row[:m] = np.maximum(row[:m], np.where(fb == fa[i], below[1:] + 1, 0))
        row = np.maximum.accumulate(row[::-1])[::-1]
        go[i] = np.packbits(below[:m] >= row[1:]).tobytes()
        below = row
    same = lambda i, j: fa[i] >= 0 and fa[i] == fb[j]
    out, i, j, left, right = [], 0, 0, [], []

    def flush() -> None:
        for group in (left, right):
            if group:
                known = [x for x in group if x[0] == "opt"]
                fresh = [x for x in group if x[0] != "opt"]
                out.extend(known)
                if fresh and not any(len(o[1]) == len(fresh) and all(map(_same, o[1], fresh)) for o in out if o[0] == "opt"):
                    out.append(["opt", fresh])
                group.clear()

    while i < n and j < m:
        if same(i, j):
            flush()
            merge(a[i], b[j])
            out.append(a[i])
            i, j = i + 1, j + 1
        elif go[i][j >> 3] >> (7 - (j & 7)) & 1:
            left.append(a[i])
            i += 1
        else:
            right.append(b[j])
            j += 1
    left += a[i:]
    right += b[j:]
    flush()
    return out


def wrapper_of(pages: list[str]) -> dict:
    """The wrapper of a host's pages, its main element, and texts within it that may be the host's own.

    fixed holds all texts that these pages share, and constants those of each element, of four pages or more.
    """
    streams = [fold(stream(p)) for p in pages]
    streams = [s for s in streams if s]
    whole = streams[0] if streams else []
    for other in streams[1:]:
        whole = align(whole, other)
    weight: dict[str, float] = {}
    constants: dict[str, set] = {}
    fixed: set[str] = set()
    path: list[tuple[str, bool]] = []
    slots = 0

    def walk(nodes: list[list], times: float, sure: bool) -> None:
        nonlocal slots
        for node in nodes:
            if node[0] in {"rep", "opt"}:
                walk(node[1], times * (3 if node[0] == "rep" else 1), sure and node[0] == "rep")
            elif node[0] == "text":
                slots += node[1] is None and sure
                if any(out for _, out in path):
                    continue
                if node[1] is not None and sure and len(streams) > 1:
                    fixed.add(node[1])
                for key in {k for k, _ in path}:
                    if node[1] is None or not sure or len(streams) == 1:
                        weight[key] = weight.get(key, 0.0) + node[2] * times
                    elif len(streams) >= 4:
                        constants.setdefault(key, set()).add(node[1])
            elif node[1].startswith("</"):
                name = node[1][2:-1]
                for k in range(len(path) - 1, -1, -1):
                    if path[k][0].split("[")[0] == name:
                        del path[k:]
                        break
            else:
                key = node[1][1:-1]
                name = key.split("[")[0]
                if name not in _VOID:
                    path.append((key, beside(name, key)))

    walk(whole, 1.0, True)
    main = None
    if weight:
        most = max(weight.values())
        main = min(((rank(k), v, k) for k, v in weight.items() if v >= 0.6 * most and rank(k) < _UNFIT), default=(0, 0, None))[2]
    own = sorted(constants.get(main, ())) if main and slots else []
    return {"main": main, "own": own, "fixed": sorted(fixed), "constants": {k: sorted(v) for k, v in constants.items() if rank(k) < _UNFIT}, "wrapper": whole}


_UNFIT = 4


def rank(key: str) -> int:
    """How much an element's name and class speak for it as the main one; _UNFIT ones cannot be it."""
    if key.split("[")[0] not in {"article", "main", "body", "section", "div", "td"}:
        return _UNFIT
    if key.startswith("article"):
        return 0
    if key.startswith("main") or "role=main" in key:
        return 1
    return 2 if "[" in key and _MAIN_WORDS.search(" ".join(re.findall(r"=([^\]]*)\]", key))) else 3


def weights(page: str, fixed: frozenset) -> dict[tuple[str | None, str | None], int]:
    """Of a page: how much text each element holds, texts in fixed apart under their own name; (None, None) for the page."""
    out: dict = {(None, None): 0}
    path: list[tuple[str, bool]] = []
    for kind, name, more in tokens(page):
        if kind == "text":
            text = " ".join(html.unescape(name).split())
            if not text or any(aside for _, aside in path):
                continue
            apart = text if text in fixed else None
            for key in {k for k, _ in path}:
                out[key, apart] = out.get((key, apart), 0) + len(text)
        elif kind == "close":
            for k in range(len(path) - 1, -1, -1):
                if path[k][0].split("[")[0] == name:
                    del path[k:]
                    break
        elif name not in _VOID:
            key = key_of(name, more)
            path.append((key, beside(name, key)))
    return out


# ---- extraction ------------------------------------------------------------------------------------------------


def blocks(page: str, main: str | None, own: frozenset = frozenset(), seen: set | None = None) -> list[str]:
    """The blocks of text of a page's main element, in order, without what stands beside the text.

    Blocks that are the host's own go, but no heading and no paragraph; with seen they stay and are noted there.
    """
    found = tokens(page)
    spans = _elements(found, main) if main else []
    for name in ("article", "main", "body"):
        spans = spans or _elements(found, name, by_name=True)
    spans = spans or [(0, len(found))]
    if len(spans) > 1:
        spans = _joined(found, spans)
    read = lambda aside: [x for s in spans for x in _read(found[slice(*s)], own, aside, seen)]
    return read(beside) or read(lambda name, key: name in _ASIDE)  # a class may mislead


def _joined(found: list[tuple], spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Of several elements those that stand in nothing beside the text; the whole parent where they share one."""
    starts, path, kept = {s[0]: s for s in spans}, [], []
    for i, (kind, name, more) in enumerate(found):
        if kind == "open" and name not in _VOID:
            key = key_of(name, more)
            if i + 1 in starts and not any(out for _, _, out in path) and not beside("div", key) and name not in _ASIDE:
                kept.append((starts[i + 1], path[-1][1] if path else 0))
            path.append((name, i + 1, beside(name, key)))
        elif kind == "close":
            for k in range(len(path) - 1, -1, -1):
                if path[k][0] == name:
                    del path[k:]
                    break
    if not kept:
        return spans
    parents = {parent for _, parent in kept}
    if len(kept) == 1 or len(parents) > 1:
        return [s for s, _ in kept]
    at = parents.pop()
    name, depth = found[at - 1][1] if at else "", 1
    for i in range(at, len(found)):
        if found[i][0] != "text" and found[i][1] == name:
            depth += 1 if found[i][0] == "open" else -1
            if not depth:
                return [(at, i)]
    return [(at, len(found))]


def _read(part: list[tuple], own: frozenset, aside: Callable[[str, str], bool], seen: set | None = None) -> list[str]:
    out, piece, skip, depth, under = [], [], "", 0, ""

    def flush() -> None:
        text = " ".join(html.unescape("".join(piece)).split())
        piece.clear()
        mine = text in own and under not in _KEPT
        if mine and seen is not None:
            seen.add(text)
        if text and (seen is not None or not mine):
            out.append(text)

    for kind, name, more in part:
        if skip:
            if kind != "text" and name == skip:
                depth += 1 if kind == "open" else -1
                if not depth:
                    skip = ""
            continue
        if kind == "text":
            piece.append(name)
        elif kind == "open" and name not in _VOID and aside(name, key_of(name, more)):
            if name not in _RAW:  # a script within a paragraph does not divide it
                flush()
            skip, depth = name, 1
        elif name in _BLOCK:
            flush()
            under = name if kind == "open" else ""
        elif name in {"br", "td", "th"}:
            piece.append(" ")
    flush()
    return out


def _elements(found: list[tuple], want: str, by_name: bool = False) -> list[tuple[int, int]]:
    """Where the outermost elements of this key (or name) begin and end; an unclosed one reaches to the end."""
    out, start, depth, name = [], None, 0, want.split("[")[0]
    for i, (kind, tag, more) in enumerate(found):
        if start is None:
            if kind == "open" and tag == name and (by_name or key_of(tag, more) == want):
                start, depth = i + 1, 1
        elif tag == name and kind != "text":
            depth += 1 if kind == "open" else -1
            if not depth:
                out.append((start, i))
                start = None
    if start is not None:
        out.append((start, len(found)))
    return out


def infer(pages: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """host and wrapper (as JSON), from up to sample pages of each host, picked by a hash of the page."""
    host = F.coalesce(F.lower(F.regexp_extract("url", r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1)), F.lit("")).alias("host")
    rows = pages.select(host, F.col("html"), F.xxhash64("page_id", "url").alias("h")).where("html is not null")
    rows = rows.withColumn("part", F.pmod("h", F.lit(sample)))
    picked = rows.groupBy("host", "part").agg(F.min_by("html", F.struct("h", F.length("html"), "html")).alias("html"))

    def learn(table: pa.Table) -> pa.Table:
        said = wrapper_of([x for x in table.sort_by("part").column("html").to_pylist()])
        return pa.table([table.column("host").slice(0, 1), pa.array([json.dumps(said, ensure_ascii=False)])], names=["host", "wrapper"])

    return picked.groupBy("host").applyInArrow(learn, "host string, wrapper string")


def main_elements(rows: DataFrame) -> DataFrame:
    """host and main: the element that holds most of the text of all the host's pages, what they all share not counted.

    rows: host, html and fixed, the texts (as JSON) that they may share. Of elements with at least 0.6 of the most text
    the one whose name speaks most for it, then the one with least text.
    """

    def weigh(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict = {}
        for batch in batches:
            found: dict = {}
            for host, page, fixed in zip(*(batch.column(c).to_pylist() for c in ("host", "html", "fixed"))):
                if fixed not in known:
                    known[fixed] = frozenset(json.loads(fixed or "[]"))
                for (key, text), size in weights(page, known[fixed]).items():
                    n, chars = found.get((host, key, text), (0, 0))
                    found[host, key, text] = n + 1, chars + size
            names = list(zip(*found)) or [(), (), ()]
            numbers = list(zip(*found.values())) or [(), ()]
            ranks = [_UNFIT if key is None else rank(key) for key in names[1]]
            yield pa.RecordBatch.from_arrays([*(pa.array(x, pa.string()) for x in names), *(pa.array(x, pa.int64()) for x in numbers), pa.array(ranks, pa.int32())], names=["host", "key", "text", "n", "chars", "rank"])

    found = rows.where("trim(html) <> ''").mapInArrow(weigh, "host string, key string, text string, n long, chars long, rank int")
    found = written(found.groupBy("host", "key", "text", "rank").agg(F.sum("n").alias("n"), F.sum("chars").alias("chars")), "weights")
    total = found.where("key is null").select("host", F.col("n").alias("total"))
    varies = found.where("key is not null").join(total, "host").where("text is null or n < total")
    held = varies.groupBy("host", "key", "rank").agg(F.sum("chars").alias("weight"))
    most = held.groupBy("host").agg(F.max("weight").alias("most"))
    fit = held.join(most, "host").where(f"10 * weight >= 6 * most and rank < {_UNFIT}")
    return fit.groupBy("host").agg(F.min(F.struct("rank", "weight", "key")).getField("key").alias("main"))


def on_every_page(rows: DataFrame) -> DataFrame:
    """host and own (as JSON): of the texts in own those that are a block of every page of the host."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict = {}
        for batch in batches:
            n: dict = {}
            for host, page, main, own in zip(*(batch.column(c).to_pylist() for c in ("host", "html", "main", "own"))):
                if own not in known:
                    known[own] = frozenset(json.loads(own))
                seen: set = set()
                blocks(page, main, known[own], seen)
                for key in [(host, None), *((host, text) for text in seen)]:
                    n[key] = n.get(key, 0) + 1
            yield pa.RecordBatch.from_arrays([pa.array([h for h, _ in n], pa.string()), pa.array([t for _, t in n], pa.string()), pa.array(list(n.values()), pa.int64())], names=["host", "text", "n"])

    found = rows.where("html <> ''").mapInArrow(count, "host string, text string, n long").groupBy("host", "text").agg(F.sum("n").alias("n"))
    total = found.where("text is null").select("host", F.col("n").alias("total"))
    return found.where("text is not null").join(total, "host").where("n = total").groupBy("host").agg(F.to_json(F.array_sort(F.collect_list("text"))).alias("own"))


def extract(pages: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """page_id, url and the main text, blocks joined by two line feeds.

    A null or empty page, or one without text, gives an empty text; a null url shares the wrapper of no host with
    others like it; pages that repeat are read each by itself; other columns are not read; an empty table gives an
    empty result; a page of any length is read whole.
    """
    said = infer(pages, sample).select("host", *(F.get_json_object("wrapper", f"$.{name}").alias(name) for name in ("fixed", "constants")))
    said = written(said, "candidates")
    host = F.coalesce(F.lower(F.regexp_extract("url", r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1)), F.lit(""))
    rows = pages.selectExpr("cast(page_id as long) page_id", "cast(url as string) url", "cast(html as string) html").withColumn("host", host)

    def join(w: DataFrame) -> DataFrame:
        size = w.agg(F.sum(sum(F.coalesce(F.length(c), F.lit(0)) for c in w.columns))).first()[0] or 0
        return rows.join(F.broadcast(w) if size <= BROADCAST_BYTES else w, "host", "left")

    mains = main_elements(join(said.select("host", "fixed")))
    own = F.coalesce(F.to_json(F.from_json("constants", "map<string,array<string>>")[F.col("main")]), F.lit("[]"))
    wrappers = written(said.join(mains, "host", "left").select("host", "main", own.alias("own")), "wrappers")
    some = wrappers.where("own <> '[]'")
    if not some.isEmpty():  # texts of the sample are the host's own only if all its pages have them
        sure = on_every_page(join(some).where("own is not null"))
        wrappers = written(wrappers.select("host", "main").join(sure, "host", "left"), "wrappers")
    rows = join(wrappers).select("page_id", "url", "html", "main", "own")

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict = {}
        for batch in batches:
            texts = []
            for page, main, own in zip(*(batch.column(c).to_pylist() for c in ("html", "main", "own"))):
                if own not in known:
                    known[own] = frozenset(json.loads(own or "[]"))
                texts.append("\n\n".join(blocks(page, main, known[own])) if page else "")
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string())], names=["page_id", "url", "text"])

    return rows.mapInArrow(read, RESULT)
