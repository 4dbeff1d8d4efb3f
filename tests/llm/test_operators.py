"""The corpus operators against plain versions, on odd tables and on random ones."""

import collections
import hashlib
import random
import re

import pytest
from pyspark.sql import functions as F

from histreach.llm import block_repeats, byte_repeats, decontaminate, exchange, fixity, jaccard_join, links, packing, pii, quality, stages, token_files, wrappers
from histreach.llm.tokens import tokenizer_path

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "doc_id long, text string, lang string, source string, n_chars long, pid int, sig string"


def made(seed, n=60):
    """Texts that share passages, with nulls, empty ones, repeated rows, a null id and a long text."""
    r = random.Random(seed)
    words = ["".join(r.choice("abcdeéß") for _ in range(r.randint(1, 6))) for _ in range(80)]
    base = [[r.choice(words) for _ in range(120)] for _ in range(6)]
    texts = [None, "", " \n\t ", "one", "One two", "a " * 400, "ab" * 500]
    for _ in range(n):
        parts = []
        for _ in range(r.randint(1, 4)):
            b = r.choice(base)
            i = r.randint(0, 100)
            parts += b[i : i + r.randint(1, 110)] + [r.choice(words) for _ in range(r.randint(0, 9))]
        texts.append("".join(w + r.choice([" ", " ", "  ", "\n"]) for w in parts))
    near = base[0] + base[1]
    for _ in range(12):
        copy = list(near)
        for _ in range(r.randint(0, 9)):
            copy[r.randrange(len(copy))] = r.choice(words).upper()
        texts.append(" ".join(copy))
    texts += [texts[-1], " ".join(x for b in base for x in b * 30)]
    return list(enumerate(texts))


@pytest.fixture(scope="module")
def corpus(spark):
    rows = made(1)
    return rows, spark.createDataFrame([(i, t, "en", "s", 1, 7, "x") for i, t in rows], DOCS).persist()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def by_id(df):
    return {r.doc_id: r for r in df.collect()}


def windows(words, n):
    return [tuple(words[i : i + n]) for i in range(len(words) - n + 1)]


def test_quality_measures(corpus, empty):
    rows, docs = corpus
    got = by_id(quality.score(docs))
    for i, text in rows:
        w = WORD.findall(text or "")
        grams = windows(w, 3)
        often = {g for g, k in collections.Counter(grams).items() if k > 1}
        inside = set()
        for k, g in enumerate(grams):
            if g in often:
                inside |= {k, k + 1, k + 2}
        lines, again = set(), 0
        for line in (text or "").split("\n"):
            if WORD.search(line):
                again += line in lines
                lines.add(line)
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_dup_lines, r.n_repeat_words) == (len(w), sum(map(len, w)), again, len(inside)), i
        assert r.n_symbols == len(re.findall(r"[#*$%&|<>]", text or ""))
        assert r.base_failed == (len(w) < 50 or 100 * len(inside) > 50 * len(w)) and not (r.kept and r.base_failed)
    assert quality.score(empty).count() == 0
    assert quality.good(docs).columns == docs.columns


def test_quality_rejects_repetition_that_the_base_misses(spark):
    rng = random.Random(2)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(7))
    clean = " ".join(word() for _ in range(300))
    block = " ".join(word() for _ in range(70))
    repeated = " ".join([block, block, " ".join(word() for _ in range(160))])
    got = by_id(quality.score(spark.createDataFrame([(1, clean), (2, repeated)], "doc_id long, text string")))
    assert got[1].kept and not got[2].base_failed and not got[2].kept


def brute_base(text):
    luhn = pii.luhn
    digits = lambda s: re.sub(r"[^0-9]", "", s)
    out = [("email", m.start(), m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [("ip", m.start(), m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m.group().split("."))]
    out += [("card", m.start(), m.end()) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text) if 13 <= len(digits(m.group())) <= 19 and luhn(digits(m.group()))]
    return out + [("phone", m.start(), m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 9 <= len(digits(m.group())) <= 15]


def test_personal_data_base_is_exact(spark, empty):
    r = random.Random(4)
    texts = ["".join(r.choice("0123.@+-( )aé1122") for _ in range(r.randint(0, 70))) for _ in range(3000)]
    assert all(sorted(pii.base_spans(t)) == sorted(brute_base(t)) for t in texts)
    texts = ["x\U0001f600 a.b@c.de, 1.2.3.4 und +1 (017) 555-7713", None, "", "9" * 5000, "4111 1111 1111 1111"]
    got = by_id(pii.find(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")))
    assert (got[0].n_email, got[0].n_ip, got[0].n_phone, got[4].n_card) == (1, 1, 1, 1)
    line = ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(brute_base(texts[0]), key=lambda s: (pii.KINDS.index(s[0]), s[1])))
    assert got[0].base_sha256 == hashlib.sha256(line.encode()).hexdigest() and got[0].spans == line
    assert got[1].spans == got[2].spans == "" and pii.find(empty).count() == 0


def test_personal_data_field_generalises():
    weights = pii.trained()
    hit = want = false = 0
    for text, spans in pii.examples(150, seed=77):
        got = set(pii.Lattice(text, 0, len(text)).best(weights))
        hit, want, false = hit + len(got & set(spans)), want + len(spans), false + len(got - set(spans))
    assert hit >= 0.97 * want and false <= 0.03 * want
    text = 'set token = "cf1d64a9a4cd9723e1f4eafc27395915e6868ffa" in version 4.0 of 2021-03-04'
    assert pii.redacted_text(text, weights) == 'set token = "[SECRET]" in version 4.0 of 2021-03-04'


def test_long_secret_of_one_token():
    secret = hashlib.sha512(b"x").hexdigest()
    assert pii.redacted_text(f'set token = "{secret}" in version 4.0', pii.trained()) == 'set token = "[SECRET]" in version 4.0'


def test_personal_data_in_long_unbroken_text():
    import time

    weights = pii.trained()
    assert pii.base_spans("0" * 5000 + "1.2.3.4") == [("ip", 0, 5007)] and pii.base_spans("1.2.3." + "9" * 5000) == []
    began = time.perf_counter()
    for c in ("a", "(", "1", "é"):
        pii.spans_of(c * 1_000_000, weights)
    assert time.perf_counter() - began < 20
    assert list(pii.active("x ab(at)c.d 7 (at)9 yy")) == [(4, 8), (12, 13), (14, 19)]
    pii.spans_of("1.2.3.² and ٣.1.1.1", weights)


def test_field_maximises_over_all_segmentations():
    """The dynamic programme against every segmentation of a short stretch."""
    weights = pii.trained()
    text = "call 1.2.3.4 x@y.zz"
    lattice = pii.Lattice(text, 0, len(text))

    def best(j):
        if j == 0:
            return 0.0
        options = [best(j - 1)]
        for i, found in lattice.into[j]:
            options += [best(i) + lattice.score(weights, k, found) for k in pii.KINDS]
        return max(options)

    spans = lattice.best(weights)
    place = {a: i for i, (a, _) in enumerate(lattice.tokens)}
    total = 0.0
    for kind, a, b in spans:
        i = place[a]
        j = next(k for k, (_, e) in enumerate(lattice.tokens) if e == b) + 1
        total += lattice.score(weights, kind, next(f for s, f in lattice.into[j] if s == i))
    assert total == pytest.approx(best(len(lattice.tokens)))


def test_word_repeats(corpus, empty):
    rows, docs = corpus
    got = by_id(block_repeats.find_and_remove(docs))
    first = {}
    words = {i: WORD.findall(t or "") for i, t in rows}
    for i in sorted(words):
        for g in windows(words[i], 50):
            first.setdefault(g, i)
    for i, w in words.items():
        gone = set()
        for k, g in enumerate(windows(w, 50)):
            if first[g] < i:
                gone |= set(range(k, k + 50))
        assert got[i].n_removed == len(gone) and got[i].kept_text == " ".join(x for k, x in enumerate(w) if k not in gone), i
    assert sum(r.n_removed for r in got.values()) > 500 and block_repeats.find_and_remove(empty).count() == 0


def test_word_repeats_with_null_and_equal_ids(spark):
    text = " ".join(f"w{i}" for i in range(70))
    rows = spark.createDataFrame([(None, text), (3, text), (3, text), (5, text)], "doc_id long, text string")
    got = sorted((r.doc_id is None, r.doc_id or 0, r.n_removed) for r in block_repeats.find_and_remove(rows).collect())
    assert got == [(False, 3, 0), (False, 3, 0), (False, 5, 70), (True, 0, 70)]


def test_word_repeats_messages_follow_the_text(spark, monkeypatch):
    docs = spark.createDataFrame(made(8), "doc_id long, text string")
    few = by_id(block_repeats.find_and_remove(docs))
    spark.conf.set("spark.sql.shuffle.partitions", "64")
    try:
        rows, buckets = exchange.partitioned(docs, block_repeats.PIECE)
        assert rows.select("pid").distinct().count() == 1 and buckets == 1  # not 128 and 64
        rows, buckets = exchange.partitioned(docs, 1)
        assert rows.agg(F.max("pid")).first()[0] < 128 and buckets == 64
        monkeypatch.setattr(block_repeats, "PIECE", 1 << 12)  # small enough for a table of tests to meet across partitions
        assert exchange.partitioned(docs, block_repeats.PIECE)[1] > 1
        many = by_id(block_repeats.find_and_remove(docs))
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert many == few and exchange.partitioned(docs.limit(0), 1)[1] == 1



@pytest.mark.parametrize("length", [200, 90])
def test_byte_repeats(corpus, empty, length):
    rows, docs = corpus
    got = by_id(byte_repeats.find_and_remove(docs, length))
    data = {i: (t or "").encode() for i, t in rows}
    many = collections.Counter(b[k : k + length] for b in data.values() for k in range(len(b) - length + 1))
    for i, b in data.items():
        gone = bytearray(len(b))
        for k in range(len(b) - length + 1):
            if many[b[k : k + length]] > 1:
                gone[k : k + length] = b"\1" * length
        spans = sum(1 for k in range(len(b)) if gone[k] and (k == 0 or not gone[k - 1]))
        assert (got[i].n_removed, got[i].n_spans, bytes(got[i].kept)) == (sum(gone), spans, bytes(x for x, g in zip(b, gone) if not g)), i
    assert byte_repeats.find_and_remove(empty).count() == 0


def brute_classes(rows, width, percent, lower=True):
    sets = {}
    for i, t in rows:
        w = WORD.findall(t or "")
        w = [re.sub("[A-Z]", lambda m: m.group().lower(), x) for x in w] if lower else w
        sets[i] = set(windows(w, width)) if len(w) >= width else {tuple(w)} if w else set()
    parent = {i: i for i in sets}

    def top(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                    x, y = sorted((top(a), top(b)))
                    parent[y] = x
    return {i: (len(s), top(i)) for i, s in sets.items()}


@pytest.mark.parametrize("width,percent", [(3, 90), (5, 80)])
def test_jaccard_classes(spark, empty, width, percent):
    rows = made(5, 40)
    r = random.Random(8)
    letters = "abcdefghijklmnopqrstuvwxyz"
    for k in range(150):  # small sets, around every size at which a near partner is possible
        w = [letters[x] for x in r.sample(range(26), r.randint(3, 25))] if k % 3 else list(letters[: r.randint(8, 26)])
        if k % 2:
            w.insert(r.randrange(len(w)), "Q")
        rows.append((1000 + k, " ".join(w)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.classes(docs, width, percent).collect()}
    assert got == brute_classes(rows, width, percent)
    assert jaccard_join.classes(empty).count() == 0


def test_jaccard_classes_of_long_lists(spark):
    """Sets that share frequent shingles, in more links than one share of a list holds."""
    r = random.Random(21)
    core = [f"c{i}" for i in range(60)]
    rows = []
    for k in range(1300):
        w = list(core)
        for _ in range(r.choice([0, 1, 1, 2, 3, 5])):
            w[r.randrange(60)] = f"x{r.randrange(40)}"
        rows.append((k, " ".join(w)))
    got = {x.doc_id: (x.n_shingles, x.component_id) for x in jaccard_join.classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_classes(rows, 3, 90)


def test_jaccard_classes_with_null_and_equal_ids(spark):
    rows = [(None, "a b c d"), (None, "a b c d"), (5, "a b c d"), (5, "a b c d"), (7, None), (8, ""), (None, "x y z"), (9, "q")]
    got = sorted(map(tuple, jaccard_join.classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()), key=str)
    assert got == [(5, 2, 5), (5, 2, 5), (7, 0, 7), (8, 0, 8), (9, 1, 9), (None, 1, None), (None, 2, 5), (None, 2, 5)]


def test_boundary_follows_the_lists():
    import numpy as np

    lists = lambda level: np.eye(256)[level] * 1000
    at = [jaccard_join.boundary(90, lists(level)) for level in (0, 16, 40, 80, 160)]
    assert at == sorted(at) and at[0] == jaccard_join.smallest_boundary(90) == 10 and at[-1] > at[0]
    assert jaccard_join.subsets(at[-1] - 1, 90) <= jaccard_join.MOST_SUBSETS * at[-1]


def test_components_of_chains_and_cycles(spark):
    edges = [(i, i + 1) for i in range(1, 40)] + [(100, 101), (101, 102), (102, 100), (7, 7)]
    got = {r.node: r.comp for r in links.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**{i: 1 for i in range(1, 41)}, 100: 100, 101: 100, 102: 100}


def test_packing(corpus, empty):
    from tokenizers import Tokenizer

    rows, docs = corpus
    tokenizer = Tokenizer.from_file(tokenizer_path())
    got = collections.defaultdict(list)
    for r in packing.pack(docs).collect():
        got[r.doc_id].append(r)
    import zlib

    import numpy as np

    used = collections.defaultdict(list)
    for i, t in rows:
        ids = tokenizer.encode(t or "", add_special_tokens=False).ids + [1]
        at = 0
        for p in sorted(got[i], key=lambda p: p.start):
            assert p.start == at and p.doc_tokens == len(ids)
            assert p.ids_crc32 == zlib.crc32(np.array(ids[at : at + p.length], "<u4").tobytes())
            used[p.sequence_id].append((p.offset, p.length))
            at += p.length
        assert at == len(ids)
    for spans in used.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= 2048
    assert packing.pack(empty).count() == 0


def item_by_item(histogram, size):
    """Fills of the packs when each item goes to the shortest pack, a new one while fewer are open than all tokens need."""
    most = -(-sum(k * v for k, v in histogram.items()) // size)
    room, todo = [], collections.Counter(histogram)
    while todo:
        length = max(todo)
        todo[length] -= 1
        if not todo[length]:
            del todo[length]
        best = max(range(len(room)), key=lambda i: room[i], default=None)
        if best is not None and room[best] >= length:
            room[best] -= length
        elif len(room) < most:
            room.append(size - length)
        else:
            todo[length - room[best]] += 1
            room[best] = 0
    return sorted(size - r for r in room)


def filled(segments):
    fill, parts = collections.Counter(), collections.defaultdict(list)
    for whole, rank, count, start, length, per, first, offset in segments.tolist():
        for k in range(count):
            s, o = first + k // per, offset + k % per * length
            parts[s].append((o, length))
            fill[s] += length
    for s, spans in parts.items():  # without gaps
        at = 0
        for o, n in sorted(spans):
            assert o == at
            at += n
    return fill


@pytest.mark.parametrize("histogram", [{100: 1000}, {1: 1000}, {700: 300, 600: 300}, {1000: 10, 30: 5000}, {1100: 50}, {2048: 3, 1: 1}, {}])
def test_plan_leaves_little_padding(histogram):
    fill = filled(packing.plan(histogram, 2048))
    total = sum(k * v for k, v in histogram.items())
    assert len(fill) == -(-total // 2048) and sum(fill.values()) == total and all(n <= 2048 for n in fill.values())


def test_plan_is_shortest_pack_first():
    r = random.Random(3)
    for _ in range(300):
        size = r.choice([10, 16, 40])
        histogram = {r.randint(1, size): r.randint(1, 30) for _ in range(r.randint(1, 8))}
        segments = packing.plan(histogram, size)
        fill = filled(segments)
        assert sorted(fill.values()) == item_by_item(histogram, size), (histogram, size)
        # every rank of every length is placed once, whole or in parts that follow one another
        keys, first, chosen = packing.by_rank(segments)
        for whole, many in histogram.items():
            for rank in range(many):
                e = int((keys <= (whole << 44) + rank).sum()) - 1
                at = 0
                for w, lo, count, start, length, *_ in chosen[first[e] : first[e + 1]].tolist():
                    assert w == whole and lo <= rank < lo + count and start == at
                    at += length
                assert at == whole


def test_packing_cuts_the_last_pieces(spark):
    import zlib

    import numpy as np
    from tokenizers import Tokenizer

    texts = [" ".join(["the"] * (699 + i % 3)) for i in range(60)]
    ids = [Tokenizer.from_file(tokenizer_path()).encode(t, add_special_tokens=False).ids + [1] for t in texts]
    docs = spark.createDataFrame([(i % 50, t, i) for i, t in enumerate(texts)], "doc_id long, text string, uid int")
    out = packing.pack(docs)
    row = packing.padding(out).first()
    assert row.n_sequences == -(-sum(map(len, ids)) // 2048) and row.padding < 0.05
    spans = collections.defaultdict(list)
    crcs = collections.Counter()
    for p in out.collect():
        spans[p.sequence_id].append((p.offset, p.length))
        crcs[p.doc_id, p.start, p.length, p.ids_crc32] += 1
    assert any(n < 700 for _, _, n, _ in crcs)
    for x in spans.values():
        at = 0
        for o, n in sorted(x):
            assert o == at
            at += n
    known = collections.defaultdict(list)
    for i, x in enumerate(ids):
        known[i % 50].append(x)
    for d, start, n, crc in crcs:
        assert crc in {zlib.crc32(np.array(x[start : start + n], "<u4").tobytes()) for x in known[d]}


def test_special_token_text_and_case(spark):
    from tokenizers import Tokenizer

    texts = ["a<|endoftext|>b It's DON'T (x).y é. naïve… ﬁ İ K", "A.b,c!!", "<|ENDOFTEXT|>", "éa ö."]
    tokenizer = Tokenizer.from_file(tokenizer_path())
    got = {r.doc_id: r.doc_tokens for r in packing.pieces(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert got == {i: len(tokenizer.encode(t, add_special_tokens=False).ids) + 1 for i, t in enumerate(texts)}


@pytest.mark.parametrize("block", [1 << 20, 50])
def test_token_counts(corpus, empty, block):
    from tokenizers import Tokenizer

    rows, docs = corpus
    tokenizer = Tokenizer.from_file(tokenizer_path())
    got = {r.doc_id: r.n_tokens for r in token_files.counts(docs, block_ids=block).collect()}
    assert got == {i: len(tokenizer.encode(t or "", add_special_tokens=False).ids) + 1 for i, t in rows}
    assert token_files.counts(empty).count() == 0


def test_token_counts_with_the_text_of_special_tokens(spark):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(tokenizer_path())
    texts = ["a b", "x <|endoftext|> y", "z z z z", "w", "<|endoftext|><|endoftext|>", None]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    got = {r.doc_id: (r.n_tokens, r.start) for r in token_files.counts(docs, block_ids=3).collect()}
    want, at = {}, 0
    for i, t in enumerate(texts):
        n = len(tokenizer.encode(t or "", add_special_tokens=False).ids) + 1
        want[i], at = (n, at), at + n
    assert got == want
    for end_id, dtype in ((49407, "<u2"), (1 << 16, "<u2")):
        with pytest.raises(ValueError):
            token_files.counts(docs, end_id, dtype=dtype)


def test_file_that_ends_without_separator(spark, tmp_path):
    import numpy as np

    np.array([5, 5, 9, 9, 5, 5, 5], "<u2").tofile(tmp_path / "a.bin")
    np.array([5] * 7, "<u2").tofile(tmp_path / "b.bin")
    files = token_files.listed(spark, f"file://{tmp_path}")
    for block in (2, 3, 100):
        found = token_files.stitch(token_files.scan(token_files.blocks_of(spark, files, 2, block), 9, "<u2", block))
        got = sorted((r.path[-5:], r.ordinal, r.start, r.n_tokens) for r in found.collect())
        assert got == [("a.bin", 0, 0, 3), ("a.bin", 1, 3, 1), ("a.bin", 2, 4, 3), ("b.bin", 0, 0, 7)]


def test_fixity(spark, tmp_path):
    pages = spark.createDataFrame([(i, f"http://h/{i}", None if i == 5 else f"<p>{i}</p>" * (i + 1)) for i in range(230)], "page_id long, url string, html string").coalesce(2)
    archives = fixity.write_archives(pages, f"file://{tmp_path}/w", per_archive=40, damage=97).persist()
    found = fixity.audit(archives).collect()
    assert sorted((r.page_id, r.state) for r in found) == [(1, "damaged"), (98, "damaged"), (195, "damaged")]
    import gzip

    row = next(r for r in found if r.page_id == 98)
    path = archives.where((F.col("archive") == row.archive) & (F.col("replica") == "a")).first().path.removeprefix("file:")
    with open(path, "rb") as f:
        f.seek(row.offset)
        assert b"<urn:page:98>" in gzip.decompress(f.read(row.length))
    # a lost record at an archive's end, and a whole archive lost
    with open(path.replace("/a/", "/b/"), "rb") as f:
        whole = f.read()
    last = max(r.offset for r in fixity.records(archives).where((F.col("archive") == row.archive) & (F.col("replica") == "b")).collect())
    with open(path.replace("/a/", "/b/"), "wb") as f:
        f.write(whole[:last])
    assert ("missing" in {r.state for r in fixity.audit(archives).collect()})
    assert fixity.drill(pages.limit(0)).count() == 0


def _replica(tmp_path, name, members):
    import os

    os.makedirs(tmp_path / name, exist_ok=True)
    (tmp_path / name / "x.warc.gz").write_bytes(b"".join(members))
    return ("x", name, f"file://{tmp_path}/{name}/x.warc.gz")


@pytest.mark.parametrize("case", ["lost", "longer", "header", "first", "last", "extra", "twins", "swallowed"])
def test_fixity_finds_no_more_than_what_differs(spark, tmp_path, case):
    import gzip

    n = 400
    plain = [fixity.record(i if i % 50 else 7, f"http://h/{i}", (f"<p>{i}</p>" * (i % 9 + 1)).encode()) for i in range(n)]
    good = [gzip.compress(x, 1, mtime=0) for x in plain]
    bad, want = list(good), []
    if case == "lost":
        del bad[123]
        want = [(123, "missing")]
    elif case == "longer":
        bad[200] = gzip.compress(fixity.record(7, "http://h/200", b"q" * 5000), 1, mtime=0)
        want = [(200, "damaged")]
    elif case in {"header", "swallowed"}:  # cannot be unpacked; one is longer than what is read at once
        if case == "swallowed":
            big = gzip.compress(fixity.record(88, "http://h/88", random.Random(1).randbytes(3 << 20)), 0, mtime=0)
            good[88] = bad[88] = big
            bad[88] = big[:40] + b"\xff" * 40 + big[80:]
            want = [(88, "damaged")]
        else:
            bad[77] = bytes([good[77][0] ^ 255]) + good[77][1:]
            want = [(77, "damaged")]
    elif case == "first":
        del bad[0]
        want = [(0, "missing")]
    elif case == "last":
        del bad[-1]
        want = [(n - 1, "missing")]
    elif case == "extra":
        bad.insert(300, gzip.compress(fixity.record(999, "u", b"new"), 1, mtime=0))
        want = [(300, "extra")]
    elif case == "twins":  # records that share an id
        del bad[50]
        want = [(50, "missing")]
    rows = [_replica(tmp_path, "a", good), _replica(tmp_path, "b", bad)]
    archives = spark.createDataFrame(rows, "archive string, replica string, path string")
    assert sorted((r.seq, r.state) for r in fixity.audit(archives, fan=4).collect()) == want
    levels = fixity.tree(fixity.records(archives), 4)[1:]
    if case in {"lost", "longer"}:  # few ranges of any level differ
        for level in levels:
            sides = [{(r.key, bytes(r.digest)) for r in level.where(F.col("replica") == x).collect()} for x in "ab"]
            assert len(sides[0] ^ sides[1]) <= 4


def test_fixity_of_clashing_columns_and_null_ids(spark):
    pages = spark.createDataFrame([(None, None, "x", 1, "y"), (3, "u", None, 2, "z"), (3, "u", None, 2, "z"), (98, "v", "long text", 3, "w")], "page_id long, url string, html string, seq int, archive string")
    assert [(r.page_id, r.state) for r in fixity.drill(pages).collect()] == [(98, "damaged")]


def test_decontamination(spark, empty):
    r = random.Random(3)
    word = lambda: "".join(r.choice("abcdefghijklmnopqrst") for _ in range(r.randint(3, 8)))
    vocabulary = [word() for _ in range(3000)]
    text = lambda n: [r.choice(vocabulary) for _ in range(n)]
    items = {i: text(r.randint(15, 60)) for i in range(30)}
    rows, truth = [], set()
    for d in range(300):
        w = text(r.randint(20, 400))
        if d % 5 == 0:
            item = d // 5 % 30
            leak = list(items[item])
            if d % 2:  # a paraphrase: some words changed, one left out
                for _ in range(len(leak) // 8):
                    leak[r.randrange(len(leak) - 6)] = word()
                del leak[r.randrange(len(leak) - 6)]
            at = r.randrange(len(w))
            w[at:at] = [x.upper() for x in leak]
            truth.add((d, item))
        rows.append((d, " ".join(w)))
    rows += [(900, None), (901, "")]
    bench = spark.createDataFrame([(i, " ".join(w) + ".") for i, w in items.items()] + [(99, None), (98, "")], "item_id long, text string")
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontaminate.find(docs, bench).collect()}
    assert len(got & truth) >= 0.9 * len(truth) and not got - truth
    assert decontaminate.find(empty, bench).count() == 0 and decontaminate.find(docs, bench.limit(0)).count() == 0


def test_decontamination_misses_no_pair_that_the_checks_confirm(spark):
    """Against the checks run on every passage and item; a leak here fills less than half of its passages."""
    import numpy as np

    r = random.Random(11)
    word = lambda: "".join(r.choice("abcdefghijklmnopqrst") for _ in range(r.randint(3, 8)))
    vocabulary = [word() for _ in range(250)]
    items = [[r.choice(vocabulary) for _ in range(r.choice([5, 6, 8, 11, 15, 24, 40]))] for _ in range(60)]
    texts = []
    for d in range(200):
        w = [r.choice(vocabulary) for _ in range(r.randint(0, 300))]
        leak = list(items[d % 60])
        for _ in range(d // 60 * len(leak) // 9):
            leak[r.randrange(len(leak))] = word()
        at = r.randint(0, len(w))
        texts.append(" ".join(w[:at] + leak + w[at:]))
    want = set()
    known = [(i, decontaminate._words_of(" ".join(w))) for i, w in enumerate(items)]
    known = [(i, decontaminate.Item(w), decontaminate.Item(w[-5:])) for i, w in known]
    for d, text in enumerate(texts):
        hashes = decontaminate._words_of(text)
        for i, item, answer in known:
            for at in range(0, len(hashes), decontaminate.HALF):
                said = decontaminate.confirm(item, answer, hashes, at, 0.7)
                if said and (said[1] >= 0.5 or said[0] >= 0.9 * item.size):
                    want.add((d, i))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    bench = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(items)], "item_id long, text string")
    got = {(x.doc_id, x.item_id) for x in decontaminate.find(docs, bench).collect()}
    assert got == want and len(want) >= 120


def test_decontamination_does_not_depend_on_blocks(spark, monkeypatch):
    r = random.Random(5)
    vocabulary = ["".join(r.choice("abcdefghijklm") for _ in range(6)) for _ in range(900)]
    items = [" ".join(r.choice(vocabulary) for _ in range(20)) for _ in range(30)]
    texts = [" ".join(r.choice(vocabulary) for _ in range(80)) + " " + items[d % 30] for d in range(60)]
    docs = spark.createDataFrame([(d, t, d, 1) for d, t in enumerate(texts)], "doc_id long, text string, item_id int, n long")
    bench = spark.createDataFrame([(i, t, i, "x") for i, t in enumerate(items)], "item_id long, text string, doc_id int, words string")
    found = []
    for block in (4000, 7):
        monkeypatch.setattr(decontaminate, "BLOCK", block)
        found.append(sorted((x.doc_id, x.item_id, round(x.cosine, 5)) for x in decontaminate.find(docs, bench).collect()))
    assert found[0] == found[1] and {(d, i) for d, i, _ in found[0]} >= {(d, d % 30) for d in range(60)}


def test_the_latent_space_is_fitted_on_all_passages(spark):
    """Against the exact decomposition of every passage, more of them than any sample had."""
    import numpy as np

    r = random.Random(3)
    topics = [["".join(r.choice("abcdefghijklm") for _ in range(5)) for _ in range(12)] for _ in range(30)]
    texts = [" ".join(r.choice(topics[d % 30] if r.random() < 0.9 else topics[0]) for _ in range(r.choice([9, 20, 50]))) for d in range(6000)]
    seen, n, rows = decontaminate.surveyed(spark.createDataFrame([(t,) for t in [*texts, None, ""]], "text string").repartition(3))
    read, passages = 0, []
    for x in rows.collect():
        first = np.frombuffer(x.body, "<i8", x.n)
        read += len(decontaminate.halves(first)[0])
    for t in texts:
        b = decontaminate._bucket(decontaminate._words_of(t))
        passages += [b[i : i + 32] for i in range(0, len(b), 16)]
    assert read == n == len(passages) > 10_000
    idf = np.log((n + 1) / (seen + 1))
    used = np.flatnonzero(seen)
    place = np.zeros(decontaminate.WORDS, int)
    place[used] = np.arange(len(used))
    a = np.zeros((n, len(used)))
    for i, b in enumerate(passages):
        np.add.at(a[i], place[b], idf[b])
    a /= np.linalg.norm(a, axis=1)[:, None]
    space = decontaminate.latent(rows.selectExpr("*", "1d scale"), idf, 25, 80)
    u = space[used] / idf[used][:, None]
    assert np.allclose(u.T @ u, np.eye(25), atol=1e-3) and not np.delete(space, used, axis=0).any(axis=None)
    best = np.linalg.eigvalsh(a.T @ a)[::-1][:25].sum()
    assert ((a @ u) ** 2).sum() > 0.95 * best


def test_decontamination_of_short_items_and_frequent_words(spark):
    r = random.Random(12)
    common = ["the", "of", "and", "to", "in", "is"]
    rare = ["".join(r.choice("abcdefghijklmnopqrst") for _ in range(7)) for _ in range(4000)]
    texts = [" ".join(r.choice(common) if r.random() < 0.6 else r.choice(rare) for _ in range(200)) for _ in range(300)]
    frequent = "to the of the in and and is of to to of in is is the the and"
    texts[7] += " " + frequent
    texts[8] += " Zwei kurze, Worte"
    texts[9] += " Worte kurze zwei kurze andere Worte"
    texts[10] += " einzeln"
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    bench = spark.createDataFrame([(1, frequent), (2, "zwei kurze Worte"), (3, "Einzeln")], "item_id long, text string")
    got = {(x.doc_id, x.item_id): x.cosine for x in decontaminate.find(docs, bench).collect()}
    assert {(7, 1), (8, 2), (10, 3)} <= set(got) and {d for d, i in got if i > 1} == {8, 10}
    assert got[7, 1] > 0


PAGE = "<!DOCTYPE html><html><head><title>T{i}</title><style>p{{}}</style><script>var t='</p>';</script></head><body><header>Site</header><nav><ul><li><a href='/'>Home</a></li><li><a>More</a></li></ul></nav><div class='cookie-notice'>We use cookies {i}</div><article><h1>Title {i}</h1><p>First &amp; {a}\n  text<br>more<p>Second {b} <script>x()</script><b>bold</b><aside>Related {i}</aside><div class='ad'>Buy {i}</div><ul><li>one {i}<li>two</ul><form><input>Send {i}</form><section id='comments'><p>Nice {i}</p></section></article><footer>&copy; {i}</footer></body></html>"


def test_main_text(spark):
    rows = [(i, f"http://{'one' if i % 3 else 'two'}.example/{i}", PAGE.format(i=i, a="alpha" * (i % 4 + 5), b="beta " * (i % 5 + 9))) for i in range(40)]
    rows += [(100, None, None), (101, "http://x/", ""), (102, "http://x/", "plain words"), (103, None, "<p>a<p>b &lt;i&gt;")]
    got = {r.page_id: r.text for r in wrappers.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    for i in range(40):
        a, b = "alpha" * (i % 4 + 5), " ".join(["beta"] * (i % 5 + 9))
        assert got[i].split("\n\n") == [f"Title {i}", f"First & {a} text more", f"Second {b} bold", f"one {i}", "two"], i
    assert (got[100], got[101], got[102], got[103]) == ("", "", "plain words", "a\n\nb <i>")


def test_main_text_of_several_elements(spark):
    split = "<body><nav>Home</nav><h1>Title {i}</h1><div>First {a}</div><div>Second {i} text</div><div>Third {a} {i}</div><footer>End</footer></body>"
    two = "<body><main><article><p>One {a}</p></article><article><p>Two {i}</p></article></main><section id='comments'><article><p>Nice {i}</p></article></section></body>"
    rows = [(i, f"http://split/{i}", split.format(i=i, a="alpha " * (i + 3))) for i in range(12)]
    rows += [(100 + i, f"http://two/{i}", two.format(i=i, a="alpha " * (i + 3))) for i in range(12)]
    got = {r.page_id: r.text.split("\n\n") for r in wrappers.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    for i in range(12):
        a = " ".join(["alpha"] * (i + 3))
        assert got[i] == [f"Title {i}", f"First {a}", f"Second {i} text", f"Third {a} {i}"]
        assert got[100 + i] == [f"One {a}", f"Two {i}"]


def test_own_texts_are_those_of_all_pages(spark):
    page = "<body><article><h1>T {i}</h1><h2>Method</h2><div>{note}</div><p>Enjoy</p><section>Print this</section><p>{a} {i}</p></article></body>"
    rows = [(i, f"http://one/{i}", page.format(i=i, a="word " * (i + 2), note="Serves four" if i % 40 else "Serves two")) for i in range(200)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r.page_id: r.text.split("\n\n") for r in wrappers.extract(df).collect()}
    for i in range(200):
        a = " ".join(["word"] * (i + 2))
        assert got[i] == [f"T {i}", "Method", "Serves four" if i % 40 else "Serves two", "Enjoy", f"{a} {i}"]


def test_main_element_is_that_of_all_pages(spark):
    page = "<body><div class='left'>{a}</div><div class='right'>{b}</div></body>"
    ids = spark.range(300).selectExpr("id page_id", "concat('http://one/', id) url")
    picked = ids.selectExpr("page_id", "xxhash64(page_id, url) h").groupBy(F.pmod("h", F.lit(wrappers.SAMPLE))).agg(F.min_by("page_id", "h")).collect()
    odd = {r[1] for r in picked}  # the pages that a wrapper is inferred from are unlike all others
    text = {i: (f"word {i} " * 3).strip() for i in range(300)}
    long = {i: (f"long {i} " * 90).strip() for i in range(300)}
    rows = [(i, f"http://one/{i}", page.format(a=(text if i in odd else long)[i], b=(long if i in odd else text)[i])) for i in range(300)]
    got = {r.page_id: r.text for r in wrappers.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert len(odd) == wrappers.SAMPLE and got == {i: (text if i in odd else long)[i] for i in range(300)}


def test_own_texts_may_be_long():
    note = "This text is the same on all pages of the host and longer than eighty characters, as notices of rights are."
    said = wrappers.wrapper_of([f"<body><article><h1>T {i}</h1><p>{'word ' * (i + 20)}</p><section>{note}</section></article></body>" for i in range(5)])
    assert said["own"] == [note]


def test_wrapper_of_long_pages():
    def page(i):
        return "<body><article>" + "".join(f"<{'bdi'[k % 3]}>x {k}</{'bdi'[k % 3]}><{'uqsa'[k * k % 4]}>y {k * i}</{'uqsa'[k * k % 4]}>" for k in range(150)) + "<div>Print</div></article></body>"

    said = wrappers.wrapper_of([page(i) for i in range(1, 6)])
    assert said["main"] == "article" and "Print" in said["own"]


def test_wrapper_finds_groups_and_slots():
    said = wrappers.wrapper_of([PAGE.format(i=i, a=f"x{i}" * 40, b="y" * i) for i in range(2, 6)])
    assert said["main"] == "article"
    kinds = set()

    def walk(nodes):
        for n in nodes:
            kinds.add(n[0] if n[0] != "text" else ("slot" if n[1] is None else "constant"))
            if n[0] in {"rep", "opt"}:
                walk(n[1])

    walk(said["wrapper"])
    assert {"tag", "slot", "constant", "rep"} <= kinds
    aligned = wrappers.align(wrappers.stream("<p>a</p><b>x</b>"), wrappers.stream("<p>c</p>"))
    assert [n[0] for n in aligned] == ["tag", "text", "tag", "opt"]


def test_stages(spark, corpus, tmp_path):
    rows, docs = corpus
    kept = stages.keep_one_of_each(spark, docs, "")
    assert kept.columns == docs.columns
    want = brute_classes(rows, 5, 80)
    assert {r.doc_id for r in kept.select("doc_id").collect()} == {i for i, (n, c) in want.items() if n == 0 or c == i}
    clash = spark.createDataFrame([(1, "a b c d e f", 7, 8, 9), (2, "a b c d e f", 8, 9, 10), (3, None, 1, 2, 3)], "doc_id long, text string, _text int, text_hash int, sig long")
    assert sorted(tuple(r) for r in stages.keep_one_of_each(spark, clash, "").collect()) == [(1, "a b c d e f", 7, 8, 9), (3, None, 1, 2, 3)]
    repeated = docs.where("doc_id in (10, 11)").union(docs.where("doc_id = 10"))
    assert stages.keep_one_of_each(spark, repeated, "").count() == 2
    hidden = stages.hide_personal_data(spark, spark.createDataFrame([(1, "a.b@c.de x", "en", "s", 1), (2, None, None, None, None)], "doc_id long, text string, lang string, source string, n_chars long"), "")
    assert [r.text for r in hidden.orderBy("doc_id").collect()] == ["[EMAIL] x", None]
    spark.createDataFrame([(1, " ".join(f"leak{i}" for i in range(30)))], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    two = spark.createDataFrame([(1, "x " + " ".join(f"leak{i}" for i in range(30))), (2, "clean words only"), (None, "no id")], "doc_id long, text string")
    assert {r.doc_id for r in stages.keep_clean_of_benchmark(spark, two, str(tmp_path)).collect()} == {2, None}


def test_pipeline_end_to_end(spark, tmp_path):
    import corpus_pipeline

    r = random.Random(9)
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(r.randint(3, 8)))
    text = lambda n: [word() for _ in range(n)]
    item = text(30)
    good = [text(120) for _ in range(6)]
    near = list(good[0])
    near[60] = "changed"
    leak = text(60) + item + text(60)
    private = text(100) + ["a.b@c.de"]
    rows = [(i, " ".join(w)) for i, w in enumerate([*good, near, leak, private])] + [(20, "too short"), (21, None), (22, " ".join(["same words here"] * 60))]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, " ".join(item))], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        got = stage(spark, got, str(tmp_path))
        assert got.columns == docs.columns, name
        assert stage(spark, docs.limit(0), str(tmp_path)).count() == 0, name
    kept = {x.doc_id: x.text for x in got.collect()}
    assert set(kept) == {0, 1, 2, 3, 4, 5, 8} and kept[8].endswith("[EMAIL]") and kept[1] == " ".join(good[1])
    assert {x.doc_id for x in corpus_pipeline.run(spark, str(tmp_path)).collect()} == set(kept)
    assert corpus_pipeline.STAGES[-1][1](spark, docs.limit(0), str(tmp_path)).count() == 0
