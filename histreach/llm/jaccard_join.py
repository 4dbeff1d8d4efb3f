"""Set similarity join of shingle sets by size: small sets meet in shared subsets, large sets in inverted lists.

Two sets of which the larger is small meet in a common subset of fixed size, so each small set enumerates the subsets
that a partner may share. A large set scans the inverted lists of its rarest shingles, as many as a partner cannot miss
all of. How rare a shingle is, is counted over all texts, and so are the lengths of the lists: the boundary lies at the
size from which enumerating subsets costs more than scanning lists of the lengths that were counted.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Prefix, lean, mixed, parts, texts_of, written
from .exchange import MESSAGE, answers, bits, dealt, from_bits, from_planes, group_starts, message, partitioned, per_group, planes, rows_of
from .links import components

_FOUND = "kind int, doc_id long, token long, sig long, n int, p int, pid int, body binary"
_DOC, _LIST, _SUBSET, _SET = 0, 1, 2, 3
_SET_BYTES = 6  # of a shingle's hash, where two sets are compared whole
_SALT = np.uint64(0x5851F42D4C957F2D)


def needed(n: int, percent: int) -> int:
    """Least overlap with any partner of a set of n."""
    return -(-n * percent // 100)


def subsets(n: int, percent: int) -> int:
    """How many subsets a set of n enumerates."""
    out, choose = 0, 1
    for a in range(n - needed(n, percent) + 1):
        out += choose
        choose = choose * (n - a) // (a + 1)
    return out


#: Subsets for each shingle, at most; beyond it a set is large whatever the lists cost, so that a task's rows stay few.
MOST_SUBSETS = 4
_LEVELS = 256


def smallest_boundary(percent: int) -> int:
    """Sets below this size have no partner of another size, so nothing is gained by scanning their lists."""
    n = 1
    while subsets(n, percent) == 1 and n < 1000:
        n += 1
    return n


def boundary(percent: int, lists: np.ndarray) -> int:
    """The least size that is large, from lists[v], how many inverted lists have 2**(v / 8) sets.

    A small set costs a row for each subset. A large one costs its own row of shingles and, for each list it scans, a row
    and a comparison with each of the list's sets; it scans its rarest shingles, so the lists' lengths are the least of
    as many postings as the set has shingles.
    """
    length = 2.0 ** (np.arange(_LEVELS) / 8)
    posting = lists * length
    total = posting.sum()
    above = 1 - np.cumsum(posting) / total if total else np.zeros(_LEVELS)  # a posting's list is longer than so
    above = np.clip(above, 0, 1)
    n = smallest_boundary(percent)
    while subsets(n, percent) <= MOST_SUBSETS * n and n < 1000:
        scanned = n - needed(n, percent) + 1
        # the j-th least of n postings is longer than a level if fewer than j of them are at most that long
        cost, log_fact = n * _SET_BYTES / 16, np.concatenate([[0.0], np.cumsum(np.log(np.arange(1, n + 1)))])
        with np.errstate(divide="ignore"):
            up, down = np.log(above), np.log1p(-above)
        chance = np.array([np.exp(log_fact[n] - log_fact[i] - log_fact[n - i] + (i * down if i else 0) + ((n - i) * up if n > i else 0)) for i in range(scanned)])
        for j in range(1, scanned + 1):
            longer = np.clip(chance[:j].sum(axis=0), 0, 1)
            cost += 1 + length[0] + (np.diff(length, append=length[-1]) * longer).sum()
        if subsets(n, percent) > cost:
            break
        n += 1
    return n


class Sets:
    """A partition's distinct shingle sets: members sorted within first[i]:first[i + 1], and each row's set."""

    def __init__(self, table: pa.Table, width: int, lower: bool):
        keys, rows = [], []
        for lo, hi, texts in texts_of(table):
            words = texts.words(lower)
            prefix, count = Prefix(words.hash), np.diff(words.first)
            whole = np.flatnonzero((count > 0) & (count < width))
            at = np.flatnonzero(words.row[: max(0, len(words.row) - width + 1)] == words.row[width - 1 :])
            key = mixed(np.concatenate([prefix.rolling(width)[at] if len(at) else np.zeros(0, np.uint64), prefix.of(words.first[whole], words.first[whole + 1]) ^ _SALT]))
            row = np.concatenate([words.row[at], whole])
            order = np.lexsort((key, row))
            key, row = key[order], row[order]
            new = group_starts(key) | group_starts(row)
            keys.append(key[new])
            rows.append((row[new] + lo).astype(np.int32))
        key, row = np.concatenate([*keys, np.zeros(0, np.uint64)]), np.concatenate([*rows, np.zeros(0, np.int32)])
        del keys, rows
        n = np.bincount(row, minlength=table.num_rows)
        first = np.concatenate([[0], np.cumsum(n)])
        total = np.zeros(len(key) + 1, dtype=np.uint64)
        np.cumsum(mixed(key ^ _SALT), out=total[1:])
        self.row_n = n
        self.row_sig = mixed((total[first[1:]] - total[first[:-1]]) ^ mixed(n.astype(np.uint64)))
        _, one = np.unique(self.row_sig, return_index=True)
        one = one[n[one] > 0]
        self.sig, self.n = self.row_sig[one], n[one]
        self.first = np.concatenate([[0], np.cumsum(self.n)])
        take = np.repeat(first[one] - self.first[:-1], self.n) + np.arange(self.first[-1])
        self.key = key[take]
        self.set = np.repeat(np.arange(len(one), dtype=np.int32), self.n)

    def distinct(self, least: int) -> tuple[np.ndarray, np.ndarray]:
        """Distinct shingles of sets with at least so many, in order; whether more than one set here has each."""
        keys = np.sort(self.key[self.n[self.set] >= least])
        first = np.flatnonzero(group_starts(keys))
        return keys[first], np.diff(np.append(first, len(keys))) > 1


def links(docs: DataFrame, width: int = 3, percent: int = 90, lower: bool = True) -> tuple[DataFrame, DataFrame]:
    """(doc_id, n, sig) of each row, and the components (node, comp) of the linked sets, which sig names.

    Rows with equal sets share a sig. Sets link when 100 * overlap >= percent * union; no link is left out.
    """
    rows, buckets = partitioned(docs)
    least_listed = needed(smallest_boundary(percent), percent)

    def ask(table: pa.Table) -> pa.Table:
        pid = table.column("pid")[0].as_py()
        keys, more = Sets(table, width, lower).distinct(least_listed)
        met, bounds, short = dealt(keys, buckets)
        return message([(k, pid, 1, int(b - a), planes(short[a:b], 4) + bits(more[a:b])) for k, a, b in zip(met.tolist(), bounds, bounds[1:])])

    def count(table: pa.Table) -> pa.Table:
        got = list(rows_of(table))
        keys = np.concatenate([from_planes(body, n, 4) for *_, n, body in got])
        many = np.concatenate([from_bits(body, n, 4 * n) for *_, n, body in got]).astype(np.int64) + 1
        order = np.argsort(keys, kind="stable")
        level = np.zeros(len(keys), dtype=np.uint8)
        total = per_group(group_starts(keys[order]), many[order], np.add)
        level[order] = np.minimum(_LEVELS - 1, 8 * np.log2(np.maximum(total, 1)))  # eighths of a doubling; 0 is once
        ends = np.cumsum([x[3] for x in got])
        often = np.bincount(level[order][group_starts(keys[order])], minlength=_LEVELS)
        stats = [(int(v), -1, 2, int(often[v]), b"") for v in np.flatnonzero(often)]
        return message([(bucket, pid, 1, n, level[e - n : e].tobytes()) for (bucket, pid, _, n, _), e in zip(got, ends)] + stats)

    def emit(table: pa.Table, said: pa.Table) -> pa.Table:
        if not table.num_rows:  # a partition without documents is told the lengths too
            return _rows(_DOC, -1, sig=np.zeros(0, np.uint64))
        pid, sets = table.column("pid")[0].as_py(), Sets(table, width, lower)
        out = [_rows(_DOC, pid, doc_id=table.column("doc_id"), sig=sets.row_sig, n=sets.row_n)]
        keys, _ = sets.distinct(least_listed)
        met, bounds, _ = dealt(keys, buckets)
        told = answers(said, 1)
        lists = np.zeros(_LEVELS)
        for v, _, kind, n, _ in rows_of(said):
            if kind == 2:
                lists[v] = n
        large = boundary(percent, lists)
        listed = needed(large, percent)  # sets from this size on can have a large partner
        level = np.concatenate([*(np.frombuffer(told[k][1], np.uint8) for k in met.tolist()), np.zeros(0, np.uint8)])
        big = np.flatnonzero(sets.n[sets.set] >= listed)
        key, owner = sets.key[big], sets.set[big]
        rare = level[np.searchsorted(keys, key)] if len(keys) else np.zeros(0, np.uint8)
        order = np.lexsort((key, rare, owner))
        place = np.arange(len(order)) - np.concatenate([[0], np.cumsum(np.bincount(owner, minlength=len(sets.n)))])[owner[order]]
        n = sets.n[owner[order]]
        scan = (place <= n - -(-n * percent // 100)) & (rare[order] > 0)
        chosen, who = order[scan], owner[order[scan]]
        out.append(_rows(_LIST, pid, token=key[chosen], sig=sets.sig[who], n=sets.n[who], p=place[scan]))
        whole = np.unique(who)
        out.append(_rows(_SET, pid, sig=sets.sig[whole], n=sets.n[whole], body=[planes(sets.key[sets.first[i] : sets.first[i + 1]] >> np.uint64(64 - 8 * _SET_BYTES), _SET_BYTES) for i in whole.tolist()]))
        token, sig, size, left = [], [], [], []
        for i in np.flatnonzero(sets.n < large).tolist():
            m = int(sets.n[i])
            if m == needed(m, percent) and not 100 * m >= percent * (m + 1):
                continue  # only an equal set is near enough
            value = mixed(sets.key[sets.first[i] : sets.first[i + 1]] ^ _SALT)
            total = value.sum(dtype=np.uint64)
            for a in range(m - needed(m, percent) + 1):
                less = np.array([sum(map(int, x)) & ((1 << 64) - 1) for x in combinations(value, a)], dtype=np.uint64)
                token.append(mixed(total - less + np.uint64(m - a)))
                sig += [sets.sig[i]] * len(less)
                size += [m] * len(less)
                left += [m - a] * len(less)
        out.append(_rows(_SUBSET, pid, token=np.concatenate([*token, np.zeros(0, np.uint64)]), sig=np.array(sig, np.uint64), n=np.array(size, np.int64), p=np.array(left, np.int64)))
        return pa.concat_tables(out)

    told = rows.groupBy("pid").applyInArrow(lean(ask), MESSAGE).groupBy("bucket").applyInArrow(lean(count), MESSAGE)
    # how long all lists are, 256 rows at most, goes to every partition, so that all draw the same boundary
    lengths = told.where("kind = 2").groupBy("bucket").agg(F.sum("n").alias("n"))
    everyone = docs.sparkSession.range(2 * buckets).select(F.col("id").cast("int").alias("pid"))
    lengths = everyone.crossJoin(F.broadcast(lengths)).select("bucket", "pid", F.lit(2).alias("kind"), "n", F.lit(b"").alias("body"))
    told = told.where("kind = 1").unionByName(lengths)
    found = written(rows.groupBy("pid").cogroup(told.groupBy("pid")).applyInArrow(lean(emit), _FOUND), "shingles")
    kind = lambda k, *columns: found.where(F.col("kind") == k).select(*columns)

    salts = parts(docs.sparkSession)

    # Small sets: all that share a subset of c link with the smallest of them, if any two do.
    subset = over_salts(kind(_SUBSET, "token", "sig", "n", "p"), "token", "sig", salts, "many > 1", r=(F.min(F.struct("n", "sig")), F.min), many=(F.count("*"), F.sum))
    small = subset.where(f"sig <> r.sig and 100 * p >= {percent} * (n + r.n - p)").select(F.col("sig").alias("a"), F.col("r.sig").alias("b"))

    # Large sets: first with the least of a list, then every pair of a list that is not connected yet.
    lists = kind(_LIST, "token", "sig", "n", "p")
    lists = lists.withColumn("most", F.expr(f"floor((n - p) * {100 + percent}L / {percent}) - n"))  # a partner's size, if this is their first shingle
    lists = written(over_salts(lists, "token", "sig", salts, "many > 1", r=(F.min(F.struct("p", "sig", "n", "most")), F.min), many=(F.count("*"), F.sum)), "lists")
    sets = kind(_SET, "sig", "body").dropDuplicates(["sig"])
    star = lists.where("sig <> r.sig and n <= r.most and r.n <= most").groupBy("sig", "r.sig").agg(F.count("*").alias("shared")).toDF("a", "b", "shared")
    star = star.groupBy("a").agg(F.max_by("b", F.struct("shared", "b")).alias("b"))
    star = written(star, "pairs")
    near = written(verified(star, sets, percent).union(small), "near")
    joined = components(near)
    named = lists.drop("r", "many").join(joined.select(F.col("node").alias("sig"), "comp"), "sig", "left").withColumn("comp", F.coalesce("comp", "sig"))
    named = written(over_salts(named, "token", "sig", salts, "c0 <> c1", c0=(F.min("comp"), F.min), c1=(F.max("comp"), F.max), many=(F.count("*"), F.sum)), "named")
    # a long list meets itself in shares: each of its sets is in one of them, and all of them read the list
    named = named.withColumn("shares", F.expr(f"cast(least({salts}, ceil(many / 500)) as int)"))
    x = named.withColumn("share", F.expr("cast(pmod(sig, shares) as int)")).alias("x")
    y = named.withColumn("share", F.explode(F.expr("sequence(0, shares - 1)"))).alias("y")
    rest = x.join(y, ["token", "share"]).where("x.comp < y.comp and x.n <= y.most and y.n <= x.most").select(F.least("x.sig", "y.sig").alias("a"), F.greatest("x.sig", "y.sig").alias("b")).distinct()
    tried = star.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    more = verified(written(rest.join(tried, ["a", "b"], "left_anti"), "pairs"), sets, percent)
    return kind(_DOC, "doc_id", "n", "sig"), components(near.union(more))


def over_salts(rows: DataFrame, key: str, by: str, salts: int, keep: str = "true", **over: tuple) -> DataFrame:
    """The rows, one for each key and by, with aggregates over all rows of their key, for keys that keep chooses.

    A key's rows are dealt into salts, which are aggregated first and then with one another, so that no task holds all
    rows of a frequent key. over has each column's aggregate of rows and the one of such aggregates.
    """
    rows = rows.withColumn("salt", F.pmod(by, F.lit(salts)).cast("int")).repartition(key, "salt").dropDuplicates([key, "salt", by])
    window = Window.partitionBy(key)
    salted = rows.groupBy(key, "salt").agg(*(first.alias(name) for name, (first, _) in over.items()))
    whole = salted.select(key, "salt", *(then(name).over(window).alias(name) for name, (_, then) in over.items())).where(keep)
    return rows.join(whole, [key, "salt"]).drop("salt")


def _rows(kind: int, pid: int, **given) -> pa.Table:
    n = len(given["sig"])
    kinds = {"kind": pa.int32(), "doc_id": pa.int64(), "token": pa.int64(), "sig": pa.int64(), "n": pa.int32(), "p": pa.int32(), "pid": pa.int32(), "body": pa.binary()}
    given |= {"kind": np.full(n, kind), "pid": np.full(n, pid)}
    columns = []
    for name, want in kinds.items():
        x = given.get(name)
        if isinstance(x, np.ndarray) and x.dtype == np.uint64:
            x = x.view(np.int64)
        columns.append(pa.nulls(n, want) if x is None else x.combine_chunks().cast(want) if isinstance(x, pa.ChunkedArray) else pa.array(x, want))
    return pa.table(columns, names=list(kinds))


def verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) that link. A set b meets its partners in shares of about 500, each with a copy of b."""
    share = pairs.groupBy("b").agg(F.ceil(F.count("*") / 500).alias("shares"))
    dealt_out = pairs.join(share, "b").withColumn("share", F.expr("pmod(xxhash64(a), shares)").cast("int"))
    members = dealt_out.select(F.col("b").alias("lead"), "share", F.col("a").alias("sig")).union(dealt_out.select(F.col("b").alias("lead"), "share", F.col("b").alias("sig")).distinct())

    def compare(table: pa.Table) -> pa.Table:
        lead = table.column("lead")[0].as_py()
        sigs, bodies = table.column("sig").to_pylist(), table.column("body").to_pylist()
        read = lambda body: from_planes(body, len(body) // _SET_BYTES, _SET_BYTES)
        mine = read(bodies[sigs.index(lead)])
        out = []
        for sig, body in zip(sigs, bodies):
            if sig != lead:
                other = read(body)
                place = np.minimum(np.searchsorted(mine, other), len(mine) - 1)
                both = int((mine[place] == other).sum())
                if 100 * both >= percent * (len(mine) + len(other) - both):
                    out.append(sig)
        return pa.table([pa.array(out, pa.int64()), pa.array([lead] * len(out), pa.int64())], names=["a", "b"])

    return members.join(sets, "sig").select("lead", "share", "sig", "body").groupBy("lead", "share").applyInArrow(lean(compare), "a long, b long")


def classes(docs: DataFrame, width: int = 3, percent: int = 90, lower: bool = True) -> DataFrame:
    """doc_id, n_shingles and component_id (the smallest doc_id reachable over links) of every row.

    A null, empty or blank text has an empty set and is linked with nothing: its component is its own id. Rows that
    repeat an id are rows of their own; a null id keeps its row and never names a component while another id can; an
    empty table gives an empty result; other columns are not read; a text is one set, however long.
    """
    rows, joined = links(docs, width, percent, lower)
    salts = parts(docs.sparkSession)
    least = lambda c: (F.min(c), F.min)
    sets = rows.where("n > 0").groupBy("sig").agg(F.min("doc_id").alias("own")).join(joined.select(F.col("node").alias("sig"), "comp"), "sig", "left")
    sets = over_salts(sets.withColumn("comp", F.coalesce("comp", "sig")), "comp", "sig", salts, least=least("own")).select("sig", "least")
    # copies share a set: their rows meet its component in salts as well
    rows = rows.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int"))
    met = rows.where("n > 0").select("sig", "salt").distinct().join(sets, "sig")
    out = rows.join(met, ["sig", "salt"], "left")
    return out.select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.when(F.col("n") > 0, F.col("least")).otherwise(F.col("doc_id")).alias("component_id"))
