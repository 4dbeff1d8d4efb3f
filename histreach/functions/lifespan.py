"""Lifespans: the points at which something exists, as points, maximal intervals, a label, or bit words.

The canonical form is an array of maximal, disjoint, sorted intervals. A label lists the points in ascending order,
separated by commas; a word holds 64 points of time, point t at bit t % 64 of word t div 64.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WORD = 64
INTERVALS = "array<struct<lo:int,hi:int>>"


def points_to_intervals(df: DataFrame, keys: list[str], t: str = "t") -> DataFrame:
    """Rows (keys, t) -> (keys, lo, hi), one row for each maximal run. Repeated rows count once."""
    once = df.select(*keys, F.col(t).cast("int").alias("t")).distinct()
    island = F.col("t") - F.row_number().over(Window.partitionBy(*keys).orderBy("t"))
    return once.withColumn("island", island).groupBy(*keys, "island").agg(F.min("t").alias("lo"), F.max("t").alias("hi")).drop("island")


def canonical(df: DataFrame, keys: list[str], t: str = "t") -> DataFrame:
    """Rows (keys, t) -> (keys, life)."""
    return points_to_intervals(df, keys, t).groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("lo", "hi"))).alias("life"))


def intervals_to_points(df: DataFrame, keys: list[str], life: str = "life") -> DataFrame:
    return df.select(*keys, F.explode(life).alias("i")).select(*keys, F.explode(F.sequence("i.lo", "i.hi")).alias("t"))


def to_label(points: Column) -> Column:
    """An array of points as one string."""
    return F.array_join(F.array_sort(F.array_distinct(points)).cast("array<string>"), ",")


def from_label(label: Column) -> Column:
    return F.when(label == "", F.array().cast("array<int>")).otherwise(F.split(label, ",").cast("array<int>"))


def label_has(label: Column, t: Column) -> Column:
    """Whether a point is among a label's points; a token, never a part of one."""
    return F.array_contains(F.split(label, ","), t.cast("string"))


def word_of(t: Column) -> Column:
    return F.floor(t / WORD).cast("int")


def bit_of(t: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(t, F.lit(WORD)).cast("int"))


def to_words(df: DataFrame, keys: list[str], t: str = "t") -> DataFrame:
    """Rows (keys, t) -> (keys, w, bits)."""
    return df.select(*keys, word_of(F.col(t)).alias("w"), bit_of(F.col(t)).alias("bits")).groupBy(*keys, "w").agg(F.bit_or("bits").alias("bits"))


def from_words(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.select(*keys, "w", "bits", F.explode(F.sequence(F.lit(0), F.lit(WORD - 1))).alias("b")).where("getbit(bits, b) = 1").select(*keys, (F.col("w") * WORD + F.col("b")).cast("int").alias("t"))


def word_arrays(df: DataFrame, keys: list[str], lo: int, hi: int) -> DataFrame:
    """Rows (keys, t) -> (keys, life): all words of lo..hi in a row, so that lifespans meet word by word."""
    by_word = to_words(df, keys).groupBy(*keys).agg(F.map_from_entries(F.collect_list(F.struct("w", "bits"))).alias("of"))
    every = F.sequence(F.lit(lo // WORD), F.lit(hi // WORD))
    return by_word.select(*keys, F.transform(every, lambda w: F.coalesce(F.try_element_at("of", w), F.lit(0).cast("long"))).alias("life"))


def intersect_words(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseAND(y))


def union_words(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseOR(y))


def duration_words(life: Column) -> Column:
    """How many points."""
    return F.aggregate(life, F.lit(0), lambda n, w: n + F.bit_count(w))


def word_mask(lo: Column, hi: Column, w: Column) -> Column:
    """The bits of a word that lie within lo..hi."""
    first, last = F.greatest(lo - w * WORD, F.lit(0)), F.least(hi - w * WORD, F.lit(WORD - 1))
    ones = F.lit(-1).cast("long")
    up = F.call_function("shiftleft", ones, first.cast("int"))
    down = F.call_function("shiftrightunsigned", ones, (F.lit(WORD - 1) - last).cast("int"))
    return F.when(last < first, F.lit(0).cast("long")).otherwise(up.bitwiseAND(down))


def duration(life: Column) -> Column:
    """How many points."""
    return F.aggregate(life, F.lit(0), lambda n, i: n + i["hi"] - i["lo"] + 1)


def longest_run(life: Column) -> Column:
    return F.coalesce(F.array_max(F.transform(life, lambda i: i["hi"] - i["lo"] + 1)), F.lit(0))


def contains(life: Column, t: Column) -> Column:
    return F.exists(life, lambda i: (i["lo"] <= t) & (t <= i["hi"]))


def _points(life: Column) -> Column:
    return F.flatten(F.transform(life, lambda i: F.sequence(i["lo"], i["hi"])))


def _intervals(points: Column) -> Column:
    """Sorted distinct points of one array as maximal intervals: a point whose predecessor is missing starts one.

    The array is bound to a variable, as an expression inside a lambda is worked out again for every element.
    """

    def runs(p: Column) -> Column:
        starts = F.array_except(p, F.transform(p, lambda x: x + 1))
        ends = F.array_except(p, F.transform(p, lambda x: x - 1))
        return F.arrays_zip(starts.alias("lo"), ends.alias("hi")).cast(INTERVALS)

    return F.transform(F.array(points), runs)[0]


def intersect(a: Column, b: Column) -> Column:
    return _intervals(F.array_intersect(_points(a), _points(b)))  # in the order of a, so sorted


def union(a: Column, b: Column) -> Column:
    return _intervals(F.sort_array(F.array_union(_points(a), _points(b))))  # array_sort would compare by a lambda
