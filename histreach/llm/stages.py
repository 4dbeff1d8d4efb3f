"""Pipeline stages: each takes documents and gives the documents it keeps, with the same columns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, jaccard_join, packing, pii, quality
from .common import written

#: Near duplicates: words in a shingle, and the least similarity in hundredths.
SHINGLE, SIMILARITY = 5, 80


def free_name(docs: DataFrame, name: str) -> str:
    """A column name that docs does not have."""
    taken = {c.lower() for c in docs.columns}
    while name in taken:
        name += "_"
    return name


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep; null and empty texts go, an empty table stays empty.

    Rows that repeat are judged each by itself; columns come out as they went in.
    """
    return quality.good(docs)


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest doc_id of each group of near duplicates; of rows equal in id and text, one.

    Texts without words are in no group and stay, and so do rows without an id. An empty table gives an empty one;
    other columns, whatever their names, come out as they went in.
    """
    found = jaccard_join.classes(docs, SHINGLE, SIMILARITY)
    chosen = written(found.where("n_shingles = 0 or doc_id = component_id").select("doc_id").distinct(), "chosen")
    mark = free_name(docs, "text_hash")
    named = docs.join(chosen.hint("merge"), "doc_id", "left_semi").withColumn(mark, F.xxhash64("text")).dropDuplicates(["doc_id", mark]).select(*docs.columns)
    return named.unionByName(docs.where("doc_id is null"))


def keep_clean_of_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item; all of a document goes, and so do all rows of its id.

    Null and empty texts hold no item and rows without an id stay; an empty table, or an empty benchmark, leaves things as
    they are; columns come out as they went in.
    """
    found = decontaminate.find(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return docs.join(written(found.select("doc_id").where("doc_id is not null").distinct(), "leaks"), "doc_id", "left_anti").select(*docs.columns)


def hide_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, each span of personal data replaced by its kind; n_chars follows the text.

    A null text stays null with its n_chars; repeated rows are read each by itself; an empty table gives an empty one.
    """
    hidden = pii.redact(docs)
    if "n_chars" not in docs.columns:
        return hidden
    length = F.coalesce(F.length("text").cast("long"), F.col("n_chars"))
    return hidden.withColumn("n_chars", length).select(*docs.columns)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents with their sequences; the last stage, so its columns are those of packing.

    A null or empty text is one end id; repeated rows are packed each; an empty table gives an empty one.
    """
    return packing.pack(docs)
