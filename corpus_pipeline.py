"""A corpus pipeline of five operators: each stage works on all that its predecessor kept.

Defined results of all stages: columns beside those of documents pass through whatever their
names; an empty table gives an empty result. A row with a null doc_id is a document of its own:
no stage takes it for another, and it goes only when no words are left of it. Null
and empty texts have a score like any others and no words, so the substring stage ends them.
Rows that repeat a doc_id are scored each by their text; of such rows with equal words
one stays at near dedup, the least by a hash of all its columns, and the mix takes each that
is left as a document.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from verigraph.llm import minhash_dedup, mixing, packing, quality, substring_dedup
from verigraph.llm.common import cut, free_name, table, words_column


def _without(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """docs but for the rows of these doc_ids."""
    gone = free_name(docs, "gone")
    return docs.join(ids.select(F.col("doc_id").alias(gone)).distinct(), F.col("doc_id").cast("long") == F.col(gone), "left_anti")


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier does not reject; a doc_id goes if each of its rows is rejected."""
    scored = quality.score_quality(docs, table(spark, sf_dir, "labels"))
    return _without(docs, scored.groupBy("doc_id").agg(F.max("predicted").alias("best")).filter("best = 0"))


def near_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of every near-duplicate group: the one of the smallest id, and one row of it."""
    found = minhash_dedup.near_duplicates(docs).filter("not kept").select("doc_id")
    kept = _without(docs, found)
    again = cut(kept.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.count("*").alias("n")).filter("n > 1 and doc_id is not null").select("doc_id"), "repeated-ids")
    if again.isEmpty():
        return kept
    nth, same, twin = (free_name(docs, x) for x in ("nth", "same", "twin"))
    of = again.select(F.col("doc_id").alias(twin))
    repeated = kept.join(of, F.col("doc_id").cast("long") == F.col(twin), "left_semi").withColumn(same, F.sha2(words_column(F.col("text")), 256))
    order = Window.partitionBy("doc_id", same).orderBy(F.xxhash64(*[f"`{c}`" for c in docs.columns]))
    one = repeated.withColumn(nth, F.row_number().over(order)).filter(F.col(nth) == 1).select(*[f"`{c}`" for c in docs.columns])
    return _without(kept, again).unionByName(one)


def substring_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without repeated passages; documents of which nothing is left go."""
    left = substring_dedup.substring_dedup(docs)
    return left.withColumn("n_chars", F.length("text").cast(dict(docs.dtypes)["n_chars"])).filter("text <> ''")


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix as drawn: a row per use of a document, its text cut to the words taken for the n-th time.

    A block of words drawn twice has its words in the first and in the second row of its documents.
    """
    return mixing.mixed_documents(docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents in bins of permitted lengths."""
    return packing.pack_documents(docs)


STAGES = [
    ("quality classifier", quality_stage),
    ("near dedup", near_dedup_stage),
    ("substring dedup", substring_stage),
    ("mixing", mixing_stage),
    ("packing", packing_stage),
]

#: No SQL statement says all stages, as the first is a fitted model; tests hold the others to brute-force versions, one by one.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
