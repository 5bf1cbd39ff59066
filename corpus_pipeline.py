"""The corpus pipeline: quality rules, line deduplication, near-duplicates, personal data, packing.

Each stage takes (spark, docs, sf_dir) and works on all that the stage before kept.  All but the last return the
columns of documents; the last returns a row per packed piece.
"""

from __future__ import annotations

from answergraph.llm.common import Scratch, free_name
from answergraph.llm.line_dedup import drop_repeated_lines
from answergraph.llm.minhash_dedup import near_duplicates
from answergraph.llm.packing import pack_documents
from answergraph.llm.pii import surrogates
from answergraph.llm.quality import judged
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rules and are no outliers of their language and source."""
    return judged(docs, carry=True).where("kept").select("row.*")


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every repeated line goes; a document that had nothing else stays, with an empty text."""
    return drop_repeated_lines(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the lowest id, of each group of five-word-shingle similarity 0.8 or more.

    Documents are told apart by id and text, so another text under a repeated id is a document of its own; of rows that
    repeat both, one stays (the lowest as JSON).  Rows without an id stay.
    """
    scratch = Scratch(spark, "copies")
    found = scratch.save(near_duplicates(docs, ngram=5, num=4, den=5, by_row=True).where("doc_id is not null"), "verdicts")
    named = found.groupBy(F.col("doc_id").alias("_id"), F.col("text_key").alias("_key")).agg(F.bool_or("kept").alias("_kept"), F.count("*").alias("_n"))
    named = scratch.save(named.where("not _kept or _n > 1"), "named")  # copies, and rows that repeat id and text: few, or at least fewer
    rows = docs.select(F.struct("*").alias("row"))
    same = (F.col("row.doc_id") == F.col("_id")) & (F.xxhash64("row.text") == F.col("_key"))
    out = rows.join(named, same, "left_anti")
    repeated = named.where("_kept and _n > 1")
    if not repeated.isEmpty():
        out = out.unionByName(rows.join(repeated, same).groupBy("_id", "_key").agg(F.min_by("row", F.to_json("row")).alias("row")).select("row"))
    return out.select("row.*")


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Entities are replaced by their surrogates; n_chars follows the text."""
    spans = free_name(docs, "_entities")
    out = surrogates(docs, entities=spans).drop(spans)
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in sequences of at most 2048 ids."""
    return pack_documents(docs)


STAGES = [("quality rules", quality), ("line dedup", lines), ("minhash near-dedup", near_copies), ("pii", personal_data), ("best-fit packing", packing)]

#: Robust estimates, surrogates and tokenizers are beyond SQL; tests/llm/test_pipeline.py compares with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        before, docs = docs, scratch.save(out, name.replace(" ", "-"))
        if k:
            scratch.drop(before)
        scratch.tidy()
    return docs
