"""A training corpus from ``documents``: toxic documents out, one of each group of near copies, repeated passages
out, test passages out, packed into sequences. Each stage works on all that the one before has kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nnhash.llm import decontam, neardup, packing, repeats, toxicity
from nnhash.llm.common import Scratch, read_table
from nnhash.llm.queries import tokenizer_path

WORDS, PERCENT = 5, 80


def toxic_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity reaches their language's threshold go; labelled documents are judged like others.
    Null and empty texts are scored as texts without words, equal texts alike; rows without an id are judged too. All
    columns of ``docs`` are returned, whatever their names; without labels nothing goes."""
    net = toxicity.train(docs, read_table(spark, sf_dir, "labels"))
    return toxicity.score(docs, net).where("not rejected").select(*docs.columns)


def near_copies_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near copies the document with the least id stays. Rows without an id, or without
    words, stay; of rows that repeat both id and text one stays."""
    scratch = Scratch(spark, "neardup")
    found = neardup.near_duplicates(docs, WORDS, PERCENT, scratch=scratch).where("doc_id is not null")
    kept = found.groupBy(F.col("doc_id").alias("__id")).agg(F.max("kept").alias("__kept"), F.count("*").alias("__n")).where("__kept")
    kept = scratch.store(kept, "kept")
    scratch.drop("kept")  # what led to it is not read again
    out = docs.join(kept, F.col("doc_id") == F.col("__id"))
    once = out
    if kept.where("__n > 1").limit(1).count():
        again = out.where("__n > 1").dropDuplicates(["doc_id", "text"])
        once = out.where("__n = 1").union(again)
    return once.select(*docs.columns).union(docs.where("doc_id is null"))


def repeats_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of over 50 words, or of 400 bytes and more, that occur elsewhere are cut out of the texts; a document
    that has nothing left goes, and so does a piece of a character that a cut leaves."""
    scratch = Scratch(spark, "repeats")
    cut = repeats.cut_passages(docs, words=51, scratch=scratch).where("n_removed > 0").select(F.col("doc_id").alias("__id"), F.col("digest").alias("__digest"), "n_removed", "n_bytes", "kept_text").dropDuplicates(["__id", "__digest"])
    cut = scratch.store(cut, "cut")
    scratch.drop("cut")
    digest = F.unhex(F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256))
    both = docs.withColumn("__d", digest).join(cut, (F.col("__d") == F.col("__digest")) & F.col("doc_id").eqNullSafe(F.col("__id")), "left")
    both = both.where("n_removed is null or n_removed < n_bytes")
    text = F.when(F.col("n_removed").isNull(), F.col("text")).otherwise(F.col("kept_text"))
    both = both.withColumn("__text", text)
    swap = {"text": F.col("__text"), "n_chars": F.when(F.col("n_removed").isNull(), F.col("n_chars")).otherwise(F.length("__text").cast("long"))}
    return both.select(*[swap[c].alias(c) if c in swap else F.col(c) for c in docs.columns])


def test_passages_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a passage of the benchmark go, at whatever place of the text or the item. Null and empty texts,
    and all documents where the benchmark is empty, stay; repeated rows are judged alike."""
    return decontam.clean(docs, read_table(spark, sf_dir, "benchmark"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces of all remaining documents in sequences of at most 4096 ids. Null and empty texts are their end
    id alone; repeated rows are packed each; pieces of one length go by document and start; no documents, no rows."""
    return packing.pack(docs, tokenizer_path())


STAGES = [("toxicity", toxic_out), ("near_copies", near_copies_out), ("repeats", repeats_out), ("decontamination", test_passages_out), ("packing", packed)]

#: SQL cannot express the stages; tests compare them with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages one after another over ``documents``; every result but the last is a Parquet table in the shared
    folder, so that a lost executor repeats no earlier stage. An empty table passes through all of them."""
    scratch = Scratch(spark, "pipeline")
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = scratch.store(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
