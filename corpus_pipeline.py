"""Corpus pipeline: five operators of ``density_release.llm`` in a row, each on what the one before it kept.

Every stage takes ``(spark, docs, sf_dir)`` and returns the columns of ``documents``, but for the last, which returns packed
pieces. Every document row, null and empty texts, repeated rows and empty tables included, goes through; columns other than those
of ``documents`` are left out, whatever their names. ``run`` writes each stage's result to the shared folder and reads it back for the next.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from density_release.llm import mixing, packing, quality, simhash, substring_dedup
from density_release.llm.common import ROWS_AT_ONCE, materialize, table, without

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
#: Words whose ids a worker of the last stage remembers; fewer than the operator's own, as the executors have run four stages by then.
REMEMBERED_WORDS = 150_000


def short_batches(spark: SparkSession) -> None:
    """Have the session send ``ROWS_AT_ONCE`` rows at most at once to its workers: rows of the stages hold whole texts.

    It stays set, since the caller writes a stage's result after the stage has returned.
    """
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(name))
    if not 0 < now <= ROWS_AT_ONCE:
        spark.conf.set(name, str(ROWS_AT_ONCE))


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose probability of the good grade is under one half go; a null or empty text has the model's base rate."""
    short_batches(spark)
    docs = docs.select(*COLUMNS)
    return quality.scored(docs, quality.train(docs, table(spark, sf_dir, "labels"))).where("kept").select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of the smallest id in each group of near copies stays: five-word shingles, similarity of 0.8 or more.

    Texts without a word are copies of one another. Rows of a null id always stay.
    """
    short_batches(spark)
    dropped = simhash.near_copies(docs).where("doc_id <> component_id").select("doc_id")
    return without(docs.select(*COLUMNS), dropped)


def substring_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words of passages of 50 words or more that a document with a smaller id has too are removed; the rest is joined by spaces.

    A text that loses nothing stays as it is; a null text becomes empty.
    """
    short_batches(spark)
    out = substring_dedup.rewritten(docs.select(*COLUMNS))
    return out.withColumn("n_chars", F.when(F.col("changed"), F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*COLUMNS)


def source_mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document at least once, and small sources up to twice: a row for each time that a document is taken.

    Null sources are a source of their own; documents without tokens are taken once.
    """
    return mixing.mix(docs.select(*COLUMNS)).select(*COLUMNS)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Places of all pieces in sequences of 2048 tokens; a null or empty text is a piece of one token, repeated rows are packed each."""
    short_batches(spark)
    return packing.pack_documents(docs, remembered=REMEMBERED_WORDS)


STAGES = [
    ("quality classifier", quality_classifier),
    ("SimHash near-dedup", near_duplicates),
    ("substring dedup", substring_duplicates),
    ("mixing sources", source_mixing),
    ("best-fit packing", best_fit_packing),
]

#: Classifier, fingerprints and tokenizer have no SQL form; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
