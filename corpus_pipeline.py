"""A corpus pipeline: each stage reads what the one before it wrote.

Low-quality documents go, one document of each group of near-duplicates stays,
secrets are cut out of the texts, sources are mixed so that minor ones are seen
up to half as often again as the largest, and the result is packed into sequences.

All stages take null and empty texts, texts of any length, null columns, repeated rows
and ids, and empty tables; what becomes of them each stage states.  Columns beyond
those of ``documents`` are left out.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from focusmatch.llm.mixing import draw, mixing_plan, word_count
from focusmatch.llm.q_packing import pack_documents
from focusmatch.llm.q_quality import ACCEPT
from focusmatch.llm.quality import score_documents, train
from focusmatch.llm.secrets import redact_documents
from focusmatch.llm.simhash import keep_one_of_each_group
from focusmatch.runtime import materialise

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
#: How much more often the least of the sources may be seen than the largest.
REPEATS = 1.5
#: Most bytes of a batch between Spark and a Python worker, whatever the length of its texts; each side holds some batches of each of its tasks whole.
BATCH, BATCH_KEY = "4m", "spark.sql.execution.arrow.maxBytesPerBatch"


def short_batches(spark: SparkSession) -> None:
    """Let batches end at ``BATCH``, unless the session has a size of its own.

    Stages return frames that run later, so this stays set; Spark's own limit is 64 MB, and idle workers keep part of what their batches took.
    """
    if BATCH_KEY not in spark.conf.getAll:
        spark.conf.set(BATCH_KEY, BATCH)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier accepts; null and empty texts are scored like any other, repeated rows stay or go together."""
    short_batches(spark)
    model = train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return score_documents(docs, model, at_once=64).where(F.col("score") >= ACCEPT).select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group that is alike in at least 0.8 of its five-word shingles, that of the first row.

    Null and empty texts are one group, repeated rows copies of each other; other texts of fewer words are one shingle.
    """
    short_batches(spark)
    return keep_one_of_each_group(docs.select(*COLUMNS))


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with their secrets cut out; null and empty texts and those without secrets stay as they are, rows neither come nor go."""
    short_batches(spark)
    return redact_documents(docs.select(*COLUMNS))


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document at least once, those of minor sources more often (sources without tokens once); one drawn twice is two rows.

    A null source is one of its own, rows that share an id are drawn alike, a document without words is drawn as its block is.
    """
    counted = materialise(docs.select("doc_id", "source", word_count(F.col("text")).alias("n_tokens")), "counted")
    drawn = draw(docs.select(*COLUMNS), mixing_plan(counted, repeats=REPEATS, budget=None))
    return drawn.withColumn("copy", F.explode(F.sequence(F.lit(1), F.greatest("copies", F.lit(1))))).select(*COLUMNS)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their places in sequences; a null or empty text is one piece of its end id."""
    short_batches(spark)
    return pack_documents(docs)


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("secrets", secrets), ("mixing", mixing), ("packing", packing)]

#: No SQL: the first stage is a trained model.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply all stages to ``documents``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = materialise(docs, name)
    return docs
