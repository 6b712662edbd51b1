"""The corpus pipeline: language ID, exact dedup, near-dedup, decontamination, packing.

Each stage takes (spark, docs, sf_dir); the result of each is written as Parquet and read again as
the documents of the next. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from laxfield.llm import decontaminate, exact_dedup, langid, packing, simhash
from laxfield.llm.common import scratch, table
from laxfield.llm.queries import tokenizer

#: Rows that go to a Python worker at once, at most. Of whole texts, words or shingles, Spark's 10,000 are tens of MB in the executor and as much in its worker.
ROWS_AT_ONCE = 1000


def small_batches(spark: SparkSession) -> None:
    """Lowers the session's limit of rows in a batch, which no result depends on. It stays, as a stage's plan is made after the stage has returned."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= ROWS_AT_ONCE:
        spark.conf.set(key, str(ROWS_AT_ONCE))


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language the network can't tell go: null texts, texts without a letter, and longer ones with a low score."""
    small_batches(spark)
    model = langid.train(docs, learn=langid.held_out_share(F.col("doc_id"), 4) != 2)
    return langid.keep_identified(docs, model)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_exact_duplicates(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return simhash.drop_near_duplicates(docs)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    # a worker that earlier stages have used remembers fewer pieces than a fresh one: less memory, the same ids
    return packing.pack(docs, tokenizer("word_bpe_49k.json"), keep=300_000)


STAGES = [
    ("language_id", language),
    ("exact_dedup", exact),
    ("simhash_near_dedup", near),
    ("decontamination", decontaminated),
    ("packing", packed),
]

#: Training, SimHash groups and tokenizers have no SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        out = scratch(spark, name)
        stage(spark, docs, sf_dir).write.parquet(out)
        docs = spark.read.parquet(out)
    return STAGES[-1][1](spark, docs, sf_dir)
