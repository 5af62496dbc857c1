"""A corpus through toxicity, exact deduplication, near duplicates, decontamination and mixing.

Each stage takes (spark, docs, sf_dir) and works on all that the one before it kept. All but the last return the columns of
documents; the last returns them with the copy's epoch and virtual finish time.

Defined cases, in every stage: rows are told apart by their place in the table, so a decision about one row never touches
another of the same id, and rows without an id are kept or dropped like others. Null and empty texts are not toxic, are copies of each
other (one stays), link with nothing, hold no window and no words (so the mix leaves them out). Other columns pass through, whatever
their names; an empty table stays empty."""

from __future__ import annotations

from functools import wraps

from pyspark.sql import DataFrame, SparkSession

from symbolic_ts.llm import decontaminate, exact_dedup, mixing, ngram_join, toxicity
from symbolic_ts.llm.work import release, settle


def stage(run):
    """A stage begins without the memory that those before it took."""

    @wraps(run)
    def begin(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        release(spark)
        return run(spark, docs, sf_dir)

    return begin


@stage
def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose score is 0.5 or more go."""
    return toxicity.drop_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


@stage
def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents with one text, the one of least id stays."""
    return exact_dedup.keep_one(docs)


@stage
def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents that links of similarity join, the one of least id stays."""
    return ngram_join.keep_one(docs)


@stage
def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a window of the benchmark go."""
    return decontaminate.remove_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


@stage
def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources by name weigh 3, 1, 2, repeating, and share 150 % of all words; a document is taken twice at most."""
    return mixing.fair_order(mixing.FairMix(docs, weights=(3, 1, 2), share=(3, 2), epochs=2))


STAGES = [
    ("toxicity", drop_toxic),
    ("exact_dedup", drop_copies),
    ("near_duplicates", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("mixing", mix_sources),
]

#: Trained scores have no SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, run_stage in STAGES[:-1]:
        docs = settle(run_stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
