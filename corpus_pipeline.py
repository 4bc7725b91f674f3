"""A corpus pipeline: quality, line dedup, near dedup, decontamination, mixing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which run() writes as Parquet to the shared folder and
reads again as the next stage's docs. All stages but the last return the columns of documents.

Defined results: see the operators. A document that quality rejects goes; line dedup empties no row away (a document
whose lines all go keeps an empty text) and sets n_chars anew; of each near-duplicate class the smallest doc_id stays;
contaminated documents go; mixing adds size, source_size, target and taken (how many of a document's words the mix
takes, repeats counted) to every document. SQL can't express the language model nor the sampling, so there is no
oracle; tests compare the stages with brute force.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from annlake.llm import decontaminate, line_dedup, mixing, near_dedup, quality
from annlake.llm.common import fresh, read, small_batches, table


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    with small_batches(spark):
        return quality.kept(docs, read(spark, sf_dir, "labels"))


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    (kept,) = fresh(docs, "__kept_text")
    out = line_dedup.apply(docs.withColumnsRenamed({"n_lines": f"{kept}_lines", "n_dropped": f"{kept}_dropped"}), text_col=kept)
    out = out.drop("n_lines", "n_dropped").withColumnsRenamed({f"{kept}_lines": "n_lines", f"{kept}_dropped": "n_dropped"})
    new = {"text": F.when(F.col("text").isNull(), None).otherwise(F.col(kept)), "n_chars": F.length(kept).cast("long")}
    return out.select(*[new[c].alias(c) if c in new else F.col(c) for c in docs.columns])


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    with small_batches(spark):
        return near_dedup.keep_one(docs)


def benchmark_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.clean(docs, read(spark, sf_dir, "benchmark"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.apply(docs)


STAGES = [
    ("quality", quality_stage),
    ("line_dedup", line_stage),
    ("near_dedup", near_stage),
    ("decontaminate", benchmark_stage),
    ("mixing", mixing_stage),
]

#: The language model and the weighted sampling have no SQL form.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = table(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
