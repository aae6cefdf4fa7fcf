"""A training corpus from raw documents, in five stages over whole tables.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run``
writes each result as Parquet to the shared folder and hands the reread rows
to the next stage. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.llm import decontam, line_dedup, near_copies, quality, sentencepiece_bpe, simhash
from xform_search.llm.textkit import drop_folder, shared_folder, tidy


def keep_good(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier, fitted on the labelled rows of its input, doesn't reject."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    model = quality.fit(docs, labels)
    return quality.judge(docs.select(F.struct(*docs.columns).alias("__doc"), "text"), model).where("predicted = 1").select("__doc.*")


def drop_repeated_lines(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that an earlier line equals or nearly equals are taken out of the texts; the shortest must be equal, empty ones stay."""
    return line_dedup.dedup_lines(docs)


def keep_one_of_each_group(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: SimHash of five-word shingles, all links verified to be of Jaccard 0.8 or more, and what its bits don't reach by an exact join."""
    return simhash.keep_one(docs, near_copies.near_groups)


def remove_benchmark_passages(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The texts without the passages they share with the benchmark."""
    return decontam.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def to_tokens(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, token ids and the text decoded from them."""
    encoded = sentencepiece_bpe.encode_decode(docs, sentencepiece_bpe.default_model_path())
    return encoded.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids", "decoded")


STAGES = [
    ("quality_classifier", keep_good),
    ("line_dedup", drop_repeated_lines),
    ("simhash_near_dedup", keep_one_of_each_group),
    ("benchmark_decontamination", remove_benchmark_passages),
    ("sentencepiece", to_tokens),
]

#: A fitted classifier and the tokenizer are beyond SQL; tests compare with a plain version.
ORACLE_SQL = None


def run(spark, sf_dir: str) -> DataFrame:
    folder, before = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}", None
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
        # what the stage has read is no longer needed
        if before:
            drop_folder(spark, before)
        tidy(spark)
        before = f"{folder}/{name}"
    return docs
