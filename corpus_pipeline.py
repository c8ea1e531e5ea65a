"""A corpus pipeline over ``documents``: each stage works on all that the one before it kept.

Stages: toxicity filter, SimHash near-duplicates, substring deduplication, benchmark
decontamination, BPE encoding. ``run`` writes each stage as Parquet to the shared folder and
rereads it, so a lost executor costs at most one stage's tasks. All stages but the last return
the columns of ``documents``.

Edge cases, for every stage: a null text is an empty one and stays, and empty texts are near copies
of each other (the least id stays); rows with a null id stay, and are encoded like any other; rows
that repeat an id share their fate unless their texts differ; further columns, whatever their names,
pass through; an empty table gives an empty one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from iterlearn.llm import bpe, decontam, simhash, substring, toxicity
from iterlearn.llm.common import materialize, table
from iterlearn.llm.queries import vocabulary_path


def toxic_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Toxicity: documents scored 0.5 or more go; fitted on labelled training rows of ``docs``."""
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"))


def near_copies_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """SimHash: the least doc_id of each near-duplicate group stays; five-word shingles, similarity of at least 0.8."""
    return simhash.drop_near(docs, width=5, alike=0.8)


def repeats_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Substring deduplication: words of repeated passages go; untouched texts stay as they are, and every row stays."""
    cut = substring.rewrite(docs)
    return cut.select(*docs.columns)


def leaks_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Benchmark decontamination: documents that hold a passage of an item go."""
    return decontam.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """BPE: token ids and the decoded text's digest per document."""
    out = bpe.encode(docs, vocabulary_path())
    return out.select("doc_id", "n_tokens", "ids", F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [("toxicity", toxic_out), ("simhash_near_dedup", near_copies_out), ("substring_dedup", repeats_out), ("benchmark_decontamination", leaks_out), ("bpe", tokens)]

#: SQL cannot express the classifier and the tokenizer; the tests hold ``run`` against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return docs
