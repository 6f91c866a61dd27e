"""A corpus-cleaning pipeline in five stages, each written as Parquet and read again by the next.

1. Quality rules: base rules and a decision list learned from ``labels``; rejected documents go.
2. MinHash near-dedup: five-word shingles, similarity 0.8; the document with the smallest id of each group stays.
3. Benchmark decontamination: documents in which a twentieth of the words and at least one lie in benchmark windows go.
4. Secret scans: secrets are replaced by a mark; all documents stay.
5. Piece encoding: token ids with begin and end, and digests of ids and of the decoded text.

All stages but the last return the columns of ``documents``. Stage 3's search and the byte-exact ids of stage 5 are tested against
brute force and the reference library; SQL cannot express the learned rules, so there is no oracle for the whole.

Defined cases: a null text counts as empty, so stage 1 rejects it; rows that repeat an id pass stages 1, 3 and 4 one by one
and are one document in stage 2; empty tables pass through; further columns of the input are kept to stage 4.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boundsketch.llm import decontaminate, near_dedup, piece_codec, quality_rules, secret_scan
from boundsketch.llm.common import shared_dir
from boundsketch.llm.queries import piece_model_path, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_rules.keep_good(docs, quality_rules.fit(docs, table(spark, sf_dir, "labels")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_dedup.keep_one(docs, shingle=5, threshold=0.8)


def benchmark_overlap(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark"), window=13)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    clean = secret_scan.redact(docs)
    return clean.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else clean


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return piece_codec.encode_decode(docs.select("doc_id", "text"), piece_model_path(), keep_ids=True, dropped=("text",))


STAGES = [
    ("quality rules", quality),
    ("MinHash near-dedup", near_duplicates),
    ("benchmark decontamination", benchmark_overlap),
    ("secret scans", secrets),
    ("piece encoding", encode),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; the results of each lie in the shared folder."""
    folder = f"{shared_dir(spark).rstrip('/')}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES, 1):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/stage{k}")
        docs = spark.read.parquet(f"{folder}/stage{k}")
    return docs
