"""Training-data pipeline over `documents`.

Stages, in order: the quality classifier drops documents that it rejects; line dedup deletes later
copies of repeated lines, single ones too, and a document with no line left goes; of each group of n-gram Jaccard
near-duplicates the row of least doc_id, then of least text hash, stays; the mix repeats or leaves out rows to bring the
sources to their target weights; the byte-level BPE encodes what is left and decodes it again.

Every stage reads all that its predecessor kept and returns the columns of documents, whatever they are called,
the last one doc_id, source, n_tokens, ids (little-endian 32-bit) and whether decoding gave the text back.

Defined results: a null or empty text gets a quality score like any other, has no lines to lose, is near nothing,
has size 0 in the mix and no ids; texts of any length are handled whole; a null doc_id comes last among copies; rows
that share a doc_id are decided apart; of rows that are wholly equal one stays; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coldstore.llm import bpe, jaccard, lines, mixing, quality
from coldstore.runtime import written

#: The shortest repeated run of lines that goes: a line that stands between unique ones goes too.
MIN_LINES = 1


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.accepted(docs, quality.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return lines.without_repeats(docs, MIN_LINES)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return jaccard.one_of_each(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed_documents(docs)


def tokenize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from coldstore import _tokenizer_assets as P

    sha = lambda c: F.sha2(c, 256)
    named = docs.select("doc_id", "source", "text", sha(F.coalesce("text", F.lit("")).cast("binary")).alias("sha"))
    back = bpe.round_trip(named, P.path("byte_bpe_50k.tiktoken"), P.PATTERN, keep=("doc_id", "source", "sha"))
    return back.select("doc_id", "source", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), "ids", (sha(F.col("decoded")) == F.col("sha")).alias("round_trip"))


STAGES = [
    ("quality classifier", keep_good),
    ("line dedup", drop_repeated_lines),
    ("n-gram Jaccard join", drop_near_duplicates),
    ("mixing sources", mix),
    ("byte-level BPE", tokenize),
]

#: Learned scores and a seeded choice: not expressible in SQL; tests/llm compares with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), "stage")
    return STAGES[-1][1](spark, docs, sf_dir)
