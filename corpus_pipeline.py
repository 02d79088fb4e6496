"""A corpus pipeline of five training-data stages over documents(doc_id, text, lang, source, n_chars).

Each stage takes (spark, docs, sf_dir), is written as Parquet and read again as the next one's docs, and all
but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from railimpact.llm import bpe, decontaminate, line_dedup, ngram_join, quality
from railimpact.llm.storage import staged


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _boxed(docs: DataFrame) -> DataFrame:
    """doc_id, text and all columns in one struct `row`, so that no name of theirs meets one of an operator's."""
    return docs.select("doc_id", "text", F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"))


def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Quality classifier: documents it rejects go."""
    model = quality.train_quality(docs, _table(spark, sf_dir, "labels"))
    return quality.score_quality(_boxed(docs), model, keep=("row",)).where("predicted = 1").select("row.*")


def distinct_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Line dedup: repeated lines go; a document of which no text is left goes with them."""
    out = line_dedup.dedup_lines(docs)
    n = F.when(F.col("n_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return out.where("n_removed = 0 OR trim(text) <> ''").withColumn("n_chars", n).select(*[F.col(f"`{c}`") for c in docs.columns])


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """N-gram Jaccard join on five-word shingles at 0.8: the smallest doc_id of each group stays.

    Rows of one doc_id stay or go together: they go if each of them has a smaller doc_id in its group, so no
    text is lost that shares its doc_id with a copy.  Rows without a doc_id stay.
    """
    group = ngram_join.ngram_groups(docs, words=5, percent=80)
    gone = group.groupBy("doc_id").agg(F.bool_and(F.col("doc_id") != F.col("component_id")).alias("copy")).where("copy")
    return docs.join(gone.select("doc_id"), "doc_id", "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])


def clean_of_benchmarks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Benchmark decontamination: documents that hold a benchmark item go."""
    found = decontaminate.contaminated(_boxed(docs), _table(spark, sf_dir, "benchmark"), keep=("row",))
    return found.where("size(items) = 0").select("row.*")


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Byte-level BPE: ids of every text, and the digest of what they decode to."""
    from railimpact import _tokenizer_assets

    return bpe.encode_documents(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, with_ids=True)


STAGES = [
    ("quality classifier", good_documents),
    ("line dedup", distinct_lines),
    ("n-gram Jaccard join", one_of_each_group),
    ("benchmark decontamination", clean_of_benchmarks),
    ("byte-level BPE", encoded),
]

#: No stage but the last line of defence has an SQL form: the tests compare run() with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), f"pipeline-{name.replace(' ', '-')}")
    return STAGES[-1][1](spark, docs, sf_dir)
