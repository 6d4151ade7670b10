"""The corpus pipeline: toxicity, line dedup, near duplicates, source mixing, tokens.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; between stages the documents
are written as Parquet. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stlayers.llm.bpe import encode_documents
from stlayers.llm.common import discard, durable, table
from stlayers.llm.jaccard import keep_representatives
from stlayers.llm.line_dedup import dedup_lines
from stlayers.llm.mixing import mix_sources
from stlayers.llm.toxicity import reject_toxic


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the positive-unlabelled model rejects go."""
    return reject_toxic(docs, table(spark, sf_dir, "labels").select("doc_id", "toxic"))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that three or more documents hold stay in one of them; n_chars follows the text."""
    out = dedup_lines(docs, min_docs=3, min_chars=20)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return out


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by five-word shingles at a similarity of 0.8 stays."""
    return keep_representatives(docs, k=5, percent=80)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as their source's target asks for."""
    return mix_sources(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, source, n_tokens, ids, decoded_sha256) of every document. A smaller cache than the operator's own, as the
    workers of earlier stages live on beside it."""
    return encode_documents(docs, keep=("doc_id", "source"), outputs=("ids", "decoded_sha256"), cache_bytes=16 << 20)


STAGES = [
    ("toxicity", toxicity),
    ("line_dedup", line_dedup),
    ("near_duplicates", near_duplicates),
    ("mixing", mixing),
    ("bpe", tokens),
]
#: The learned and the hashed stages have no SQL form; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        before, docs = docs, durable(stage(spark, docs, sf_dir), name)
        discard(before)  # the input table itself is none of ours and stays
    return STAGES[-1][1](spark, docs, sf_dir)
