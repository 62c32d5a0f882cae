"""A training corpus from raw documents: five of the ten operators, one after another.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; the next one gets what this one returned,
written as Parquet and read again. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltalink.llm import language_id, line_dedup, mixing, packing, simhash
from deltalink.session import cut


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language can be told; ``lang`` becomes what was found."""
    model = language_id.fit(docs, "lang")
    verdicts = language_id.identify(docs, model, host=F.col("source")).where("kept").select(F.col("doc_id").alias("__id"), F.col("lang").alias("__lang"))
    found = docs.join(verdicts.dropDuplicates(["__id"]), F.col("doc_id") == F.col("__id"))
    return found.select(*[F.col("__lang").alias(c) if c == "lang" else F.col(c) for c in docs.columns])


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document, without the lines that are in another place before."""
    clean = line_dedup.drop_lines(docs)
    return clean.select(*[F.length("text").cast("long").alias(c) if c == "n_chars" else F.col(c) for c in docs.columns])


def dedup_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of texts whose five-word shingles have a Jaccard similarity of 0.8 or more: the
    one with the smallest doc_id."""
    return simhash.keep_one_of_similar(docs, shingle=5, threshold=0.8)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents repeated so that sources come near their weights, in shuffled order."""
    return mixing.replicate(docs, alpha=0.7, seed=0).select(*docs.columns)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token sequences whose lengths are powers of two."""
    return packing.pack(docs)


STAGES = [
    ("language ID", identify_language),
    ("line dedup", dedup_lines),
    ("SimHash near-dedup", dedup_documents),
    ("mixing", mix_sources),
    ("packing", pack_sequences),
]

#: Trigram models, MinHash and tokenizers have no SQL form; tests compare with brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = cut(docs, f"stage-{k}")
    return docs
