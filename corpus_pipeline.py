"""A corpus from raw documents to token ids: five stages, each written as Parquet and read again.

Language ID (documents whose language is rejected go), line dedup (repeated lines
go), near-dedup (one document of each class stays), decontamination (documents
contaminated by the benchmark go), byte-level BPE. All stages but the last return
the columns of documents; where a stage changes ``text``, it sets ``n_chars``.

Defined results: rows with a null text, or one without a letter, go with the first stage,
as their language is none; texts that line dedup empties are empty from there on, and
near-dedup leaves one of them; a row with a null id keeps its lines and is no near
duplicate; of repeated rows one comes out; ties go to the least id; an empty table gives an
empty result, and an empty benchmark contaminates nothing.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dyadic.llm import bpe, common, fm_index, language_id, line_dedup, order_minhash
from dyadic.llm.queries import tokenizer


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a language: those without a letter and those unlike every learned language go."""
    models = language_id.fit(docs)
    named = language_id.identify(docs, models, docs.columns)
    return named.where(~F.col("rejected")).select(*docs.columns)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the lines that stand in an earlier document; a text that loses all its lines is empty."""
    out = line_dedup.dedup_lines(docs)
    n_chars = F.when(F.col("n_dropped") > 0, F.length("text").cast("bigint")).otherwise(F.col("n_chars"))
    return out.select(*(n_chars.alias(c) if c == "n_chars" else F.col(c) for c in docs.columns))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates: the one of least id."""
    return order_minhash.keep_one(docs).select(*docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that aren't contaminated by benchmark passages."""
    found = fm_index.find_phrases(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text"))
    return found.where(~F.col("contaminated")).select(*docs.columns)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids of whole texts: counts and digests, and the ids themselves as little-endian unsigned 32-bit integers."""
    return bpe.digests(bpe.encode_documents(docs, tokenizer("byte_bpe_50k.tiktoken")), "ids")


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language_id", identify_language),
    ("line_dedup", drop_repeated_lines),
    ("near_dedup", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("byte_bpe", encode),
]

#: No SQL expresses the models, sketches and merges; tests/llm compares what run() makes of the documents that language ID keeps with a brute-force version.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each result is written in the shared folder and read as the next one's input."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    folder = common.fresh_folder(spark, "pipeline")
    for k, (name, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}-{name}")
        docs = spark.read.parquet(f"{folder}/{k}-{name}")
        if k:
            done, _ = STAGES[k - 1]
            common.remove_folder(spark, f"{folder}/{k - 1}-{done}")
        common.tidy(spark)
    return docs
