"""From raw documents to encoded training data, in five stages; each reads what its predecessor wrote.

A stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last
return the columns of documents.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grovewalk.llm import bpe_codec, language_id, line_dedup, simhash_gray, source_mix
from grovewalk.llm.common import ensure_checkpoint_dir
from grovewalk.llm.queries import tokenizer_path


def recounted(docs: DataFrame, like: DataFrame) -> DataFrame:
    """docs with the columns of like, n_chars among them as the length of the text."""
    n_chars = [F.length("text").cast(f.dataType).alias("n_chars") for f in like.schema.fields if f.name == "n_chars"]
    return docs.select([n_chars[0] if c == "n_chars" else F.col(f"`{c}`") for c in like.columns])


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Learn languages from the labelled documents and keep those whose text is in one of them; documents without a letter, or that fit none, go."""
    return language_id.in_languages(docs, language_id.train(docs), reject=True)


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Remove chunks of lines, and passages of over 50 words, that an earlier document has; all documents stay."""
    # without n_chars, so that comparison and removal take the same columns and share one shuffle of the texts
    return recounted(line_dedup.without_repeats(docs.drop("n_chars"), passages=True, counts=False), docs)


def dedup_simhash(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each group of near copies."""
    return simhash_gray.one_of_each(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeat, cut and drop documents so that the sources reach their target weights."""
    return recounted(source_mix.mixed_documents(docs), docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of what is left, decoded again."""
    return bpe_codec.token_digests(docs, tokenizer_path())


STAGES = [
    ("language ID", identify_language),
    ("line dedup", dedup_lines),
    ("SimHash near-dedup", dedup_simhash),
    ("mixing sources to target weights", mix_sources),
    ("BPE encoding and decoding", encode),
]

#: SQL cannot express the trained language model, nor the 64-bit hash of the shingles; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to documents, each result written as Parquet into the shared folder and read again.

    A result is deleted once the next one is written; the last stays, for the rows returned.
    """
    folder = f"{ensure_checkpoint_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    docs, before = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    for i, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(path := f"{folder}/{i}")
        docs = spark.read.parquet(path)
        if before:
            gone = spark._jvm.org.apache.hadoop.fs.Path(before)
            gone.getFileSystem(spark._jsc.hadoopConfiguration()).delete(gone, True)
        before = path
    return docs
