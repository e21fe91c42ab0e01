"""The corpus pipeline: five stages from documents to tokens, each on all that the one before kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemine.llm.common import DOCUMENT_COLUMNS, stored, table


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is determined; lang becomes the predicted one where it was null.

    The models learn from all documents of the stage with a text and a language. Text without letters, and text
    that no model explains, goes.
    """
    from tidemine.llm.language_models import identify, train

    models = train(docs, F.lit(True))
    found = identify(docs.select(*DOCUMENT_COLUMNS), models, keep=DOCUMENT_COLUMNS)
    return found.where(~F.col("lang_rejected")).withColumn("lang", F.coalesce("lang", "lang_pred")).select(*DOCUMENT_COLUMNS)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the lines that others keep; n_chars follows the text."""
    from tidemine.llm.line_index import dedup_lines

    return dedup_lines(docs.select(*DOCUMENT_COLUMNS)).withColumn("n_chars", F.length("text").cast("bigint")).select(*DOCUMENT_COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of near duplicates the document with the smallest id."""
    from tidemine.llm.chosen_path import one_of_each

    return one_of_each(docs.select(*DOCUMENT_COLUMNS))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are not contaminated with benchmark items."""
    from tidemine.llm.benchmark_overlap import decontaminate

    return decontaminate(docs.select(*DOCUMENT_COLUMNS), table(spark, sf_dir, "benchmark"))


def bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 and decoded_sha256 of every document."""
    from tidemine import _tokenizer_assets

    from tidemine.llm.tree_tokenizer import digests, encode_documents

    return digests(encode_documents(docs, _tokenizer_assets.path("word_bpe_49k.json")))


STAGES = [("language_id", language_id), ("line_dedup", line_dedup), ("near_duplicates", near_duplicates), ("decontamination", decontamination), ("bpe", bpe)]

#: Models, a similarity join and a tokenizer: not for SQL. The tests compare it with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = stored(docs)
    return docs
