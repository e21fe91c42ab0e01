"""The registered queries of this subpackage: each applies one operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemine.llm.common import id_bucket, table


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tidemine.llm.line_rules import judge

    return judge(table(spark, sf_dir, "documents")).drop("cleaned", "lost_share")


def op2_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tidemine import _tokenizer_assets

    from tidemine.llm.tree_tokenizer import digests, encode_documents

    return digests(encode_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json")))


def op3_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tidemine.llm.chosen_path import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents")).select("doc_id", "class_id", "n_copies", "n_links")


def op4_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tidemine.llm.tag_paths import extract

    return extract(table(spark, sf_dir, "pages"), keep=("page_id", "url"))


def op5_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tidemine.llm.language_models import identify, train

    docs = table(spark, sf_dir, "documents")
    models = train(docs, id_bucket("doc_id", 4) != 2)
    found = identify(docs, models)
    return found.select("doc_id", (id_bucket("doc_id", 4) == 2).alias("held_out"), "lang_pred", F.col("lang_score").alias("score"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tidemine.llm.neighbour_votes import score, train

    docs = table(spark, sf_dir, "documents")
    labels = table(spark, sf_dir, "labels").where((id_bucket("doc_id", 3) != 1) & F.col("toxic").isNotNull())
    model = train(docs, labels.select("doc_id", F.col("toxic").alias("label")))
    found = score(docs, model)
    return found.select("doc_id", (id_bucket("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"), "evidence")


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tidemine.llm.line_index import dedup_lines

    out = dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tidemine.llm.benchmark_overlap import measure

    out = measure(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    ids = F.sha2(F.array_join(F.array_sort("item_ids"), ",").cast("binary"), 256)
    return out.select("doc_id", "n_words", "n_hit", "n_items", ids.alias("items_sha256"), "contaminated")


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tidemine.llm.url_rules import HOST_RULES, SPAM_RULES, judge

    return judge(table(spark, sf_dir, "pages"), [*HOST_RULES, *SPAM_RULES])


def op10_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tidemine.llm.pairwise_quality import score, train

    docs = table(spark, sf_dir, "documents")
    labels = table(spark, sf_dir, "labels").where((id_bucket("doc_id", 5) != 0) & F.col("quality").isNotNull())
    model = train(docs, labels.select("doc_id", F.col("quality").alias("label")))
    found = score(docs, model)
    return found.select("doc_id", (id_bucket("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    every = (op1_quality_rules, op2_bpe, op3_ngram_jaccard, op4_html_text, op5_language, op6_toxicity, op7_line_dedup, op8_decontamination, op9_url_filter, op10_quality_classifier, pipeline)
    return {f.__name__: f for f in every}


def oracle_sql() -> dict[str, str]:
    from tidemine.llm.oracles import ORACLES

    return dict(ORACLES)
