"""One query per operator, over its whole table, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from planreuse.llm.oracles import ORACLES  # noqa: F401  with QUERIES the registry of this subpackage
from planreuse.llm.store import table


def tokenizer_file(name: str) -> str:
    from planreuse import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from planreuse.llm.substring_dedup import remove_repeats

    return remove_repeats(table(spark, sf_dir, "documents"), with_text=False).drop("kept")


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from planreuse.llm.piece_lengths import count_tokens

    return count_tokens(table(spark, sf_dir, "documents"), tokenizer_file("byte_bpe_50k.json"))


def op3_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from planreuse.llm.sentence_pieces import encode_documents

    return encode_documents(table(spark, sf_dir, "documents"), tokenizer_file("piece_bpe_32k.model"), digest_only=True)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from planreuse.llm.toxicity import learn, score_documents

    docs = table(spark, sf_dir, "documents")
    return score_documents(docs, learn(docs, table(spark, sf_dir, "labels")))


def op5_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from planreuse.llm.cap_filters import near_duplicates

    return near_duplicates(table(spark, sf_dir, "embeddings"))


def op6_preference_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    from planreuse.llm.preferences import clean_turns, format_pairs, swapped_pairs

    return format_pairs(swapped_pairs(clean_turns(table(spark, sf_dir, "conversations"), "conv_id")), id_col="conv_id")


def op7_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    from planreuse.llm.html_text import extract_pages

    return extract_pages(table(spark, sf_dir, "pages"))


def op8_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from planreuse.llm.jaccard_join import jaccard_components

    return jaccard_components(table(spark, sf_dir, "documents"))


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from planreuse.llm.decontaminate import contamination

    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op10_quality_cotraining(spark: SparkSession, sf_dir: str) -> DataFrame:
    from planreuse.llm.cotraining import learn, score_documents

    docs = table(spark, sf_dir, "documents")
    return score_documents(docs, learn(docs, table(spark, sf_dir, "labels")))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_substring_dedup": op1_substring_dedup,
    "op2_token_counts": op2_token_counts,
    "op3_sentencepiece": op3_sentencepiece,
    "op4_toxicity": op4_toxicity,
    "op5_embedding_near_dedup": op5_embedding_near_dedup,
    "op6_preference_formatting": op6_preference_formatting,
    "op7_html_extraction": op7_html_extraction,
    "op8_jaccard_join": op8_jaccard_join,
    "op9_decontamination": op9_decontamination,
    "op10_quality_cotraining": op10_quality_cotraining,
}
