"""A corpus pipeline of five of the operators; each stage works on what the one before kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planreuse.llm.decontaminate import contamination, row_keys
from planreuse.llm.jaccard_join import jaccard_components
from planreuse.llm.queries import tokenizer_file
from planreuse.llm.sentence_pieces import encode_documents
from planreuse.llm.store import table, written
from planreuse.llm.substring_dedup import remove_repeats
from planreuse.llm.toxicity import learn, score_documents

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier calls toxic go; every row is judged by its own text, without a shuffle."""
    model = learn(docs, table(spark, sf_dir, "labels"))
    return score_documents(docs, model, keep=tuple(COLUMNS[1:])).where("predicted = 0").select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents (shingles of five words, similarity 0.8 or more) the one with the least id stays.

    Rows that share an id are judged by their own texts; those that also share
    their text are one document and stay or go together. Rows without an id stay.
    """
    gone = jaccard_components(docs, k=5, percent=80, with_text_key=True).where("doc_id <> component_id").select(F.col("doc_id").alias("gone"), "text_key").distinct()
    keyed = docs.select(*COLUMNS, F.xxhash64(F.coalesce("text", F.lit(""))).alias("own_key"))
    return keyed.join(gone, (F.col("doc_id") == F.col("gone")) & (F.col("own_key") == F.col("text_key")), "left_anti").select(*COLUMNS)


def substring_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of 50 words or more that an earlier document has are cut out; other texts stay as they are."""
    cut = remove_repeats(docs, keep=("text", "lang", "source", "n_chars"))
    changed = F.col("n_removed") > 0
    return cut.select("doc_id", F.when(changed, F.col("kept")).otherwise(F.col("text")).alias("text"), "lang", "source", F.when(changed, F.length("kept").cast("long")).otherwise(F.col("n_chars")).alias("n_chars"))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold benchmark passages go; every row is judged by its own text."""
    gone = contamination(docs, table(spark, sf_dir, "benchmark"), with_row_keys=True).where("contaminated").select("k1", "k2").distinct()
    return docs.select(*COLUMNS, *row_keys("doc_id", "text")).join(gone, ["k1", "k2"], "left_anti").select(*COLUMNS)


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of what is left, with their digests."""
    return encode_documents(docs, tokenizer_file("piece_bpe_32k.model"), digest_only=True)


STAGES = [
    ("toxicity", toxicity),
    ("near_duplicates", near_duplicates),
    ("substring_dedup", substring_dedup),
    ("decontamination", decontamination),
    ("sentencepiece", encoding),
]

#: SQL cannot express a fitted classifier or a tokenizer; tests/llm/test_pipeline.py holds every stage against a brute-force version on the stage's own input.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written as Parquet in the shared folder and read again."""
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = written(docs)
    return docs
