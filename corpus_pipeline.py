"""Training-corpus pipeline: five stages over the documents table, each written as Parquet and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from terratrace.llm import decontam, neardup, repeats, rulefit, subword
from terratrace.llm.staging import stage

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
OTHERS = ["lang", "source", "n_chars"]
#: Near copies are alike from this Jaccard similarity (of five-word shingles) on; op3's own limit is 85.
NEAR_PERCENT = 80
#: Repeated passages of more than fifty words go.
PASSAGE_WORDS = 51


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rule ensemble scores at 0.7 or more."""
    rules, bias = rulefit.learn(docs, _read(spark, sf_dir, "labels"))
    table = docs.select(*COLUMNS, F.col("text").alias("own_text"))
    scored = rulefit.document_statistics(table, [*COLUMNS], "own_text").where(rulefit.score_column(rules, bias) >= 0.7)
    return scored.select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: the one of smallest id; a repeated row stays once.

    Near copies share 80 % of their shingles or more; the bands miss a pair at 0.8 with
    probability (1 - 0.8**4)**32, some 5 in 10**8.
    """
    gone = neardup.near_duplicates(docs, percent=NEAR_PERCENT).where(~F.col("kept")).select("doc_id").distinct()
    left = docs.select(*COLUMNS).join(gone, "doc_id", "left_anti")
    return left.withColumn("th", F.xxhash64("text")).dropDuplicates(["doc_id", "th"]).select(*COLUMNS)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document without the runs of PASSAGE_WORDS words that occur elsewhere too, however short the words."""
    out = repeats.remove_repeats(docs, keep=OTHERS, length=PASSAGE_WORDS, reach=PASSAGE_WORDS // 2, words=True)
    text = F.col("kept_text")
    return out.select("doc_id", text.alias("text"), "lang", "source", F.when(F.col("n_removed") > 0, F.length(text).cast("bigint")).otherwise(F.col("n_chars")).alias("n_chars"))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without benchmark passages; those mostly made of them go."""
    out = decontam.decontaminate(docs, _read(spark, sf_dir, "benchmark"), keep=OTHERS)
    return out.select("doc_id", "text", "lang", "source", F.when(F.col("n_hit") > 0, F.length("text").cast("bigint")).otherwise(F.col("n_chars")).alias("n_chars"))


def sentencepiece(spark: SparkSession, docs: DataFrame, sf_dir: str, model: str | None = None) -> DataFrame:
    """Token ids of every document, and the text they decode to."""
    if model is None:
        from terratrace import _tokenizer_assets

        model = _tokenizer_assets.path("piece_bpe_32k.model")
    out = subword.encode_documents(docs, model, ["doc_id", "lang", "source", "n_chars"])
    return out.select("doc_id", F.col("decoded").alias("text"), "lang", "source", "n_chars", "n_tokens", "ids_text")


STAGES = [
    ("quality", quality),
    ("near_duplicates", near_duplicates),
    ("repeated_passages", repeated_passages),
    ("decontamination", decontamination),
    ("sentencepiece", sentencepiece),
]

#: SQL cannot express the learned first stage; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on the documents of sf_dir."""
    docs = _read(spark, sf_dir, "documents")
    for name, step in STAGES:
        docs = stage(step(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
