"""Corpus pipeline: five stages, each applying one training-data operator to all that the stage before it kept.

STAGES lists (name, function); a function takes (spark, docs, sf_dir) and returns a DataFrame, which is written as Parquet
and read again as the next one's docs. All but the last return the columns of documents.

Edge cases: a null or empty text counts as a text without evidence. The quality stage keeps it only if the share of good
documents is at least the threshold; the language stage drops it (it has no letters). Rows without an id cannot be
near-duplicates of others and stay. Repeated rows of one id leave the near-duplicate stage once. An empty table passes
through as an empty table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tufilter.llm import bpe, decontaminate, langid, neardup, quality, simhash
from tufilter.llm.common import materialize, read_table
from tufilter.llm.queries import tokenizer_path

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
MIN_QUALITY = 0.3  #: documents scored lower are rejected
MIN_LANGUAGE_SCORE = 0.3  #: documents whose best language is less sure than this are rejected, as are undetermined ones


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the compression classifier accepts."""
    model = quality.fit_quality(docs, read_table(spark, sf_dir, "labels"))
    return quality.score_quality(docs.select(*COLUMNS), model, MIN_QUALITY).filter("quality_pred = 1").select(*COLUMNS)


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is determined."""
    found = langid.identify(docs.select(*COLUMNS), langid.fit_languages(docs))
    return found.filter((F.col("lang_pred") != langid.UNDECIDED) & (F.col("lang_score") >= MIN_LANGUAGE_SCORE)).select(*COLUMNS)


def simhash_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates, the one with the smallest id.

    Links are those of op5 (SimHash fingerprints of three-word shingles within three bits, by covering masks) and, since
    three bits reach close copies only, also those of texts that share 0.8 of their five-word shingles.
    """
    return simhash.keep_smallest(docs.select(*COLUMNS), neardup.simhash_classes)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark window."""
    return decontaminate.remove_contaminated(docs.select(*COLUMNS), read_table(spark, sf_dir, "benchmark")).select(*COLUMNS)


def bpe_encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each document, their number, and the decoded text's length."""
    model = bpe.load_word_bpe(tokenizer_path())
    both = bpe.encode_decode(docs.select("doc_id", "text"), model, bpe.build_lexicon(model, bpe.frequent_words(docs, model)))
    return both.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids", F.length("decoded").cast("long").alias("decoded_chars"))


STAGES = [
    ("quality_classifier", quality_classifier),
    ("language_id", language_id),
    ("simhash_near_dedup", simhash_near_dedup),
    ("benchmark_decontamination", benchmark_decontamination),
    ("bpe_encoding", bpe_encoding),
]

#: The classifiers, the fingerprints and the merges are not expressible in SQL; tests compare each stage by brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply all stages to documents; each stage's rows are written to the shared scratch folder and read again."""
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
