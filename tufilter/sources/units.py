"""Readers and writers of translation units, scores and subsets."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tufilter.sources.fixtures import UNIT

CORRUPT = "_corrupt"
_TRIPLE = T.StructType().add("src", "string").add("tgt", "string").add("align_score", "double").add(CORRUPT, "string")
_JSON = T.StructType([f for f in UNIT if f.name != "origin"]).add(CORRUPT, "string")


def _complete(df: DataFrame, src_lang: str, tgt_lang: str) -> DataFrame:
    have = set(df.columns)
    defaults = {"src_lang": F.lit(src_lang), "tgt_lang": F.lit(tgt_lang)}
    columns = [(F.col(f.name) if f.name in have else defaults.get(f.name, F.lit(None))).cast(f.dataType).alias(f.name) for f in UNIT]
    return df.select(*columns, *([CORRUPT] if CORRUPT in have else []))


def read_units(spark: SparkSession, path: str, fmt: str = "parquet", src_lang: str = "en", tgt_lang: str = "de") -> DataFrame:
    """Units from Parquet, JSON lines, tab-separated triples (source, target, score), or aligned lines.

    Schemas are declared, never inferred. Malformed rows of text formats keep their line in ``_corrupt`` (see
    ``split_malformed``). Triples get an id from a digest of the line, so no ordering of files matters. ``aligned`` reads
    a table of two columns written as ``source ||| target``; two separate line files have no safe row identity and must be
    joined by an id column first.
    """
    if fmt == "parquet":
        return spark.read.schema(UNIT).parquet(path)
    if fmt == "json":
        return _complete(spark.read.schema(_JSON).option("columnNameOfCorruptRecord", CORRUPT).json(path), src_lang, tgt_lang)
    if fmt == "triples":
        rows = spark.read.schema(_TRIPLE).option("sep", "\t").option("quote", "").option("columnNameOfCorruptRecord", CORRUPT).option("mode", "PERMISSIVE").csv(path)
        return _complete(rows.withColumn("tu_id", F.xxhash64("src", "tgt", "align_score")), src_lang, tgt_lang)
    if fmt == "aligned":
        parts = F.split("value", r" \|\|\| ", 2)
        rows = spark.read.text(path).select(F.xxhash64("value").alias("tu_id"), parts.getItem(0).alias("src"), F.get(parts, F.lit(1)).alias("tgt"))
        return _complete(rows, src_lang, tgt_lang)
    raise ValueError(f"unknown format {fmt}")


def split_malformed(units: DataFrame, quarantine: str | None = None) -> DataFrame:
    """Well-formed rows; the others are written as text to ``quarantine`` if that is given."""
    if CORRUPT not in units.columns:
        return units
    if quarantine:
        units.filter(F.col(CORRUPT).isNotNull()).select(F.col(CORRUPT).alias("value")).write.text(quarantine)
    return units.filter(F.col(CORRUPT).isNull()).drop(CORRUPT)


def write_scores(df: DataFrame, path: str, score: str = "score") -> None:
    """One score per line in the order of tu_id: a range partitioning with sorted parts, no single-task sort."""
    df.select("tu_id", score).repartitionByRange("tu_id").sortWithinPartitions("tu_id").select(F.col(score).cast("string").alias("value")).write.mode("errorifexists").text(path)


def write_subset(df: DataFrame, path: str, score: str = "score", buckets: int = 10) -> None:
    """Parquet partitioned by target language and score bucket, so that readers prune."""
    bucket = F.least(F.floor(F.greatest(F.col(score), F.lit(0.0)) * buckets), F.lit(buckets - 1)).cast("int")
    df.withColumn("score_bucket", bucket).write.mode("errorifexists").partitionBy("tgt_lang", "score_bucket").parquet(path)
